"""Spark-native analytics for access traces: factored walk similarity, clustering with learnt weights, hotspots."""
