"""Training-data operators: media columns, similarity joins, scoring, packing, filters and scans.

Nothing else in the library imports this subpackage.
"""
