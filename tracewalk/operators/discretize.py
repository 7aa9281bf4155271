"""Binning of counts and frequency flags."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracewalk.operators.cells import KEY, w

#: Left edges of the 12 default bins, the last one open.
DEFAULT_EDGES = (0.0, 1.0, 2.0, 5.0, 10.0, 25.0, 50.0, 100.0, 200.0, 400.0, 700.0, 1001.0)


def fixed_bin(value: Column, edges: tuple[float, ...] = DEFAULT_EDGES) -> Column:
    out = F.lit(0)
    for i, edge in enumerate(edges):
        out = F.when(value >= edge, i).otherwise(out)
    return out


def bin_fixed(cells: DataFrame, edges: tuple[float, ...] = DEFAULT_EDGES) -> DataFrame:
    return cells.withColumn("bin", fixed_bin(F.col("cnt"), edges))


def bin_equal_width(cells: DataFrame, bins: int) -> DataFrame:
    """bin 0..bins-1 of equal width between each pattern's least and greatest count."""
    ends = cells.groupBy("pattern").agg(F.min("cnt").alias("low"), F.max("cnt").alias("high"))
    place = F.when(F.col("high") > F.col("low"), F.least(F.floor((F.col("cnt") - F.col("low")) * bins / (F.col("high") - F.col("low"))), F.lit(bins - 1))).otherwise(0)
    return cells.join(F.broadcast(ends), "pattern").withColumn("bin", place.cast("int")).drop("low", "high")


def bin_equal_frequency(cells: DataFrame, bins: int, exact: bool = False, accuracy: int = 10_000) -> DataFrame:
    """bin 0..bins-1 with about as many cells each, for each pattern: by approximate percentiles, or by a full sort."""
    if exact:
        order = Window.partitionBy("pattern").orderBy("cnt", *KEY)
        return cells.withColumn("bin", F.ntile(bins).over(order) - 1)
    cuts = cells.groupBy("pattern").agg(F.percentile_approx("cnt", [i / bins for i in range(1, bins)], accuracy).alias("cuts"))
    return cells.join(F.broadcast(cuts), "pattern").withColumn("bin", F.size(F.filter("cuts", lambda c: c < F.col("cnt")))).drop("cuts")


def frequency_flag(wide: DataFrame, m: int, tau: float) -> DataFrame:
    """Whether each pattern is frequent in an extent (a count of tau or more)."""
    return wide.select(*KEY, *((F.col(w(i)) >= tau).alias(f"frequent_{i}") for i in range(m)))
