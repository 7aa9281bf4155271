"""Cells: counts of every (cycle, volume, extent, pattern), long and wide."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

KEY = ("cycle", "lun", "extent")


def w(i: int) -> str:
    return f"w_{i}"


def counts(m: int) -> list[str]:
    return [w(i) for i in range(m)]


def build_cells(df: DataFrame, cycle: Column, lun: Column, extent: Column, pattern: Column, measure: Column | None = None) -> DataFrame:
    """One row for each cell with a positive count; rows with a null key are left out. One exchange, map-side sums."""
    keyed = df.select(cycle.alias("cycle"), lun.alias("lun"), extent.cast("long").alias("extent"), pattern.alias("pattern"), (F.lit(1) if measure is None else measure).cast("double").alias("cnt"))
    keyed = keyed.where("cycle is not null and lun is not null and extent is not null and pattern is not null")
    return keyed.groupBy(*KEY, "pattern").agg(F.sum("cnt").alias("cnt")).where("cnt > 0")


def unpivot_counts(wide: DataFrame, patterns: tuple[str, ...]) -> DataFrame:
    """Long cells of a table with a count column for each pattern."""
    return wide.unpivot([*KEY], [*patterns], "pattern", "cnt").where("cnt > 0").withColumn("cnt", F.col("cnt").cast("double"))


def to_wide(cells: DataFrame, patterns: tuple[str, ...]) -> DataFrame:
    """cycle, lun, extent and a double w_i for each pattern (0 where there is no cell)."""
    return cells.where(F.col("pattern").isin(*patterns)).groupBy(*KEY).agg(*(F.sum(F.when(F.col("pattern") == p, F.col("cnt")).otherwise(0.0)).alias(w(i)) for i, p in enumerate(patterns)))


def with_totals(wide: DataFrame, groups: dict[str, tuple[int, ...]]) -> DataFrame:
    """Derived totals, such as random = RR + RW and sequential = SR + SW."""
    return wide.withColumns({name: sum((F.col(w(i)) for i in members), F.lit(0.0)) for name, members in groups.items()})


def compress(wide: DataFrame, m: int) -> DataFrame:
    """Distinct count vectors of each cycle with their multiplicity: an exact stand-in for the extents in pair statistics."""
    return wide.groupBy("cycle", *counts(m)).agg(F.count("*").alias("many"))


def binned_cells(cells: DataFrame, edges: tuple[float, ...], weight: str = "one") -> DataFrame:
    """Cells whose pattern is (pattern, bin of the count); weight one or count."""
    from tracewalk.operators.discretize import fixed_bin

    return cells.select(*KEY, F.concat_ws("#", "pattern", fixed_bin(F.col("cnt"), edges).cast("string")).alias("pattern"), (F.lit(1.0) if weight == "one" else F.col("cnt")).alias("cnt"))
