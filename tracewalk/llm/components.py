"""Connected components of links by alternating star contractions on DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracewalk.llm.common import lookup, written

MAX_ROUNDS = 60


def components(links: DataFrame) -> DataFrame:
    """node and root (the least node it reaches) of every node of links (a, b) but the roots themselves.

    Each round hangs a node's lower neighbours under the least of them, then lets every node jump to its
    neighbour's least one; the edges shrink to stars. They are written after each round; nothing but counts
    reaches the driver. An empty input gives an empty result; loops are ignored.
    """
    edges = links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u is not null and v is not null and u != v").distinct()
    edges = written(edges, "edges")
    for _ in range(MAX_ROUNDS):
        lowest = edges.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
        lowest = written(lowest, "lowest")
        open_ = edges.join(lowest.select(F.col("u").alias("v")), "v", "left_semi").limit(1).count() or lowest.where("n > 1").limit(1).count()
        if not open_:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
        hung = lookup(edges, lowest.where("n > 1").select("u", "m", F.col("n").alias("rows")), ["u"], "rows").where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        stars = lowest.select("u", F.col("m").alias("v")).unionByName(hung)
        stars = written(stars.distinct(), "stars")
        heads = stars.groupBy("v").agg(F.count("*").alias("rows")).join(lowest.select(F.col("u").alias("v"), "m"), "v")
        heads = written(heads, "heads")  # neighbours that have a lower one themselves
        jump = lookup(stars, heads, ["v"], "rows").select("u", F.col("m").alias("v"))
        stay = stars.join(lowest.select(F.col("u").alias("v")), "v", "left_anti").select("u", "v")
        edges = written(jump.unionByName(stay).distinct(), "edges")
    raise RuntimeError("the components did not settle")
