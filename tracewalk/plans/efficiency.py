"""Run-time comparison: one similarity evaluation by plain, accelerated and factored walks; whole clusterings by each method."""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracewalk.functions.matrix import walk_dense
from tracewalk.operators import baselines, quality, spatial, walk
from tracewalk.operators.cells import KEY, counts
from tracewalk.operators.spatial import Options


def timed(run: Callable[[], DataFrame]) -> float:
    """Seconds of a full run into a sink that keeps nothing."""
    start = time.perf_counter()
    run().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def dense_evaluation(wide: DataFrame, m: int, l: int, mode: str) -> DataFrame:
    """cycle, total: the whole (n+m) x (n+m) walk matrix of every cycle, summed; the cost that the factored form avoids."""

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"cycle": frame["cycle"].iloc[:1], "total": [walk_dense(frame[counts(m)].to_numpy(float), np.ones(m), walk.RESTART, l, mode).sum()]})

    return wide.groupBy("cycle").applyInPandas(run, "cycle long, total double")


def factored_evaluation(wide: DataFrame, m: int, l: int) -> DataFrame:
    """cycle, total: the factors of every extent, summed."""
    factors = walk.factors_of(wide, m, l=l)
    return factors.groupBy("cycle").agg(F.sum(sum((F.col(c) for c in walk.names("l", m) + walk.names("a", m)), F.lit(0.0))).alias("total"))


def evaluations(wide: DataFrame, m: int, l: int) -> dict[str, float]:
    """Seconds of one similarity evaluation of all cycles."""
    return {"plain": timed(lambda: dense_evaluation(wide, m, l, "power")), "accelerated": timed(lambda: dense_evaluation(wide, m, l, "series")), "factored": timed(lambda: factored_evaluation(wide, m, l))}


def clusterings(wide: DataFrame, m: int, k: int = 3, rounds: int = 3) -> dict[str, float]:
    """Seconds of whole clusterings: by this library's default, by walks on whole matrices (plain and accelerated) and on the factored form with the same number of rounds, and by the methods without a graph."""
    graph = lambda walk_: timed(lambda: spatial.spatial_clusters(wide, m, Options(k=k, walk=walk_, max_iter=rounds)).assign)
    return {
        "graph": timed(lambda: spatial.spatial_clusters(wide, m, Options(k=k, form="cosine")).assign),
        "graph_plain": graph("dense_power"),
        "graph_accelerated": graph("dense_series"),
        "graph_factored": graph("series"),
        "kmedoids": timed(lambda: baselines.baseline_clusters(wide, m, k, "kmedoids")),
        "kmeans": timed(lambda: baselines.baseline_clusters(wide, m, k, "kmeans")),
    }


def cost_breakdown(trace: DataFrame, n: int, m: int) -> DataFrame:
    """cycle, rounds and the operations of each part over all rounds: walk n m^2, medoid n m^2, assignment n k m, weights n m."""
    return trace.groupBy("cycle").agg(F.max("t").alias("rounds")).select("cycle", "rounds", (F.col("rounds") * n * m * m).alias("walk"), (F.col("rounds") * n * m * m).alias("medoid"), (F.col("rounds") * n * m * 3).alias("assign"), (F.col("rounds") * n * m).alias("weights"))


def index_gain(wide: DataFrame, m: int, k: int) -> dict[str, tuple[float, float]]:
    """Mean Dunn- and Davies-Bouldin-style index of each method on the cosine factors."""
    factors, out = walk.factors_of(wide, m, form="cosine"), {}
    ours = spatial.spatial_clusters(wide, m, Options(k=k, form="cosine"))
    found = {"graph": (ours.assign.select(*KEY, "cluster"), ours.centroids)}
    for name in ("kmedoids", "kmeans"):
        rows = baselines.baseline_clusters(wide, m, k, name)
        found[name] = (rows.select(*KEY, "cluster"), rows.where("is_head").select("cycle", "cluster", "lun", "extent"))
    for name, (labels, heads) in found.items():
        placed = factors.join(labels, list(KEY))
        row = quality.dunn(placed, m, "mean").join(quality.dbi(placed, heads, m), "cycle").agg(F.avg(F.when(F.col("dunn") < float("inf"), F.col("dunn"))), F.avg("dbi")).first()
        out[name] = (row[0], row[1])
    return out
