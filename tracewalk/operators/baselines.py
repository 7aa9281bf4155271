"""Methods to compare with: attribute similarity, K-Medoids and K-Means without the graph, and plain statistics."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracewalk.operators.cells import KEY, counts, w
from tracewalk.operators.walk import PAIR, by_volume, dot


def alike(a: Column, b: Column) -> Column:
    return F.when(a + b > 0, 1 - F.abs(a - b) / (a + b)).otherwise(1.0)


def _two_sides(wide: DataFrame, m: int, max_pairs: float, within: bool = False) -> DataFrame:
    """Ordered pairs of the extents of a cycle, refused beyond max_pairs; or, without a limit, of the extents of a volume, which are never stored."""
    if within:
        u = wide.select("cycle", F.col("lun").alias("u_lun"), F.col("extent").alias("u_extent"), *(F.col(w(i)).alias(f"u_{i}") for i in range(m)))
        v = wide.select("cycle", F.col("lun").alias("u_lun"), F.col("extent").alias("v_extent"), *(F.col(w(i)).alias(f"v_{i}") for i in range(m)))
        return by_volume(u).join(by_volume(v), ["cycle", "u_lun"]).withColumn("v_lun", F.col("u_lun"))
    total = wide.groupBy("cycle").agg(F.count("*").cast("double").alias("n")).agg(F.sum(F.col("n") * F.col("n"))).first()[0] or 0
    if total > max_pairs:
        raise ValueError(f"{total:.3g} pairs exceed max_pairs")
    u = wide.select("cycle", F.col("lun").alias("u_lun"), F.col("extent").alias("u_extent"), *(F.col(w(i)).alias(f"u_{i}") for i in range(m)))
    v = wide.select("cycle", F.col("lun").alias("v_lun"), F.col("extent").alias("v_extent"), *(F.col(w(i)).alias(f"v_{i}") for i in range(m)))
    return u.join(v, "cycle")


def attribute_similarity(wide: DataFrame, m: int, max_pairs: float = 5e8, within: bool = False) -> DataFrame:
    """Mean over patterns of 1 - |a-b| / (a+b), with equal weights; of all pairs of a cycle, or of those within a volume."""
    both = _two_sides(wide, m, max_pairs, within)
    return both.select(*PAIR, (sum((alike(F.col(f"u_{i}"), F.col(f"v_{i}")) for i in range(m)), F.lit(0.0)) / m).alias("sim"))


def row_similarity(wide: DataFrame, m: int, metric: str = "cosine", max_pairs: float = 5e8, within: bool = False) -> DataFrame:
    """Cosine, or 1 / (1 + Euclidean distance), of count vectors; of all pairs of a cycle, or of those within a volume."""
    both = _two_sides(wide, m, max_pairs, within)
    u, v = [F.col(f"u_{i}") for i in range(m)], [F.col(f"v_{i}") for i in range(m)]
    if metric == "cosine":
        sim = dot(u, v) / F.sqrt(dot(u, u) * dot(v, v))
    else:
        gap = [a - b for a, b in zip(u, v, strict=True)]
        sim = 1 / (1 + F.sqrt(dot(gap, gap)))
    return both.select(*PAIR, sim.alias("sim"))


def _alike_sums(e: np.ndarray, block: int = 1 << 20) -> np.ndarray:
    """Sum of each row's attribute similarity to all rows, 9 digits.

    A pattern's part depends on the row's count alone, so that distinct counts stand for their rows and no n x n numbers are held.
    """
    out = np.zeros(len(e))
    for column in e.T:
        kinds, back, many = np.unique(column, return_inverse=True, return_counts=True)
        step, part = max(1, block // len(kinds)), np.empty(len(kinds))
        for r in range(0, len(kinds), step):
            mine = kinds[r : r + step, None]
            total = mine + kinds
            part[r : r + step] = ((1 - np.abs(mine - kinds) / np.where(total > 0, total, 1)) * many).sum(1)
        out += part[back]
    return np.round(out / max(e.shape[1], 1), 9)


def _alike_to(e: np.ndarray, heads: np.ndarray) -> np.ndarray:
    """Attribute similarity of all rows to some, 12 digits."""
    out = np.zeros((len(e), len(heads)))
    for column in e.T:
        total = column[:, None] + column[heads]
        out += 1 - np.abs(column[:, None] - column[heads]) / np.where(total > 0, total, 1)
    return np.round(out / max(e.shape[1], 1), 12)


def kmedoids_cycle(e: np.ndarray, k: int, max_iter: int = 20) -> tuple[np.ndarray, np.ndarray]:
    """Labels and medoids of one cycle by attribute similarity; the densest extents seed. The rounds of kmedoids_matrix without its matrix."""
    heads = np.lexsort((np.arange(len(e)), -_alike_sums(e)))[: min(k, len(e))]
    for _ in range(max_iter):
        label = _alike_to(e, heads).argmax(1)
        label[heads] = np.arange(len(heads))
        new = np.array([(mine := np.flatnonzero(label == q))[_alike_sums(e[mine]).argmax()] for q in range(len(heads))])
        if np.array_equal(new, heads):
            break
        heads = new
    return label, heads


def kmeans_cycle(e: np.ndarray, k: int, max_iter: int = 20) -> tuple[np.ndarray, np.ndarray]:
    """Labels and nearest members of the centres of one cycle by Lloyd's rounds; extents spread by total seed."""
    k = min(k, len(e))
    order = np.lexsort((np.arange(len(e)), e.sum(1)))
    centres = e[order[((np.arange(k) + 0.5) * len(e) / k).astype(int)]]
    for _ in range(max_iter):
        distance = np.round(((e[:, None, :] - centres[None]) ** 2).sum(2), 9)
        label = distance.argmin(1)
        new = np.array([e[label == q].mean(0) if (label == q).any() else centres[q] for q in range(k)])
        if np.allclose(new, centres):
            break
        centres = new
    heads = np.array([np.where(label == q, distance[:, q], np.inf).argmin() if (label == q).any() else distance[:, q].argmin() for q in range(k)])
    return label, heads


def baseline_clusters(wide: DataFrame, m: int, k: int, method: str, max_iter: int = 20) -> DataFrame:
    """cycle, lun, extent, cluster, is_head of every cycle; method kmedoids or kmeans. A cycle must fit into one task."""
    columns, fit = counts(m), {"kmedoids": kmedoids_cycle, "kmeans": kmeans_cycle}[method]

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["lun", "extent"], kind="stable").reset_index(drop=True)
        label, heads = fit(frame[columns].to_numpy(float), k, max_iter)
        return pd.DataFrame({"cycle": frame["cycle"], "lun": frame["lun"], "extent": frame["extent"], "cluster": label.astype("int32"), "is_head": np.isin(np.arange(len(frame)), heads)})

    return wide.groupBy("cycle").applyInPandas(run, "cycle long, lun string, extent long, cluster int, is_head boolean")


def cycle_pairs(cells: DataFrame) -> DataFrame:
    """i, j, alike, dot of cycles i < j: attribute similarity over all (extent, pattern) pairs of the trace, and inner product of the counts.

    One sparse self-join on (pattern, extent): where neither cycle has a count both are alike, where one has they aren't at all.
    """
    sides = {x: cells.select(F.col("cycle").alias(x), "pattern", "lun", "extent", F.col("cnt").alias(f"n_{x}")) for x in "ij"}
    both = sides["i"].join(sides["j"], ["pattern", "lun", "extent"]).where("i < j").groupBy("i", "j").agg(F.sum(alike(F.col("n_i"), F.col("n_j"))).alias("some"), F.count("*").alias("common"), F.sum(F.col("n_i") * F.col("n_j")).alias("dot"))
    active = cells.groupBy("cycle").agg(F.count("*").alias("n"))
    all_pairs = active.select(F.col("cycle").alias("i"), F.col("n").alias("a")).join(active.select(F.col("cycle").alias("j"), F.col("n").alias("b")), F.col("i") < F.col("j"))
    every = cells.select("lun", "extent").distinct().agg(F.count("*").alias("x")).join(cells.select("pattern").distinct().agg(F.count("*").alias("y"))).select((F.col("x") * F.col("y")).alias("every"))
    joined = all_pairs.join(both, ["i", "j"], "left").join(F.broadcast(every)).fillna(0, ["some", "common", "dot"])
    return joined.select("i", "j", ((F.col("some") + F.col("every") - F.col("a") - F.col("b") + F.col("common")) / F.col("every")).alias("alike"), "dot")


def kmedoids_matrix(s: np.ndarray, k: int, max_iter: int = 20) -> tuple[np.ndarray, np.ndarray]:
    """Labels and medoids by a matrix of similarities; the densest members seed."""
    s = np.round(s, 12)
    heads = np.lexsort((np.arange(len(s)), -np.round(s.sum(1), 9)))[: min(k, len(s))]
    for _ in range(max_iter):
        label = s[:, heads].argmax(1)
        label[heads] = np.arange(len(heads))
        new = np.array([(mine := np.flatnonzero(label == q))[np.round(s[np.ix_(mine, mine)].sum(1), 9).argmax()] for q in range(len(heads))])
        if np.array_equal(new, heads):
            break
        heads = new
    return label, heads


def kmeans_gram(gram: np.ndarray, total: np.ndarray, k: int, max_iter: int = 20) -> tuple[np.ndarray, np.ndarray]:
    """Labels and nearest members of the centres by Lloyd's rounds on inner products alone: a centre is the mean of its members.

    Members spread by total seed.
    """
    n = len(gram)
    k = min(k, n)
    order = np.lexsort((np.arange(n), total))
    seeds = order[((np.arange(k) + 0.5) * n / k).astype(int)]
    own = np.diag(gram)
    distance = own[:, None] - 2 * gram[:, seeds] + own[seeds][None]
    label = np.round(distance, 9).argmin(1)
    for _ in range(max_iter):
        one = np.eye(k)[label]
        size = np.maximum(one.sum(0), 1)
        cross = gram @ one / size
        centre = np.einsum("nq,nq->q", one, cross) / size
        distance = np.where(one.sum(0) > 0, own[:, None] - 2 * cross + centre, np.inf)
        new = np.round(distance, 9).argmin(1)
        if np.array_equal(new, label):
            break
        label = new
    heads = np.array([np.where(label == q, np.round(distance[:, q], 9), np.inf).argmin() if (label == q).any() else int(seeds[q]) for q in range(k)])
    return label, heads


#: Cycles that one matrix of cycle pairs may have.
MOST_CYCLES = 5000


def cycle_baselines(cells: DataFrame, ks: tuple[int, ...], methods: tuple[str, ...] = ("kmedoids", "kmeans")) -> DataFrame:
    """method, k, cycle, cluster, is_head: K-Medoids on attribute similarity and K-Means on the counts, both of whole cycles.

    The pairs come from distributed joins and sums; the rounds run on one cycles x cycles matrix, whose size is checked.
    """
    from tracewalk.plans.work import written

    spark, cells = cells.sparkSession, written(cells, "cycle-cells")
    rows = cells.groupBy("cycle").agg(F.sum("cnt").alias("total"), F.sum(F.col("cnt") * F.col("cnt")).alias("square")).orderBy("cycle").limit(MOST_CYCLES + 1).collect()
    if len(rows) > MOST_CYCLES:
        raise ValueError(f"more than {MOST_CYCLES} cycles")
    place, n = {r["cycle"]: x for x, r in enumerate(rows)}, len(rows)
    similar, gram = np.eye(n), np.diag([float(r["square"]) for r in rows]) if n else np.zeros((0, 0))
    pairs = cycle_pairs(cells).toArrow()
    i, j = (np.array([place[x] for x in pairs.column(c).to_pylist()], int) for c in "ij")
    similar[i, j] = similar[j, i] = pairs.column("alike").to_numpy()
    gram[i, j] = gram[j, i] = pairs.column("dot").to_numpy()
    total, out = np.array([float(r["total"]) for r in rows]), []
    for method in methods:
        for k in ks:
            if n:
                label, heads = kmedoids_matrix(similar, k) if method == "kmedoids" else kmeans_gram(gram, total, k)
                chosen = set(heads.tolist())
                out += [(method, k, r["cycle"], int(q), x in chosen) for x, (r, q) in enumerate(zip(rows, label, strict=True))]
    return spark.createDataFrame(out, "method string, k int, cycle long, cluster int, is_head boolean")


def kmeans_distributed(df: DataFrame, columns: list[str], k: int, keep: list[str], seed: int = 7) -> DataFrame:
    """Spark ML's K-Means over all rows: keep and cluster."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    assembled = VectorAssembler(inputCols=columns, outputCol="features").transform(df)
    return KMeans(k=k, seed=seed).fit(assembled).transform(assembled).select(*keep, F.col("prediction").alias("cluster"))


def column_profile(wide: DataFrame, patterns: tuple[str, ...]) -> DataFrame:
    """One row for each pattern: active extents, mean, variance, least, greatest, median, skewness of its counts."""
    long = wide.select(F.explode(F.array(*(F.struct(F.lit(p).alias("pattern"), F.col(w(i)).alias("cnt")) for i, p in enumerate(patterns)))).alias("x")).select("x.*")
    return long.groupBy("pattern").agg(F.count_if(F.col("cnt") > 0).alias("active"), F.avg("cnt").alias("mean"), F.var_pop("cnt").alias("variance"), F.min("cnt").alias("low"), F.max("cnt").alias("high"), F.percentile("cnt", 0.5).alias("median"), F.skewness("cnt").alias("skew"))


def self_similarity(cells: DataFrame, scales: tuple[int, ...]) -> DataFrame:
    """scale, slots, mean, variance, spread of total counts in slots of so many cycles."""
    base = cells.groupBy("cycle").agg(F.sum("cnt").alias("cnt"))
    marked = base.withColumn("scale", F.explode(F.array(*map(F.lit, scales))))
    slot = marked.groupBy("scale", F.floor(F.col("cycle") / F.col("scale")).alias("slot")).agg(F.sum("cnt").alias("cnt"))
    return slot.groupBy("scale").agg(F.count("*").alias("slots"), F.avg("cnt").alias("mean"), F.var_pop("cnt").alias("variance"))


def rw_ratio(cells: DataFrame, reads: tuple[str, ...], writes: tuple[str, ...]) -> DataFrame:
    """cycle, reads, writes, ratio."""
    read, write = (F.sum(F.when(F.col("pattern").isin(*p), F.col("cnt")).otherwise(0.0)) for p in (reads, writes))
    return cells.groupBy("cycle").agg(read.alias("reads"), write.alias("writes")).withColumn("ratio", F.try_divide("reads", "writes"))


def dominant_pattern(cells: DataFrame) -> DataFrame:
    """cycle, pattern, share of the pattern with the most counts."""
    each = cells.groupBy("cycle", "pattern").agg(F.sum("cnt").alias("cnt"))
    rank = Window.partitionBy("cycle").orderBy(F.col("cnt").desc(), "pattern")
    return each.withColumns({"r": F.row_number().over(rank), "all": F.sum("cnt").over(Window.partitionBy("cycle"))}).where("r = 1").select("cycle", "pattern", (F.col("cnt") / F.col("all")).alias("share"))


def workload_histogram(cells: DataFrame, dims: list[str]) -> DataFrame:
    """Cube of cell counts and sums over the given dimensions (null: all)."""
    return cells.cube(*dims).agg(F.count("*").alias("cells"), F.sum("cnt").alias("cnt"), F.grouping_id().alias("level"))
