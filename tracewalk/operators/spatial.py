"""Clustering of the extents of every cycle: density seeds, a K-Medoids loop on factored scores, vote-learnt pattern weights.

Two engines give the same labels. `grouped` runs a cycle's whole loop in one task (best while cycles are small); `frame` keeps the
large tables distributed and moves only per-cycle sums, so that one cycle can use the whole cluster. Scores are rounded to
12 digits before they are compared, and ties go to the lower cluster and then the lower (lun, extent).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import count

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tracewalk.functions.matrix import safe_divide, walk_dense, walk_rows
from tracewalk.operators.cells import KEY, counts, w
from tracewalk.operators.walk import LENGTH, RESTART, dot, factors_of, names, small, solve_kernel
from tracewalk.plans.work import written

DIGITS = 12


@dataclass(frozen=True)
class Options:
    k: int = 3
    c: float = RESTART
    l: int = LENGTH
    eps: float = 0.5
    form: str = "raw"  # raw, cosine
    density: str = "similarity"  # similarity, neighbours, cosine
    coords: str = "cluster"  # cluster, all
    zero_pair: int = 1
    learn: bool = True
    walk: str = "series"  # series, power (both on the factored form); dense_power, dense_series: whole matrices, to compare run times; rows_power, rows_series: whole matrices by blocks of rows, to compare labels
    seeding: str = "density"  # density, random
    seed_spread: float | None = None
    alpha0: tuple[float, ...] | None = None  # start weights of the patterns, 1 each where not given
    near: int | None = None  # a seed is denser than its `near` most similar extents, not than all that share a pattern
    max_iter: int | None = 20  # None: until a cycle settles (grouped engine)
    tol: float = 1e-6


@dataclass(frozen=True)
class ClusterResult:
    assign: DataFrame  # cycle, lun, extent, cluster, score
    centroids: DataFrame  # cycle, cluster, lun, extent
    weights: DataFrame  # cycle, alpha
    trace: DataFrame  # cycle, t, objective, changed, alpha
    raw: DataFrame | None = None  # all of these by kind from one run (grouped engine)


# --- steps on DataFrames -------------------------------------------------------------------------------------------


def extent_density(factors: DataFrame, m: int, kind: str = "similarity") -> DataFrame:
    """factors with density: similarity to all others (by the form of the factors), or the number of extents that share a pattern."""
    if kind == "neighbours":
        support = sum((F.when(F.col(w(i)) > 0, 1 << i).otherwise(0) for i in range(m)), F.lit(0))
        marked = factors.withColumn("__support", support)
        profile = marked.groupBy("cycle", "__support").agg(F.count("*").alias("many"))
        other = profile.withColumnsRenamed({"__support": "__other"})
        degree = profile.select("cycle", "__support").join(other, "cycle").where(F.col("__support").bitwiseAND(F.col("__other")) != 0).groupBy("cycle", "__support").agg((F.sum("many") - 1).cast("double").alias("density"))
        return marked.join(small(degree, 2), ["cycle", "__support"]).drop("__support")
    sums = factors.groupBy("cycle").agg(*(F.sum(f"a_{j}").alias(f"t_{j}") for j in range(m)))
    joined = factors.join(small(sums, m), "cycle")
    return joined.withColumn("density", dot([F.col(x) for x in names("l", m)], [F.col(f"t_{j}") - F.col(f"a_{j}") for j in range(m)])).drop(*names("t", m))


def local_maxima(dense: DataFrame, m: int) -> DataFrame:
    """dense with is_max: no extent that shares a pattern is denser; that needs only each pattern's maximum."""
    tops = dense.groupBy("cycle").agg(*(F.max(F.when(F.col(w(i)) > 0, F.round("density", DIGITS))).alias(f"top_{i}") for i in range(m)))
    joined = dense.join(small(tops, m), "cycle")
    highest = F.lit(True)
    for i in range(m):
        highest = highest & ((F.col(w(i)) <= 0) | (F.round("density", DIGITS) >= F.col(f"top_{i}")))
    return joined.withColumn("is_max", highest).drop(*(f"top_{i}" for i in range(m)))


def neighbourhood_maxima(dense: DataFrame, m: int, g: int | None = None, tau: float | None = None) -> DataFrame:
    """dense with is_max: against the g most similar neighbours, or those with a score of tau at least.

    With g a cycle must fit into one task, which compares neighbours where it finds them, so that no pair leaves it. A search costs more than its few
    bytes tell: the number of tasks is set, else cycles would be gathered into one or two.
    """
    from tracewalk.operators.walk import nearest, pairs_above

    if g:
        tasks = max(int(dense.sparkSession.conf.get("spark.sql.shuffle.partitions")), 1)
        rounded = dense.withColumn("__density", F.round("density", DIGITS)).repartition(tasks, "cycle")

        def run(table: pa.Table) -> pa.Table:
            table = table.sort_by([("lun", "ascending"), ("extent", "ascending")])
            left, right = (np.column_stack([table[c].to_numpy() for c in names(x, m)]) for x in "la")
            near, mine = nearest(left, right, g)
            density = table["__density"].to_numpy()
            best = np.where(mine, np.append(density, -np.inf)[near], -np.inf).max(1)
            return table.drop_columns(["__density"]).append_column("is_max", pa.array(density >= best))

        return rounded.groupBy("cycle").applyInArrow(run, T.StructType([*dense.schema.fields, T.StructField("is_max", T.BooleanType())]))
    near = pairs_above(dense, m, tau)
    value = dense.select("cycle", F.col("lun").alias("v_lun"), F.col("extent").alias("v_extent"), F.round("density", DIGITS).alias("v_density"))
    best = near.join(value, ["cycle", "v_lun", "v_extent"]).groupBy("cycle", F.col("u_lun").alias("lun"), F.col("u_extent").alias("extent")).agg(F.max("v_density").alias("best"))
    return dense.join(best, [*KEY], "left").withColumn("is_max", F.col("best").isNull() | (F.round("density", DIGITS) >= F.col("best"))).drop("best")


def spread_centroids(dense: DataFrame, cosine: DataFrame, m: int, k: int, spread: float) -> DataFrame:
    """Seeds in the order of seed_centroids, each with a cosine below `spread` to all before; where they run out, the rest in that order."""
    turn = F.struct((~F.col("is_max")).alias("x"), (-F.round("density", DIGITS)).alias("y"), "lun", "extent")
    all_ = dense.select(*KEY, turn.alias("turn")).join(cosine.select(*KEY, *names("a", m)), [*KEY])
    left, chosen = all_, None
    for q in range(k):
        best = left.groupBy("cycle").agg(F.min(F.struct("turn", *names("a", m))).alias("b")).select("cycle", F.col("b.turn").alias("head"), *(F.col(f"b.a_{j}").alias(f"h_{j}") for j in range(m)))
        best = written(best, "spread-seed")
        one = best.select("cycle", F.lit(q).alias("cluster"), F.col("head.lun").alias("lun"), F.col("head.extent").alias("extent"))
        chosen = one if chosen is None else chosen.unionByName(one)
        left = left.join(small(best.drop("head"), m), "cycle").where(dot([F.col(x) for x in names("a", m)], [F.col(f"h_{j}") for j in range(m)]) < spread).select(*all_.columns)
    rest = all_.select(*KEY, "turn").join(chosen.select(*KEY, "cluster"), [*KEY], "left")
    order = Window.partitionBy("cycle").orderBy(F.col("cluster").isNull(), "cluster", "turn")
    return rest.withColumn("cluster", F.row_number().over(order) - 1).where(F.col("cluster") < k).select("cycle", "cluster", "lun", "extent")


def seed_centroids(dense: DataFrame, k: int) -> DataFrame:
    """cycle, cluster, lun, extent: local maxima by density first, then the rest by density."""
    order = Window.partitionBy("cycle").orderBy(F.col("is_max").desc(), F.round("density", DIGITS).desc(), "lun", "extent")
    return dense.select(*KEY, "is_max", "density", (F.row_number().over(order) - 1).alias("cluster")).where(F.col("cluster") < k).select("cycle", "cluster", "lun", "extent")


def assign(factors: DataFrame, centroids: DataFrame, m: int, k: int) -> DataFrame:
    """factors with cluster and score; the centroids of a cycle arrive as one broadcast row."""
    at = factors.select(*KEY, F.array(*names("a", m)).alias("a"), F.array(*counts(m)).alias("w"))
    rows = centroids.join(at, [*KEY]).groupBy("cycle").agg(F.array_sort(F.collect_list(F.struct("cluster", "lun", "extent", "a", "w"))).alias("heads"))
    joined = factors.join(small(rows, k * (2 * m + 2)), "cycle")
    left = [F.col(x) for x in names("l", m)]
    joined = joined.withColumn("__scores", F.transform("heads", lambda h: F.round(dot(left, [h["a"][j] for j in range(m)]), DIGITS)))
    own = F.filter("heads", lambda h: (h["lun"] == F.col("lun")) & (h["extent"] == F.col("extent")))
    place = F.when(F.size(own) > 0, F.array_position("heads", own[0])).otherwise(F.array_position("__scores", F.array_max("__scores"))).cast("int")
    joined = joined.withColumn("__at", place)
    return joined.withColumns({"cluster": F.element_at("heads", F.col("__at"))["cluster"], "score": F.element_at("__scores", F.col("__at"))}).drop("__scores", "__at")


def update_medoids(placed: DataFrame, m: int, coords: str = "cluster") -> DataFrame:
    """New centroids: members whose scores over the coordinates are nearest to their cluster's average ones."""
    gram = [F.sum(F.col(f"a_{i}") * F.col(f"a_{j}")).alias(f"g_{i}_{j}") for i in range(m) for j in range(m)]
    means = placed.groupBy("cycle", "cluster").agg(*(F.avg(f"l_{j}").alias(f"c_{j}") for j in range(m)), *(gram if coords == "cluster" else ()))
    if coords != "cluster":
        means = means.join(placed.groupBy("cycle").agg(*gram), "cycle")
    joined = placed.join(small(means, m + m * m), ["cycle", "cluster"])
    gap = [F.col(f"l_{j}") - F.col(f"c_{j}") for j in range(m)]
    distance = dot([gap[i] * gap[j] for i in range(m) for j in range(m)], [F.col(f"g_{i}_{j}") for i in range(m) for j in range(m)])
    best = joined.groupBy("cycle", "cluster").agg(F.min(F.struct(F.round(distance, DIGITS).alias("d"), "lun", "extent")).alias("b"))
    return best.select("cycle", "cluster", F.col("b.lun").alias("lun"), F.col("b.extent").alias("extent"))


def pair_vote(a: Column, b: Column, eps: float, zero_pair: int) -> Column:
    """1 if two counts are alike: 1 - |a-b| / (a+b) above eps; zero_pair if both are 0."""
    return F.when((a + b) > 0, F.when(1 - F.abs(a - b) / (a + b) > eps, 1).otherwise(0)).otherwise(zero_pair)


def pattern_votes(placed: DataFrame, centroids: DataFrame, m: int, eps: float = 0.5, zero_pair: int = 1) -> DataFrame:
    """cycle, votes: for each pattern, how many members agree with their centroid (the centroid too)."""
    heads = centroids.join(placed.select(*KEY, *counts(m)), [*KEY]).select("cycle", "cluster", *(F.col(w(i)).alias(f"h_{i}") for i in range(m)))
    joined = placed.join(small(heads, m), ["cycle", "cluster"])
    return joined.groupBy("cycle").agg(F.array(*(F.sum(pair_vote(F.col(f"h_{i}"), F.col(w(i)), eps, zero_pair)).cast("double") for i in range(m))).alias("votes"))


def update_alpha(votes: DataFrame, alpha: DataFrame | None, m: int) -> DataFrame:
    """cycle, alpha: half the old weight and half m times the pattern's share of the votes; kept where nobody votes."""
    joined = votes.withColumn("alpha", F.array(*[F.lit(1.0)] * m)) if alpha is None else votes.join(alpha.select("cycle", "alpha"), "cycle")
    total = F.aggregate("votes", F.lit(0.0), lambda a, x: a + x)
    return joined.select("cycle", F.when(total > 0, F.zip_with("alpha", "votes", lambda a, v: (a + m * v / total) / 2)).otherwise(F.col("alpha")).alias("alpha"))


def cluster_similarity(placed: DataFrame, m: int) -> DataFrame:
    """cycle, p, q, np, nq, mass (sum of the scores from p's members to q's) and sim (its mean)."""
    sums = placed.groupBy("cycle", "cluster").agg(F.count("*").alias("n"), *(F.sum(f"l_{j}").alias(f"l_{j}") for j in range(m)), *(F.sum(f"a_{j}").alias(f"a_{j}") for j in range(m)))
    left = sums.select("cycle", F.col("cluster").alias("p"), F.col("n").alias("np"), *names("l", m))
    right = sums.select("cycle", F.col("cluster").alias("q"), F.col("n").alias("nq"), *names("a", m))
    both = left.join(right, "cycle").withColumn("mass", dot([F.col(x) for x in names("l", m)], [F.col(x) for x in names("a", m)]))
    return both.select("cycle", "p", "q", "np", "nq", "mass", (F.col("mass") / (F.col("np") * F.col("nq"))).alias("sim"))


def objective(similarity: DataFrame) -> DataFrame:
    """cycle, objective: mean similarity inside clusters over mean similarity between them (ordered pairs)."""
    inside = F.sum(F.when(F.col("p") == F.col("q"), F.col("sim")).otherwise(0.0))
    between = F.sum(F.when(F.col("p") != F.col("q"), F.col("sim")).otherwise(0.0))
    return similarity.groupBy("cycle").agg(F.when(between > 0, inside / between).otherwise(F.lit(float("inf"))).alias("objective"))


def cluster_profile(placed: DataFrame, m: int) -> DataFrame:
    """Size, mean and variance of every pattern, and diversity (entropy of the pattern mix) of each cluster."""
    total = sum((F.sum(w(i)) for i in range(m)), F.lit(0.0))
    mix = [F.sum(w(i)) / total for i in range(m)]
    entropy = -sum((F.when(p > 0, p * F.log(p)).otherwise(0.0) for p in mix), F.lit(0.0))
    return placed.groupBy("cycle", "cluster").agg(F.count("*").alias("size"), *(F.avg(w(i)).alias(f"mean_{i}") for i in range(m)), *(F.var_pop(w(i)).alias(f"var_{i}") for i in range(m)), entropy.alias("diversity"))


def one_round(wide: DataFrame, m: int, centroids: DataFrame, alpha: DataFrame | None, o: Options) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Placed factors, new centroids and new weights of one round."""
    placed = assign(factors_of(wide, m, alpha, o.c, o.l, o.form, o.walk), centroids, m, o.k)
    heads = update_medoids(placed, m, o.coords)
    weights = update_alpha(pattern_votes(placed, heads, m, o.eps, o.zero_pair), alpha, m) if o.learn else (alpha if alpha is not None else wide.select("cycle").distinct().withColumn("alpha", F.array(*[F.lit(1.0)] * m)))
    return placed, heads, weights


def start_weights(wide: DataFrame, m: int, o: Options) -> DataFrame | None:
    """cycle, alpha with the start weights of the options, if there are any."""
    if o.alpha0 is None:
        return None
    return wide.select("cycle").distinct().withColumn("alpha", F.array(*(F.lit(float(x)) for x in o.alpha0)))


def first_centroids(wide: DataFrame, m: int, o: Options) -> DataFrame:
    if o.seeding == "random":
        order = Window.partitionBy("cycle").orderBy(F.xxhash64("lun", "extent"), "lun", "extent")
        return wide.select(*KEY, (F.row_number().over(order) - 1).alias("cluster")).where(F.col("cluster") < o.k).select("cycle", "cluster", "lun", "extent")
    form = "cosine" if o.density == "cosine" else o.form
    alpha = start_weights(wide, m, o)
    factors = factors_of(wide, m, alpha, o.c, o.l, form, o.walk)
    dense = extent_density(factors, m, "neighbours" if o.density == "neighbours" else "similarity")
    dense = neighbourhood_maxima(dense, m, o.near) if o.near else local_maxima(dense, m)
    if o.seed_spread is None:
        return seed_centroids(dense, o.k)
    return spread_centroids(dense, factors_of(wide, m, alpha, o.c, o.l, "cosine", o.walk), m, o.k, o.seed_spread)


# --- one cycle in numpy --------------------------------------------------------------------------------------------


def _factors(e: np.ndarray, alpha: np.ndarray, o: Options, form: str | None = None) -> tuple[np.ndarray, np.ndarray]:
    if o.walk.startswith("dense"):
        if (form or o.form) != "raw":
            raise ValueError("whole matrices are for raw scores alone")
        return walk_dense(e, alpha, o.c, o.l, o.walk.removeprefix("dense_"))[: len(e), : len(e)], np.eye(len(e))
    d, totals = e @ alpha, e.sum(0)
    inverse = np.where(d > 0, 1 / np.where(d > 0, d, 1), 0)
    k, root = solve_kernel(totals, e.T @ (e * inverse[:, None]), alpha, o.c, o.l, o.walk)
    if (form or o.form) == "cosine":
        phi = e @ root
        norm = np.linalg.norm(phi, axis=1)
        unit = phi * np.where(norm > 0, 1 / np.where(norm > 0, norm, 1), 0)[:, None]
        return unit, unit
    return (e * alpha * inverse[:, None]) @ k, e * np.where(totals > 0, 1 / np.where(totals > 0, totals, 1), 0)


def _seeds(e: np.ndarray, alpha: np.ndarray, o: Options, draw: np.ndarray) -> np.ndarray:
    n, k = len(e), min(o.k, len(e))
    if o.seeding == "random":
        return np.argsort(draw, kind="stable")[:k]
    left, right = _factors(e, alpha, o, "cosine" if o.density == "cosine" else None)
    on = e > 0
    if o.density == "neighbours":
        support = on @ (1 << np.arange(e.shape[1]))
        kinds, back, many = np.unique(support, return_inverse=True, return_counts=True)
        density = np.array([many[(kinds & x) != 0].sum() - 1 for x in kinds], float)[back]
    else:
        density = left @ right.sum(0) - (left * right).sum(1)
    density = np.round(density, DIGITS)
    tops = np.where(on, density[:, None], -np.inf).max(0)
    is_max = ((density[:, None] >= tops) | ~on).all(1)
    if o.near:
        score = np.round(left @ right.T, DIGITS)
        np.fill_diagonal(score, -np.inf)
        near = np.argsort(-score, axis=1, kind="stable")[:, : min(o.near, n - 1)]
        is_max = density >= density[near].max(1) if n > 1 else np.ones(1, bool)
    order = np.lexsort((np.arange(n), -density, ~is_max))
    if o.seed_spread is None:
        return order[:k]
    unit, _ = _factors(e, alpha, o, "cosine")
    chosen: list[int] = []
    for i in order:
        if all(unit[i] @ unit[j] < o.seed_spread for j in chosen):
            chosen.append(int(i))
        if len(chosen) == k:
            break
    return np.array((chosen + [int(i) for i in order if i not in set(chosen)])[:k])


def _round(e: np.ndarray, alpha: np.ndarray, heads: np.ndarray, o: Options) -> tuple[np.ndarray, np.ndarray, float, np.ndarray]:
    """Labels, scores, objective and new centroids of one round."""
    n, k = len(e), len(heads)
    left, right = _factors(e, alpha, o)
    scores = np.round(left @ right[heads].T, DIGITS)
    label = scores.argmax(1)
    label[heads] = np.arange(k)
    sums_l, sums_a = np.zeros((k, left.shape[1])), np.zeros((k, left.shape[1]))
    np.add.at(sums_l, label, left)
    np.add.at(sums_a, label, right)
    value = _ratio(sums_l @ sums_a.T, np.bincount(label, minlength=k))
    new = np.empty(k, np.int64)
    for q in range(k):
        mine = np.flatnonzero(label == q)
        over = right[mine] if o.coords == "cluster" else right
        gap = left[mine] - left[mine].mean(0)
        square = ((gap @ (over.T @ over)) * gap).sum(1) if len(over) > over.shape[1] else ((gap @ over.T) ** 2).sum(1)
        new[q] = mine[np.round(square, DIGITS).argmin()]
    return label, scores[np.arange(n), label], value, new


def _ratio(mass: np.ndarray, size: np.ndarray) -> float:
    """Mean similarity inside clusters over mean similarity between them."""
    mean = mass / np.outer(size, size)
    between = mean.sum() - np.trace(mean)
    return float(np.trace(mean) / between) if between > 0 else float("inf")


#: Numbers of a block of rows of a whole matrix, so that the block and its sums stay near the processor's caches.
ROW_NUMBERS = 1 << 17


class _Rows:
    """Seeds and rounds on the whole matrix of raw scores, of which one block of rows exists at a time.

    Extents with equal counts have equal rows and columns, so that one of them stands for all.
    """

    def __init__(self, e: np.ndarray, o: Options):
        if (o.form, o.density, o.coords, o.seeding, o.near, o.seed_spread) != ("raw", "similarity", "cluster", "density", None, None):
            raise ValueError("whole matrices by rows are for raw scores, seeds by similarity and members as coordinates")
        self.kinds, back, self.many = np.unique(e, axis=0, return_inverse=True, return_counts=True)
        self.back, self.o = back.reshape(-1), o

    def blocks(self, alpha: np.ndarray) -> Iterator[tuple[slice, np.ndarray]]:
        """Blocks of rows of the scores of every kind to one extent of every kind."""
        step, back = safe_divide(self.kinds * alpha, (self.kinds @ alpha)[:, None]), safe_divide(self.kinds, (self.many @ self.kinds)[None, :]).T
        rows = max(8, ROW_NUMBERS // len(self.kinds))
        for r in range(0, len(self.kinds), rows):
            at = slice(r, min(r + rows, len(self.kinds)))
            yield at, walk_rows(step, back, self.many, at, self.o.c, self.o.l, self.o.walk.removeprefix("rows_"))

    def seeds(self, alpha: np.ndarray) -> np.ndarray:
        density = np.empty(len(self.kinds))
        for at, d in self.blocks(alpha):
            density[at] = d @ self.many - d[np.arange(len(d)), np.arange(at.start, at.stop)]
        density, on = np.round(density, DIGITS), self.kinds > 0
        tops = np.where(on, density[:, None], -np.inf).max(0)
        is_max = ((density[:, None] >= tops) | ~on).all(1)
        return np.lexsort((np.arange(len(self.back)), -density[self.back], ~is_max[self.back]))[: min(self.o.k, len(self.back))]

    def round(self, alpha: np.ndarray, heads: np.ndarray) -> tuple[np.ndarray, np.ndarray, float, np.ndarray]:
        n, k, own = len(self.kinds), len(heads), self.back[heads]
        score, sums = np.empty((n, k)), np.zeros((k, n))
        members = np.zeros((k, n))  # extents of each kind in each cluster; a centroid is in its own one
        for at, d in self.blocks(alpha):
            score[at] = np.round(d[:, own], DIGITS)
            most = score[at].argmax(1)
            members[most, np.arange(at.start, at.stop)] = self.many[at]
            for q in np.flatnonzero((own >= at.start) & (own < at.stop)):
                members[most[own[q] - at.start], own[q]] -= 1
                members[q, own[q]] += 1
            sums += members[:, at] @ d
        label = score.argmax(1)[self.back]
        label[heads] = np.arange(k)
        size = members.sum(1)
        square = np.full((k, n), np.inf)
        for at, d in self.blocks(alpha):
            for q in range(k):
                here = np.flatnonzero(members[q, at])
                square[q, at.start + here] = ((d[here] - sums[q] / size[q]) ** 2) @ members[q]
        new = np.array([(mine := np.flatnonzero(label == q))[np.round(square[q, self.back[mine]], DIGITS).argmin()] for q in range(k)])
        return label, score[self.back, label], _ratio(sums @ members.T, size), new


def cluster_cycle(e: np.ndarray, o: Options, draw: np.ndarray | None = None) -> dict:
    """Labels, scores, centroids, weights and the log of one cycle; e holds the counts of active extents in key order."""
    n, m = e.shape
    alpha = np.ones(m) if o.alpha0 is None else np.array(o.alpha0, float)
    rows = _Rows(e, o) if o.walk.startswith("rows") else None
    heads = rows.seeds(alpha) if rows else _seeds(e, alpha, o, np.arange(n) if draw is None else draw)
    log, seen, best, before = [], set(), None, None
    for t in count(1) if o.max_iter is None else range(1, o.max_iter + 1):
        label, score, value, new = rows.round(alpha, heads) if rows else _round(e, alpha, heads, o)
        changed = n if before is None else int((label != before[0]).sum())
        log.append((t, value, changed, alpha.copy()))
        if best is None or value > best[0]:
            best = (value, label, score, heads, alpha.copy())
        if o.learn:
            other = e[new][label]
            total = e + other
            alike = np.where(total > 0, 1 - np.abs(e - other) / np.where(total > 0, total, 1) > o.eps, o.zero_pair)
            votes = alike.sum(0).astype(float)
            if votes.sum() > 0:
                alpha = (alpha + m * votes / votes.sum()) / 2
        settled = before is not None and (np.array_equal(label, before[0]) and np.array_equal(new, heads))
        close = len(log) > 1 and np.isfinite(value) and abs(value - log[-2][1]) <= o.tol * abs(log[-2][1])
        state = (label.tobytes(), new.tobytes(), np.round(alpha, 9).tobytes())
        if settled or close or state in seen:
            break
        seen.add(state)
        before, heads = (label,), new
    return {"label": best[1], "score": best[2], "heads": best[3], "alpha": best[4], "log": log}


_SCHEMA = "kind string, cycle long, lun string, extent long, cluster int, score double, t int, objective double, changed long, alpha array<double>"


def spatial_clusters(wide: DataFrame, m: int, options: Options = Options(), engine: str = "grouped") -> ClusterResult:
    """All cycles at once. engine: grouped (a task for each cycle), frame (every step distributed), auto."""
    if engine == "auto":
        largest = wide.groupBy("cycle").count().agg(F.max("count")).first()[0] or 0
        engine = "frame" if largest > 2_000_000 else "grouped"
    if engine == "frame":
        return _frame_clusters(wide, m, options)
    columns = counts(m)

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["lun", "extent"], kind="stable")
        e = frame[columns].to_numpy(float)
        cycle = int(frame["cycle"].iloc[0])
        out = cluster_cycle(e, options, frame["draw"].to_numpy())
        lun, extent = frame["lun"].to_numpy(), frame["extent"].to_numpy()
        rows = [("assign", cycle, a, int(b), int(q), float(s), None, None, None, None) for a, b, q, s in zip(lun, extent, out["label"], out["score"], strict=True)]
        rows += [("centroid", cycle, lun[i], int(extent[i]), q, None, None, None, None, None) for q, i in enumerate(out["heads"])]
        rows.append(("weights", cycle, None, None, None, None, None, None, None, out["alpha"].tolist()))
        rows += [("log", cycle, None, None, None, None, t, value, changed, alpha.tolist()) for t, value, changed, alpha in out["log"]]
        return pd.DataFrame(rows, columns=[c.split()[0] for c in _SCHEMA.split(", ")]).astype({"extent": "Int64", "cluster": "Int32", "t": "Int32", "changed": "Int64"})

    raw = wide.withColumn("draw", F.xxhash64("lun", "extent")).groupBy("cycle").applyInPandas(run, _SCHEMA)
    of = lambda kind: raw.where(F.col("kind") == kind)
    return ClusterResult(of("assign").select(*KEY, "cluster", "score"), of("centroid").select("cycle", "cluster", "lun", "extent"), of("weights").select("cycle", "alpha"), of("log").select("cycle", "t", "objective", "changed", "alpha"), raw)


def _frame_clusters(wide: DataFrame, m: int, o: Options) -> ClusterResult:
    """The loop with distributed steps; only counts of live cycles reach the driver, and the small state is written each round."""
    if o.max_iter is None:
        raise ValueError("distributed steps need max_iter")
    wide = written(wide, "wide")
    alpha = start_weights(wide, m, o)
    alpha = written(alpha, "weights") if alpha is not None else None
    heads = written(first_centroids(wide, m, o), "heads")
    live, finished, log, before = wide, None, None, None
    for t in range(1, o.max_iter + 1):
        placed, new, weights = one_round(live, m, heads, alpha, o)
        state = written(placed.select(*KEY, "cluster", "score"), "assign")
        value = objective(cluster_similarity(placed, m))
        new, weights = written(new, "heads"), written(weights, "weights")
        used = alpha if alpha is not None else weights.withColumn("alpha", F.array(*[F.lit(1.0)] * m))
        value = written(value.join(used, "cycle").withColumn("t", F.lit(t)), "value")
        log = value if log is None else log.unionByName(value)
        mine = state.withColumn("t", F.lit(t))
        finished = mine if finished is None else finished.unionByName(mine)
        kept = heads.withColumn("t", F.lit(t))
        all_heads = kept if t == 1 else all_heads.unionByName(kept)
        if t > 1:
            moved = state.join(before.withColumnRenamed("cluster", "was"), [*KEY]).where("cluster != was").select("cycle").unionByName(new.join(heads, ["cycle", "cluster", "lun", "extent"], "left_anti").select("cycle")).distinct()
            last = value.select("cycle", F.col("objective").alias("now")).join(log.where(F.col("t") == t - 1).select("cycle", F.col("objective").alias("was")), "cycle")
            wide_open = last.where(F.abs(F.col("now") - F.col("was")) > o.tol * F.abs(F.col("was"))).select("cycle")
            live_cycles = written(moved.join(wide_open, "cycle", "left_semi"), "live")
            if not live_cycles.limit(1).count():
                break
            live = wide.join(small(live_cycles, 1), "cycle", "left_semi")
        heads, alpha, before = new, weights, state.select(*KEY, "cluster")
    best = log.groupBy("cycle").agg(F.max(F.struct("objective", -F.col("t"))).alias("b")).select("cycle", (-F.col("b.col2")).alias("t"))
    return ClusterResult(finished.join(best, ["cycle", "t"]).select(*KEY, "cluster", "score"), all_heads.join(best, ["cycle", "t"]).select("cycle", "cluster", "lun", "extent"), log.join(best, ["cycle", "t"]).select("cycle", "alpha"), log.select("cycle", "t", "objective", F.lit(None).cast("long").alias("changed"), "alpha"))
