"""Truncated restart walks in factored form.

A cycle's extent-to-extent scores are L(u) . A(v) with m numbers for each extent: L = S M, where S and A are the steps from extents to patterns and back
and M is an m x m kernel. All a cycle needs is m totals and m x m sums, so that one aggregation and a broadcast of small kernels replace
the n x n matrix. The cosine form uses the root of the symmetric kernel, phi / |phi|, as both factors.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracewalk.functions.matrix import kernel, safe_divide, symmetric_root
from tracewalk.operators.cells import KEY, counts, w

RESTART, LENGTH = 0.2, 8
#: Kernels of so many numbers at most are broadcast; beyond that the join is shuffled by cycle.
BROADCAST_NUMBERS = 20_000_000


def names(prefix: str, m: int) -> list[str]:
    return [f"{prefix}_{i}" for i in range(m)]


def dot(xs: list[Column], ys: list[Column]) -> Column:
    out = xs[0] * ys[0]
    for x, y in zip(xs[1:], ys[1:], strict=True):
        out = out + x * y
    return out


def small(df: DataFrame, numbers: int) -> DataFrame:
    """df marked for broadcast while its rows hold no more than BROADCAST_NUMBERS numbers."""
    most = max(1, BROADCAST_NUMBERS // max(numbers, 1))
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def with_alpha(wide: DataFrame, m: int, alpha: DataFrame | None) -> DataFrame:
    """wide with the weights of its cycle as array alpha (1 for each pattern where none are given)."""
    if alpha is None:
        return wide.withColumn("alpha", F.array(*[F.lit(1.0)] * m))
    return wide.join(small(alpha.select("cycle", "alpha"), m), "cycle")


def transition(wide: DataFrame, m: int, alpha: DataFrame | None = None) -> DataFrame:
    """Steps s_i (extent to pattern i) and a_i (pattern i to extent) as columns."""
    given = with_alpha(wide, m, alpha)
    d = dot([F.col(x) for x in counts(m)], [F.col("alpha")[i] for i in range(m)])
    totals = given.groupBy("cycle").agg(*(F.sum(w(i)).alias(f"e_{i}") for i in range(m)))
    given = given.withColumn("d", d).join(small(totals, m), "cycle")
    step = {f"s_{i}": F.when(F.col("d") > 0, F.col("alpha")[i] * F.col(w(i)) / F.col("d")).otherwise(0.0) for i in range(m)}
    back = {f"a_{i}": F.when(F.col(f"e_{i}") > 0, F.col(w(i)) / F.col(f"e_{i}")).otherwise(0.0) for i in range(m)}
    return given.withColumns(step | back).drop("d", "alpha", *names("e", m))


def kernel_sums(wide: DataFrame, m: int, alpha: DataFrame | None = None) -> DataFrame:
    """cycle, alpha, totals (m) and cross (m x m sums of e_a e_b / d): everything the kernel needs."""
    given = with_alpha(wide, m, alpha)
    d = dot([F.col(x) for x in counts(m)], [F.col("alpha")[i] for i in range(m)])
    given = given.withColumn("d", d)
    cross = [F.sum(F.when(F.col("d") > 0, F.col(w(a)) * F.col(w(b)) / F.col("d")).otherwise(0.0)) for a in range(m) for b in range(a, m)]
    return given.groupBy("cycle").agg(F.first("alpha").alias("alpha"), F.array(*(F.sum(w(i)) for i in range(m))).alias("totals"), F.array(*cross).alias("cross"), F.count("*").alias("n"))


def solve_kernel(totals: np.ndarray, cross: np.ndarray, alpha: np.ndarray, c: float, l: int, mode: str) -> tuple[np.ndarray, np.ndarray]:
    """The kernel M and the root of the symmetric kernel of one cycle."""
    b = safe_divide(cross * alpha[None, :], totals[:, None])
    k = kernel(b, c, l, mode)
    return k, symmetric_root(safe_divide(alpha[:, None] * k, totals[None, :]))


def walk_kernel(wide: DataFrame, m: int, alpha: DataFrame | None = None, c: float = RESTART, l: int = LENGTH, mode: str = "series") -> DataFrame:
    """cycle, alpha, totals, kernel (m*m numbers), root (m*m): Python sees one row for each cycle."""
    upper = [(a, b) for a in range(m) for b in range(a, m)]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            kernels, roots = [], []
            for totals, cross, alpha_ in zip(f["totals"], f["cross"], f["alpha"], strict=True):
                full = np.zeros((m, m))
                for (a, b), x in zip(upper, cross, strict=True):
                    full[a, b] = full[b, a] = x
                k, r = solve_kernel(np.asarray(totals, float), full, np.asarray(alpha_, float), c, l, mode)
                kernels.append(k.ravel())
                roots.append(r.ravel())
            yield pd.DataFrame({"cycle": f["cycle"], "alpha": f["alpha"], "totals": f["totals"], "kernel": kernels, "root": roots, "n": f["n"]})

    return kernel_sums(wide, m, alpha).mapInPandas(run, "cycle long, alpha array<double>, totals array<double>, kernel array<double>, root array<double>, n long")


def walk_factors(wide: DataFrame, kernels: DataFrame, m: int, form: str = "raw") -> DataFrame:
    """wide with l_i and a_i: the score of u and v of a cycle is the sum of l_i(u) a_i(v). form: raw or cosine."""
    joined = wide.join(small(kernels.select("cycle", "alpha", "totals", "kernel", "root"), 2 * m * m + 2 * m), "cycle")
    e = [F.col(x) for x in counts(m)]
    if form == "cosine":
        joined = joined.withColumns({f"p_{j}": dot(e, [F.col("root")[i * m + j] for i in range(m)]) for j in range(m)})
        joined = joined.withColumn("norm", F.sqrt(dot([F.col(f"p_{j}") for j in range(m)], [F.col(f"p_{j}") for j in range(m)])))
        unit = [F.when(F.col("norm") > 0, F.col(f"p_{j}") / F.col("norm")).otherwise(0.0) for j in range(m)]
        return joined.select(*KEY, *counts(m), *(u.alias(f"l_{j}") for j, u in enumerate(unit)), *(u.alias(f"a_{j}") for j, u in enumerate(unit)))
    joined = joined.withColumn("d", dot(e, [F.col("alpha")[i] for i in range(m)]))
    s = [F.when(F.col("d") > 0, F.col("alpha")[i] * e[i] / F.col("d")).otherwise(0.0) for i in range(m)]
    joined = joined.withColumns({f"s_{i}": x for i, x in enumerate(s)})
    left = [dot([F.col(f"s_{i}") for i in range(m)], [F.col("kernel")[i * m + j] for i in range(m)]).alias(f"l_{j}") for j in range(m)]
    back = [F.when(F.col("totals")[j] > 0, e[j] / F.col("totals")[j]).otherwise(0.0).alias(f"a_{j}") for j in range(m)]
    return joined.select(*KEY, *counts(m), *left, *back)


def factors_of(wide: DataFrame, m: int, alpha: DataFrame | None = None, c: float = RESTART, l: int = LENGTH, form: str = "raw", mode: str = "series") -> DataFrame:
    return walk_factors(wide, walk_kernel(wide, m, alpha, c, l, mode), m, form)


def _sides(factors: DataFrame, m: int) -> tuple[DataFrame, DataFrame]:
    u = factors.select("cycle", F.col("lun").alias("u_lun"), F.col("extent").alias("u_extent"), *names("l", m))
    v = factors.select("cycle", F.col("lun").alias("v_lun"), F.col("extent").alias("v_extent"), *names("a", m))
    return u, v


def score(m: int) -> Column:
    return dot([F.col(x) for x in names("l", m)], [F.col(x) for x in names("a", m)])


PAIR = ("cycle", "u_lun", "u_extent", "v_lun", "v_extent")


def pair_scores(factors: DataFrame, m: int, pairs: DataFrame | None = None, max_pairs: float = 5e8) -> DataFrame:
    """Scores of the given pairs, or of all ordered pairs of each cycle (refused beyond max_pairs)."""
    u, v = _sides(factors, m)
    if pairs is not None:
        return pairs.join(u, ["cycle", "u_lun", "u_extent"]).join(v, ["cycle", "v_lun", "v_extent"]).select(*PAIR, score(m).alias("score"))
    total = factors.groupBy("cycle").agg(F.count("*").cast("double").alias("n")).agg(F.sum(F.col("n") * F.col("n"))).first()[0] or 0
    if total > max_pairs:
        raise ValueError(f"{total:.3g} pairs exceed max_pairs; use top_neighbours, pairs_above or profiles")
    return u.join(v, "cycle").select(*PAIR, score(m).alias("score"))


def by_volume(side: DataFrame) -> DataFrame:
    """side dealt out by volume over a set number of tasks: pairs take more time than the bytes of their extents tell, and few tasks would get them."""
    return side.repartition(max(int(side.sparkSession.conf.get("spark.sql.shuffle.partitions")), 1), "cycle", "u_lun")


def volume_scores(factors: DataFrame, m: int) -> DataFrame:
    """Scores of all ordered pairs within a volume, joined by volume: only the factors are exchanged, pairs are never stored."""
    u = factors.select("cycle", F.col("lun").alias("u_lun"), F.col("extent").alias("u_extent"), *names("l", m))
    v = factors.select("cycle", F.col("lun").alias("u_lun"), F.col("extent").alias("v_extent"), *names("a", m))
    return by_volume(u).join(by_volume(v), ["cycle", "u_lun"]).select("cycle", "u_lun", "u_extent", F.col("u_lun").alias("v_lun"), "v_extent", score(m).alias("score"))


#: Rows and columns of a block of scores: numpy's temporaries stay near the processor's caches.
ROWS, COLUMNS = 128, 2048


def _lengths(x: np.ndarray) -> np.ndarray:
    return np.sqrt((x * x).sum(1))


def _ranked(rows: np.ndarray, many: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct rows by falling length, their lengths, and how often each occurs."""
    kinds, number = np.unique(rows, axis=0, return_counts=True) if many is None else (rows, many)
    order = np.argsort(-_lengths(kinds), kind="stable")
    return kinds[order], _lengths(kinds)[order], number[order]


def best_columns(left: np.ndarray, right: np.ndarray, g: int) -> np.ndarray:
    """For each row of left its g places in right with the largest left . right (12 digits), ties to the lower place; len(right) where they run out.

    Exact: places with equal rows of right beyond the first g can't be among them, and a block is left out where its bound |left| |right|
    is below what has been found.
    """
    frame = pd.DataFrame(right)
    at = np.flatnonzero(frame.groupby(list(frame.columns), sort=False, dropna=False).cumcount().to_numpy() < g)
    at = at[np.argsort(-_lengths(right[at]), kind="stable")]
    blocks = [np.sort(at[b : b + COLUMNS]) for b in range(0, len(at), COLUMNS)]
    longest = [_lengths(right[b]).max() for b in blocks]
    order = np.argsort(-_lengths(left), kind="stable")
    out = np.full((len(left), g), len(right), np.int64)
    for r in range(0, len(order), ROWS):
        mine = order[r : r + ROWS]
        some = left[mine]
        most = _lengths(some).max()
        value, place = np.full((len(mine), g), -(1 << 60), np.int64), np.full((len(mine), g), len(right), np.int64)
        for block, long in zip(blocks, longest, strict=True):
            if value.min() > np.floor(most * long * (1 + 1e-9) * 1e12 + 1.5):
                break
            found = np.floor(some @ right[block].T * 1e12 + 0.5).astype(np.int64)
            hit = np.flatnonzero((found >= value[:, -1:]).any(1))
            if not len(hit):
                continue
            turned = found[hit] * COLUMNS + (COLUMNS - 1 - np.arange(len(block)))
            h = min(g, len(block))
            turned = np.partition(turned, len(block) - h, axis=1)[:, len(block) - h :]
            v = np.hstack([value[hit], turned // COLUMNS])
            p = np.hstack([place[hit], block[COLUMNS - 1 - turned % COLUMNS]])
            by = np.lexsort((p, -v), axis=1)[:, :g]
            value[hit], place[hit] = np.take_along_axis(v, by, 1), np.take_along_axis(p, by, 1)
        out[mine] = place
    return out


def nearest(left: np.ndarray, right: np.ndarray, g: int) -> tuple[np.ndarray, np.ndarray]:
    """For each row u of left g + 1 places of right, best first, and which of them are its g nearest besides u itself.

    Rows with equal left factors share one search for g + 1 places, of which each leaves itself out.
    """
    n = len(right)
    kinds, back = np.unique(left, axis=0, return_inverse=True)
    near = best_columns(kinds, right, g + 1)[back.reshape(-1)]
    other = (near < n) & (near != np.arange(n)[:, None])
    return near, other & (other.cumsum(1) <= g)


def top_neighbours(factors: DataFrame, m: int, g: int) -> DataFrame:
    """The g most similar other extents of every extent, with their rank. A cycle's factors must fit into one task, its pairs need not."""
    left, right = names("l", m), names("a", m)

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["lun", "extent"], kind="stable").reset_index(drop=True)
        l, a = frame[left].to_numpy(float), frame[right].to_numpy(float)
        near, mine = nearest(l, a, g)
        rank = mine.cumsum(1)
        u, at = np.nonzero(mine)
        v = near[u, at]
        value = l[u, 0] * a[v, 0]
        for j in range(1, m):
            value = value + l[u, j] * a[v, j]
        lun, extent = frame["lun"].to_numpy(), frame["extent"].to_numpy()
        return pd.DataFrame({"cycle": frame["cycle"].to_numpy()[u], "u_lun": lun[u], "u_extent": extent[u], "v_lun": lun[v], "v_extent": extent[v], "score": value, "rank": rank[u, at].astype("int32")})

    return factors.select(*KEY, *left, *right).groupBy("cycle").applyInPandas(run, "cycle long, u_lun string, u_extent long, v_lun string, v_extent long, score double, rank int")


def largest_and_above(left: np.ndarray, right: np.ndarray, share: float) -> tuple[float, int]:
    """The largest left . right over all pairs of rows, and how many pairs reach `share` of it (9 digits)."""
    (u, long_u, many_u), (v, long_v, many_v) = _ranked(left), _ranked(right)
    top, above, least = 0.0, 0, share - 5e-10
    for count in (False, True):
        for r in range(0, len(u), ROWS):
            for c in range(0, len(v), COLUMNS):
                bound = long_u[r] * long_v[c] * (1 + 1e-9)
                if (bound < top * least) if count else (bound <= top):
                    break
                value = u[r : r + ROWS] @ v[c : c + COLUMNS].T
                if count:
                    x, y = np.nonzero(value >= least * top)
                    above += int((many_u[r + x] * many_v[c + y]).sum())
                else:
                    top = max(top, float(value.max()))
        if top <= 0:
            return 0.0, 0 if share > 0 else int(many_u.sum() * many_v.sum())
    return top, above


def share_counts(factors: DataFrame, m: int, share: float) -> DataFrame:
    """cycle, above, pairs: ordered pairs whose score reaches this share of the cycle's largest, and all; a cycle's factors must fit into one task."""
    left, right = names("l", m), names("a", m)

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        _, above = largest_and_above(frame[left].to_numpy(float), frame[right].to_numpy(float), share)
        return pd.DataFrame({"cycle": frame["cycle"].iloc[:1], "above": [above], "pairs": [len(frame) ** 2]})

    return factors.select("cycle", *left, *right).groupBy("cycle").applyInPandas(run, "cycle long, above long, pairs long")


def score_correlation(factors: DataFrame, m: int) -> DataFrame:
    """j, corr: correlation, over all ordered pairs of extents of a cycle that both have pattern j, of their score and a_j of the second.

    Sums over pairs are products of sums over extents, so that one aggregation with m + m (m + 1) numbers for each cycle and pattern does. Null where
    either side doesn't vary.
    """
    upper = [(i, k) for i in range(m) for k in range(i, m)]
    has = F.array_compact(F.array(*(F.when(F.col(w(j)) > 0, F.lit(j)) for j in range(m))))
    each = factors.select("cycle", *names("l", m), *names("a", m), F.explode(has).alias("j"))
    one = [F.sum(F.col(f"{p}_{i}")).alias(f"{p}s_{i}") for p in "la" for i in range(m)]
    two = [F.sum(F.col(f"{p}_{i}") * F.col(f"{p}_{k}")).alias(f"{p}{p}_{i}_{k}") for p in "la" for i, k in upper]
    sums = each.groupBy("cycle", "j").agg(F.count("*").cast("double").alias("n"), *one, *two)
    of_j = lambda cs: F.array(*cs)[F.col("j")]
    square = lambda p, i, k: F.col(f"{p}{p}_{min(i, k)}_{max(i, k)}")
    l, a = [F.col(f"ls_{i}") for i in range(m)], [F.col(f"as_{i}") for i in range(m)]
    pairs = sums.select(
        "j",
        (F.col("n") * F.col("n")).alias("n"),
        dot(l, a).alias("x"),
        (F.col("n") * of_j(a)).alias("y"),
        sum((square("l", i, k) * square("a", i, k) * (1 if i == k else 2) for i, k in upper), F.lit(0.0)).alias("xx"),
        dot(l, [of_j([square("a", i, j) for j in range(m)]) for i in range(m)]).alias("xy"),
        (F.col("n") * of_j([square("a", j, j) for j in range(m)])).alias("yy"),
    )
    total = pairs.groupBy("j").agg(*(F.sum(c).alias(c) for c in ("n", "x", "y", "xx", "xy", "yy")))
    spread = lambda p: F.col(p + p) / F.col("n") - F.col(p) * F.col(p) / F.col("n") / F.col("n")
    moves = lambda p: spread(p) > 1e-13 * F.col(p + p) / F.col("n")
    both = F.col("xy") / F.col("n") - F.col("x") / F.col("n") * F.col("y") / F.col("n")
    return total.select("j", F.when(moves("x") & moves("y"), both / F.sqrt(spread("x") * spread("y"))).alias("corr"))


def pairs_above(factors: DataFrame, m: int, tau: float, blocks: int = 16) -> DataFrame:
    """Pairs with a score of tau at least.

    A score is at most |L(u)| |A(v)|. Extents are binned by the size of their factors on a logarithmic scale, and a pair of bins is joined only
    if the bound of its bins reaches tau; the bins are join keys, so pruned blocks are never paired.
    """
    size = lambda p: F.sqrt(dot([F.col(x) for x in names(p, m)], [F.col(x) for x in names(p, m)]))
    bin_of = lambda c: F.greatest(F.least(F.floor(-F.log2(F.greatest(c, F.lit(1e-300)))), F.lit(blocks - 1)), F.lit(-blocks)).cast("int")
    u, v = _sides(factors, m)
    u, v = u.withColumn("bu", bin_of(size("l"))), v.withColumn("bv", bin_of(size("a")))
    # sizes in bin b are below 2^-b (the last bin holds all smaller ones)
    partner = F.transform(F.sequence(F.lit(-blocks), F.lit(blocks - 1)), lambda b: F.when(F.pow(F.lit(2.0), -(b + F.col("bu"))) >= tau, b))
    u = u.withColumn("bv", F.explode(F.filter(partner, lambda b: b.isNotNull())))
    return u.join(v, ["cycle", "bv"]).withColumn("score", score(m)).where(F.col("score") >= tau).select(*PAIR, "score")


def normalise(scores: DataFrame, form: str = "max") -> DataFrame:
    """Scores on a 0 to 1 scale: by the cycle's largest (max), or by both self-scores (cosine, all pairs needed)."""
    if form == "max":
        top = scores.groupBy("cycle").agg(F.max("score").alias("top"))
        return scores.join(top, "cycle").select(*PAIR, F.when(F.col("top") > 0, F.col("score") / F.col("top")).otherwise(0.0).alias("score"))
    self_score = scores.where((F.col("u_lun") == F.col("v_lun")) & (F.col("u_extent") == F.col("v_extent")))
    uu = self_score.select("cycle", "u_lun", "u_extent", F.col("score").alias("uu"))
    vv = self_score.select("cycle", "v_lun", "v_extent", F.col("score").alias("vv"))
    turned = scores.select("cycle", F.col("u_lun").alias("v_lun"), F.col("u_extent").alias("v_extent"), F.col("v_lun").alias("u_lun"), F.col("v_extent").alias("u_extent"), F.col("score").alias("back"))
    both = scores.join(turned, [*PAIR]).join(uu, ["cycle", "u_lun", "u_extent"]).join(vv, ["cycle", "v_lun", "v_extent"])
    return both.select(*PAIR, F.sqrt(F.try_divide(F.col("score") * F.col("back"), F.col("uu") * F.col("vv"))).alias("score"))


def walk_matrix(wide: DataFrame, patterns: tuple[str, ...], alpha: DataFrame | None = None, c: float = RESTART, l: int = LENGTH, blocks: tuple[str, ...] = ("SA", "AS", "AA"), max_pairs: float = 5e8) -> DataFrame:
    """cycle, block, src, dst, score of the whole walk matrix over extents and patterns.

    SA and AS come from the odd powers, AA from the even ones; all are m x m matrices times the steps.
    """
    m = len(patterns)
    odd, even = (l - 1) // 2, l // 2

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        upper = [(a, b) for a in range(m) for b in range(a, m)]
        for f in frames:
            sa, aa = [], []
            for totals, cross, alpha_ in zip(f["totals"], f["cross"], f["alpha"], strict=True):
                full = np.zeros((m, m))
                for (a, b), x in zip(upper, cross, strict=True):
                    full[a, b] = full[b, a] = x
                b = safe_divide(full * np.asarray(alpha_)[None, :], np.asarray(totals, float)[:, None])
                step, odd_sum, even_sum = np.eye(m), np.zeros((m, m)), np.zeros((m, m))
                for k in range(max(odd, even) + 1):
                    if k <= odd and l >= 1:
                        odd_sum += c * (1 - c) ** (2 * k + 1) * step
                    if 1 <= k <= even:
                        even_sum += c * (1 - c) ** (2 * k) * step
                    step = step @ b
                sa.append(odd_sum.ravel())
                aa.append(even_sum.ravel())
            yield pd.DataFrame({"cycle": f["cycle"], "odd": sa, "even": aa})

    sums = kernel_sums(wide, m, alpha)
    solved = sums.mapInPandas(run, "cycle long, odd array<double>, even array<double>")
    steps = transition(wide, m, alpha).join(small(solved, 2 * m * m), "cycle")
    x = F.concat_ws(":", "lun", "extent")
    out = []
    if "SA" in blocks:
        for j, p in enumerate(patterns):
            out.append(steps.select("cycle", F.lit("SA").alias("block"), x.alias("src"), F.lit(p).alias("dst"), dot([F.col(f"s_{i}") for i in range(m)], [F.col("odd")[i * m + j] for i in range(m)]).alias("score")))
    if "AS" in blocks:
        for i, p in enumerate(patterns):
            out.append(steps.select("cycle", F.lit("AS").alias("block"), F.lit(p).alias("src"), x.alias("dst"), dot([F.col("odd")[i * m + j] for j in range(m)], [F.col(f"a_{j}") for j in range(m)]).alias("score")))
    if "AA" in blocks:
        name = F.array(*map(F.lit, patterns))
        flat = solved.select("cycle", F.posexplode("even").alias("at", "score"))
        out.append(flat.select("cycle", F.lit("AA").alias("block"), name[F.floor(F.col("at") / m).cast("int")].alias("src"), name[(F.col("at") % m).cast("int")].alias("dst"), "score"))
    if "SS" in blocks:
        pairs = pair_scores(factors_of(wide, m, alpha, c, l), m, max_pairs=max_pairs)
        out.append(pairs.select("cycle", F.lit("SS").alias("block"), F.concat_ws(":", "u_lun", "u_extent").alias("src"), F.concat_ws(":", "v_lun", "v_extent").alias("dst"), "score"))
    whole = out[0]
    for part in out[1:]:
        whole = whole.unionByName(part)
    return whole
