"""Similarity of cycles and clustering of cycles with entropy-learnt pattern weights.

With one pattern, the walk similarity of two extents only depends on the second one's count, so that the similarity profile of an extent
over two cycles reduces to three sums of squared counts for each pair of cycles. A sparse self-join on (pattern, extent) gives them, or, where
extents are active in so many cycles that its rows would be too many, the products of blocks of extents; neither
an extent-by-extent matrix nor a dense cycle-by-extent cube is built.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tracewalk.operators.cells import KEY, counts
from tracewalk.operators.walk import dot, names, small


def profile(cells: DataFrame) -> DataFrame:
    """cells with y = cnt^2 / (total of the cycle and pattern)."""
    totals = cells.groupBy("cycle", "pattern").agg(F.sum("cnt").alias("e"))
    return cells.join(totals, ["cycle", "pattern"]).select(*KEY, "pattern", (F.col("cnt") * F.col("cnt") / F.col("e")).alias("y"))


def _sigma(x, y, z):
    return 1 - F.sqrt(F.greatest(F.lit(0.0), x + y - 2 * z) / (x + y + 2 * z))


#: Extents of one block of the products strategy.
BLOCK_EXTENTS = 256


def _joined_sums(y: DataFrame, max_lag: int | None) -> DataFrame:
    """i, j, pattern, z (sum of products), both (extents active in both) by a self-join: a row for each pair of cycles of each extent."""
    left = y.select("pattern", "lun", "extent", F.col("cycle").alias("i"), F.col("y").alias("yi"))
    right = y.select("pattern", "lun", "extent", F.col("cycle").alias("j"), F.col("y").alias("yj"))
    ahead = F.col("i") < F.col("j")
    if max_lag is not None:
        ahead = ahead & (F.col("j") - F.col("i") <= max_lag)
    return left.join(right, ["pattern", "lun", "extent"]).where(ahead).groupBy("i", "j", "pattern").agg(F.sum(F.col("yi") * F.col("yj")).alias("z"), F.count("*").alias("both"))


def _block_sums(y: DataFrame, n_extents: int, max_lag: int | None) -> DataFrame:
    """The same by matrix products: a row for each pair of cycles of each block of extents. A task holds cycles x cycles numbers."""
    blocks = max(1, -(-n_extents // BLOCK_EXTENTS))

    def products(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        cycles, row = np.unique(frame["cycle"].to_numpy(), return_inverse=True)
        column = frame.groupby(["lun", "extent"], sort=False).ngroup().to_numpy()
        v = np.zeros((len(cycles), column.max() + 1))
        v[row, column] = frame["y"].to_numpy()
        on = (v > 0).astype(float)
        i, j = np.triu_indices(len(cycles), 1)
        z, both = (v @ v.T)[i, j], (on @ on.T)[i, j]
        keep = both > 0
        if max_lag is not None:
            keep &= cycles[j] - cycles[i] <= max_lag
        return pd.DataFrame({"i": cycles[i[keep]], "j": cycles[j[keep]], "pattern": key[0], "z": z[keep], "both": both[keep].astype(np.int64)})

    dealt = y.withColumn("block", F.pmod(F.xxhash64("lun", "extent"), F.lit(blocks)))
    parts = dealt.groupBy("pattern", "block").applyInPandas(products, "i long, j long, pattern string, z double, both long")
    return parts.groupBy("i", "j", "pattern").agg(F.sum("z").alias("z"), F.sum("both").alias("both"))


def shared_sums(y: DataFrame, n_extents: int, max_lag: int | None = None, strategy: str = "auto") -> DataFrame:
    """join, gram (block products), or auto: that with fewer rows before their sums. The results are the same."""
    if strategy == "auto":
        number = y.groupBy("pattern", "lun", "extent").agg(F.count("*").cast("double").alias("n")).agg(F.sum(F.col("n") * (F.col("n") - 1) / 2)).first()[0] or 0
        cycles, kinds = y.agg(F.count_distinct("cycle"), F.count_distinct("pattern")).first()
        strategy = "gram" if number > 4 * kinds * -(-n_extents // BLOCK_EXTENTS) * cycles * (cycles - 1) / 2 else "join"
    return _joined_sums(y, max_lag) if strategy == "join" else _block_sums(y, n_extents, max_lag)


def pattern_cycle_similarity(cells: DataFrame, patterns: tuple[str, ...], n_extents: int | None = None, idle: str = "similar", max_lag: int | None = None, strategy: str = "auto") -> DataFrame:
    """i, j, pattern, sim for all cycles i < j (within max_lag if given).

    idle says what two cycles share in an extent that is idle in both: similar (1), dissimilar (0) or skip (not counted).
    """
    if n_extents is None:
        n_extents = cells.select("lun", "extent").distinct().count()
    y = profile(cells)
    each = y.groupBy("cycle", "pattern").agg(F.sum(F.col("y") * F.col("y")).alias("xx"), F.count("*").alias("active"))
    ahead = F.col("i") < F.col("j")
    if max_lag is not None:
        ahead = ahead & (F.col("j") - F.col("i") <= max_lag)
    shared = shared_sums(y, n_extents, max_lag, strategy)
    cycle = cells.select("cycle").distinct()
    pairs = cycle.select(F.col("cycle").alias("i")).join(cycle.select(F.col("cycle").alias("j")), ahead)
    grid = pairs.withColumn("pattern", F.explode(F.array(*map(F.lit, patterns))))
    rows = grid.join(each.select(F.col("cycle").alias("i"), "pattern", F.col("xx").alias("x"), F.col("active").alias("ai")), ["i", "pattern"], "left")
    rows = rows.join(each.select(F.col("cycle").alias("j"), "pattern", F.col("xx").alias("y"), F.col("active").alias("aj")), ["j", "pattern"], "left")
    rows = rows.join(shared, ["i", "j", "pattern"], "left").na.fill(0.0)
    sigma = F.when((F.col("x") + F.col("y") + 2 * F.col("z") > 0) & (F.col("both") > 0), _sigma(F.col("x"), F.col("y"), F.col("z"))).otherwise(0.0)
    neither = F.lit(n_extents) - F.col("ai") - F.col("aj") + F.col("both")
    alike = F.col("both") * sigma
    if idle == "skip":
        sim = F.coalesce(F.try_divide(alike, (F.lit(n_extents) - neither).cast("double")), F.lit(1.0))
    else:
        sim = (alike + (neither if idle == "similar" else F.lit(0))) / F.lit(float(n_extents))
    return rows.select("i", "j", "pattern", sim.alias("sim"))


def extent_cycle_similarity(cells: DataFrame, i: int, j: int, idle: str = "similar") -> DataFrame:
    """lun, extent, pattern, sim of two cycles: the cycles' common value where the extent is active in both, else 0 or the idle value."""
    y = profile(cells.where(F.col("cycle").isin(i, j)))
    a = y.where(F.col("cycle") == i).select("lun", "extent", "pattern", F.col("y").alias("yi"))
    b = y.where(F.col("cycle") == j).select("lun", "extent", "pattern", F.col("y").alias("yj"))
    joined = a.join(b, ["lun", "extent", "pattern"], "full")
    by = Window.partitionBy("pattern")
    x, yy, z = (F.coalesce(F.sum(c).over(by), F.lit(0.0)) for c in (F.col("yi") * F.col("yi"), F.col("yj") * F.col("yj"), F.col("yi") * F.col("yj")))
    sigma = F.when(F.col("yi").isNotNull() & F.col("yj").isNotNull(), _sigma(x, yy, z)).otherwise(0.0)
    active = joined.select("lun", "extent", "pattern", sigma.alias("sim"))
    if idle == "skip":
        return active
    every = cells.select("lun", "extent").distinct().join(F.broadcast(cells.select("pattern").distinct()))
    value = 1.0 if idle == "similar" else 0.0
    return every.join(active, ["lun", "extent", "pattern"], "left").select("lun", "extent", "pattern", F.coalesce("sim", F.lit(value)).alias("sim"))


def cycle_similarity(pattern_sim: DataFrame, beta: dict[str, float]) -> DataFrame:
    """i, j, sim blended over patterns; a new beta only needs a new blend."""
    weight = F.coalesce(*(F.when(F.col("pattern") == p, F.lit(float(b))) for p, b in beta.items()), F.lit(0.0))
    return pattern_sim.groupBy("i", "j").agg(F.sum(weight * F.col("sim")).alias("sim"))


def cycle_similarity_unified(factors: DataFrame, m: int, i: int, j: int) -> DataFrame:
    """lun, extent, sim of two cycles by the count-weighted profiles of their unified similarities.

    The weighted profile of u in cycle i is the vector over q of s(u,q) times q's share; the sums of its squares and products over q are
    quadratic forms of m x m Gram matrices, so that the work is linear in the extents.
    """
    fi, fj = factors.where(F.col("cycle") == i), factors.where(F.col("cycle") == j)
    total = lambda f: sum((F.col(c) for c in counts(m)), F.lit(0.0))
    u = fi.select("lun", "extent", *(F.col(f"l_{k}").alias(f"li_{k}") for k in range(m)), *(F.col(f"a_{k}").alias(f"ai_{k}") for k in range(m)), total(fi).alias("ei"))
    v = fj.select("lun", "extent", *(F.col(f"l_{k}").alias(f"lj_{k}") for k in range(m)), *(F.col(f"a_{k}").alias(f"aj_{k}") for k in range(m)), total(fj).alias("ej"))
    both = u.join(v, ["lun", "extent"], "full").na.fill(0.0)
    gram = lambda p, q, x, y: [F.sum(F.col(f"{p}_{a}") * F.col(x) * F.col(f"{q}_{b}") * F.col(y)) for a in range(m) for b in range(m)]
    sums = both.agg(F.array(*gram("ai", "ai", "ei", "ei")).alias("gii"), F.array(*gram("aj", "aj", "ej", "ej")).alias("gjj"), F.array(*gram("ai", "aj", "ei", "ej")).alias("gij"))
    rows = both.join(F.broadcast(sums))
    form = lambda p, q, g: dot([F.col(f"{p}_{a}") * F.col(f"{q}_{b}") for a in range(m) for b in range(m)], [F.col(g)[a * m + b] for a in range(m) for b in range(m)])
    x, y, z = form("li", "li", "gii"), form("lj", "lj", "gjj"), form("li", "lj", "gij")
    sim = F.when((F.col("ei") > 0) & (F.col("ej") > 0) & (x + y + 2 * z > 0), _sigma(x, y, z)).otherwise(0.0)
    return rows.select("lun", "extent", sim.alias("sim"))


def both_ways(sim: DataFrame) -> DataFrame:
    return sim.unionByName(sim.select(F.col("j").alias("i"), F.col("i").alias("j"), "sim"))


def cycle_density(sim: DataFrame, kind: str = "similarity", tau: float = 0.5) -> DataFrame:
    """cycle, density: sum of similarities to all other cycles, or the number of those above tau."""
    value = F.sum("sim") if kind == "similarity" else F.sum((F.col("sim") > tau).cast("double"))
    return both_ways(sim).groupBy(F.col("i").alias("cycle")).agg(value.alias("density"))


def seed_cycles(sim: DataFrame, k: int, kind: str = "similarity", neighbours: int = 5) -> DataFrame:
    """cycle, cluster: local density maxima among the most similar cycles first, then the densest others."""
    density = cycle_density(sim, kind)
    near = both_ways(sim).withColumn("r", F.row_number().over(Window.partitionBy("i").orderBy(F.round("sim", 12).desc(), "j"))).where(F.col("r") <= neighbours)
    best = near.join(density.select(F.col("cycle").alias("j"), "density"), "j").groupBy(F.col("i").alias("cycle")).agg(F.max(F.round("density", 12)).alias("best"))
    ranked = density.join(best, "cycle", "left").withColumn("is_max", F.col("best").isNull() | (F.round("density", 12) >= F.col("best")))
    order = Window.orderBy(F.col("is_max").desc(), F.round("density", 12).desc(), "cycle")
    return ranked.orderBy(F.col("is_max").desc(), F.round("density", 12).desc(), "cycle").limit(k).withColumn("cluster", (F.row_number().over(order) - 1)).select("cycle", "cluster")


def assign_cycles(sim: DataFrame, centroids: DataFrame, cycles: DataFrame) -> DataFrame:
    """cycle, cluster, score: the most similar centroid, lower clusters first; centroids keep their own."""
    heads = F.broadcast(centroids.select(F.col("cycle").alias("j"), "cluster"))
    offered = both_ways(sim).join(heads, "j").select(F.col("i").alias("cycle"), "cluster", F.round("sim", 12).alias("sim"))
    own = centroids.select("cycle", "cluster", F.lit(2.0).alias("sim"))
    best = offered.unionByName(own).groupBy("cycle").agg(F.max(F.struct("sim", -F.col("cluster"))).alias("b"))
    placed = best.select("cycle", (-F.col("b.col2")).alias("cluster"), F.least(F.col("b.sim"), F.lit(1.0)).alias("score"))
    return cycles.join(placed, "cycle", "left").select("cycle", F.coalesce("cluster", F.lit(0)).alias("cluster"), F.coalesce("score", F.lit(0.0)).alias("score"))


def update_cycle_medoids(sim: DataFrame, labels: DataFrame) -> DataFrame:
    """cycle, cluster: the member whose similarities to all cycles are nearest to the members' average ones."""
    ones = labels.select(F.col("cycle").alias("i"), F.col("cycle").alias("j"), F.lit(1.0).alias("sim"))
    full = both_ways(sim).unionByName(ones).join(F.broadcast(labels.select(F.col("cycle").alias("i"), "cluster")), "i")
    mean = full.groupBy("cluster", "j").agg(F.avg("sim").alias("mean"))
    gap = full.join(mean, ["cluster", "j"]).groupBy("cluster", F.col("i").alias("cycle")).agg(F.round(F.sum(F.pow(F.col("sim") - F.col("mean"), 2)), 12).alias("d"))
    return gap.groupBy("cluster").agg(F.min(F.struct("d", "cycle")).alias("b")).select(F.col("b.cycle").alias("cycle"), "cluster")


def cycle_cluster_similarity(sim: DataFrame, labels: DataFrame) -> DataFrame:
    """p, q, np, nq, mass, sim of clusters of cycles; a cycle is fully like itself."""
    ones = labels.select(F.col("cycle").alias("i"), F.col("cycle").alias("j"), F.lit(1.0).alias("sim"))
    full = both_ways(sim).unionByName(ones)
    size = labels.groupBy("cluster").agg(F.count("*").alias("n"))
    mass = full.join(small(labels.select(F.col("cycle").alias("i"), F.col("cluster").alias("p")), 2), "i").join(small(labels.select(F.col("cycle").alias("j"), F.col("cluster").alias("q")), 2), "j").groupBy("p", "q").agg(F.sum("sim").alias("mass"))
    return mass.join(size.select(F.col("cluster").alias("p"), F.col("n").alias("np")), "p").join(size.select(F.col("cluster").alias("q"), F.col("n").alias("nq")), "q").withColumn("sim", F.col("mass") / (F.col("np") * F.col("nq")))


def pattern_entropy(cells: DataFrame, labels: DataFrame, patterns: tuple[str, ...], beta: dict[str, float] | None = None) -> DataFrame:
    """pattern, entropy: over clusters and extents, of the values of the extent in the cluster's cycles, times the pattern's share of beta.

    An absent cell is the value 0; its share is what the observed ones leave, so no dense cube is needed.
    """
    size = labels.groupBy("cluster").agg(F.count("*").alias("size"))
    seen = cells.join(F.broadcast(labels.select("cycle", "cluster")), "cycle").groupBy("cluster", "pattern", "lun", "extent", "cnt").agg(F.count("*").alias("n"))
    share = seen.join(F.broadcast(size), "cluster").withColumn("r", F.col("n") / F.col("size"))
    each = share.groupBy("cluster", "pattern", "lun", "extent").agg(F.sum(-F.col("r") * F.log("r")).alias("h"), (1 - F.sum("r")).alias("zero"))
    rest = F.when(F.col("zero") > 1e-12, -F.col("zero") * F.log("zero")).otherwise(0.0)
    total = each.groupBy("pattern").agg(F.sum(F.col("h") + rest).alias("entropy"))
    spark = cells.sparkSession
    beta = beta or {p: 1 / len(patterns) for p in patterns}
    whole = sum(beta.values())
    weights = spark.createDataFrame([(p, float(beta[p] / whole)) for p in patterns], "pattern string, share double")
    return weights.join(total, "pattern", "left").select("pattern", (F.col("share") * F.coalesce("entropy", F.lit(0.0))).alias("entropy"))


def update_beta(entropy: dict[str, float], beta: dict[str, float], increment: str = "restored", beta_total: float = 1.0, floor: float = 1e-9) -> dict[str, float]:
    """Half the old weight and half the pattern's share of inverse entropies (printed: every pattern's increment is the same)."""
    inverse = {p: 1 / max(e, floor) for p, e in entropy.items()}
    whole = sum(inverse.values())
    gain = {p: beta_total * inverse[p] / whole if increment == "restored" else len(beta) / whole for p in beta}
    return {p: (beta[p] + gain[p]) / 2 for p in beta}


@dataclass(frozen=True)
class CycleClusters:
    labels: DataFrame  # cycle, cluster
    centroids: DataFrame  # cycle, cluster
    beta: dict[str, float]
    trace: list[tuple[int, float, dict[str, float]]]  # round, objective, beta
    sims: DataFrame  # i, j, pattern, sim


#: Cycle pairs times patterns that the loop keeps as one matrix on the driver; beyond it only distributed steps are used.
MATRIX_NUMBERS = 20_000_000


def _seed_matrix(s: np.ndarray, k: int, neighbours: int = 5) -> np.ndarray:
    n = len(s)
    density = np.round(s.sum(1) - np.diag(s), 12)
    off = np.round(s, 12) - 4 * np.eye(n)
    near = np.argsort(-off, axis=1, kind="stable")[:, : min(neighbours, n - 1)]
    is_max = density >= density[near].max(1) if n > 1 else np.ones(n, bool)
    return np.lexsort((np.arange(n), -density, ~is_max))[:k]


def temporal_clusters(cells: DataFrame, patterns: tuple[str, ...], k: int = 3, learn: bool = True, idle: str = "similar", increment: str = "restored", beta_total: float = 1.0, max_iter: int = 20, tol: float = 1e-6, sims: DataFrame | None = None) -> CycleClusters:
    """K-Medoids on blended cycle similarities; after each round beta follows the entropies and only the blend is repeated.

    The table of pair similarities is written once. Up to MATRIX_NUMBERS of them the loop's N x N steps run on one matrix;
    beyond that every step is one of the distributed functions above. Entropies always come from one grouped pass over the cells.
    """
    from tracewalk.plans.work import written

    spark = cells.sparkSession
    sims = written(sims if sims is not None else pattern_cycle_similarity(cells, patterns, idle=idle), "cycle-sims")
    cells = written(cells, "cycle-cells")
    cycles = [r[0] for r in cells.select("cycle").distinct().orderBy("cycle").collect()]
    n, beta, trace, best = len(cycles), {p: beta_total / len(patterns) for p in patterns}, [], None
    k = min(k, max(n, 1))
    dense = n * n * len(patterns) <= MATRIX_NUMBERS
    if dense:
        place, at = {c: i for i, c in enumerate(cycles)}, {p: i for i, p in enumerate(patterns)}
        cube = np.zeros((len(patterns), n, n))
        rows = sims.toArrow()
        i, j = (np.array([place[x] for x in rows.column(c).to_pylist()], int) for c in ("i", "j"))
        h = np.array([at[x] for x in rows.column("pattern").to_pylist()], int)
        cube[h, i, j] = cube[h, j, i] = rows.column("sim").to_numpy()
        cube[:, np.arange(n), np.arange(n)] = 1.0
    frame = lambda xs, cs: spark.createDataFrame([(int(c), int(q)) for c, q in zip(xs, cs, strict=True)], "cycle long, cluster int")
    seen: set = set()
    heads = None
    for t in range(1, max_iter + 1):
        if not n:
            break
        scale = sum(beta.values())
        if dense:
            s = np.tensordot(np.array([beta[p] / scale for p in patterns]), cube, 1)
            heads = _seed_matrix(s, k) if heads is None else heads
            label = np.round(s[:, heads], 12).argmax(1)
            label[heads] = np.arange(len(heads))
            one = np.eye(k)[label]
            size = one.sum(0)
            mean = (one.T @ s @ one) / np.outer(size, size)
            between = mean.sum() - np.trace(mean)
            value = float(np.trace(mean) / between) if between > 0 else float("inf")
            new = np.empty(k, int)
            for q in range(k):
                mine = np.flatnonzero(label == q)
                gap = s[mine] - s[mine].mean(0)
                new[q] = mine[np.round((gap * gap).sum(1), 12).argmin()]
            labels, centroids = frame(cycles, label), frame([cycles[x] for x in heads], range(k))
            state = (label.tobytes(), new.tobytes(), tuple(round(b, 9) for b in beta.values()))
        else:
            sim = cycle_similarity(sims, {p: b / scale for p, b in beta.items()})
            everything = cells.select("cycle").distinct()
            centroids = written(seed_cycles(sim, k), "cycle-heads") if heads is None else heads
            labels = written(assign_cycles(sim, centroids, everything).select("cycle", F.col("cluster").cast("int").alias("cluster")), "cycle-labels")
            mass = cycle_cluster_similarity(sim, labels).agg(F.sum(F.when(F.col("p") == F.col("q"), F.col("sim"))).alias("a"), F.sum(F.when(F.col("p") != F.col("q"), F.col("sim"))).alias("b")).first()
            value = mass["a"] / mass["b"] if mass["b"] else float("inf")
            new = written(update_cycle_medoids(sim, labels), "cycle-heads")
            state = (labels.agg(F.bit_xor(F.xxhash64("cycle", "cluster"))).first()[0], new.agg(F.bit_xor(F.xxhash64("cycle", "cluster"))).first()[0], tuple(round(b, 9) for b in beta.values()))
        trace.append((t, value, dict(beta)))
        if best is None or value > best[0]:
            best = (value, labels, centroids, dict(beta))
        if state in seen or (t > 1 and np.isfinite(value) and abs(value - trace[-2][1]) <= tol * abs(trace[-2][1])):
            break
        seen.add(state)
        heads = new
        if learn:
            found = {r["pattern"]: r["entropy"] for r in pattern_entropy(cells, labels, patterns, beta).collect()}
            beta = update_beta(found, beta, increment, beta_total)
    if best is None:
        empty = frame([], [])
        best = (float("nan"), empty, empty, beta)
    return CycleClusters(best[1], best[2], best[3], trace, sims)


def similarity_by_lag(sim: DataFrame) -> DataFrame:
    """lag, pairs, mean similarity of cycles that lie so far apart."""
    return sim.groupBy((F.col("j") - F.col("i")).alias("lag")).agg(F.count("*").alias("pairs"), F.avg("sim").alias("mean"))


def similar_blocks(sim: DataFrame, tau: float) -> DataFrame:
    """start, length: maximal stretches of successive cycles whose neighbours are similar by tau or more."""
    steps = sim.where(F.col("j") - F.col("i") == 1).where(F.round("sim", 9) >= tau)
    marked = steps.withColumn("g", F.col("i") - F.row_number().over(Window.orderBy("i")))
    return marked.groupBy("g").agg(F.min("i").alias("start"), (F.count("*") + 1).alias("length")).select("start", "length")


def predict_next(cells: DataFrame, sim: DataFrame, cycle: int, history: int = 3) -> DataFrame:
    """lun, extent, pattern, cnt of the cycle after `cycle`: mean over what followed its most similar past cycles."""
    past = both_ways(sim).where((F.col("i") == cycle) & (F.col("j") < cycle)).orderBy(F.round("sim", 12).desc(), F.col("j").desc()).limit(history).select((F.col("j") + 1).alias("cycle"))
    n = past.agg(F.count("*").alias("n"))
    return cells.join(F.broadcast(past), "cycle").groupBy("lun", "extent", "pattern").agg(F.sum("cnt").alias("s")).join(F.broadcast(n)).select("lun", "extent", "pattern", (F.col("s") / F.col("n")).alias("cnt"))
