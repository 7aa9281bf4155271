"""Both engines, golden clusters, planted structure, temporal closed form and loop, quality, parametric properties."""

import math

import numpy as np
import pytest

from tracewalk.operators import parametric, quality, spatial, temporal, walk
from tracewalk.operators.cells import counts
from tracewalk.operators.spatial import Options
from tracewalk.plans.workloads import sample_wide


def wide_of(spark, cycles):
    """cycles: {cycle: n x m array}"""
    m = len(next(iter(cycles.values()))[0])
    rows = [(c, f"v{i % 5}", i, *map(float, r)) for c, e in cycles.items() for i, r in enumerate(e) if sum(r) > 0]
    return spark.createDataFrame(rows, "cycle long, lun string, extent long, " + ", ".join(f"{w} double" for w in counts(m)))


def planted_blocks(seed=0, noise=False):
    rng = np.random.default_rng(seed)
    mixes = np.array([[0.9, 0.05, 0.03, 0.02], [0.02, 0.9, 0.05, 0.03], [0.03, 0.02, 0.05, 0.9]])
    truth = np.repeat(np.arange(3), 50)
    total = rng.lognormal(5, 1, 150)
    e = np.round(mixes[truth] * total[:, None])
    e[e.sum(1) == 0] = 1
    return e, truth


def rand(a, b):
    a, b = np.asarray(a), np.asarray(b)
    same = (a[:, None] == a[None]) == (b[:, None] == b[None])
    return same[np.triu_indices(len(a), 1)].mean()


@pytest.mark.parametrize("engine", ["grouped", "frame"])
@pytest.mark.parametrize("density", ["similarity", "neighbours"])
def test_sample_clusters(spark, engine, density):
    got = spatial.spatial_clusters(sample_wide(spark), 4, Options(k=2, l=2, density=density), engine)
    label = {r["lun"]: r["cluster"] for r in got.assign.collect()}
    assert label["0x0021"] == label["0x0023"] != label["0x002f"] == label["0x0031"]
    log = {r["t"]: r["objective"] for r in got.trace.collect()}
    assert abs(log[1] - 186.536806) < 1e-5 and abs(log[2] - 231.524025) < 1e-5


def test_zero_pair_objective():
    """The vote of two absent counts decides whether the objective rises."""
    e = np.array([[354, 435, 11, 0], [324, 117, 0, 0], [0, 0, 78, 961], [0, 0, 0, 205]], float)
    falls = spatial.cluster_cycle(e, Options(k=2, l=2, density="neighbours", zero_pair=0, tol=0))["log"]
    assert abs(falls[1][1] - 147.8186) < 1e-3 and falls[1][1] < falls[0][1]
    assert all(abs(alpha.sum() - 4) < 1e-9 for *_, alpha in falls)


def test_planted_blocks_and_engines(spark):
    e, truth = planted_blocks()
    out = spatial.cluster_cycle(e, Options(form="cosine"))
    assert rand(out["label"], truth) == 1.0
    wide = wide_of(spark, {0: e, 1: planted_blocks(1)[0][:90], 2: e[:2]})
    for o in (Options(form="cosine", max_iter=3), Options(max_iter=3, coords="all")):
        a, b = (spatial.spatial_clusters(wide, 4, o, engine).assign.toPandas().sort_values(["cycle", "extent"]) for engine in ("grouped", "frame"))
        assert (a["cluster"].to_numpy() == b["cluster"].to_numpy()).all()


def test_edge_cycles(spark):
    one = spatial.spatial_clusters(wide_of(spark, {0: [[1, 0, 0]], 1: [[2, 2, 2]] * 4}), 3, Options(k=5)).assign
    assert one.count() == 5
    assert spatial.spatial_clusters(wide_of(spark, {0: [[1, 1, 1]]}).limit(0), 3).assign.count() == 0
    same = spatial.cluster_cycle(np.ones((6, 2)), Options(k=2))
    assert sorted(set(same["label"])) == [0, 1]


def test_power_equals_series():
    e, _ = planted_blocks(4)
    a, b = (spatial.cluster_cycle(e, Options(form="cosine", walk=w)) for w in ("power", "series"))
    assert (a["label"] == b["label"]).all()


def test_partition_count_does_not_matter(spark):
    wide = wide_of(spark, {0: planted_blocks()[0], 1: planted_blocks(1)[0]})
    seen = []
    for n in (1, 7, 30):
        rows = spatial.spatial_clusters(wide.repartition(n), 4, Options(max_iter=4)).assign.collect()
        seen.append(sorted((r["cycle"], r["extent"], r["cluster"]) for r in rows))
    assert seen[0] == seen[1] == seen[2]


def test_sample_quality(spark):
    wide = sample_wide(spark)
    placed = walk.factors_of(wide, 4, l=2).selectExpr("*", "CASE WHEN lun < '0x0025' THEN 0 ELSE 1 END AS cluster")
    assert abs(quality.dunn(placed, 4).first()["dunn"] - 164.967366) < 1e-4
    heads = spark.createDataFrame([(0, 0, "0x0021", 0), (0, 1, "0x002f", 0)], "cycle long, cluster int, lun string, extent long")
    assert abs(quality.dbi(placed, heads, 4).first()["dbi"] - 0.007339) < 2e-6
    assert abs(spatial.objective(spatial.cluster_similarity(placed, 4)).first()["objective"] - 186.536806) < 1e-4


def test_rand_index(spark):
    a = spark.createDataFrame([(i, i % 3) for i in range(30)], "x long, cluster int")
    same = quality.rand_index(a, a.withColumn("cluster", 7 - a["cluster"]), ["x"]).first()
    assert same["rand"] == 1 and same["adjusted"] == 1


PATTERNS = ("RR",)


def three_cycles(spark):
    rows = [(0, i, x) for i, x in enumerate((354, 324, 0, 0))] + [(1, i, x) for i, x in enumerate((175, 365, 0, 0))] + [(2, i, x) for i, x in enumerate((78, 0, 5, 0))]
    return spark.createDataFrame([(c, "a", i, "RR", float(x)) for c, i, x in rows if x], "cycle long, lun string, extent long, pattern string, cnt double")


@pytest.mark.parametrize("idle,want", [("similar", (0.831774, 0.341516, 0.278332)), ("dissimilar", (0.331774, 0.091516, 0.028332)), ("skip", (0.663549, 0.122022, 0.037776))])
def test_cycle_similarity_values(spark, idle, want):
    rows = temporal.pattern_cycle_similarity(three_cycles(spark), PATTERNS, 4, idle).orderBy("i", "j").collect()
    assert np.allclose([r["sim"] for r in rows], want, atol=1e-6)


def test_cycle_similarity_equals_brute_force(spark):
    """The closed form against the definition on the dense one-pattern walk matrices."""
    rng = np.random.default_rng(2)
    e = [rng.integers(0, 6, (7, 1)).astype(float) for _ in range(2)]
    rows = [(c, "a", i, "RR", float(x)) for c in (0, 1) for i, (x,) in enumerate(e[c]) if x]
    got = {r["extent"]: r["sim"] for r in temporal.extent_cycle_similarity(spark.createDataFrame(rows, "cycle long, lun string, extent long, pattern string, cnt double"), 0, 1).collect()}
    from tracewalk.functions.matrix import walk_dense

    s = [walk_dense(x, np.ones(1))[:7, :7] for x in e]
    for p in range(7):
        if (e[0][p] > 0) != (e[1][p] > 0):
            assert got[p] == 0
        elif e[0][p] > 0:
            a, b = s[0][p] * e[0][:, 0], s[1][p] * e[1][:, 0]
            want = 1 - math.sqrt(((a - b) ** 2).sum() / ((a + b) ** 2).sum())
            assert abs(got[p] - want) < 1e-9


def test_entropy_values(spark):
    cells = three_cycles(spark)
    split = spark.createDataFrame([(0, 0), (1, 0), (2, 1)], "cycle long, cluster int")
    whole = spark.createDataFrame([(0, 0), (1, 0), (2, 0)], "cycle long, cluster int")
    assert abs(temporal.pattern_entropy(cells, split, PATTERNS).first()["entropy"] - 1.386294) < 1e-6
    assert abs(temporal.pattern_entropy(cells, whole, PATTERNS).first()["entropy"] - 2.833739) < 1e-6


def test_beta_update():
    beta = {"a": 0.5, "b": 0.5}
    new = temporal.update_beta({"a": 1.0, "b": 3.0}, beta)
    assert abs(sum(new.values()) - 1) < 1e-12 and new["a"] > new["b"]
    printed = temporal.update_beta({"a": 1.0, "b": 3.0}, beta, "printed")
    assert printed["a"] == printed["b"]
    assert sum(temporal.update_beta({"a": 0.0, "b": 3.0}, beta).values()) == pytest.approx(1)


def planted_period(spark):
    rng = np.random.default_rng(3)
    base = rng.lognormal(3, 1, (2, 60, 4)) * (rng.random((2, 60, 4)) < 0.7)
    rows = []
    for c in range(32):
        for i in range(60):
            for h in range(4):
                x = round(base[c // 4 % 2, i, h] * rng.uniform(0.95, 1.05))
                if x:
                    rows.append((c, f"v{i % 3}", i, f"p{h}", float(x)))
    return spark.createDataFrame(rows, "cycle long, lun string, extent long, pattern string, cnt double")


def test_planted_period(spark, monkeypatch):
    cells, patterns = planted_period(spark), tuple(f"p{h}" for h in range(4))
    got = temporal.temporal_clusters(cells, patterns, k=2)
    label = {r["cycle"]: r["cluster"] for r in got.labels.collect()}
    assert rand([label[c] for c in range(32)], [c // 4 % 2 for c in range(32)]) == 1.0
    assert abs(sum(got.beta.values()) - 1) < 1e-9
    lag = {r["lag"]: r["mean"] for r in temporal.similarity_by_lag(temporal.cycle_similarity(got.sims, got.beta)).collect()}
    assert lag[8] > 0.8 > lag[4]
    monkeypatch.setattr(temporal, "MATRIX_NUMBERS", 0)
    distributed = temporal.temporal_clusters(cells, patterns, k=2, max_iter=2, sims=got.sims)
    other = {r["cycle"]: r["cluster"] for r in distributed.labels.collect()}
    assert rand([other[c] for c in range(32)], [label[c] for c in range(32)]) == 1.0


def test_unified_cycle_similarity(spark):
    """Factored profile sums against dense walk matrices."""
    rng = np.random.default_rng(4)
    e = [rng.integers(0, 9, (8, 3)).astype(float) + np.array([1, 0, 0]) for _ in range(2)]
    factors = walk.factors_of(wide_of(spark, {0: e[0], 1: e[1]}), 3)
    got = {r["extent"]: r["sim"] for r in temporal.cycle_similarity_unified(factors, 3, 0, 1).collect()}
    from tracewalk.functions.matrix import walk_dense

    s = [walk_dense(x, np.ones(3))[:8, :8] * x.sum(1)[None] for x in e]
    for p in range(8):
        want = 1 - math.sqrt(((s[0][p] - s[1][p]) ** 2).sum() / ((s[0][p] + s[1][p]) ** 2).sum())
        assert abs(got[p] - want) < 1e-9


def test_parametric_properties(spark):
    f, g = np.array([3.0, 1.0, 2.0]), np.array([2.0, 0.5, 2.5])
    gamma, weight, rounds = parametric.optimal_ratio(f, g)
    assert gamma == 2.0 and weight.tolist() == [0, 1, 0] and rounds <= 3
    curve = parametric.parametric_gap(spark, f, g, [x / 4 for x in range(13)])
    row = parametric.check_parametric(curve).first()
    assert row["decreasing"] and row["convex"] and row["roots"] == 1
    assert abs(parametric.parametric_gap(spark, f, g, [gamma]).first()["gap"]) < 1e-12
    sims = spark.createDataFrame([("a", 0, 0, 3.0), ("a", 0, 1, 2.0), ("b", 0, 0, 1.0), ("b", 0, 1, 0.5)], "pattern string, p int, q int, sim double")
    assert parametric.best_single_pattern(sims).first()["pattern"] == "b"


def test_baselines_of_cycles_equal_brute_force(spark):
    """Attribute similarity with idle pairs, K-Medoids and Lloyd's rounds of whole cycles, on a trace of three regimes."""
    from tracewalk.operators.baselines import cycle_baselines, cycle_pairs

    rng = np.random.default_rng(3)
    base = rng.integers(0, 20, (3, 15))
    dense = np.array([np.maximum(base[c % 3] + rng.integers(-2, 3, 15), 0) for c in range(18)], float)
    rows = [(c, "a", x // 3, "pqr"[x % 3], float(v)) for c, r in enumerate(dense) for x, v in enumerate(r) if v > 0]
    cells = spark.createDataFrame(rows, "cycle long, lun string, extent long, pattern string, cnt double")
    pairs = {(r["i"], r["j"]): (r["alike"], r["dot"]) for r in cycle_pairs(cells).collect()}
    active = dense[:, (dense > 0).any(0)]
    whole = len({x // 3 for x in np.flatnonzero((dense > 0).any(0))}) * len({x % 3 for x in np.flatnonzero((dense > 0).any(0))})
    for (i, j), (alike, dot) in pairs.items():
        total = active[i] + active[j]
        want = np.where(total > 0, 1 - np.abs(active[i] - active[j]) / np.where(total > 0, total, 1), 1).sum() + whole - active.shape[1]
        assert abs(alike - want / whole) < 1e-9 and abs(dot - active[i] @ active[j]) < 1e-9
    assert len(pairs) == 18 * 17 // 2
    got = cycle_baselines(cells, (3,)).toPandas()
    similar = np.eye(18)
    for (i, j), (alike, _) in pairs.items():
        similar[i, j] = similar[j, i] = alike
    mine = got[got["method"] == "kmedoids"].sort_values("cycle")
    label, heads = mine["cluster"].to_numpy(), mine[mine["is_head"]].sort_values("cluster")["cycle"].to_numpy()
    assert len(heads) == 3 and (np.round(similar[:, heads], 12).argmax(1) == label).all()
    for q in range(3):  # a fixed point: every head is the member with the greatest sum of similarities
        members = np.flatnonzero(label == q)
        assert similar[np.ix_(members, members)].sum(1).max() <= similar[heads[q], members].sum() + 1e-8
    label = got[got["method"] == "kmeans"].sort_values("cycle")["cluster"].to_numpy()
    centre = np.array([dense[label == q].mean(0) for q in range(3)])
    assert (((dense[:, None] - centre[None]) ** 2).sum(2).argmin(1) == label).all()  # a fixed point of Lloyd's rounds


def test_options_act_in_both_engines(spark):
    """Start weights, seeds that lie apart and seeds among similar extents: both engines choose alike."""
    from tracewalk.operators.spatial import Options, spatial_clusters

    rng = np.random.default_rng(5)
    e = rng.integers(0, 30, (24, 3)).astype(float) + 1
    wide = spark.createDataFrame([(0, "a", i, *map(float, r)) for i, r in enumerate(e)], "cycle long, lun string, extent long, w_0 double, w_1 double, w_2 double")
    for o in (Options(alpha0=(2.5, 0.25, 0.25), seed_spread=0.97, max_iter=1), Options(near=4, max_iter=1)):
        found = {}
        for engine in ("grouped", "frame"):
            got = spatial_clusters(wide, 3, o, engine)
            found[engine] = (sorted((r["extent"], r["cluster"]) for r in got.assign.collect()), sorted((r["cluster"], r["extent"]) for r in got.centroids.collect()))
        assert found["grouped"] == found["frame"], o
    weighted = spatial_clusters(wide, 3, Options(alpha0=(2.5, 0.25, 0.25), learn=False)).weights.first()["alpha"]
    assert list(weighted) == [2.5, 0.25, 0.25]


def test_block_products_equal_the_join(spark, sf):
    from tracewalk.sources.traces import order_trace

    t = order_trace(spark, sf)
    rows = [{(r["i"], r["j"], r["pattern"]): r["sim"] for r in temporal.pattern_cycle_similarity(t.cells, t.patterns, max_lag=lag, strategy=s).collect()} for lag in (None, 5) for s in ("join", "gram")]
    for one, two in (rows[:2], rows[2:]):
        assert one.keys() == two.keys() and max(abs(one[k] - two[k]) for k in one) < 1e-9
