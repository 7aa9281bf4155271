"""Whole results where pairs are many: nothing refused, cut or lost against all pairs."""

import numpy as np
import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from tracewalk.operators import baselines, graph, quality, spatial, walk
from tracewalk.operators.cells import KEY, to_wide
from tracewalk.operators.spatial import Options
from tracewalk.plans import workloads
from tracewalk.sources import traces


M = 4
COUNTS = ", ".join(f"w_{i} double" for i in range(M))


def some_wide(spark, n=60, cycles=2, luns=3, seed=1, copies=1):
    rng, rows = np.random.default_rng(seed), []
    for t in range(cycles):
        e = rng.integers(0, 12, (n, M)) * rng.integers(0, 2, (n, M))
        e[e.sum(1) == 0, 0] = 3
        rows += [(t, f"v{i % luns}", i + n * c, *map(float, r)) for c in range(copies) for i, r in enumerate(e)]
    return spark.createDataFrame(rows, "cycle long, lun string, extent long, " + COUNTS)


def same_rows(got, want, places=9):
    plain = lambda df: sorted(tuple(round(x, places) if isinstance(x, float) else x for x in r) for r in df.collect())
    assert plain(got) == plain(want)


def test_attribute_similarity_within_volumes(spark):
    wide = some_wide(spark)
    whole = baselines.attribute_similarity(wide, M).where("u_lun = v_lun")
    with pytest.raises(ValueError):
        baselines.attribute_similarity(wide, M, max_pairs=10)
    same_rows(baselines.attribute_similarity(wide, M, max_pairs=10, within=True).select(*whole.columns), whole)


@pytest.mark.parametrize("metric", ["cosine", "euclid"])
def test_row_similarity_within_volumes(spark, metric):
    wide = some_wide(spark)
    whole = baselines.row_similarity(wide, M, metric).where("u_lun = v_lun")
    same_rows(baselines.row_similarity(wide, M, metric, max_pairs=10, within=True).select(*whole.columns), whole)


@pytest.mark.parametrize("query", ["w_walk_pairs_l2", "w_walk_pairs_l4", "w_cosine_pairs", "w_attribute_similarity", "w_row_similarity", "w_row_distance"])
def test_pairs_of_volumes_read_lines_once(spark, sf, query):
    """The pairs come from written counts, in a set number of tasks, and decimals round next to ties alone."""
    found = workloads.ALL[query](spark, sf)
    assert not any("lineitem" in f for f in found.inputFiles())
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "CASE WHEN (abs(" in plan and plan.count("RepartitionByExpression") == 2


def test_rounding_of_many(spark):
    rng = np.random.default_rng(5)
    x = np.concatenate([rng.random(4000), rng.random(4000) * 1e-5, np.arange(129) / 128, rng.integers(0, 2_000_000, 4000) / 2e6, [0.0, 1.0, 1e-300]])
    df = spark.createDataFrame([(float(v),) for v in x], "x double")
    assert df.where(workloads.r6("x") != workloads.r6_of_many("x")).count() == 0


@pytest.mark.parametrize("copies", [1, 3])
def test_top_neighbours_of_many(spark, monkeypatch, copies):
    monkeypatch.setattr(walk, "ROWS", 8)
    monkeypatch.setattr(walk, "COLUMNS", 16)
    rng = np.random.default_rng(3)
    for left, right in ((rng.random((70, 3)), rng.random((90, 3))), (rng.integers(0, 3, (70, 3)) / 4, np.repeat(rng.integers(0, 3, (30, 3)) / 4, 3, 0))):
        score = np.floor(left @ right.T * 1e12 + 0.5)
        assert np.array_equal(walk.best_columns(left, right, 4), np.argsort(-score, axis=1, kind="stable")[:, :4])
    factors = walk.factors_of(some_wide(spark, 40, copies=copies), M, l=2)
    with pytest.raises(ValueError):
        walk.pair_scores(factors, M, max_pairs=10)
    rank = Window.partitionBy("cycle", "u_lun", "u_extent").orderBy(F.round("score", 12).desc(), "v_lun", "v_extent")
    whole = walk.pair_scores(factors, M).where("u_lun != v_lun or u_extent != v_extent").withColumn("rank", F.row_number().over(rank)).where("rank <= 3")
    same_rows(walk.top_neighbours(factors, M, 3).select(*whole.columns), whole)


@pytest.mark.parametrize("copies", [1, 3])
def test_shares_of_the_largest_score(spark, copies):
    factors = walk.factors_of(some_wide(spark, 200, copies=copies), M, l=2)
    scaled = walk.normalise(walk.pair_scores(factors, M))
    want = scaled.groupBy("cycle").agg(F.count_if(F.round("score", 9) >= 0.5).alias("above"), F.count("*").alias("pairs"))
    same_rows(walk.share_counts(factors, M, 0.5), want)
    assert walk.largest_and_above(np.zeros((3, 2)), np.ones((2, 2)), 0.5) == (0.0, 0)


def test_near_maxima_equal_all_pairs(spark):
    factors = walk.factors_of(some_wide(spark, 50), M, l=4)
    dense = spatial.extent_density(factors, M)
    got = {(r["cycle"], r["extent"]): r["is_max"] for r in spatial.neighbourhood_maxima(dense, M, 3).collect()}
    rows = dense.orderBy("cycle", "lun", "extent").collect()
    for t in (0, 1):
        mine = [r for r in rows if r["cycle"] == t]
        score = np.floor(np.array([[sum(u[f"l_{j}"] * v[f"a_{j}"] for j in range(M)) for v in mine] for u in mine]) * 1e12 + 0.5)
        np.fill_diagonal(score, -1)
        density = np.round([r["density"] for r in mine], 12)
        near = np.argsort(-score, axis=1, kind="stable")[:, :3]
        assert [got[t, r["extent"]] for r in mine] == (density >= density[near].max(1)).tolist()


def test_near_maxima_exchange_no_pairs(spark):
    """Neighbours are compared in the task that finds them: no join of pairs, and an extent that is alone in its cycle is a maximum."""
    wide = some_wide(spark, 30).unionByName(spark.createDataFrame([(5, "v", 1, 2.0, 3.0, 0.0, 1.0)], "cycle long, lun string, extent long, " + COUNTS))
    dense = spatial.extent_density(walk.factors_of(wide, M, l=4), M)
    found = spatial.neighbourhood_maxima(dense, M, 3)
    joins = lambda df: df._jdf.queryExecution().optimizedPlan().toString().count("Join ")
    assert joins(found) == joins(dense) and found.columns == [*dense.columns, "is_max"]
    assert [r["is_max"] for r in found.where("cycle = 5").collect()] == [True]
    assert found.rdd.getNumPartitions() == int(spark.conf.get("spark.sql.shuffle.partitions"))


def test_score_correlation_equals_pairs(spark):
    wide = some_wide(spark, 50).unionByName(spark.createDataFrame([(5, "v", 1, 2.0, 3.0, 0.0, 1.0)], "cycle long, lun string, extent long, " + COUNTS))
    factors = walk.factors_of(wide, M, l=4)
    v = factors.select("cycle", F.col("lun").alias("v_lun"), F.col("extent").alias("v_extent"), *(F.col(c) for c in walk.names("a", M) + [f"w_{j}" for j in range(M)]))
    u = factors.select("cycle", F.col("lun").alias("u_lun"), F.col("extent").alias("u_extent"), *(F.col(f"w_{j}").alias(f"x_{j}") for j in range(M)))
    both = walk.pair_scores(factors, M).join(u, ["cycle", "u_lun", "u_extent"]).join(v, ["cycle", "v_lun", "v_extent"])
    got = {r["j"]: r["corr"] for r in walk.score_correlation(factors, M).collect()}
    for j in range(M):
        assert got[j] == pytest.approx(both.where(f"x_{j} > 0 and w_{j} > 0").agg(F.corr("score", f"a_{j}")).first()[0], abs=1e-9)
    alone = walk.score_correlation(factors.where("cycle = 5"), M).collect()
    assert len(alone) == 3 and all(r["corr"] is None for r in alone)


def test_structure_counts_equal_edges(spark):
    wide = some_wide(spark, 40, copies=2)
    cells = wide.unpivot([*KEY], [f"w_{i}" for i in range(M)], "pattern", "cnt").where("cnt > 0")
    want = graph.structure_edges(cells).groupBy("cycle", F.col("n_shared").cast("long").alias("n_shared")).agg(F.count("*").alias("pairs"))
    same_rows(graph.structure_counts(cells).select(*want.columns), want)
    assert graph.structure_counts(cells.where("cycle = 0 and extent = 1")).count() == 0


@pytest.mark.parametrize("bits", [62, 3])
def test_structure_counts_come_from_edges(spark, monkeypatch, bits):
    """Blocks, words of bits and the counts of the query all go over every edge."""
    monkeypatch.setattr(graph, "BLOCK", 16, raising=False)
    monkeypatch.setattr(graph, "BITS", bits, raising=False)
    cells = some_wide(spark, 60, copies=2).unpivot([*KEY], [f"w_{i}" for i in range(M)], "pattern", "cnt").where("cnt > 0 and (cycle = 0 or extent < 70)")
    held, want = {}, {}
    for r in cells.collect():
        held.setdefault((r["cycle"], r["lun"], r["extent"]), set()).add(r["pattern"])
    for u in held:
        for v in held:
            if u[0] == v[0] and u < v and held[u] & held[v]:
                want[u + v[1:]] = len(held[u] & held[v])
    assert {tuple(r)[:5]: r["n_shared"] for r in graph.structure_edges(cells).collect()} == want
    made, whole = [], graph.structure_edges
    monkeypatch.setattr(graph, "structure_edges", lambda c, most: made.append(most) or whole(c, most))
    got = {(r["cycle"], r["n_shared"]): r["pairs"] for r in graph.structure_counts(cells).collect()}
    assert made == [float("inf")] and sum(got.values()) == len(want)
    assert all(n == sum(k[0] == c and x == s for k, x in want.items()) for (c, s), n in got.items())


@pytest.mark.parametrize("rounds", [1, 20])
def test_kmedoids_without_a_matrix(rounds):
    rng = np.random.default_rng(4)
    for e in (rng.integers(0, 12, (80, 3)).astype(float), rng.random((60, 2)), np.repeat(rng.integers(0, 5, (20, 2)), 3, 0).astype(float), np.ones((1, 2))):
        total = e[:, None] + e[None]
        s = (1 - np.abs(e[:, None] - e[None]) / np.where(total > 0, total, 1)).mean(2)
        for got, want in zip(baselines.kmedoids_cycle(e, 3, rounds), baselines.kmedoids_matrix(s, 3, rounds), strict=True):
            assert np.array_equal(got, want)


def test_kmedoids_memory_is_linear():
    import tracemalloc

    e = np.random.default_rng(5).integers(0, 50, (4000, 4)).astype(float)
    tracemalloc.start()
    baselines.kmedoids_cycle(e, 3, 2)
    assert tracemalloc.get_traced_memory()[1] < 4000 * 4000 * 8 / 4
    tracemalloc.stop()


@pytest.mark.parametrize("l, form", [(2, "raw"), (4, "raw"), (4, "cosine")])
def test_volume_scores_store_no_pairs(spark, l, form):
    wide = some_wide(spark)
    factors = walk.factors_of(wide, M, l=l, form=form)
    whole = walk.pair_scores(factors, M).where("u_lun = v_lun")
    got = walk.volume_scores(factors, M)
    same_rows(got.select(*whole.columns), whole)
    joins = [line for line in got._jdf.queryExecution().optimizedPlan().toString().splitlines() if "Join Inner" in line and "_lun#" in line]
    assert len(joins) == 1


@pytest.mark.parametrize("same", [True, False])
def test_similarity_bands_equal_all_pairs(monkeypatch, same):
    monkeypatch.setattr(quality, "ROWS", 8)
    monkeypatch.setattr(quality, "COLUMNS", 16)
    rng = np.random.default_rng(6)
    left = rng.random((75, 3)) ** 3
    left /= np.linalg.norm(left, axis=1)[:, None]
    right = left if same else left[::-1].copy()
    for many in (np.ones(75, int), rng.integers(1, 5, 75)):
        value, pairs = np.round(left @ right.T, 9), many[:, None] * many[None]
        want = (pairs[value >= 0.9].sum(), pairs[(value > 0.5) & (value < 0.9)].sum(), pairs[value <= 0.5].sum())
        assert quality.band_sums(left, right, many) == tuple(map(int, want))


def test_similarity_bands_hold_no_pairs(spark):
    wide = some_wide(spark, 30)
    bands = quality.similarity_bands(walk.factors_of(wide, M, form="cosine").withColumn("many", F.lit(2).cast("long")), M)
    assert {r["cycle"]: r["n"] for r in bands.groupBy("cycle").agg(F.sum("pairs").alias("n")).collect()} == {0: 3600.0, 1: 3600.0}
    text = bands._jdf.queryExecution().optimizedPlan().toString()
    assert "many#" in text and "l_0#" in text and " mu#" not in text


def test_quality_table_clusters_once(spark, sf):
    table = workloads.quality_table(traces.order_trace(spark, sf), (2, 3))
    text = table._jdf.queryExecution().optimizedPlan().toString()
    assert "FlatMapGroupsInPandas" not in text  # written once; before, every clustering stood in the plan for labels and again for centroids
    assert {(r["method"], r["k"]) for r in table.collect()} == {(x, k) for x in ("graph", "kmedoids", "kmeans") for k in (2, 3)}


def test_examples_follow_the_table(spark, sf, tmp_path):
    """The examples read the given tables: other quantities, other scores; clusters are those of the months of the sample."""
    import os

    for name in ("supplier", "lineitem"):
        df = spark.read.parquet(f"{sf}/{name}.parquet")
        df = df.withColumn("l_quantity", (F.col("l_quantity") * (1 + F.col("l_orderkey") % 5)).cast(df.schema["l_quantity"].dataType)) if name == "lineitem" else df
        df.write.parquet(os.path.join(str(tmp_path), f"{name}.parquet"))
    rows = lambda n, d: sorted(map(str, workloads.ALL[n](spark, d).collect()))
    for name in ("w_case_2", "w_table1", "w_paths"):
        assert rows(name, sf) != rows(name, str(tmp_path))
    t, cells = workloads._sample_cells(spark, sf)
    sample, want = to_wide(cells, t.patterns).orderBy("cycle", "lun", "extent").toPandas(), set()
    for density in ("similarity", "neighbours"):
        for cycle, f in sample.groupby("cycle"):
            label = spatial.cluster_cycle(f[[f"w_{i}" for i in range(t.m)]].to_numpy(float), Options(k=2, l=2, density=density))["label"]
            want |= {(density, cycle, x, int(q)) for x, q in zip(f["extent"], label, strict=True)}
    assert {(r["density"], r["cycle"], r["extent"], r["cluster"]) for r in workloads.w_table1_clusters(spark, sf).collect()} == want


@pytest.mark.parametrize("mode", ["power", "series"])
@pytest.mark.parametrize("l", [1, 2, 3, 6, 8, 14])
def test_rows_of_whole_matrices(mode, l):
    from tracewalk.functions.matrix import safe_divide, walk_dense, walk_rows

    rng = np.random.default_rng(7)
    kinds, many = rng.integers(0, 9, (17, M)) + np.eye(17, M), rng.integers(1, 4, 17)
    e, alpha = np.repeat(kinds, many, 0), np.array([1.0, 0.5, 2.0, 1.0])
    want = walk_dense(e, alpha, 0.2, l, "power")[: len(e), : len(e)]
    first = np.cumsum(many) - many
    got = [walk_rows(safe_divide(kinds * alpha, (kinds @ alpha)[:, None]), safe_divide(kinds, e.sum(0)[None, :]).T, many, slice(r, r + 5), 0.2, l, mode) for r in range(0, 17, 5)]
    assert np.allclose(np.vstack(got), want[np.ix_(first, first)], atol=1e-14)


@pytest.mark.parametrize("mode", ["power", "series"])
@pytest.mark.parametrize("copies", [1, 3])
def test_clusters_by_rows_equal_whole_matrices(monkeypatch, mode, copies):
    monkeypatch.setattr(spatial, "ROW_NUMBERS", 200)
    rng = np.random.default_rng(8)
    for n in (1, 2, 5, 60):
        e = np.tile(rng.integers(0, 12, (n, M)) + np.eye(n, M), (copies, 1))
        got, want = (spatial.cluster_cycle(e, Options(walk=f"{x}_{mode}", max_iter=3)) for x in ("rows", "dense"))
        assert np.array_equal(got["label"], want["label"]) and np.array_equal(got["heads"], want["heads"])
        assert np.allclose(got["score"], want["score"], atol=1e-11) and np.allclose(got["alpha"], want["alpha"])
        assert np.allclose([x[1] for x in got["log"]], [x[1] for x in want["log"]])


def test_walks_agree_without_whole_matrices(spark, sf, monkeypatch):
    import tracemalloc

    walks, whole = [], spatial.spatial_clusters
    monkeypatch.setattr(spatial, "spatial_clusters", lambda wide, m, o: walks.append(o.walk) or whole(wide, m, o))
    rows = {r["walk"]: r["rand"] for r in workloads.w_walks_agree(spark, sf).collect()}
    assert set(rows) == {"accelerated", "factored"} and all(x > 0.99 for x in rows.values())
    e = np.random.default_rng(9).integers(0, 500, (3000, M)).astype(float)
    tracemalloc.start()
    for x in walks:
        spatial.cluster_cycle(e, Options(walk=x, max_iter=1))
    assert len(set(walks)) == 3 and tracemalloc.get_traced_memory()[1] < 3000 * 3000 * 8
    tracemalloc.stop()


def test_walks_agree_runs_until_months_settle(spark, sf, monkeypatch):
    from dataclasses import replace

    seen, whole = [], spatial.spatial_clusters
    monkeypatch.setattr(spatial, "spatial_clusters", lambda wide, m, o: seen.append((wide, m, o)) or whole(wide, m, o))
    workloads.w_walks_agree(spark, sf)
    for wide, m, o in seen:
        rounds, free = ({r["cycle"]: r["t"] for r in whole(wide, m, x).trace.groupBy("cycle").agg(F.max("t").alias("t")).collect()} for x in (o, replace(o, max_iter=10_000)))
        assert rounds == free and max(rounds.values()) > 3
    e = np.random.default_rng(2).integers(0, 40, (300, M)).astype(float)
    for _, m, o in seen:
        assert len(spatial.cluster_cycle(e, o)["log"]) == len(spatial.cluster_cycle(e, replace(o, max_iter=10_000))["log"])
    with pytest.raises(ValueError):
        whole(*seen[0], "frame")


@pytest.mark.parametrize("mode", ["power", "series"])
def test_blocks_of_rows_stay_small(mode):
    import tracemalloc

    e = np.random.default_rng(9).integers(0, 500, (3000, M)).astype(float)
    tracemalloc.start()
    spatial.cluster_cycle(e, Options(walk=f"rows_{mode}", max_iter=1))
    assert tracemalloc.get_traced_memory()[1] < 8 << 20
    tracemalloc.stop()
