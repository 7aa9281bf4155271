"""Hotspots, reduction, sources, streams, graph views and the driver entry."""

import duckdb
import pytest
from pyspark.sql import functions as F

from tracewalk.operators import baselines, discretize, graph, hotspot, placement, reduce
from tracewalk.operators.cells import compress, to_wide, unpivot_counts
from tracewalk.plans import oracles, workloads
from tracewalk.sources import traces

QUICK = ["w_trace_summary", "w_structure_edges", "w_case_1", "w_case_2", "w_case_3", "w_case_4", "w_table1", "w_paths", "w_efficiency", "w_walk_pairs_l4", "w_spatial_round1", "w_cycle_unified", "w_entropy", "w_hot_population", "w_hot_moves", "w_quality_fixed", "w_bins_width", "w_stream_cells", "op_window_functions", "op_rollup_lun"]


def plain(rows, names):
    return sorted(tuple("None" if r[n] is None else f"{r[n]:.5f}" if isinstance(r[n], float) else str(r[n]) for n in names) for r in rows)


@pytest.mark.parametrize("name", QUICK)
def test_queries_equal_sql(spark, sf, name):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    cursor = con.execute(oracles.SQL[name])
    columns = [c[0] for c in cursor.description]
    want = [dict(zip(columns, r, strict=True)) for r in cursor.fetchall()]
    df = workloads.ALL[name](spark, sf)
    assert sorted(df.columns) == sorted(columns)
    assert plain(df.collect(), sorted(columns)) == plain(want, sorted(columns))


def test_burst_histogram(spark):
    rows = [(0, "a", 1, "p", c) for c in range(1)] + [(0, "a", 2, "p", c) for c in range(5)] + [(0, "b", 3, "p", c) for c in (0, 1, 2, 9)]
    hot = spark.createDataFrame(rows, "window long, lun string, extent long, pattern string, cycle long")
    assert {r["n_cycles"]: r["extents"] for r in hotspot.burstiness(hot).collect()} == {1: 1, 5: 1, 4: 1}
    assert {r["extent"]: r["run"] for r in hotspot.longest_run(hot).collect()} == {1: 1, 2: 5, 3: 3}
    assert hotspot.population_size(hot, 10).first()["pct"] == 30.0
    share = {r["minutes"]: r["share"] for r in hotspot.duration_share(hot, 15, (15, 60)).collect()}
    assert share[15.0] == pytest.approx(2 / 3) and share[60.0] == pytest.approx(1 / 3)


def test_temperature_by_clusters(spark):
    wide = spark.createDataFrame([(0, "a", i, float(x)) for i, x in enumerate((1, 2, 50, 60, 900, 1000))], "cycle long, lun string, extent long, w_0 double")
    labels = wide.select("cycle", "lun", "extent", F.floor(F.col("extent") / 2).cast("int").alias("cluster"))
    got = {r["extent"]: r["temp"] for r in hotspot.temperature(wide, ("p",), "cluster", labels).collect()}
    assert got == {0: "cold", 1: "cold", 2: "warm", 3: "warm", 4: "hot", 5: "hot"}


def test_bins(spark):
    cells = spark.createDataFrame([(0, "a", i, "p", float(x)) for i, x in enumerate((0, 1, 4, 10, 1001, 5000))], "cycle long, lun string, extent long, pattern string, cnt double")
    assert [r["bin"] for r in discretize.bin_fixed(cells).orderBy("extent").collect()] == [0, 1, 2, 4, 11, 11]
    assert [r["bin"] for r in discretize.bin_equal_width(cells, 4).orderBy("extent").collect()] == [0, 0, 0, 0, 0, 3]
    assert [r["bin"] for r in discretize.bin_equal_frequency(cells, 3, exact=True).orderBy("extent").collect()] == [0, 0, 1, 1, 2, 2]
    assert discretize.bin_equal_frequency(cells, 3).select("bin").distinct().count() == 3


def test_reduction(spark):
    rows = [(0, "a", i, float(i), 2.0 * i, float(i % 3)) for i in range(30)]
    wide = spark.createDataFrame(rows, "cycle long, lun string, extent long, w_0 double, w_1 double, w_2 double")
    assert reduce.pattern_correlation(wide, 3).where("i = 0 and j = 1").first()["corr"] == pytest.approx(1)
    assert reduce.pattern_correlation(wide, 3, "spearman").where("i = 0 and j = 1").first()["corr"] == pytest.approx(1)
    low = reduce.reduce_pca(wide, 3, 2)
    assert low.agg(F.min("w_0")).first()[0] == 0 and low.agg(F.min("w_1")).first()[0] >= 0
    table = spark.createDataFrame([(a, b, int(a != b)) for a in (0, 1) for b in (0, 1) for _ in range(5)], "a int, b int, label int")
    assert reduce.factor_sets(table, ["a", "b"], "label").first()["accuracy"] == 1.0
    assert reduce.reduce_mdr(table, ["a", "b"], "label").where("pooled = 'high'").count() == 10


def test_graph_views(spark):
    cells = unpivot_counts(spark.createDataFrame(workloads.SAMPLE, traces.WIDE_SCHEMA), traces.LINE_PATTERNS)
    g = graph.trace_graph(cells)
    assert g.vertices.count() == 8 and g.edges.count() == 16 and graph.subgraph(cells, "RR").count() == 2
    pairs = {(r["u_lun"], r["v_lun"]): r["n_shared"] for r in graph.structure_edges(cells).collect()}
    assert pairs == {("0x0021", "0x0023"): 2, ("0x0021", "0x002f"): 1, ("0x002f", "0x0031"): 1}
    p = graph.path_probability(cells, ["0x0021:0", "SR", "0x002f:0"]).first()["p"]
    assert p == pytest.approx(11 / 800 * 78 / 89)
    assert graph.enumerate_paths(cells, "0x0021:0", "0x002f:0", 2).first()["p"] == pytest.approx(p)
    with pytest.raises(ValueError):
        graph.structure_edges(cells, max_pairs=1)
    assert compress(to_wide(cells, traces.LINE_PATTERNS), 4).count() == 4


def test_simulated_walks_agree(spark):
    from tracewalk.operators import walk

    wide = workloads.sample_wide(spark)
    cells = unpivot_counts(spark.createDataFrame(workloads.SAMPLE, traces.WIDE_SCHEMA), traces.LINE_PATTERNS)
    seen = {(r["src"], r["dst"]): r["share"] for r in graph.simulate_walks(cells, 6000, l=4).collect()}
    for r in walk.pair_scores(walk.factors_of(wide, 4, l=4), 4).collect():
        assert abs(seen.get((f"{r['u_lun']}:{r['u_extent']}", f"{r['v_lun']}:{r['v_extent']}"), 0) - r["score"]) < 0.015


def test_sources(spark, tmp_path):
    wide = spark.createDataFrame(workloads.SAMPLE, traces.WIDE_SCHEMA)
    for fmt in ("parquet", "json", "orc", "csv"):
        traces.write_trace(wide, str(tmp_path / fmt), fmt, ("cycle",) if fmt == "parquet" else ())
        assert traces.read_trace(spark, str(tmp_path / fmt), fmt).count() == 4
    (tmp_path / "t.txt").write_text("0 0x0021 0 354 435 11 0\nbroken line\n1 0X00AB 3 1 2 3 4\n")
    assert [r["lun"] for r in traces.read_text_trace(spark, str(tmp_path / "t.txt")).orderBy("cycle").collect()] == ["0x0021", "0x00ab"]
    spark.dataSource.register(traces.BlockTraceSource)
    assert spark.read.format("block_trace").load(str(tmp_path / "t.txt")).count() == 2


def test_sql_facade(spark, sf):
    from tracewalk.functions.sqlapi import register

    register(spark, traces.line_trace(spark, sf))
    assert spark.sql("SELECT tw_vote(10, 8, 0.5) AS v, tw_vote(0, 0, 0.5) AS z, tw_band(0.95D) AS b").first().asDict() == {"v": 1, "z": 1, "b": "[0.9,1]"}
    assert spark.sql("SELECT count(*) FROM tw_factors").first()[0] == spark.sql("SELECT count(*) FROM tw_wide").first()[0]


def test_streams(spark, sf, tmp_path):
    from tracewalk.streaming import cells as s

    events = traces.table(spark, sf, "events")
    events.write.parquet(str(tmp_path / "in"))
    source = lambda: spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    frames = {
        "sliding": s.stream_sliding(source(), "ts", F.col("event_type")),
        "sessions": s.stream_sessions(source(), "ts", "user_id"),
        "distinct": s.stream_distinct(source(), "ts", ["event_id"]),
        "pairs": s.stream_pairs(source().where("event_type = 'click'").select("ts", "user_id"), source().where("event_type = 'purchase'").select(F.col("ts").alias("later"), "user_id"), "user_id", "ts", "later").select("ts", "later"),
        "runs": s.stream_hot_runs(source().select((F.col("user_id") % 7).cast("string").alias("lun"), F.col("user_id").alias("extent"), F.col("event_type").alias("pattern"), F.date_trunc("day", "ts").alias("start"), F.lit(1.0).alias("cnt")), 1.0, 86400),
    }
    assert all(df.isStreaming for df in frames.values()) and "run" in frames["runs"].columns
    s.run_available(frames["distinct"], str(tmp_path / "distinct"), str(tmp_path / "c-distinct"))
    assert spark.read.parquet(str(tmp_path / "distinct")).count() == events.count()
    batches = []
    s.run_available(source(), "", str(tmp_path / "c-each"), lambda df, i: batches.append(df.count()))
    assert sum(batches) == events.count()


def test_placement(spark):
    temp = spark.createDataFrame([(0, "a", i, "p", float(i), "hot" if i > 6 else "cold") for i in range(10)], "cycle long, lun string, extent long, pattern string, cnt double, temp string")
    assert {r["extent"] for r in placement.device_plan(temp, 2).where("device = 'fast'").collect()} == {8, 9}
    moves = hotspot.hotspot_moves(temp.unionByName(temp.withColumn("cycle", F.lit(1).cast("long")).where("extent > 7")))
    assert {(r["from_temp"], r["to_temp"]): r["n"] for r in moves.collect()} == {("hot", "hot"): 2, ("hot", "idle"): 1, ("cold", "idle"): 7}


def test_baselines(spark):
    import numpy as np

    e = np.vstack([np.full((10, 2), 5.0), np.full((10, 2), 500.0)])
    for fit in (baselines.kmedoids_cycle, baselines.kmeans_cycle):
        label, heads = fit(e, 2)
        assert len(set(label[:10])) == 1 and label[0] != label[-1] and len(heads) == 2


def test_plans_push_down_and_prune(spark, sf):
    text = workloads.w_cells_lineitem(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "l_extendedprice" not in text and "CartesianProduct" not in text
    assert "Python" not in text


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert set(oracles.SQL) <= set(workloads.ALL)
