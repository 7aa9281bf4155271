"""The experiments on the given tables. Every function takes (spark, sf_dir) and runs over whole tables."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tracewalk.functions import matrix
from tracewalk.operators import baselines, discretize, graph, hotspot, parametric, placement, quality, reduce, spatial, temporal, walk
from tracewalk.operators.cells import KEY, compress, counts, to_wide, unpivot_counts, with_totals
from tracewalk.operators.spatial import Options
from tracewalk.plans.work import shared_folder, written
from tracewalk.sources import traces
from tracewalk.sources.traces import DAY, Trace, event_trace, line_trace, order_trace, table

#: Minutes of the cycles of events and of the durations asked for.
QUARTER, DURATIONS = 15, (15, 30, 75, 450)
FIXED = Options(k=3, l=4)


def r6(c: str | Column) -> Column:
    return F.round(F.col(c) if isinstance(c, str) else c, 6)


def r6_of_many(c: str) -> Column:
    """r6 of numbers that aren't negative, by decimals only next to a tie: where rows are pairs, decimals take most of the time."""
    y = F.col(c) * 1e6
    return F.when(F.abs(y - F.floor(y) - 0.5) < 1e-6, r6(c)).otherwise(F.floor(y + 0.5) / 1e6)


def three(spark: SparkSession, sf_dir: str) -> dict[str, Trace]:
    return {"events": event_trace(spark, sf_dir), "lineitem": line_trace(spark, sf_dir), "orders": order_trace(spark, sf_dir)}


def stacked(parts: dict[str, DataFrame], name: str = "trace") -> DataFrame:
    out = None
    for k, df in parts.items():
        df = df.select(F.lit(k).alias(name), "*")
        out = df if out is None else out.unionByName(df)
    return out


def wide_of(t: Trace) -> DataFrame:
    return to_wide(t.cells, t.patterns)


# --- traces and their plots ----------------------------------------------------------------------------------------


def w_cells_events(spark, sf_dir):
    return event_trace(spark, sf_dir, traces.QUARTER_HOUR).cells


def w_cells_lineitem(spark, sf_dir):
    return line_trace(spark, sf_dir).cells


def w_cells_orders(spark, sf_dir):
    return order_trace(spark, sf_dir).cells


def w_trace_summary(spark, sf_dir):
    one = lambda t: t.cells.agg(F.count("*").alias("cells"), F.count_distinct("cycle").alias("cycles"), F.count_distinct("lun", "extent").alias("extents"), r6(F.sum("cnt")).alias("total"))
    return stacked({k: one(t) for k, t in three(spark, sf_dir).items()})


def w_cycle_groups(spark, sf_dir):
    return stacked({k: placement.cycle_group_activity(t.cells).withColumn("cnt", r6("cnt")) for k, t in three(spark, sf_dir).items()})


def w_lun_day(spark, sf_dir):
    """Accesses of each volume by hour on the first whole day of the trace."""
    t = event_trace(spark, sf_dir, traces.QUARTER_HOUR)
    day = t.cells.agg((F.ceil(F.min("cycle") / 96) * 96).cast("long")).first()[0] or 0
    return placement.lun_activity(t.cells, day, 96, 4).withColumnRenamed("slot", "hour")


def w_totals(spark, sf_dir):
    """Random and sequential totals of every extent."""
    t = line_trace(spark, sf_dir)
    return with_totals(wide_of(t), {"random": (0, 1), "sequential": (2, 3)}).select("cycle", "extent", "random", "sequential")


def w_structure_edges(spark, sf_dir):
    return stacked({k: graph.structure_counts(written(t.cells, "cells")) for k, t in three(spark, sf_dir).items() if k != "orders"})


def w_reachable(spark, sf_dir):
    t = line_trace(spark, sf_dir)
    return graph.reachable(t.cells, t.patterns, 4)


# --- small examples with the counts of the trace -------------------------------------------------------------------


def _heads(t: Trace, n: int) -> DataFrame:
    """The first n extents of the trace."""
    return t.cells.select("lun", "extent").distinct().orderBy("lun", "extent").limit(n)


def _case(spark: SparkSession, sf_dir: str, name: str, rows: list[list[Column]], pairs: list[tuple[int, int]]) -> DataFrame:
    """Scores of pairs of a small graph for every month; its counts follow from those of the trace's first extent."""
    t, m, graph_ = line_trace(spark, sf_dir), len(rows[0]), None
    base = wide_of(t).join(F.broadcast(_heads(t, 1)), ["lun", "extent"])
    for i, row in enumerate(rows):
        one = base.select("cycle", F.lit(f"u{i}").alias("lun"), F.lit(i).cast("long").alias("extent"), *(c.alias(f"w_{j}") for j, c in enumerate(row)))
        graph_ = one if graph_ is None else graph_.unionByName(one)
    scores = walk.pair_scores(walk.factors_of(written(graph_, "case"), m), m)
    wanted = spark.createDataFrame([(u, v) for u, v in pairs], "u_extent long, v_extent long")
    return scores.join(F.broadcast(wanted), ["u_extent", "v_extent"]).select("cycle", F.lit(name).alias("example"), "u_extent", "v_extent", r6("score").alias("score"))


def _two() -> tuple[Column, Column]:
    """Random and sequential counts."""
    return F.col("w_0") + F.col("w_1"), F.col("w_2") + F.col("w_3")


def w_case_1(spark, sf_dir):
    """A twin, and an extent with the first active pattern alone."""
    own = [F.col(f"w_{i}") for i in range(4)]
    first = [F.when(sum(own[:i], F.lit(0.0)) > 0, 0.0).otherwise(own[i]) for i in range(4)]
    return _case(spark, sf_dir, "1", [own, own, first], [(0, 1), (0, 2)])


def w_case_2(spark, sf_dir):
    """Equal mixes against crossed ones."""
    x, y = _two()
    return _case(spark, sf_dir, "2a", [[x, y], [x, y]], [(0, 1)]).unionByName(_case(spark, sf_dir, "2b", [[x, y / 10], [x / 10, y]], [(0, 1)]))


def w_case_3(spark, sf_dir):
    """Busy and quiet twins, together and apart."""
    x, y = _two()
    busy, quiet = [x, y], [x / 10, y / 10]
    parts = [_case(spark, sf_dir, "3", [busy, busy, quiet, quiet], [(0, 1), (2, 3)]), _case(spark, sf_dir, "3a", [busy, busy], [(0, 1)]), _case(spark, sf_dir, "3b", [quiet, quiet], [(0, 1)])]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def w_case_4(spark, sf_dir):
    """Twins beside a third extent that uses their first pattern a tenth, as much and ten times as much."""
    x, y = _two()
    parts = [_case(spark, sf_dir, f"4-{k}", [[x, y], [x, y], [x * k / 10, y / 4]], [(0, 1)]) for k in (1, 10, 100)]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


SAMPLE = [(0, "0x0021", 0, 354, 435, 11, 0), (0, "0x0023", 2, 324, 117, 0, 0), (0, "0x002f", 0, 0, 0, 78, 961), (0, "0x0031", 12, 0, 0, 0, 205)]


def sample_wide(spark: SparkSession) -> DataFrame:
    raw = spark.createDataFrame(SAMPLE, traces.WIDE_SCHEMA)
    return to_wide(unpivot_counts(raw, traces.LINE_PATTERNS), traces.LINE_PATTERNS)


def _sample_cells(spark: SparkSession, sf_dir: str) -> tuple[Trace, DataFrame]:
    """Cells of the trace's first four extents in every month."""
    t = line_trace(spark, sf_dir)
    return t, written(t.cells.join(F.broadcast(_heads(t, 4)), ["lun", "extent"]).select(*KEY, "pattern", "cnt"), "sample")


def w_table1(spark, sf_dir):
    t, cells = _sample_cells(spark, sf_dir)
    wide, out = to_wide(cells, t.patterns), None
    for l in (2, 4, 8):
        part = walk.pair_scores(walk.factors_of(wide, t.m, l=l), t.m).select("cycle", F.lit(l).cast("long").alias("l"), "u_extent", "v_extent", r6("score").alias("score"))
        out = part if out is None else out.unionByName(part)
    return out


def w_table1_clusters(spark, sf_dir):
    t, cells = _sample_cells(spark, sf_dir)
    parts = {d: spatial.spatial_clusters(to_wide(cells, t.patterns), t.m, Options(k=2, l=2, density=d)).assign.select("cycle", "extent", F.col("cluster").cast("long").alias("cluster")) for d in ("similarity", "neighbours")}
    return stacked(parts, "density")


def w_paths(spark, sf_dir):
    """Walks of four steps at most from the first extent of the trace to the second, in every month of the first four."""
    t, cells = _sample_cells(spark, sf_dir)
    ends = [f"{r['lun']}:{r['extent']}" for r in _heads(t, 2).collect()] + ["", ""]
    return graph.enumerate_paths(cells, ends[0], ends[1], 4).select("cycle", F.array_join("path", ">").alias("path"), r6("p").alias("p"))


# --- spatial similarity --------------------------------------------------------------------------------------------


def _walk_pairs(spark, sf_dir, l):
    t = line_trace(spark, sf_dir)
    scores = walk.volume_scores(walk.factors_of(written(wide_of(t), "wide"), t.m, l=l), t.m)
    return scores.select("cycle", F.col("u_lun").alias("lun"), "u_extent", "v_extent", r6_of_many("score").alias("score"))


def w_walk_pairs_l2(spark, sf_dir):
    return _walk_pairs(spark, sf_dir, 2)


def w_walk_pairs_l4(spark, sf_dir):
    return _walk_pairs(spark, sf_dir, 4)


def w_cosine_pairs(spark, sf_dir):
    """The cosine form within volumes."""
    t = line_trace(spark, sf_dir)
    scores = walk.volume_scores(walk.factors_of(written(wide_of(t), "wide"), t.m, l=4, form="cosine"), t.m)
    return scores.select("cycle", F.col("u_lun").alias("lun"), "u_extent", "v_extent", r6_of_many("score").alias("score"))


def w_largest_scores(spark, sf_dir):
    """Scores as shares of the month's largest: how many reach a half."""
    t = line_trace(spark, sf_dir)
    return walk.share_counts(walk.factors_of(wide_of(t), t.m, l=2), t.m, 0.5).withColumnRenamed("above", "half")


def w_pairs_above(spark, sf_dir):
    """Pairs whose score reaches a threshold, by blocks that can."""
    t = line_trace(spark, sf_dir)
    return walk.pairs_above(walk.factors_of(wide_of(t), t.m, l=4), t.m, 0.0100003).select("cycle", "u_extent", "v_extent", r6("score").alias("score"))


def w_top_neighbours(spark, sf_dir):
    t = line_trace(spark, sf_dir)
    return walk.top_neighbours(walk.factors_of(wide_of(t), t.m, l=2), t.m, 3).select("cycle", "u_extent", "v_extent", F.col("rank").cast("long").alias("rank"), r6("score").alias("score"))


def w_walk_pattern_block(spark, sf_dir):
    t = line_trace(spark, sf_dir)
    return walk.walk_matrix(wide_of(t), t.patterns, l=4, blocks=("SA",)).select("cycle", "src", "dst", r6("score").alias("score"))


def w_row_mass(spark, sf_dir):
    """Sum of an extent's scores, which is the same for each."""
    t = event_trace(spark, sf_dir)
    f = walk.factors_of(wide_of(t), t.m)
    sums = f.groupBy("cycle").agg(*(F.sum(f"a_{j}").alias(f"t_{j}") for j in range(t.m)))
    mass = walk.dot([F.col(f"l_{j}") for j in range(t.m)], [F.col(f"t_{j}") for j in range(t.m)])
    return f.join(F.broadcast(sums), "cycle").groupBy("cycle").agg(r6(F.min(mass)).alias("low"), r6(F.max(mass)).alias("high"))


def _individual(cells: DataFrame) -> DataFrame:
    """Bands of one-pattern similarity on a scale of the cycle's largest score, which only depends on the second extent's count."""
    by = Window.partitionBy("cycle", "pattern")
    scaled = cells.withColumns({"n": F.count("*").over(by), "s": F.round(F.col("cnt") / F.max("cnt").over(by), 9)})
    band = F.when(F.col("s") >= 0.9, "[0.9,1]").when(F.col("s") > 0.5, "(0.5,0.9)").otherwise("[0,0.5]")
    pairs = scaled.groupBy("pattern", band.alias("band")).agg(F.sum(F.col("n").cast("double")).alias("pairs"))
    return pairs.withColumn("share", r6(F.col("pairs") / F.sum("pairs").over(Window.partitionBy("pattern"))))


def w_pattern_similarity(spark, sf_dir):
    return stacked({k: _individual(t.cells) for k, t in three(spark, sf_dir).items() if k != "orders"})


def w_within_across_lun(spark, sf_dir):
    """Mean one-pattern similarity (l = 2) of pairs inside a volume and of pairs across volumes."""
    t = line_trace(spark, sf_dir)
    weight = walk.RESTART * (1 - walk.RESTART) ** 2
    by, lun = Window.partitionBy("cycle", "pattern"), Window.partitionBy("cycle", "pattern", "lun")
    x = t.cells.withColumns({"s": weight * F.col("cnt") / F.sum("cnt").over(by), "n": F.count("*").over(by), "k": F.count("*").over(lun)})
    mean = lambda pairs: F.try_divide(F.sum(F.col("s") * pairs), F.sum(pairs.cast("double")))
    return x.groupBy("pattern").agg(r6(mean(F.col("k") - 1)).alias("within"), r6(mean(F.col("n") - F.col("k"))).alias("across"))


def w_unified_similarity(spark, sf_dir):
    """Bands of the cosine form over all pairs, at equal weights; distinct count vectors stand for their extents."""
    out = {}
    for k, t in three(spark, sf_dir).items():
        wide = wide_of(t)
        kernels = walk.walk_kernel(wide, t.m, l=4)
        profiles = compress(wide, t.m).withColumns({"lun": F.lit(""), "extent": F.lit(0).cast("long")})
        factors = walk.walk_factors(profiles, kernels, t.m, "cosine").join(profiles.select("cycle", *counts(t.m), "many"), ["cycle", *counts(t.m)])
        bands = quality.similarity_bands(factors, t.m).groupBy("band").agg(F.sum("pairs").alias("pairs"))
        out[k] = bands.withColumn("share", r6(F.col("pairs") / F.sum("pairs").over(Window.partitionBy(F.lit(1)))))
    return stacked(out)


def w_dominance(spark, sf_dir):
    """Correlation, over all pairs that share the pattern, of unified and one-pattern similarity."""
    t = line_trace(spark, sf_dir)
    found = walk.score_correlation(walk.factors_of(wide_of(t), t.m, l=4), t.m)
    named = spark.createDataFrame(list(enumerate(t.patterns)), "j int, pattern string")
    return named.join(found, "j", "left").select("pattern", F.round("corr", 5).alias("corr"))


def w_density_seeds(spark, sf_dir):
    t = event_trace(spark, sf_dir)
    dense = spatial.local_maxima(spatial.extent_density(walk.factors_of(wide_of(t), t.m, l=4), t.m), t.m)
    seeds = spatial.seed_centroids(dense, 3)
    return seeds.join(dense, list(KEY)).select("cycle", F.col("cluster").cast("long").alias("cluster"), "lun", "extent", r6("density").alias("density"), "is_max")


# --- spatial clustering --------------------------------------------------------------------------------------------


def _rounds(spark, sf_dir, n: int):
    """Placed rows, centroids and weights after n rounds with distributed steps; weights before the last round too."""
    t = line_trace(spark, sf_dir)
    wide = written(wide_of(t), "wide")
    heads, alpha = written(spatial.first_centroids(wide, t.m, FIXED), "heads"), None
    for i in range(n):
        placed, new, weights = spatial.one_round(wide, t.m, heads, alpha, FIXED)
        used = heads
        if i < n - 1:
            heads, alpha = written(new, "heads"), written(weights, "weights")
    return t, placed, used, new, weights


def w_spatial_round1(spark, sf_dir):
    _, placed, _, _, _ = _rounds(spark, sf_dir, 1)
    return placed.select("cycle", "extent", F.col("cluster").cast("long").alias("cluster"), r6("score").alias("score"))


def w_spatial_medoids(spark, sf_dir):
    _, _, _, new, _ = _rounds(spark, sf_dir, 1)
    return new.select("cycle", F.col("cluster").cast("long").alias("cluster"), "lun", "extent")


def w_votes(spark, sf_dir):
    t, _, _, _, weights = _rounds(spark, sf_dir, 1)
    named = weights.select("cycle", F.posexplode("alpha").alias("i", "alpha"))
    return named.select("cycle", F.array(*map(F.lit, t.patterns))[F.col("i")].alias("pattern"), r6("alpha").alias("alpha"))


def w_objective_round1(spark, sf_dir):
    t, placed, _, _, _ = _rounds(spark, sf_dir, 1)
    return spatial.objective(spatial.cluster_similarity(placed, t.m)).select("cycle", r6("objective").alias("objective"))


def w_spatial_round2(spark, sf_dir):
    _, placed, _, _, _ = _rounds(spark, sf_dir, 2)
    return placed.select("cycle", "extent", F.col("cluster").cast("long").alias("cluster"), r6("score").alias("score"))


def w_start_weights_round1(spark, sf_dir):
    """One round from start weights that the user gives."""
    t = line_trace(spark, sf_dir)
    wide, o = wide_of(t), Options(k=3, l=4, alpha0=(2.0, 1.0, 0.5, 0.5))
    alpha = spatial.start_weights(wide, t.m, o)
    placed, _, _ = spatial.one_round(wide, t.m, spatial.first_centroids(wide, t.m, o), alpha, o)
    return placed.select("cycle", "extent", F.col("cluster").cast("long").alias("cluster"), r6("score").alias("score"))


def w_spatial_one_pattern(spark, sf_dir):
    """Clusters by one pattern alone, for each pattern: nearly all of the weight on it and no learning."""
    t = line_trace(spark, sf_dir)
    wide, out = written(wide_of(t), "wide"), {}
    for i, p in enumerate(t.patterns):
        alpha = tuple(t.m - 0.03 * (t.m - 1) if i == j else 0.03 for j in range(t.m))
        out[p] = spatial.spatial_clusters(wide, t.m, Options(alpha0=alpha, learn=False)).trace.groupBy("t").agg(F.avg("objective").alias("objective"), F.count("*").alias("cycles"))
    return stacked(out, "pattern")


def w_near_maxima(spark, sf_dir):
    """Extents denser than their three most similar ones."""
    t = line_trace(spark, sf_dir)
    dense = spatial.extent_density(walk.factors_of(written(wide_of(t), "wide"), t.m, l=4), t.m)
    return spatial.neighbourhood_maxima(dense.select(*KEY, *walk.names("l", t.m), *walk.names("a", t.m), "density"), t.m, 3).select("cycle", "extent", "is_max")


def w_cluster_profile(spark, sf_dir):
    t, placed, _, _, _ = _rounds(spark, sf_dir, 1)
    return spatial.cluster_profile(placed, t.m).select("cycle", F.col("cluster").cast("long").alias("cluster"), "size", *(r6(f"mean_{i}").alias(f"mean_{i}") for i in range(t.m)), r6("diversity").alias("diversity"))


def _full(spark, sf_dir, o: Options) -> DataFrame:
    return stacked({k: spatial.spatial_clusters(wide_of(t), t.m, o).assign for k, t in three(spark, sf_dir).items()})


def w_spatial_full_raw(spark, sf_dir):
    return _full(spark, sf_dir, Options())


def w_spatial_full_cosine(spark, sf_dir):
    return _full(spark, sf_dir, Options(form="cosine"))


def w_spatial_static(spark, sf_dir):
    """Ablations: static weights, direct similarity alone, random seeds. Mean best objective and rounds of each."""
    t = line_trace(spark, sf_dir)
    kinds = {"learnt": Options(form="cosine"), "static": Options(form="cosine", learn=False), "direct": Options(form="cosine", l=2), "random": Options(form="cosine", seeding="random")}
    rows = {k: spatial.spatial_clusters(wide_of(t), t.m, o).trace.groupBy("cycle").agg(F.max("objective").alias("o"), F.max("t").alias("t")).agg(F.avg("o").alias("objective"), F.avg("t").alias("rounds")) for k, o in kinds.items()}
    return stacked(rows, "method")


def w_power_series_agree(spark, sf_dir):
    """Rand index of the labels by plain and by accelerated walks."""
    t = event_trace(spark, sf_dir)
    a, b = (spatial.spatial_clusters(wide_of(t), t.m, Options(form="cosine", walk=x)).assign for x in ("power", "series"))
    return quality.rand_index(a, b, list(KEY)).select(r6("rand").alias("rand"), r6("adjusted").alias("adjusted"))


# --- temporal ------------------------------------------------------------------------------------------------------


def _cycle_sims(t: Trace) -> DataFrame:
    return temporal.pattern_cycle_similarity(t.cells, t.patterns)


def w_cycle_pattern_similarity(spark, sf_dir):
    return stacked({k: _cycle_sims(t).select("i", "j", "pattern", r6("sim").alias("sim")) for k, t in three(spark, sf_dir).items()})


def w_cycle_idle_forms(spark, sf_dir):
    t = event_trace(spark, sf_dir)
    return stacked({k: temporal.pattern_cycle_similarity(t.cells, t.patterns, idle=k).groupBy("pattern").agg(r6(F.avg("sim")).alias("mean")) for k in ("similar", "dissimilar", "skip")}, "idle")


def _unified(t: Trace) -> DataFrame:
    return temporal.cycle_similarity(_cycle_sims(t), {p: 1 / t.m for p in t.patterns})


def w_cycle_unified(spark, sf_dir):
    return stacked({k: _unified(t).select("i", "j", r6("sim").alias("sim")) for k, t in three(spark, sf_dir).items()})


def w_lag_profile(spark, sf_dir):
    return stacked({k: temporal.similarity_by_lag(_unified(t)).select("lag", "pairs", r6("mean").alias("mean")) for k, t in three(spark, sf_dir).items()})


def w_similar_blocks(spark, sf_dir):
    t = order_trace(spark, sf_dir)
    return temporal.similar_blocks(_unified(t), 0.3)


def w_cycle_three(spark, sf_dir):
    """Mean per-pattern similarity of a first day, the next one and a distant one."""
    t = event_trace(spark, sf_dir)
    first = 19723  # 2024-01-01 in days
    parts = {f"{i}-{j}": temporal.extent_cycle_similarity(t.cells, first + i, first + j).groupBy("pattern").agg(r6(F.avg("sim")).alias("mean")) for i, j in ((0, 1), (0, 20), (1, 20))}
    return stacked(parts, "pair")


def w_cycle_three_unified(spark, sf_dir):
    t = event_trace(spark, sf_dir)
    factors, first = walk.factors_of(wide_of(t), t.m), 19723
    return stacked({f"{i}-{j}": temporal.cycle_similarity_unified(factors, t.m, first + i, first + j).agg(r6(F.avg("sim")).alias("mean"), F.count("*").alias("extents")) for i, j in ((0, 1), (0, 20), (1, 20))}, "pair")


def w_entropy(spark, sf_dir):
    t = order_trace(spark, sf_dir)
    labels = t.cells.select("cycle").distinct().withColumn("cluster", F.col("cycle") % 3)
    return temporal.pattern_entropy(t.cells, labels, t.patterns).select("pattern", r6("entropy").alias("entropy"))


def w_cycle_objective(spark, sf_dir):
    """Mean similarity inside and between fixed clusters of cycles (cycle mod 3), and the objective."""
    parts = {}
    for name, t in three(spark, sf_dir).items():
        mass = temporal.cycle_cluster_similarity(_unified(t), t.cells.select("cycle").distinct().withColumn("cluster", F.col("cycle") % 3))
        inside, between = (F.sum(F.when((F.col("p") == F.col("q")) == same, F.col("sim")).otherwise(0.0)) for same in (True, False))
        parts[name] = mass.agg(inside.alias("inside"), between.alias("between")).select(r6("inside").alias("inside"), r6("between").alias("between"), r6(F.col("inside") / F.col("between")).alias("objective"))
    return stacked(parts)


def w_beta_update(spark, sf_dir):
    """Pattern weights after one update from the entropies of fixed clusters (cycle mod 3)."""
    t = order_trace(spark, sf_dir)
    labels = t.cells.select("cycle").distinct().withColumn("cluster", F.col("cycle") % 3)
    found = {r["pattern"]: r["entropy"] for r in temporal.pattern_entropy(t.cells, labels, t.patterns).collect()}
    beta = temporal.update_beta(found, {p: 1 / len(t.patterns) for p in t.patterns})
    return spark.createDataFrame([(p, round(b, 6)) for p, b in beta.items()], "pattern string, beta double")


def w_cycle_density(spark, sf_dir):
    t = line_trace(spark, sf_dir)
    return temporal.cycle_density(_unified(t)).select("cycle", r6("density").alias("density"))


def w_temporal_round1(spark, sf_dir):
    """Distributed steps of one round: seeds, labels, next medoids."""
    t = line_trace(spark, sf_dir)
    sim = written(_unified(t), "unified")
    heads = temporal.seed_cycles(sim, 4)
    labels = temporal.assign_cycles(sim, heads, t.cells.select("cycle").distinct())
    return labels.select("cycle", F.col("cluster").cast("long").alias("cluster"), r6("score").alias("score"))


def w_temporal_full(spark, sf_dir):
    return stacked({k: temporal.temporal_clusters(t.cells, t.patterns, k=4).labels for k, t in three(spark, sf_dir).items()})


def w_predict_next(spark, sf_dir):
    t = order_trace(spark, sf_dir)
    sim = _unified(t)
    last = t.cells.agg(F.max("cycle")).first()[0]
    return temporal.predict_next(t.cells, sim, last - 1).select("lun", "extent", "pattern", r6("cnt").alias("cnt"))


# --- quality -------------------------------------------------------------------------------------------------------


def w_quality_fixed(spark, sf_dir):
    """Both indices for fixed labels (extent mod 3) with the least extents as centroids."""
    t = line_trace(spark, sf_dir)
    placed = walk.factors_of(wide_of(t), t.m, l=4).withColumn("cluster", F.col("extent") % 3)
    heads = placed.groupBy("cycle", "cluster").agg(F.min(F.struct("extent", "lun")).alias("b")).select("cycle", "cluster", "b.lun", "b.extent")
    return quality.dunn(placed, t.m).join(quality.dbi(placed, heads, t.m), "cycle").select("cycle", r6("dunn").alias("dunn"), r6("dbi").alias("dbi"))


def quality_table(t: Trace, ks: tuple[int, ...], form: str = "cosine") -> DataFrame:
    """method, k, dunn (sums of similarities), dunn_mean (means), infinite (share of cycles with nothing between clusters, left out of both), dbi:

    mean indices of the three methods over the cycles, all judged on the same factors.

    Every method and k is a trial of its own; a trial's cycle is a cycle of its own, so that all are judged in one pass.
    """
    wide = written(wide_of(t), "wide")
    factors = walk.factors_of(wide, t.m, form=form)
    trials, rows = [], None
    for k in ks:
        ours = spatial.spatial_clusters(wide, t.m, Options(k=k, form=form)).raw
        parts = [("graph", ours.where("kind in ('assign', 'centroid')").select(*KEY, "cluster", (F.col("kind") == "assign").alias("is_label"), (F.col("kind") == "centroid").alias("is_head")))]
        parts += [(name, baselines.baseline_clusters(wide, t.m, k, name).select(*KEY, "cluster", F.lit(True).alias("is_label"), "is_head")) for name in ("kmedoids", "kmeans")]
        for name, part in parts:
            part = part.withColumn("trial", F.lit(len(trials)))
            trials.append((len(trials), name, k))
            rows = part if rows is None else rows.unionByName(part)
    rows = written(rows, "trials")  # every clustering runs once
    labels, heads = rows.where("is_label").drop("is_label", "is_head"), rows.where("is_head").select("cycle", "cluster", "lun", "extent", "trial")
    many = len(trials)
    own = lambda df: df.withColumn("cycle", F.col("cycle") * many + F.col("trial"))
    placed = own(written(factors, "factors").join(labels, list(KEY)))
    both = quality.dunn(placed, t.m).join(quality.dunn(placed, t.m, "mean").withColumnRenamed("dunn", "dunn_mean"), "cycle").join(quality.dbi(placed, own(heads), t.m), "cycle", "left")
    finite = lambda c: F.avg(F.when(F.col(c) < float("inf"), F.col(c))).alias(c)
    mean = both.groupBy((F.col("cycle") % many).cast("int").alias("trial")).agg(finite("dunn"), finite("dunn_mean"), F.avg((F.col("dunn") == float("inf")).cast("double")).alias("infinite"), F.avg("dbi").alias("dbi"))
    names = wide.sparkSession.createDataFrame(trials, "trial int, method string, k int")
    return mean.join(F.broadcast(names), "trial").select("method", "k", "dunn", "dunn_mean", "infinite", "dbi")


def w_quality_spatial_k(spark, sf_dir):
    return stacked({name: quality_table(t, (2, 3, 4, 5, 6, 7, 8)) for name, t in (("orders", order_trace(spark, sf_dir)), ("events", event_trace(spark, sf_dir)))})


def cycle_quality_table(t: Trace, ks: tuple[int, ...]) -> DataFrame:
    """method, k, dunn, dunn_mean, dbi of partitions of cycles: learnt, by K-Medoids on attribute similarity and by K-Means, all judged on the blended similarity with equal weights."""
    sims = written(_cycle_sims(t), "cycle-sims")
    rows = baselines.cycle_baselines(t.cells, ks)
    labels, heads = rows.select("method", "k", "cycle", "cluster"), rows.where("is_head").select("method", "k", "cycle", "cluster")
    for k in ks:
        got = temporal.temporal_clusters(t.cells, t.patterns, k=k, sims=sims)
        mark = lambda df, n=k: df.select(F.lit("graph").alias("method"), F.lit(n).alias("k"), "cycle", "cluster")
        labels, heads = labels.unionByName(mark(got.labels)), heads.unionByName(mark(got.centroids))
    labels, heads = written(labels, "cycle-labels"), written(heads, "cycle-heads")
    return cycle_indices(temporal.cycle_similarity(sims, {p: 1 / len(t.patterns) for p in t.patterns}), labels, heads, ("method", "k"))


def cycle_indices(sim: DataFrame, labels: DataFrame, heads: DataFrame, by: tuple[str, ...]) -> DataFrame:
    sim = written(sim, "blended")
    parts = [quality.cycle_dunn(sim, labels, by), quality.cycle_dunn(sim, labels, by, "mean").withColumnRenamed("dunn", "dunn_mean"), quality.cycle_dbi(sim, labels, heads, by)]
    return parts[0].join(parts[1], list(by)).join(parts[2], list(by))


def w_quality_temporal_k(spark, sf_dir):
    return stacked({name: cycle_quality_table(t, (2, 3, 4, 5, 6, 7, 8)) for name, t in (("orders", order_trace(spark, sf_dir)), ("events", event_trace(spark, sf_dir)))})


def w_quality_cycles_fixed(spark, sf_dir):
    """Indices of two fixed partitions of cycles (cycle mod 3 and mod 2) with the least cycles as centroids."""
    parts = {}
    for name, t in (("orders", order_trace(spark, sf_dir)), ("events", event_trace(spark, sf_dir))):
        cycles = t.cells.select("cycle").distinct()
        labels = cycles.select(F.explode(F.array(F.lit(2), F.lit(3))).alias("k"), "cycle").withColumn("cluster", F.col("cycle") % F.col("k"))
        heads = labels.groupBy("k", "cluster").agg(F.min("cycle").alias("cycle"))
        parts[name] = cycle_indices(_unified(t), labels, heads, ("k",)).select(F.col("k").cast("long").alias("k"), r6("dunn").alias("dunn"), r6("dunn_mean").alias("dunn_mean"), r6("dbi").alias("dbi"))
    return stacked(parts)


def w_cycle_attributes(spark, sf_dir):
    """Attribute similarity and inner product of every pair of cycles: what the baselines of cycles rest on."""
    return stacked({name: baselines.cycle_pairs(t.cells).select("i", "j", r6("alike").alias("alike"), r6("dot").alias("dot")) for name, t in (("orders", order_trace(spark, sf_dir)), ("events", event_trace(spark, sf_dir)))})


def w_cycle_baselines(spark, sf_dir):
    """Labels of K-Medoids and K-Means of cycles."""
    t = order_trace(spark, sf_dir)
    return baselines.cycle_baselines(t.cells, (3,)).select("method", "cycle", "cluster", "is_head")


def w_cost_split(spark, sf_dir):
    """Operations of each part of the clustering of every month."""
    from tracewalk.plans.efficiency import cost_breakdown

    t = line_trace(spark, sf_dir)
    wide = wide_of(t)
    size = wide.groupBy("cycle").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
    got = spatial.spatial_clusters(wide, t.m, Options(max_iter=2))
    return cost_breakdown(got.trace.groupBy("cycle").agg(F.max("t").alias("t")), size, t.m)


def w_walks_agree(spark, sf_dir):
    """Clusters by plain and accelerated walks on whole matrices, by blocks of rows, and on the factored form, each until every month settles: Rand index of each pair over all months."""
    t = line_trace(spark, sf_dir)
    wide = written(wide_of(t), "wide")
    plain, fast, factored = (written(spatial.spatial_clusters(wide, t.m, Options(walk=x, max_iter=None)).assign, "labels") for x in ("rows_power", "rows_series", "series"))
    key = lambda df: df.withColumn("cluster", F.concat_ws(":", "cycle", "cluster"))
    return stacked({name: quality.rand_index(key(plain), key(other), list(KEY)).select(r6("rand").alias("rand")) for name, other in (("accelerated", fast), ("factored", factored))}, "walk")


def w_efficiency(spark, sf_dir):
    """Multiplications of numbers in one similarity evaluation of every month by walk length: plain and accelerated products of its whole matrix."""
    t = line_trace(spark, sf_dir)
    rows = [(l, matrix.multiplication_count(l, "power")[0], matrix.multiplication_count(l, "series")[0]) for l in range(2, 33)]
    products = spark.createDataFrame(rows, "l long, p long, q long")
    size = t.cells.groupBy("cycle").agg(F.count_distinct("lun", "extent").alias("extents")).withColumn("x", (F.col("extents") + t.m).cast("double"))
    return size.crossJoin(F.broadcast(products)).select("cycle", "extents", "l", *((F.col(c) * F.col("x") * F.col("x") * F.col("x")).alias(n) for c, n in (("p", "plain"), ("q", "accelerated"))))


# --- hotspots ------------------------------------------------------------------------------------------------------


def _temps(spark, sf_dir) -> dict[str, tuple[DataFrame, int, int]]:
    """Temperature, cycles of a window and extents of two traces: quarter hours in days, months in years."""
    events, lines = event_trace(spark, sf_dir, traces.QUARTER_HOUR), line_trace(spark, sf_dir)
    one = lambda t, n: (hotspot.temperature(wide_of(t), t.patterns), n, t.cells.select("lun", "extent").distinct().count())
    return {"events": one(events, 96), "lineitem": one(lines, 12)}


def _hot(spark, sf_dir) -> dict[str, tuple[DataFrame, int]]:
    return {k: (hotspot.hot_occurrences(t, n), size) for k, (t, n, size) in _temps(spark, sf_dir).items()}


def w_hot_population(spark, sf_dir):
    return stacked({k: hotspot.population_size(h, n).select("window", "pattern", "extents", r6("pct").alias("pct")) for k, (h, n) in _hot(spark, sf_dir).items()})


def w_hot_burstiness(spark, sf_dir):
    return stacked({k: hotspot.burstiness(h).select("window", "pattern", "n_cycles", "extents", r6("share").alias("share")) for k, (h, _) in _hot(spark, sf_dir).items()})


def w_duration_share(spark, sf_dir):
    h, _ = _hot(spark, sf_dir)["events"]
    return hotspot.duration_share(h, QUARTER, DURATIONS).select("pattern", "minutes", r6("share").alias("share"))


def w_longest_run(spark, sf_dir):
    h, _ = _hot(spark, sf_dir)["lineitem"]
    return hotspot.longest_run(h).groupBy("pattern", "run").agg(F.count("*").alias("extents"))


def w_hot_overlap(spark, sf_dir):
    return stacked({k: hotspot.window_overlap(h).select("pattern", "window", "common", "either", r6("overlap").alias("overlap")) for k, (h, _) in _hot(spark, sf_dir).items()})


def w_hot_stability(spark, sf_dir):
    return stacked({k: hotspot.population_stability(hotspot.population_size(h, n)).select("pattern", r6("mean").alias("mean"), r6("cv").alias("cv")) for k, (h, n) in _hot(spark, sf_dir).items()})


def w_hot_moves(spark, sf_dir):
    return stacked({k: hotspot.hotspot_moves(t) for k, (t, _, _) in _temps(spark, sf_dir).items()})


def w_hot_drift(spark, sf_dir):
    return stacked({k: hotspot.hotspot_drift(t).select("cycle", "lun", "pattern", r6("centre").alias("centre"), r6("shift").alias("shift")) for k, (t, _, _) in _temps(spark, sf_dir).items()})


def w_temperature_clusters(spark, sf_dir):
    """Temperatures by the rank of learnt clusters."""
    t = line_trace(spark, sf_dir)
    wide = wide_of(t)
    got = spatial.spatial_clusters(wide, t.m, Options(form="cosine"))
    return hotspot.temperature(wide, t.patterns, "cluster", got.assign).groupBy("pattern", "temp").agg(F.count("*").alias("cells"))


def _cluster_temps(spark, sf_dir) -> dict[str, tuple[DataFrame, int, int, int]]:
    """Temperatures by learnt clusters, cycles of a window, extents and minutes of a cycle of two traces."""
    out = {}
    for name, t, n, minutes in (("events", event_trace(spark, sf_dir, traces.QUARTER_HOUR), 96, QUARTER), ("lineitem", line_trace(spark, sf_dir), 12, 30 * 24 * 60)):
        wide = written(wide_of(t), "wide")
        got = spatial.spatial_clusters(wide, t.m, Options(form="cosine"))
        out[name] = (written(hotspot.temperature(wide, t.patterns, "cluster", got.assign), "temps"), n, t.cells.select("lun", "extent").distinct().count(), minutes)
    return out


def w_hot_clusters_population(spark, sf_dir):
    """Population of hotspots where the hot extents of a cycle are those of its hottest learnt cluster."""
    return stacked({k: hotspot.population_size(hotspot.hot_occurrences(t, n), size) for k, (t, n, size, _) in _cluster_temps(spark, sf_dir).items()})


def w_hot_clusters_duration(spark, sf_dir):
    return stacked({k: hotspot.duration_share(hotspot.hot_occurrences(t, n), minutes, DURATIONS) for k, (t, n, _, minutes) in _cluster_temps(spark, sf_dir).items()})


def w_temperature_fixed(spark, sf_dir):
    """Temperatures by the rank of fixed clusters (extent mod 3)."""
    t = line_trace(spark, sf_dir)
    wide = wide_of(t)
    fixed = wide.select(*KEY, (F.col("extent") % 3).cast("int").alias("cluster"))
    return hotspot.temperature(wide, t.patterns, "cluster", fixed).groupBy("cycle", "pattern", "temp").agg(F.count("*").alias("cells"))


def w_hot_skew(spark, sf_dir):
    return stacked({k: hotspot.hot_skew(h).select("pattern", F.round("skew", 5).alias("skew")) for k, (h, _) in _hot(spark, sf_dir).items()})


def w_temperature_binned(spark, sf_dir):
    t = line_trace(spark, sf_dir)
    return hotspot.temperature(wide_of(t), t.patterns, "binned").groupBy("pattern", "temp").agg(F.count("*").alias("cells"))


def w_placement(spark, sf_dir):
    h, n = _hot(spark, sf_dir)["events"]
    share = hotspot.duration_share(h, QUARTER, (30,))
    return placement.placement_advice(hotspot.population_size(h, n), share, ("view", "click")).select("pattern", r6("pct").alias("pct"), r6("share").alias("share"), "advice")


def w_device_plan(spark, sf_dir):
    temp, _, n = _temps(spark, sf_dir)["lineitem"]
    return placement.device_plan(temp, max(1, n // 10)).select("lun", "extent", r6("heat").alias("heat"), "device")


def w_colocation(spark, sf_dir):
    t = order_trace(spark, sf_dir)
    labels = t.cells.select(*KEY).distinct().withColumn("cluster", (F.col("extent") + F.col("cycle")) % 3)
    return placement.colocation(labels, 20)


def w_idle_slots(spark, sf_dir):
    return placement.idle_slots(event_trace(spark, sf_dir, traces.QUARTER_HOUR).cells, 0.0, 4)


def w_weekend_split(spark, sf_dir):
    t = event_trace(spark, sf_dir)
    day = F.timestamp_seconds(F.col("cycle") * 86400)
    return hotspot.by_day_class(t.cells, day).groupBy("day_class", "pattern").agg(F.count("*").alias("cells"), r6(F.avg("cnt")).alias("mean"))


# --- attributes ----------------------------------------------------------------------------------------------------


def _bins(df: DataFrame) -> DataFrame:
    return df.groupBy("pattern", F.col("bin").cast("long").alias("bin")).agg(F.count("*").alias("n"))


def w_bins_width(spark, sf_dir):
    return _bins(discretize.bin_equal_width(line_trace(spark, sf_dir).cells, 8))


def w_bins_frequency(spark, sf_dir):
    return _bins(discretize.bin_equal_frequency(line_trace(spark, sf_dir).cells, 8, exact=True))


def w_bins_fixed(spark, sf_dir):
    return _bins(discretize.bin_fixed(line_trace(spark, sf_dir).cells))


def w_flags(spark, sf_dir):
    t = line_trace(spark, sf_dir)
    flags = discretize.frequency_flag(wide_of(t), t.m, 50.0)
    return flags.groupBy(*(f"frequent_{i}" for i in range(t.m))).agg(F.count("*").alias("extents"))


def w_binned_graph(spark, sf_dir):
    from tracewalk.operators.cells import binned_cells

    return binned_cells(line_trace(spark, sf_dir).cells, discretize.DEFAULT_EDGES).groupBy("pattern").agg(F.count("*").alias("n"), F.sum("cnt").alias("cnt"))


def w_correlation(spark, sf_dir):
    t = line_trace(spark, sf_dir)
    return reduce.pattern_correlation(wide_of(t), t.m).select(F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"), r6("corr").alias("corr"))


def w_pca(spark, sf_dir):
    t = line_trace(spark, sf_dir)
    return reduce.reduce_pca(wide_of(t), t.m, 2)


def w_pca_embeddings(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings")
    columns = [f"e_{i}" for i in range(64)]
    return reduce.principal_components(e.select("vec_id", *(F.col("embedding")[i].cast("double").alias(c) for i, c in enumerate(columns))), columns, 4, ["vec_id"])


def w_mdr(spark, sf_dir):
    rows = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", (F.col("n_chars") > 2000).cast("string").alias("long")).join(table(spark, sf_dir, "labels"), "doc_id")
    return reduce.factor_sets(rows, ["lang", "source", "long"], "toxic").select("factors", r6("accuracy").alias("accuracy"))


# --- baselines -----------------------------------------------------------------------------------------------------


def _own_volume(df: DataFrame, value: str) -> DataFrame:
    return df.where("u_lun = v_lun").select("cycle", F.col("u_lun").alias("lun"), "u_extent", "v_extent", r6_of_many(value).alias("sim"))


def w_attribute_similarity(spark, sf_dir):
    t = line_trace(spark, sf_dir)
    return _own_volume(baselines.attribute_similarity(written(wide_of(t), "wide"), t.m, within=True), "sim")


def w_row_similarity(spark, sf_dir):
    t = line_trace(spark, sf_dir)
    return _own_volume(baselines.row_similarity(written(wide_of(t), "wide"), t.m, within=True), "sim")


def w_kmedoids(spark, sf_dir):
    t = line_trace(spark, sf_dir)
    return baselines.baseline_clusters(wide_of(t), t.m, 3, "kmedoids")


def w_kmeans(spark, sf_dir):
    t = line_trace(spark, sf_dir)
    return baselines.baseline_clusters(wide_of(t), t.m, 3, "kmeans")


def w_kmedoids_round1(spark, sf_dir):
    """Assignment of every extent to its month's densest ones by attribute similarity."""
    t = line_trace(spark, sf_dir)
    return baselines.baseline_clusters(wide_of(t), t.m, 3, "kmedoids", 1).select("cycle", "extent", F.col("cluster").cast("long").alias("cluster"))


def w_kmeans_round1(spark, sf_dir):
    """Assignment of every extent to the seeds of its month, which spread by total count."""
    t = line_trace(spark, sf_dir)
    return baselines.baseline_clusters(wide_of(t), t.m, 3, "kmeans", 1).select("cycle", "extent", F.col("cluster").cast("long").alias("cluster"))


def w_row_distance(spark, sf_dir):
    """Similarity by the Euclidean distance of count vectors, within volumes."""
    t = line_trace(spark, sf_dir)
    return _own_volume(baselines.row_similarity(written(wide_of(t), "wide"), t.m, "euclid", within=True), "sim")


def w_kmeans_embeddings(spark, sf_dir):
    """Agreement of distributed K-Means on embeddings with their labels."""
    e = table(spark, sf_dir, "embeddings")
    columns = [f"e_{i}" for i in range(64)]
    flat = e.select("vec_id", "label", *(F.col("embedding")[i].cast("double").alias(c) for i, c in enumerate(columns)))
    got = baselines.kmeans_distributed(flat, columns, 10, ["vec_id"])
    return quality.rand_index(got, e.select("vec_id", F.col("label").alias("cluster")), ["vec_id"])


def w_column_profile(spark, sf_dir):
    return stacked({k: baselines.column_profile(wide_of(t), t.patterns).select("pattern", "active", *(r6(c).alias(c) for c in ("mean", "variance", "low", "high", "median"))) for k, t in three(spark, sf_dir).items()})


def w_self_similarity(spark, sf_dir):
    return baselines.self_similarity(event_trace(spark, sf_dir, traces.QUARTER_HOUR).cells, (1, 4, 16, 96)).select(F.col("scale").cast("long").alias("scale"), "slots", r6("mean").alias("mean"), r6("variance").alias("variance"))


def w_rw_ratio(spark, sf_dir):
    return baselines.rw_ratio(line_trace(spark, sf_dir).cells, ("RR", "SR"), ("RW", "SW")).select("cycle", "reads", "writes", r6("ratio").alias("ratio"))


def w_dominant_pattern(spark, sf_dir):
    return stacked({k: baselines.dominant_pattern(t.cells).select("cycle", "pattern", r6("share").alias("share")) for k, t in three(spark, sf_dir).items()})


def w_histogram_cube(spark, sf_dir):
    t = line_trace(spark, sf_dir)
    binned = discretize.bin_fixed(t.cells).withColumn("bin", F.col("bin").cast("long"))
    return baselines.workload_histogram(binned, ["pattern", "bin"]).select("pattern", "bin", "cells", "cnt", F.col("level").cast("long").alias("level"))


# --- series, repair, parametric ------------------------------------------------------------------------------------


def _transitions(spark, sf_dir, share: float = 0.64) -> dict[int, np.ndarray]:
    """The pattern-to-pattern matrix of every month (rows of active patterns sum to 1), times a share below 1."""
    t = line_trace(spark, sf_dir)
    out = {}
    for r in walk.kernel_sums(wide_of(t), t.m).select("cycle", "totals", "cross").collect():
        b = np.zeros((t.m, t.m))
        b[np.triu_indices(t.m)] = r["cross"]
        b = np.triu(b) + np.triu(b, 1).T
        out[r["cycle"]] = share * matrix.safe_divide(b, np.array(r["totals"], float)[:, None])
    return out


def w_series_identity(spark, sf_dir):
    """The finite series of each month's transition matrix, by length, and the infinite one (-1): entries (i, j) summed with weights i * j."""
    rows, place = [], np.arange(1, 5)
    for cycle, b in _transitions(spark, sf_dir).items():
        if matrix.is_convergent(b):
            rows += [(cycle, l, round(float(place @ matrix.finite_series(b, l) @ place), 6)) for l in (1, 2, 3)]
            rows.append((cycle, -1, round(float(place @ matrix.series_inverse(b) @ place), 6)))
    return spark.createDataFrame(rows, "cycle long, l long, total double")


def w_repair(spark, sf_dir):
    """Each month's matrix with its last row replaced by its first one, repaired: ranks and the gap to it."""
    rows = []
    for cycle, b in _transitions(spark, sf_dir).items():
        bad = b.copy()
        bad[-1] = bad[0]
        good = matrix.full_rank(bad)
        rows.append((cycle, int(np.linalg.matrix_rank(bad, tol=1e-10)), int(np.linalg.matrix_rank(good, tol=1e-10)), bool(matrix.frobenius_gap(bad, good) < 1e-7)))
    return spark.createDataFrame(rows, "cycle long, rank_before long, rank_after long, near boolean")


def _pattern_sums(spark, sf_dir) -> list:
    """pattern, f, g: mean one-pattern similarity inside and between fixed clusters (extent mod 3), summed over months."""
    t = line_trace(spark, sf_dir)
    sums = t.cells.withColumn("cluster", F.col("extent") % 3).groupBy("cycle", "pattern", "cluster").agg(F.count("*").alias("n"), F.sum("cnt").alias("s"))
    total = sums.groupBy("cycle", "pattern").agg(F.sum("s").alias("e"))
    left, right = (sums.select("cycle", "pattern", *(F.col(c).alias(f"{x}_{c}") for c in ("cluster", "n", "s"))) for x in "pq")
    pairs = left.join(right, ["cycle", "pattern"]).join(total, ["cycle", "pattern"]).withColumn("sim", F.col("q_s") / F.col("e") / F.col("q_n"))
    inside = F.col("p_cluster") == F.col("q_cluster")
    return pairs.groupBy("pattern").agg(F.sum(F.when(inside, F.col("sim")).otherwise(0.0)).alias("f"), F.sum(F.when(inside, 0.0).otherwise(F.col("sim"))).alias("g")).orderBy("pattern").collect()


def w_parametric(spark, sf_dir):
    """The gap curve of inside less gamma times between similarity over all weights."""
    rows = _pattern_sums(spark, sf_dir)
    f, g = (np.array([r[c] for r in rows]) for c in "fg")
    return parametric.parametric_gap(spark, f, g, [x / 16 for x in range(17)]).select("gamma", r6("gap").alias("gap"))


def w_parametric_optimum(spark, sf_dir):
    """The greatest quotient by root search, its best pattern, and the properties of the curve."""
    rows = _pattern_sums(spark, sf_dir)
    f, g = (np.array([r[c] for r in rows]) for c in "fg")
    gamma, weight, _ = parametric.optimal_ratio(f, g)
    curve = parametric.parametric_gap(spark, f, g, [x / 16 for x in range(17)])
    return parametric.check_parametric(curve).select("decreasing", "convex", F.col("roots").cast("long").alias("roots"), F.lit(round(gamma, 6)).alias("gamma"), F.lit(rows[int(weight.argmax())]["pattern"]).alias("pattern"))


# --- streaming -----------------------------------------------------------------------------------------------------


def w_stream_cells(spark, sf_dir):
    """Cells of all cycles by a file stream (the watermark is driven past the end by one last row of its own)."""
    import uuid

    from tracewalk.streaming.cells import run_available, stream_cells

    base = f"{shared_folder(spark)}/tracewalk/stream-{uuid.uuid4().hex}"
    e = table(spark, sf_dir, "events").select("ts", "user_id", "event_type")
    end = e.agg((F.max("ts") + F.expr("INTERVAL 2 DAYS")).alias("ts")).select("ts", F.lit(None).cast("long").alias("user_id"), F.lit(None).cast("string").alias("event_type"))
    e.write.parquet(f"{base}/in/a")
    end.write.parquet(f"{base}/in/b")
    source = spark.readStream.schema(e.schema).option("recursiveFileLookup", "true").parquet(f"{base}/in")
    cells = stream_cells(source, "ts", (F.col("user_id") % 7).cast("string"), F.col("user_id"), F.col("event_type"))
    run_available(cells, f"{base}/out", f"{base}/checkpoint")
    out = spark.read.schema("start timestamp, lun string, extent long, pattern string, cnt double").parquet(f"{base}/out")
    return out.where("extent is not null").select(F.floor(F.unix_micros("start") / traces.QUARTER_HOUR).cast("long").alias("cycle"), "lun", "extent", "pattern", "cnt")


# --- surrounding operators -----------------------------------------------------------------------------------------


def op_rollup_lun(spark, sf_dir):
    return event_trace(spark, sf_dir).cells.rollup("lun", "pattern").agg(F.sum("cnt").alias("cnt"), F.grouping_id().cast("long").alias("level"))


def op_asof_temperature(spark, sf_dir):
    """Each purchase with the user's last event before it (as-of join by one window, no pairing)."""
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type")
    by = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("before", F.last("event_type").over(by)).where("event_type = 'purchase'").select("event_id", "before")


def op_range_join(spark, sf_dir):
    """Events in business hours, by a range join on coarse day buckets."""
    e = table(spark, sf_dir, "events").select("ts", "event_type").withColumn("day", F.to_date("ts"))
    days = e.select("day").distinct()
    slots = days.select("day", (F.col("day").cast("timestamp") + F.expr("INTERVAL 9 HOURS")).alias("a"), (F.col("day").cast("timestamp") + F.expr("INTERVAL 17 HOURS")).alias("b"))
    return e.join(slots, "day").where((F.col("ts") >= F.col("a")) & (F.col("ts") < F.col("b"))).groupBy("event_type").agg(F.count("*").alias("n"))


def op_interval_join(spark, sf_dir):
    """Clicks followed by a purchase of the same user within 12 hours."""
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type")
    a, b = e.where("event_type = 'click'").alias("a"), e.where("event_type = 'purchase'").alias("b")
    joined = a.join(b, F.col("a.user_id") == F.col("b.user_id")).where((F.col("b.ts") >= F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + F.expr("INTERVAL 12 HOURS")))
    return joined.select(F.col("a.event_id").alias("click"), F.col("b.event_id").alias("purchase"))


def op_semi_anti(spark, sf_dir):
    orders, customers = table(spark, sf_dir, "orders").select("o_custkey"), table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    with_, without = customers.join(orders, customers.c_custkey == orders.o_custkey, "left_semi"), customers.join(orders, customers.c_custkey == orders.o_custkey, "left_anti")
    return stacked({"with": with_.groupBy("c_mktsegment").agg(F.count("*").alias("n")), "without": without.groupBy("c_mktsegment").agg(F.count("*").alias("n"))}, "kind")


def op_outer_cycles(spark, sf_dir):
    """Cells of two successive quarters side by side, summed by presence."""
    c = order_trace(spark, sf_dir).cells
    after = c.select((F.col("cycle") - 1).alias("cycle"), "lun", "extent", "pattern", F.col("cnt").alias("next"))
    both = c.join(after, [*KEY, "pattern"], "full")
    return both.groupBy(F.col("cnt").isNull().alias("only_next"), F.col("next").isNull().alias("only_now")).agg(F.count("*").alias("n"), F.sum("cnt").alias("cnt"), F.sum("next").alias("next"))


def op_window_functions(spark, sf_dir):
    c = line_trace(spark, sf_dir).cells.groupBy("cycle", "lun").agg(F.sum("cnt").alias("cnt"))
    by, order = Window.partitionBy("lun").orderBy("cycle"), Window.partitionBy("cycle").orderBy(F.col("cnt").desc(), "lun")
    return c.select("cycle", "lun", "cnt", F.row_number().over(order).cast("long").alias("rank"), r6(F.percent_rank().over(order)).alias("pr"), F.lag("cnt").over(by).alias("before"), F.sum("cnt").over(by.rowsBetween(Window.unboundedPreceding, 0)).alias("running"), r6(F.avg("cnt").over(by.rangeBetween(-2, 0))).alias("smooth"))


def op_set_operations(spark, sf_dir):
    """Users of two event kinds: in both, in one only, in either."""
    e = table(spark, sf_dir, "events")
    a, b = e.where("event_type = 'signup'").select("user_id"), e.where("event_type = 'error'").select("user_id")
    return stacked({"both": a.intersect(b), "only_signup": a.subtract(b), "either": a.union(b).distinct()}, "kind")


def op_json_measure(spark, sf_dir):
    """A measure out of JSON properties, by pattern."""
    e = table(spark, sf_dir, "events").select("event_type", F.get_json_object("props", "$.k").cast("long").alias("k"))
    return e.groupBy("event_type").agg(F.count("k").alias("n"), F.sum("k").alias("k"), F.max("k").alias("top"))


def op_string_address(spark, sf_dir):
    """Addresses as hexadecimal text and back."""
    s = table(spark, sf_dir, "supplier").select("s_suppkey", F.concat(F.lit("0x"), F.lpad(F.lower(F.hex("s_suppkey")), 6, "0")).alias("address"))
    return s.select("s_suppkey", "address", F.conv(F.substring("address", 3, 6), 16, 10).cast("long").alias("back"))


def op_date_parts(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    return e.groupBy(F.dayofweek("ts").cast("long").alias("weekday"), F.hour("ts").cast("long").alias("hour")).agg(F.count("*").alias("n"), r6(F.sum("value")).alias("value"))


def op_array_dot(spark, sf_dir):
    """Norms and self products of embeddings with array functions."""
    e = table(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    product = F.aggregate(F.zip_with("e", "e", lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x)
    return e.select("vec_id", F.round(product, 4).alias("square"), F.size("e").cast("long").alias("n"))


def op_pages_hosts(spark, sf_dir):
    """Pages as a nominal trace: host as volume, page language as pattern."""
    p = table(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "://([^/?#]*)", 1).alias("host"), F.regexp_extract("html", '<html lang="([a-z]+)"', 1).alias("lang"))
    return traces.nominal_trace(p, F.col("page_id") % 4, F.col("host"), F.lit(0), F.col("lang")).select("cycle", "lun", "pattern", "cnt")


def op_conversation_turns(spark, sf_dir):
    """Conversations as a nominal trace: turn as cycle, role as pattern; summed over conversations."""
    c = table(spark, sf_dir, "conversations")
    cells = traces.nominal_trace(c, F.col("turn"), F.lit("all"), F.col("conv_id"), F.col("role"))
    return cells.groupBy("cycle", "pattern").agg(F.sum("cnt").alias("cnt"))


def op_conditional_counts(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    return e.groupBy("event_type").agg(F.count_if(F.col("value") > 50).alias("large"), F.count("*").alias("n"), r6(F.stddev_pop("value")).alias("spread"), r6(F.percentile("value", 0.25)).alias("q1"))


def op_sql_recursive(spark, sf_dir):
    """Reach of patterns inside two steps of the first volume, through the SQL facade and a recursive query."""
    line_trace(spark, sf_dir).cells.createOrReplaceTempView("tw_cells")
    return spark.sql("""
        WITH RECURSIVE pair AS (SELECT DISTINCT a.pattern AS p, b.pattern AS q FROM tw_cells a JOIN tw_cells b ON a.cycle = b.cycle AND a.lun = b.lun AND a.extent = b.extent),
        reach(p, q, d) AS (SELECT p, q, 1 FROM pair UNION ALL SELECT r.p, x.q, r.d + 1 FROM reach r JOIN pair x ON r.q = x.p WHERE r.d < 2)
        SELECT p, q, CAST(min(d) AS BIGINT) AS steps FROM reach GROUP BY p, q""")


def op_lateral_orders(spark, sf_dir):
    """Number and largest price of each nation's orders, by a lateral subquery."""
    for name in ("nation", "customer", "orders"):
        table(spark, sf_dir, name).createOrReplaceTempView(f"tw_{name}")
    return spark.sql("""
        SELECT n.n_name, t.n, t.top FROM tw_nation n, LATERAL (
          SELECT count(*) AS n, max(o.o_totalprice) AS top FROM tw_customer c JOIN tw_orders o ON o.o_custkey = c.c_custkey WHERE c.c_nationkey = n.n_nationkey) t""")


def op_map_profile(spark, sf_dir):
    """Each address's counts as a map from pattern to count, and what map functions make of it."""
    each = event_trace(spark, sf_dir).cells.groupBy("extent", "pattern").agg(F.sum("cnt").alias("cnt"))
    profile = each.groupBy("extent").agg(F.map_from_entries(F.collect_list(F.struct("pattern", "cnt"))).alias("m"))
    share = F.transform_values("m", lambda k, v: v / F.aggregate(F.map_values("m"), F.lit(0.0), lambda a, x: a + x))
    return profile.select("extent", F.size("m").cast("long").alias("patterns"), r6(F.try_element_at(share, F.lit("view"))).alias("view_share"), F.array_join(F.array_sort(F.map_keys(F.map_filter("m", lambda k, v: v >= 2))), ",").alias("often"))


def op_multisets(spark, sf_dir):
    """Rows of one kind beyond, and in common with, those of another, with repeats."""
    e = table(spark, sf_dir, "events")
    views, clicks = (e.where(F.col("event_type") == k).select("user_id") for k in ("view", "click"))
    return stacked({"except": views.exceptAll(clicks), "intersect": views.intersectAll(clicks)}, "kind").groupBy("kind", "user_id").agg(F.count("*").alias("n"))


def op_window_more(spark, sf_dir):
    """Cumulative distribution, third value and a time range frame."""
    e = table(spark, sf_dir, "events")
    by_value = Window.partitionBy("event_type").orderBy("value")
    in_time = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    last_day = Window.partitionBy("user_id").orderBy(F.unix_micros("ts")).rangeBetween(-DAY, 0)
    return e.select("event_id", r6(F.cume_dist().over(by_value)).alias("cd"), F.nth_value("event_id", 3).over(in_time).alias("third"), F.count("*").over(last_day).alias("day"))


def op_json_parts(spark, sf_dir):
    """Properties by a schema and as a variant, and back to text."""
    e = table(spark, sf_dir, "events").select("event_type", "props", F.from_json("props", "k bigint").alias("p"), F.try_parse_json("props").alias("v"))
    back = F.from_json(F.to_json("p"), "k bigint")["k"]
    return e.groupBy("event_type").agg(F.sum("p.k").alias("k"), F.sum(F.try_variant_get("v", "$.k", "bigint")).alias("k_variant"), F.sum(back).alias("k_back"))


def op_active_months(spark, sf_dir):
    """Every month from an address's first to its last one, by a table function."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="cycle: bigint")
    class Months:
        def eval(self, first: int, last: int):
            for cycle in range(first, last + 1):
                yield (cycle,)

    spark.udtf.register("tw_months", Months)
    line_trace(spark, sf_dir).cells.groupBy("extent").agg(F.min("cycle").alias("a"), F.max("cycle").alias("b")).createOrReplaceTempView("tw_spans")
    return spark.sql("SELECT m.cycle, count(*) AS extents FROM tw_spans, LATERAL tw_months(a, b) m GROUP BY m.cycle")


def op_cogroup_volumes(spark, sf_dir):
    """Volumes of two traces side by side: cells of each, and the share of the larger one."""
    import pandas as pd

    lines, orders = (t.cells.select("lun", "cnt") for t in (line_trace(spark, sf_dir), order_trace(spark, sf_dir)))

    def both(key, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"lun": [key[0]], "lines": [len(a)], "orders": [len(b)], "cnt": [float(a["cnt"].sum() + b["cnt"].sum())]})

    return lines.groupBy("lun").cogroup(orders.groupBy("lun")).applyInPandas(both, "lun string, lines long, orders long, cnt double")


def op_join_hints(spark, sf_dir):
    """One join by each physical strategy."""
    orders, customer = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer")
    one = lambda hint: orders.join(customer.hint(hint), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))
    return stacked({h: one(h) for h in ("broadcast", "merge", "shuffle_hash")}, "hint")


def op_sketches(spark, sf_dir):
    """Distinct users of each kind, exactly and by a mergeable sketch of each day (within a tenth)."""
    e = table(spark, sf_dir, "events")
    daily = e.groupBy("event_type", F.to_date("ts").alias("d")).agg(F.hll_sketch_agg("user_id").alias("s"))
    merged = daily.groupBy("event_type").agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("about"))
    exact = e.groupBy("event_type").agg(F.count_distinct("user_id").alias("n"))
    return exact.join(merged, "event_type").select("event_type", "n", (F.abs(F.col("about") - F.col("n")) <= 0.1 * F.col("n")).alias("near"))


def op_filters(spark, sf_dir):
    """Regular expressions, sets of patterns and null-safe equality in one filter."""
    e = table(spark, sf_dir, "events").withColumn("odd", F.when(F.col("event_id") % 3 > 0, F.col("event_id") % 2))
    return e.where(F.col("event_type").rlike("^(c|p).*") & F.col("event_type").isin("click", "purchase", "view") & ~F.col("odd").eqNullSafe(F.lit(1))).groupBy("event_type", "odd").agg(F.count("*").alias("n"))


ALL = {name: f for name, f in list(globals().items()) if callable(f) and (name.startswith("w_") or name.startswith("op_"))}
