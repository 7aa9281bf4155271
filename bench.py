"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

import json
import os
import sys
import tempfile
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

HEADLINE = [
    "w_cells_lineitem", "w_trace_summary", "w_walk_pairs_l4", "w_density_seeds", "w_spatial_round1", "w_spatial_full_cosine", "w_cycle_unified",
    "w_entropy", "w_temporal_full", "w_quality_fixed", "w_hot_population", "w_hot_moves", "w_kmedoids", "w_kmeans", "w_stream_cells",
]


def main() -> None:
    from tracewalk.operators.cells import to_wide
    from tracewalk.plans.efficiency import clusterings, evaluations, timed
    from tracewalk.plans.work import written
    from tracewalk.plans.workloads import ALL
    from tracewalk.session import local_session
    from tracewalk.sources.traces import line_trace

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", str(os.cpu_count()))
    conf = {"spark.checkpoint.dir": "file://" + tempfile.mkdtemp(prefix="bench-"), "spark.ui.showConsoleProgress": "false"}
    spark = local_session(cpus, "12g", **conf)
    spark.sparkContext.setLogLevel("ERROR")
    spark.range(10).count()
    start, queries = time.perf_counter(), {}
    for name in HEADLINE:
        queries[name] = round(timed(lambda f=ALL[name]: f(spark, sf)), 3)
    trace = line_trace(spark, sf)
    wide = written(to_wide(trace.cells, trace.patterns), "bench-wide")
    for l in (8, 32):
        for k, v in evaluations(wide, trace.m, l).items():
            queries[f"evaluate_{k}_l{l}"] = round(v, 3)
    for k, v in clusterings(wide, trace.m).items():
        queries[f"cluster_{k}"] = round(v, 3)
    ratios = {f"accelerated_over_plain_l{l}": round(queries[f"evaluate_accelerated_l{l}"] / queries[f"evaluate_plain_l{l}"], 3) for l in (8, 32)}
    ratios |= {f"factored_over_plain_l{l}": round(queries[f"evaluate_factored_l{l}"] / queries[f"evaluate_plain_l{l}"], 3) for l in (8, 32)}
    ratios |= {f"{k}_over_plain_clustering": round(queries[f"cluster_graph_{k}"] / queries["cluster_graph_plain"], 3) for k in ("accelerated", "factored")}
    ratios |= {f"plain_clustering_over_{k}": round(queries["cluster_graph_plain"] / queries[f"cluster_{k}"], 3) for k in ("kmedoids", "kmeans")}
    ratios["graph_over_kmedoids"] = round(queries["cluster_graph"] / queries["cluster_kmedoids"], 3)
    print(json.dumps({"metric": "headline queries and comparisons, total", "value": round(time.perf_counter() - start, 3), "unit": "sec", "queries": queries, "ratios": ratios, "sf": sf, "cpus": cpus}))


if __name__ == "__main__":
    main()
