"""Views of cells as two-kind graphs: vertices, edges, derived structure edges, walks and paths."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from tracewalk.operators.cells import KEY
from tracewalk.plans.work import written


@dataclass(frozen=True)
class TraceGraph:
    vertices: DataFrame  # cycle, id, kind
    edges: DataFrame  # cycle, src, dst, kind, weight


def address(prefix: str = "") -> Column:
    return F.concat_ws(":", f"{prefix}lun", f"{prefix}extent")


def trace_graph(cells: DataFrame) -> TraceGraph:
    """A bipartite weighted graph for each cycle; every cell is an edge both ways."""
    named = cells.select("cycle", address().alias("x"), "pattern", "cnt")
    vertices = named.select("cycle", F.col("x").alias("id"), F.lit("extent").alias("kind")).unionByName(named.select("cycle", F.col("pattern").alias("id"), F.lit("pattern").alias("kind"))).distinct()
    edges = named.select("cycle", F.col("x").alias("src"), F.col("pattern").alias("dst"), F.lit("out").alias("kind"), F.col("cnt").alias("weight")).unionByName(named.select("cycle", F.col("pattern").alias("src"), F.col("x").alias("dst"), F.lit("back").alias("kind"), F.col("cnt").alias("weight")))
    return TraceGraph(vertices, edges)


def subgraph(cells: DataFrame, pattern: str) -> DataFrame:
    return cells.where(F.col("pattern") == pattern)


#: Extents of a block: pairs are made by pairs of blocks, so that a cycle's pairs are spread over tasks. Patterns of a word of bits.
BLOCK, BITS = 1 << 14, 62


def structure_edges(cells: DataFrame, max_pairs: float = 1e9) -> DataFrame:
    """Pairs of extents of a cycle with a common pattern, and how many they share. Refused beyond max_pairs.

    An extent's patterns are bits of a few numbers, and its place in the cycle's order says which pairs of blocks need it, so that every pair is made
    once, with its count, and none is exchanged.
    """
    degree = cells.groupBy("cycle", "pattern").agg(F.count("*").cast("double").alias("n"))
    pairs = {r["pattern"]: r["p"] for r in degree.where("pattern is not null").groupBy("pattern").agg(F.sum(F.col("n") * (F.col("n") - 1) / 2).alias("p")).collect()}
    if (total := sum(pairs.values())) > max_pairs:
        raise ValueError(f"{total:.3g} pairs exceed max_pairs; compress the profiles or raise the limit")
    known = sorted(pairs)
    words = [known[i : i + BITS] for i in range(0, len(known), BITS)] or [[]]
    bits = [sum((F.when(F.col("pattern") == x, F.lit(1 << i)).otherwise(0) for i, x in enumerate(word)), F.lit(0).cast("long")) for word in words]
    extents = cells.groupBy(*KEY).agg(*(F.bit_or(x).alias(f"has_{i}") for i, x in enumerate(bits)))
    cycle = Window.partitionBy("cycle")
    placed = extents.withColumns({"at": F.row_number().over(cycle.orderBy("lun", "extent")), "blocks": F.floor((F.count("*").over(cycle) - 1) / BLOCK)})
    placed = written(placed.withColumn("block", F.floor((F.col("at") - 1) / BLOCK)), "extents")
    tasks = max(int(cells.sparkSession.conf.get("spark.sql.shuffle.partitions")), 1)  # set, as pairs take more time than the bytes of their extents tell

    def side(p: str, own: str, other: str, first: Column, last: Column) -> DataFrame:
        named = placed.withColumnsRenamed({c: f"{p}_{c}" for c in placed.columns if c not in ("cycle", "block", "blocks")})
        return named.withColumn(own, F.col("block")).withColumn(other, F.explode(F.sequence(first, last))).drop("block", "blocks").repartition(tasks, "cycle", "x", "y")

    u, v = side("u", "x", "y", F.col("block"), F.col("blocks")), side("v", "y", "x", F.lit(0).cast("long"), F.col("block"))
    common = [F.col(f"u_has_{i}").bitwiseAND(F.col(f"v_has_{i}")) for i in range(len(words))]
    shared = sum((F.bit_count(c) for c in common[1:]), F.bit_count(common[0])).cast("long")
    edges = u.hint("merge").join(v, ["cycle", "x", "y"]).where((F.col("u_at") < F.col("v_at")) & (shared > 0))
    return edges.select("cycle", "u_lun", "u_extent", "v_lun", "v_extent", shared.alias("n_shared"))


def structure_counts(cells: DataFrame) -> DataFrame:
    """cycle, n_shared, pairs: how many of all the structure edges join extents that share so many patterns. An edge is counted where it is made."""
    return structure_edges(cells, float("inf")).groupBy("cycle", "n_shared").agg(F.count("*").alias("pairs"))


def reachable(cells: DataFrame, patterns: tuple[str, ...], l: int) -> DataFrame:
    """cycle, pattern, other: patterns that a walk of l steps at most from an extent of the first can reach.

    Support of patterns by common extents gives an m x m relation; ceil(l/2) - 1 further joins close it. Two extents
    reach each other within l steps if any of their patterns do.
    """
    pair = cells.select("cycle", "lun", "extent", F.col("pattern").alias("pattern"))
    support = pair.join(pair.withColumnRenamed("pattern", "other"), ["cycle", "lun", "extent"]).select("cycle", "pattern", "other").distinct()
    out = cells.select("cycle", "pattern", F.col("pattern").alias("other")).distinct() if l >= 2 else support.limit(0)
    for _ in range(max(0, l // 2 - 1)):
        out = out.withColumnRenamed("other", "mid").join(support.withColumnRenamed("pattern", "mid"), ["cycle", "mid"]).select("cycle", "pattern", "other").distinct()
    return out


def _steps(cells: DataFrame) -> DataFrame:
    """cycle, src, dst, p: one-step probabilities with equal weights."""
    edges = trace_graph(cells).edges
    return edges.withColumn("p", F.col("weight") / F.sum("weight").over(Window.partitionBy("cycle", "src"))).select("cycle", "src", "dst", "p")


def path_probability(cells: DataFrame, path: list[str]) -> DataFrame:
    """cycle, p: the product of the step probabilities along a path of vertex ids; 0 where a step is missing."""
    spark = cells.sparkSession
    wanted = spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(zip(path[:-1], path[1:], strict=True))], "i int, src string, dst string")
    found = _steps(cells).join(F.broadcast(wanted), ["src", "dst"]).groupBy("cycle").agg(F.count("*").alias("n"), F.exp(F.sum(F.log("p"))).alias("q"))
    return found.select("cycle", F.when(F.col("n") == len(path) - 1, F.col("q")).otherwise(0.0).alias("p"))


def enumerate_paths(cells: DataFrame, u: str, v: str, max_len: int, max_paths: int = 100_000) -> DataFrame:
    """cycle, path, p of the walks from u to v with max_len steps at most. Refused beyond max_paths partial walks."""
    steps = _steps(cells)
    at = steps.where(F.col("src") == u).select("cycle", F.array("src", "dst").alias("path"), "p", F.col("dst").alias("end"))
    out = at.where(F.col("end") == v)
    for _ in range(max_len - 1):
        at = at.join(steps.select("cycle", F.col("src").alias("end"), F.col("dst").alias("next"), F.col("p").alias("q")), ["cycle", "end"]).select("cycle", F.concat("path", F.array("next")).alias("path"), (F.col("p") * F.col("q")).alias("p"), F.col("next").alias("end"))
        if at.limit(max_paths + 1).count() > max_paths:
            raise ValueError("too many walks")
        out = out.unionByName(at.where(F.col("end") == v))
    return out.select("cycle", "path", "p")


def simulate_walks(cells: DataFrame, n_walks: int, c: float = 0.2, l: int = 8, seed: int = 1) -> DataFrame:
    """cycle, src, dst, share: Monte-Carlo estimate of the walk scores from every extent (direct, by cumulative weights).

    A particle takes up to l steps; after each it is counted with probability c and stops, as in the truncated
    restart sum. Steps are a range join of one uniform number with the cumulative weights of a vertex.
    """
    steps = _steps(cells)
    order = Window.partitionBy("cycle", "src").orderBy("dst")
    ranges = steps.withColumn("high", F.sum("p").over(order)).withColumn("low", F.col("high") - F.col("p")).select("cycle", F.col("src").alias("at"), "dst", "low", "high")
    start = trace_graph(cells).vertices.where("kind = 'extent'").select("cycle", F.col("id").alias("src")).withColumn("walk", F.explode(F.sequence(F.lit(1), F.lit(n_walks))))
    live = start.withColumn("at", F.col("src"))
    counted = None
    for k in range(1, l + 1):
        draw = F.pmod(F.xxhash64("cycle", "src", "walk", F.lit(seed * 1000 + k)), F.lit(1 << 30)) / float(1 << 30)
        live = live.withColumn("r", draw).join(ranges, ["cycle", "at"]).where((F.col("low") <= F.col("r")) & (F.col("r") < F.col("high"))).select("cycle", "src", "walk", F.col("dst").alias("at"))
        stop = F.pmod(F.xxhash64("cycle", "src", "walk", F.lit(seed * 7919 + k)), F.lit(1 << 30)) / float(1 << 30)
        live = live.withColumn("stop", stop)
        # surviving a step has probability 1 - c; what is left at a step is counted with weight c
        live = live.where(F.col("stop") < 1 - c).drop("stop")
        here = live.groupBy("cycle", "src", F.col("at").alias("dst")).agg((F.count("*") * c / n_walks).alias("share"))
        counted = here if counted is None else counted.unionByName(here)
    return counted.groupBy("cycle", "src", "dst").agg(F.sum("share").alias("share"))
