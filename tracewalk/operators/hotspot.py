"""Hot, warm and cold extents: labels, populations, bursts, movement."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracewalk.operators.cells import KEY, w
from tracewalk.operators.walk import small

TEMPERATURES = ("cold", "warm", "hot")


def _long(wide: DataFrame, patterns: tuple[str, ...], *more: str) -> DataFrame:
    return wide.select(*KEY, *more, F.explode(F.array(*(F.struct(F.lit(p).alias("pattern"), F.col(w(i)).alias("cnt")) for i, p in enumerate(patterns)))).alias("x")).select(*KEY, *more, "x.*")


def temperature(wide: DataFrame, patterns: tuple[str, ...], by: str = "quantile", assign: DataFrame | None = None, hot: float = 0.9, warm: float = 0.5) -> DataFrame:
    """cycle, lun, extent, pattern, cnt, temp of active cells.

    quantile: thresholds of each pattern over the whole trace; cluster: clusters of a cycle ranked by their mean count in the
    pattern, the top one hot and the bottom one cold; binned: the default bins, upper third hot and lower third cold.
    """
    if by == "cluster":
        placed = _long(wide.join(assign.select(*KEY, "cluster"), [*KEY]), patterns, "cluster")
        mean = placed.groupBy("cycle", "pattern", "cluster").agg(F.round(F.avg("cnt"), 9).alias("mean"))
        order = Window.partitionBy("cycle", "pattern").orderBy(F.col("mean").desc(), "cluster")
        ranked = mean.withColumns({"r": F.row_number().over(order), "n": F.count("*").over(Window.partitionBy("cycle", "pattern"))})
        label = F.when(F.col("r") == 1, "hot").when(F.col("r") == F.col("n"), "cold").otherwise("warm")
        return placed.join(small(ranked.select("cycle", "pattern", "cluster", label.alias("temp")), 4), ["cycle", "pattern", "cluster"]).where("cnt > 0").select(*KEY, "pattern", "cnt", "temp")
    active = _long(wide, patterns).where("cnt > 0")
    if by == "binned":
        from tracewalk.operators.discretize import DEFAULT_EDGES, fixed_bin

        place, n = fixed_bin(F.col("cnt")), len(DEFAULT_EDGES)
        return active.withColumn("temp", F.when(place >= 2 * n // 3, "hot").when(place < n // 3, "cold").otherwise("warm"))
    cuts = active.groupBy("pattern").agg(F.percentile("cnt", F.array(F.lit(warm), F.lit(hot))).alias("q"))
    label = F.when(F.col("cnt") > F.col("q")[1], "hot").when(F.col("cnt") > F.col("q")[0], "warm").otherwise("cold")
    return active.join(F.broadcast(cuts), "pattern").select(*KEY, "pattern", "cnt", label.alias("temp"))


def hot_occurrences(temp: DataFrame, cycles_per_window: int) -> DataFrame:
    """window, lun, extent, pattern, cycle of every hot cell."""
    return temp.where("temp = 'hot'").select(F.floor(F.col("cycle") / cycles_per_window).cast("long").alias("window"), "lun", "extent", "pattern", "cycle")


def population_size(hot: DataFrame, n_extents: int, approx: bool = False) -> DataFrame:
    """window, pattern, extents hot at any time in it, and their percentage of all extents."""
    key = F.struct("lun", "extent")
    number = F.approx_count_distinct(F.concat_ws(":", "lun", "extent")) if approx else F.count_distinct(key)
    return hot.groupBy("window", "pattern").agg(number.alias("extents")).withColumn("pct", 100.0 * F.col("extents") / n_extents)


def burstiness(hot: DataFrame) -> DataFrame:
    """window, pattern, n_cycles, extents, share: hot extents of the window by the number of their hot cycles."""
    each = hot.groupBy("window", "pattern", "lun", "extent").agg(F.count("*").alias("n_cycles"))
    table = each.groupBy("window", "pattern", "n_cycles").agg(F.count("*").alias("extents"))
    return table.withColumn("share", F.col("extents") / F.sum("extents").over(Window.partitionBy("window", "pattern")))


def duration_share(hot: DataFrame, cycle_minutes: float, minutes: tuple[float, ...]) -> DataFrame:
    """pattern, minutes, share of hot extents (of all windows) that are hot for longer than so many minutes."""
    each = hot.groupBy("window", "pattern", "lun", "extent").agg((F.count("*") * cycle_minutes).alias("hot_minutes"))
    marked = each.withColumn("minutes", F.explode(F.array(*(F.lit(float(x)) for x in minutes))))
    return marked.groupBy("pattern", "minutes").agg(F.avg((F.col("hot_minutes") > F.col("minutes")).cast("double")).alias("share"))


def longest_run(hot: DataFrame) -> DataFrame:
    """window, pattern, lun, extent, run: the most successive hot cycles."""
    by = Window.partitionBy("window", "pattern", "lun", "extent").orderBy("cycle")
    grouped = hot.withColumn("g", F.col("cycle") - F.row_number().over(by))
    runs = grouped.groupBy("window", "pattern", "lun", "extent", "g").agg(F.count("*").alias("n"))
    return runs.groupBy("window", "pattern", "lun", "extent").agg(F.max("n").alias("run"))


def window_overlap(hot: DataFrame) -> DataFrame:
    """pattern, window, common, either, overlap: Jaccard of the hot extents of a window and the next one."""
    extents = hot.select("window", "pattern", "lun", "extent").distinct()
    size = extents.groupBy("pattern", "window").agg(F.count("*").alias("n"))
    after = extents.withColumn("window", F.col("window") - 1)
    common = extents.join(after, ["pattern", "window", "lun", "extent"]).groupBy("pattern", "window").agg(F.count("*").alias("common"))
    following = size.select("pattern", (F.col("window") - 1).alias("window"), F.col("n").alias("n2"))
    rows = size.join(following, ["pattern", "window"]).join(common, ["pattern", "window"], "left").withColumn("common", F.coalesce("common", F.lit(0)))
    return rows.select("pattern", "window", "common", (F.col("n") + F.col("n2") - F.col("common")).alias("either"), (F.col("common") / (F.col("n") + F.col("n2") - F.col("common"))).alias("overlap"))


def population_stability(population: DataFrame) -> DataFrame:
    """pattern, mean, cv: coefficient of variation of the population over windows."""
    return population.groupBy("pattern").agg(F.avg("pct").alias("mean"), F.try_divide(F.stddev_pop("pct"), F.avg("pct")).alias("cv"))


def hot_skew(hot: DataFrame) -> DataFrame:
    """pattern, skew of the number of hot cycles of an extent."""
    each = hot.groupBy("pattern", "lun", "extent").agg(F.count("*").cast("double").alias("n"))
    return each.groupBy("pattern").agg(F.skewness("n").alias("skew"))


def hotspot_moves(temp: DataFrame) -> DataFrame:
    """pattern, from_temp, to_temp, n: changes between a cycle and the next one (idle: not active)."""
    now = temp.select("pattern", "lun", "extent", "cycle", F.col("temp").alias("from_temp"))
    last = temp.agg(F.min("cycle").alias("low"), F.max("cycle").alias("high"))
    after = temp.select("pattern", "lun", "extent", (F.col("cycle") - 1).alias("cycle"), F.col("temp").alias("to_temp"))
    both = now.join(after, ["pattern", "lun", "extent", "cycle"], "full").join(F.broadcast(last)).where((F.col("cycle") < F.col("high")) & (F.col("cycle") >= F.col("low")))
    return both.groupBy("pattern", F.coalesce("from_temp", F.lit("idle")).alias("from_temp"), F.coalesce("to_temp", F.lit("idle")).alias("to_temp")).agg(F.count("*").alias("n"))


def hotspot_drift(temp: DataFrame) -> DataFrame:
    """cycle, lun, pattern, centre (mean hot address weighted by counts), shift from the volume's last hot cycle."""
    centre = temp.where("temp = 'hot'").groupBy("cycle", "lun", "pattern").agg((F.sum(F.col("extent") * F.col("cnt")) / F.sum("cnt")).alias("centre"))
    by = Window.partitionBy("lun", "pattern").orderBy("cycle")
    return centre.withColumn("shift", F.col("centre") - F.lag("centre").over(by))


def by_day_class(df: DataFrame, day: Column, holidays: tuple[str, ...] = ()) -> DataFrame:
    """df with day_class: holiday, weekend or workday."""
    off = F.date_format(day, "yyyy-MM-dd").isin(*holidays) if holidays else F.lit(False)
    return df.withColumn("day_class", F.when(off, "holiday").when(F.dayofweek(day).isin(1, 7), "weekend").otherwise("workday"))


