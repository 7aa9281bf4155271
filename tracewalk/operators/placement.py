"""What hotspots suggest: advice, device plans, co-location, idle slots, activity plots."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Defaults of the advice: population (percent) up to which a hot set is small, share of long bursts from which it is stable, share of short ones from which it is bursty.
RULES = {"small": 20.0, "stable": 0.5, "bursty": 0.7}


def placement_advice(population: DataFrame, long_share: DataFrame, sequential: tuple[str, ...], rules: dict[str, float] = RULES) -> DataFrame:
    """pattern, pct, share, advice from the mean population and the share of extents that stay hot for long."""
    mean = population.groupBy("pattern").agg(F.avg("pct").alias("pct"))
    joined = mean.join(long_share.select("pattern", "share"), "pattern", "left").na.fill(0.0)
    small, stable, bursty = F.col("pct") <= rules["small"], F.col("share") >= rules["stable"], 1 - F.col("share") >= rules["bursty"]
    advice = F.when(small & stable, "tier").when(bursty & F.col("pattern").isin(*sequential), "prefetch").when(~small & stable, "wide fast tier").when(bursty, "cache").otherwise("cache and tier")
    return joined.withColumn("advice", advice)


def device_plan(temp: DataFrame, fast_capacity: int) -> DataFrame:
    """lun, extent, heat, device: the extents with the most hot counts go to the fast device until it is full."""
    heat = temp.groupBy("lun", "extent").agg(F.sum(F.when(F.col("temp") == "hot", F.col("cnt")).otherwise(0.0)).alias("heat"))
    order = [F.round("heat", 9).desc(), F.col("lun"), F.col("extent")]
    # only the top fast_capacity rows are ranked globally (a bounded sort), not the whole table
    top = heat.orderBy(*order).limit(fast_capacity).where("heat > 0").select("lun", "extent", F.lit("fast").alias("device"))
    return heat.join(top, ["lun", "extent"], "left").select("lun", "extent", "heat", F.coalesce("device", F.lit("slow")).alias("device"))


def colocation(assign: DataFrame, min_support: int, max_pairs: float = 1e9) -> DataFrame:
    """u, v, support: extents that share a cluster in so many cycles at least."""
    total = assign.groupBy("cycle", "cluster").agg(F.count("*").cast("double").alias("n")).agg(F.sum(F.col("n") * F.col("n"))).first()[0] or 0
    if total > max_pairs:
        raise ValueError(f"{total:.3g} pairs exceed max_pairs")
    u = assign.select("cycle", "cluster", F.col("lun").alias("u_lun"), F.col("extent").alias("u_extent"))
    v = assign.select("cycle", "cluster", F.col("lun").alias("v_lun"), F.col("extent").alias("v_extent"))
    before = (F.col("u_lun") < F.col("v_lun")) | ((F.col("u_lun") == F.col("v_lun")) & (F.col("u_extent") < F.col("v_extent")))
    return u.join(v, ["cycle", "cluster"]).where(before).groupBy("u_lun", "u_extent", "v_lun", "v_extent").agg(F.count("*").alias("support")).where(F.col("support") >= min_support)


def idle_slots(cells: DataFrame, tau: float, min_cycles: int) -> DataFrame:
    """lun, start, cycles: stretches of min_cycles or more in which a volume's total stays at tau or below."""
    ends = cells.agg(F.min("cycle").alias("a"), F.max("cycle").alias("b"))
    calendar = ends.select(F.explode(F.sequence("a", "b")).alias("cycle"))
    grid = cells.select("lun").distinct().join(F.broadcast(calendar))
    load = cells.groupBy("lun", "cycle").agg(F.sum("cnt").alias("cnt"))
    quiet = grid.join(load, ["lun", "cycle"], "left").where(F.coalesce("cnt", F.lit(0.0)) <= tau)
    marked = quiet.withColumn("g", F.col("cycle") - F.row_number().over(Window.partitionBy("lun").orderBy("cycle")))
    return marked.groupBy("lun", "g").agg(F.min("cycle").alias("start"), F.count("*").alias("cycles")).where(F.col("cycles") >= min_cycles).select("lun", "start", "cycles")


def cycle_group_activity(cells: DataFrame, groups: int = 20) -> DataFrame:
    """grp, pattern, cnt: the trace's cycles in so many equal groups."""
    ends = cells.agg(F.min("cycle").alias("a"), F.max("cycle").alias("b"))
    place = F.floor((F.col("cycle") - F.col("a")) * groups / (F.col("b") - F.col("a") + 1)).cast("long")
    return cells.join(F.broadcast(ends)).groupBy(place.alias("grp"), "pattern").agg(F.sum("cnt").alias("cnt"))


def lun_activity(cells: DataFrame, first_cycle: int, cycles: int, cycles_per_slot: int) -> DataFrame:
    """lun, slot, pattern, cnt of one stretch of cycles."""
    some = cells.where((F.col("cycle") >= first_cycle) & (F.col("cycle") < first_cycle + cycles))
    return some.groupBy("lun", F.floor((F.col("cycle") - first_cycle) / cycles_per_slot).cast("long").alias("slot"), "pattern").agg(F.sum("cnt").alias("cnt"))
