"""Optimal weights of a quotient of two linear forms on the simplex, by its parametric difference."""

from __future__ import annotations

from itertools import product

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def ratio_objective(f: np.ndarray, g: np.ndarray, weight: np.ndarray) -> float:
    return float(weight @ f / (weight @ g))


def simplex_grid(m: int, steps: int) -> np.ndarray:
    """All weight vectors with parts of 1/steps."""
    return np.array([p for p in product(range(steps + 1), repeat=m) if sum(p) == steps]) / steps


def parametric_gap(spark: SparkSession, f: np.ndarray, g: np.ndarray, gammas: list[float], steps: int = 10) -> DataFrame:
    """gamma, gap: the best f.w - gamma g.w over the grid, for each gamma."""
    grid = spark.createDataFrame([([float(x) for x in w],) for w in simplex_grid(len(f), steps)], "w array<double>")
    line = lambda v: F.aggregate(F.zip_with("w", F.array(*(F.lit(float(x)) for x in v)), lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x)
    values = grid.select(line(f).alias("f"), line(g).alias("g"))
    points = spark.createDataFrame([(float(x),) for x in gammas], "gamma double")
    return values.join(F.broadcast(points)).groupBy("gamma").agg(F.max(F.col("f") - F.col("gamma") * F.col("g")).alias("gap"))


def optimal_ratio(f: np.ndarray, g: np.ndarray, steps: int = 20, tol: float = 1e-12) -> tuple[float, np.ndarray, int]:
    """The greatest quotient, its weights and the rounds taken: gamma becomes the quotient at the present best weights."""
    grid = simplex_grid(len(f), steps)
    weight, rounds = grid[0], 0
    gamma = ratio_objective(f, g, weight)
    while True:
        rounds += 1
        values = grid @ f - gamma * (grid @ g)
        weight = grid[values.argmax()]
        if values.max() <= tol:
            return gamma, weight, rounds
        gamma = ratio_objective(f, g, weight)


def check_parametric(curve: DataFrame) -> DataFrame:
    """decreasing, convex, roots of a sampled curve (gamma, gap)."""
    by = Window.orderBy("gamma")
    step = curve.select("gamma", "gap", F.lag("gap").over(by).alias("p"), F.lag("gamma").over(by).alias("x"), F.lead("gap").over(by).alias("n"), F.lead("gamma").over(by).alias("y"))
    slope_before, slope_after = (F.col("gap") - F.col("p")) / (F.col("gamma") - F.col("x")), (F.col("n") - F.col("gap")) / (F.col("y") - F.col("gamma"))
    return step.agg(F.bool_and(F.col("p").isNull() | (F.col("gap") < F.col("p"))).alias("decreasing"), F.bool_and(F.col("p").isNull() | F.col("n").isNull() | (slope_after >= slope_before - 1e-9)).alias("convex"), F.sum((F.col("p").isNotNull() & (F.col("p") > 0) & (F.col("gap") <= 0)).cast("int")).alias("roots"))


def best_single_pattern(cluster_sims: DataFrame) -> DataFrame:
    """pattern, bound: for a fixed partition the best weights are one pattern's; input pattern, p, q, sim."""
    f = F.sum(F.when(F.col("p") == F.col("q"), F.col("sim")).otherwise(0.0))
    g = F.sum(F.when(F.col("p") != F.col("q"), F.col("sim")).otherwise(0.0))
    return cluster_sims.groupBy("pattern").agg((f / g).alias("bound")).orderBy(F.desc("bound"), "pattern").limit(1)
