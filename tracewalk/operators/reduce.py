"""Fewer attributes: correlation, principal components, and pooled factor combinations."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tracewalk.operators.cells import KEY, counts, w


def pattern_correlation(wide: DataFrame, m: int, method: str = "pearson") -> DataFrame:
    """i, j, corr of the count columns, for i < j."""
    if method == "spearman":
        rank = {w(i): (F.rank().over(Window.orderBy(w(i))) + (F.count("*").over(Window.partitionBy(w(i))) - 1) / 2).cast("double") for i in range(m)}
        wide = wide.select(*(r.alias(c) for c, r in rank.items()))
    pairs = list(combinations(range(m), 2))
    row = wide.agg(F.array(*(F.struct(F.lit(i).alias("i"), F.lit(j).alias("j"), F.corr(w(i), w(j)).alias("corr")) for i, j in pairs)).alias("c"))
    return row.select(F.inline("c"))


def principal_components(df: DataFrame, columns: list[str], d: int, keep: list[str]) -> DataFrame:
    """keep and w_0..w_{d-1}: scores on the first d components, with a fixed sign (the largest loading is positive)."""
    from pyspark.ml.feature import PCA, VectorAssembler
    from pyspark.ml.functions import vector_to_array

    assembled = VectorAssembler(inputCols=columns, outputCol="__v").transform(df)
    model = PCA(k=d, inputCol="__v", outputCol="__p").fit(assembled)
    loads = model.pc.toArray()
    signs = [1.0 if loads[abs(loads[:, i]).argmax(), i] >= 0 else -1.0 for i in range(d)]
    scores = vector_to_array("__p")
    return model.transform(assembled).select(*keep, *((scores[i] * signs[i]).alias(w(i)) for i in range(d)))


def reduce_pca(wide: DataFrame, m: int, d: int) -> DataFrame:
    """wide with d component patterns; scores are shifted by their least value in the cycle, so that they stay edge weights."""
    scored = principal_components(wide, counts(m), d, list(KEY))
    least = scored.groupBy("cycle").agg(*(F.min(w(i)).alias(f"low_{i}") for i in range(d)))
    return scored.join(F.broadcast(least), "cycle").select(*KEY, *((F.col(w(i)) - F.col(f"low_{i}")).alias(w(i)) for i in range(d)))


def factor_sets(df: DataFrame, factors: list[str], label: str, order: int = 2) -> DataFrame:
    """factors, accuracy of every set of `order` factors: its value combinations are pooled into high and low by their case ratio
    against the overall one, and judged by balanced accuracy."""
    whole = df.agg(F.sum(F.when(F.col(label) == 1, 1.0).otherwise(0.0)).alias("__cases"), F.sum(F.when(F.col(label) == 0, 1.0).otherwise(0.0)).alias("__controls"))
    out = None
    for chosen in combinations(factors, order):
        cell = df.where(F.col(label).isNotNull()).groupBy(*chosen).agg(F.sum(F.when(F.col(label) == 1, 1.0).otherwise(0.0)).alias("__a"), F.sum(F.when(F.col(label) == 0, 1.0).otherwise(0.0)).alias("__b"))
        marked = cell.join(F.broadcast(whole)).withColumn("__high", F.col("__a") * F.col("__controls") >= F.col("__b") * F.col("__cases"))
        rate = (F.sum(F.when(F.col("__high"), F.col("__a")).otherwise(0.0)) / F.first("__cases") + F.sum(F.when(~F.col("__high"), F.col("__b")).otherwise(0.0)) / F.first("__controls")) / 2
        row = marked.agg(rate.alias("accuracy")).select(F.lit(" x ".join(chosen)).alias("factors"), "accuracy")
        out = row if out is None else out.unionByName(row)
    return out


def reduce_mdr(df: DataFrame, factors: list[str], label: str) -> DataFrame:
    """df with pooled ('high' or 'low') for the given factors."""
    cases, controls = F.sum(F.when(F.col(label) == 1, 1.0).otherwise(0.0)), F.sum(F.when(F.col(label) == 0, 1.0).otherwise(0.0))
    whole = df.agg(cases.alias("__cases"), controls.alias("__controls"))
    cell = df.groupBy(*factors).agg(cases.alias("__a"), controls.alias("__b")).join(F.broadcast(whole))
    pooled = cell.select(*factors, F.when(F.col("__a") * F.col("__controls") >= F.col("__b") * F.col("__cases"), "high").otherwise("low").alias("pooled"))
    return df.join(F.broadcast(pooled), factors, "left")
