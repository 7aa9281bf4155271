"""SQL facade: views of cells and factors, and functions usable in spark.sql."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from tracewalk.operators.cells import to_wide
from tracewalk.operators.walk import factors_of
from tracewalk.sources.traces import Trace


def register(spark: SparkSession, trace: Trace, prefix: str = "tw", alpha=None) -> None:
    """Views <prefix>_cells, <prefix>_wide and <prefix>_factors, and SQL functions tw_vote and tw_band."""
    wide = to_wide(trace.cells, trace.patterns)
    trace.cells.createOrReplaceTempView(f"{prefix}_cells")
    wide.createOrReplaceTempView(f"{prefix}_wide")
    factors_of(wide, trace.m, alpha).createOrReplaceTempView(f"{prefix}_factors")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION tw_vote(a DOUBLE, b DOUBLE, eps DOUBLE) RETURNS INT RETURN CASE WHEN a + b > 0 THEN CAST(1 - abs(a - b) / (a + b) > eps AS INT) ELSE 1 END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION tw_band(s DOUBLE) RETURNS STRING RETURN CASE WHEN s >= 0.9 THEN '[0.9,1]' WHEN s > 0.5 THEN '(0.5,0.9)' ELSE '[0,0.5]' END")


@F.pandas_udf("double")
def entropy_of(values: pd.Series) -> float:
    """Entropy of the distribution of a group's values (a reference for the built-in form)."""
    import numpy as np

    share = values.value_counts(normalize=True).to_numpy()
    return float(-(share * np.log(share)).sum())
