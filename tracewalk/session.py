"""Session helpers: a default session for local use and the import path of Python workers."""

from __future__ import annotations

import os

from pyspark.sql import SparkSession

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def ship(spark: SparkSession) -> SparkSession:
    """Let Python workers of the same machines import this package; clusters ship it as any other package."""
    environment = spark.sparkContext.environment
    if ROOT not in environment.get("PYTHONPATH", "").split(os.pathsep):
        environment["PYTHONPATH"] = os.pathsep.join(filter(None, [environment.get("PYTHONPATH", ""), ROOT]))
    return spark


def local_session(cpus: int | str = "*", memory: str = "8g", **conf: str) -> SparkSession:
    """A session for one machine; partitions follow the cores and times are UTC."""
    settings = {
        "spark.sql.shuffle.partitions": str(8 if cpus == "*" else cpus),
        "spark.sql.adaptive.enabled": "true",
        "spark.sql.session.timeZone": "UTC",
        "spark.driver.memory": memory,
        "spark.ui.enabled": "false",
    } | conf
    return ship(SparkSession.builder.master(f"local[{cpus}]").config(map=settings).getOrCreate())
