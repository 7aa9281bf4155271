"""Readers and writers of traces, and the three trace mappings of the given tables."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from tracewalk.operators.cells import build_cells
from tracewalk.session import ship

QUARTER_HOUR = 15 * 60 * 1_000_000
DAY = 24 * 3600 * 1_000_000


@dataclass(frozen=True)
class Trace:
    """Long cells (cycle, lun, extent, pattern, cnt) with the frozen set of patterns."""

    cells: DataFrame
    patterns: tuple[str, ...]
    cycle_micros: int | None = None

    @property
    def m(self) -> int:
        return len(self.patterns)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; timestamps without zone become UTC instants, which watermarks need."""
    df = ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")
    zoneless = {f.name: F.col(f.name).cast("timestamp") for f in df.schema.fields if isinstance(f.dataType, T.TimestampNTZType)}
    return df.withColumns(zoneless) if zoneless else df


def slice_of(time: Column, micros: int) -> Column:
    return F.floor(F.unix_micros(time) / F.lit(micros)).cast("long")


EVENT_PATTERNS = ("click", "error", "purchase", "signup", "view")
LINE_PATTERNS = ("RR", "RW", "SR", "SW")
ORDER_PATTERNS = ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")
SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")


def event_trace(spark: SparkSession, sf_dir: str, micros: int = DAY) -> Trace:
    """Many sparse cycles: users as extents on seven volumes."""
    e = table(spark, sf_dir, "events").select("ts", "user_id", "event_type")
    cells = build_cells(e, cycle=slice_of(F.col("ts"), micros), lun=(F.col("user_id") % 7).cast("string"), extent=F.col("user_id"), pattern=F.col("event_type"))
    return Trace(cells, EVENT_PATTERNS, micros)


def line_trace(spark: SparkSession, sf_dir: str) -> Trace:
    """Dense monthly cycles with four patterns and a wide range of counts."""
    lines = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_linenumber", "l_linestatus", "l_quantity", "l_shipdate")
    suppliers = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    joined = lines.join(suppliers, lines.l_suppkey == suppliers.s_suppkey)
    kind = F.concat(F.when(F.col("l_linenumber") <= 2, "R").otherwise("S"), F.when(F.col("l_linestatus") == "F", "R").otherwise("W"))
    month = (F.year("l_shipdate") * 12 + F.month("l_shipdate") - 1).cast("long")
    return Trace(build_cells(joined, cycle=month, lun=F.col("s_nationkey").cast("string"), extent=F.col("l_suppkey"), pattern=kind, measure=F.col("l_quantity")), LINE_PATTERNS)


def order_trace(spark: SparkSession, sf_dir: str) -> Trace:
    """Quarterly cycles of medium density."""
    orders = table(spark, sf_dir, "orders").select("o_custkey", "o_orderdate", "o_orderpriority")
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    joined = orders.join(customers, orders.o_custkey == customers.c_custkey)
    quarter = (F.year("o_orderdate") * 4 + F.quarter("o_orderdate") - 1).cast("long")
    segment = F.array_position(F.array(*map(F.lit, SEGMENTS)), F.col("c_mktsegment")) - 1
    return Trace(build_cells(joined, cycle=quarter, lun=F.col("c_nationkey").cast("string"), extent=segment, pattern=F.col("o_orderpriority")), ORDER_PATTERNS)


def nominal_trace(df: DataFrame, cycle: Column, lun: Column, extent: Column, pattern: Column) -> DataFrame:
    """Cells of any table with nominal columns (turns and roles of conversations, languages and sources of texts)."""
    return build_cells(df, cycle=cycle.cast("long"), lun=lun.cast("string"), extent=extent.cast("long"), pattern=pattern.cast("string"))


WIDE_SCHEMA = "cycle bigint, lun string, extent bigint, RR bigint, RW bigint, SR bigint, SW bigint"


def read_trace(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = WIDE_SCHEMA, **options: str) -> DataFrame:
    """An aggregated trace (a count column for each pattern) in any file format Spark reads."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def quarantine(wide: DataFrame, patterns: tuple[str, ...]) -> tuple[DataFrame, DataFrame]:
    """Good rows, and bad ones (a null key or a negative count) with the reason."""
    reason = F.when(F.col("cycle").isNull() | F.col("lun").isNull() | F.col("extent").isNull(), "null key")
    for p in patterns:
        reason = F.coalesce(reason, F.when(F.col(p) < 0, f"negative {p}"))
    marked = wide.withColumn("reason", reason)
    return marked.where("reason is null").drop("reason"), marked.where("reason is not null")


def write_trace(df: DataFrame, path: str, fmt: str = "parquet", partition_by: tuple[str, ...] = (), mode: str = "overwrite") -> None:
    writer = df.write.format(fmt).mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def write_bucketed(df: DataFrame, table_name: str, buckets: int, keys: tuple[str, ...] = ("lun", "extent")) -> None:
    """A table bucketed by address: later joins on the address need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(table_name)


class BlockTraceSource(DataSource):
    """Text lines 'cycle hex-lun extent RR RW SR SW' as a batch source (format name: block_trace)."""

    @classmethod
    def name(cls) -> str:
        return "block_trace"

    def schema(self) -> str:
        return WIDE_SCHEMA

    def reader(self, schema: T.StructType) -> DataSourceReader:
        return _BlockTraceReader(self.options)


class _BlockTraceReader(DataSourceReader):
    def __init__(self, options: dict):
        self.paths = options["path"].split(",")

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(p) for p in self.paths]

    def read(self, partition: InputPartition):
        with open(partition.value) as lines:
            for line in lines:
                parts = line.split()
                if len(parts) == 7:
                    yield (int(parts[0]), parts[1].lower(), *map(int, parts[2:]))


def read_text_trace(spark: SparkSession, path: str) -> DataFrame:
    """The same lines through Spark's own text reader, for files that only Spark can open."""
    parts = F.split(F.trim("value"), r"\s+")
    named = zip(("cycle", "lun", "extent", "RR", "RW", "SR", "SW"), range(7), strict=True)
    return spark.read.text(path).where(F.size(parts) == 7).select(*(F.lower(parts[i]).alias(n) if n == "lun" else parts[i].cast("long").alias(n) for n, i in named))
