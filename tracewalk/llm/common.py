"""Helpers shared by the operators: table access, the shared work folder and Arrow text batches."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tracewalk.session import ship

#: Bytes of text that one numpy step handles at most (a longer single text forms a step of its own).
STEP_BYTES = 1 << 19


#: Rows of a batch between Spark and its Python workers, in place of the default, which is made for numbers and not for whole texts.
BATCH, BATCH_ROWS, DEFAULT_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch", "2000", "10000"


def text_batches(spark: SparkSession) -> SparkSession:
    """The session, with smaller Arrow batches where it has the default ones (a run-time setting), and with this package on its workers' path.

    The path is set before the first task: workers whose settings differ are other processes, and the executors hold both.
    """
    ship(spark)
    if spark.conf.get(BATCH, DEFAULT_ROWS) == DEFAULT_ROWS:
        spark.conf.set(BATCH, BATCH_ROWS)
    return spark


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return text_batches(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder of the cluster. Where none is set, one machine (master local) gets a temporary one and a cluster an error."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        if not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="tracewalk-"))
    return context.getCheckpointDir()


def written(df: DataFrame, label: str) -> DataFrame:
    """Write df as Parquet into the shared folder and read it back: lineage ends, lost executors cost nothing."""
    spark = text_batches(df.sparkSession)
    path = f"{checkpoint_dir(spark)}/tracewalk/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def bounded(df: DataFrame, rows: int) -> DataFrame:
    """df marked for broadcast if it has `rows` rows at most; else as it is, so that the join shuffles."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def light(df: DataFrame, numbers: Column, most: int) -> DataFrame:
    """df marked for broadcast if its rows hold `most` numbers at most; else as it is."""
    return F.broadcast(df) if (df.agg(F.sum(numbers)).first()[0] or 0) <= most else df


def lookup(left: DataFrame, right: DataFrame, on: list[str], number: str, parts: int = 1000) -> DataFrame:
    """left joined with right (one row for each value of `on`, and how many rows of left have it), without a hot value in one task.

    A value with more than 1/parts of all rows is hot; there are fewer than `parts` of them, so that they are broadcast at any size.
    """
    total = right.agg(F.sum(number)).first()[0] or 0
    hot = F.col(number) * parts > total
    if total < parts * 1000 or not right.where(hot).limit(1).count():
        return left.join(right.drop(number), on)
    some = F.broadcast(right.where(hot).drop(number))
    rest = left.join(some.select(*on), on, "left_anti")
    return left.join(some, on).unionByName(rest.join(right.where(~hot).drop(number), on))


_KEPT: dict = {}


def kept(key: tuple, build: Callable[[], object]) -> object:
    """One object that a worker process keeps between tasks; it takes the place of the one kept before."""
    if key not in _KEPT:
        _KEPT.clear()
        _KEPT[key] = build()
    return _KEPT[key]


def _trim() -> None:
    """Give freed memory back to the system: reused workers otherwise stay as large as their largest task."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library, which has no such call
        pass


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of a string array and its n+1 offsets; a null is an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    buffers = column.buffers()
    kind = np.int64 if wide else np.int32
    offsets = np.frombuffer(buffers[1], kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(buffers[2], np.uint8) if buffers[2] is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def steps(batches: Iterator[pa.RecordBatch], text: str, most: int = STEP_BYTES, keep: bool = False) -> Iterator[pa.RecordBatch]:
    """Slices of the batches with about `most` bytes of text each, so that numpy temporaries stay small.

    Unless told to keep it, the worker lets go what another operator's tasks have kept in it.
    """
    if not keep:
        _KEPT.clear()
    for batch in batches:
        if not batch.num_rows:
            continue
        column = batch.column(batch.schema.get_field_index(text))
        _, offsets = text_bytes(column)
        at = 0
        while at < batch.num_rows:
            to = int(np.searchsorted(offsets, offsets[at] + most, "right")) - 1
            to = min(max(to, at + 1), batch.num_rows)
            yield batch.slice(at, to - at)
            at = to
    _trim()


def fold(data: np.ndarray) -> np.ndarray:
    """UTF-8 bytes with the capitals of Latin-1 and basic Cyrillic letters made small (A to Z are left to the word tables)."""
    if not len(data) or not (data >= 0xC3).any():
        return data
    out = data.copy()
    lead, tail = data[:-1], data[1:]
    latin = np.flatnonzero((lead == 0xC3) & (tail >= 0x80) & (tail <= 0x9E) & (tail != 0x97)) + 1
    out[latin] += 0x20
    near = np.flatnonzero((lead == 0xD0) & (tail >= 0x90) & (tail <= 0x9F)) + 1
    out[near] += 0x20
    far = np.flatnonzero((lead == 0xD0) & (tail >= 0xA0) & (tail <= 0xAF)) + 1
    out[far] -= 0x20
    out[far - 1] = 0xD1
    return out


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of 64-bit hashes (multiply-xorshift)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


#: Odd constants that tell apart the steps of the hashes below.
_ODD = np.uint64(0x9E3779B97F4A7C15)
_LENGTH = np.uint64(0xD1B54A32D192ED03)
#: Spans from this many bytes on are hashed one by one.
LONG_SPAN = 512
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def lowered(data: np.ndarray) -> np.ndarray:
    """The bytes with A to Z made small."""
    return _LOWER[data]


def span_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray, seed: int = 0) -> np.ndarray:
    """64-bit hashes of the byte spans [start, end): eight bytes at a time go through a full mixing step.

    Every step depends on all bytes before it and no step is linear, so that no family of strings collides for algebraic reasons.
    """
    length = end - start
    state = mix(length.astype(np.uint64) * _LENGTH + np.uint64(seed))
    if not len(start):
        return state
    eight = np.ndarray(len(data) + 1, "<u8", np.concatenate([data, np.zeros(8, np.uint8)]), strides=(1,))
    open_ = np.flatnonzero((length > 0) & (length < LONG_SPAN))
    at, left = start[open_], length[open_]
    while len(open_):
        chunk = eight[at]
        short = np.flatnonzero(left < 8)
        chunk[short] &= (np.uint64(1) << (left[short] * 8).astype(np.uint64)) - np.uint64(1)
        state[open_] = mix((state[open_] ^ chunk) + _ODD)
        more = np.flatnonzero(left > 8)
        open_, at, left = open_[more], at[more] + 8, left[more] - 8
    for i in np.flatnonzero(length >= LONG_SPAN).tolist():
        state[i] = xxhash.xxh64_intdigest(data[start[i] : end[i]].tobytes(), seed & (2**64 - 1))
    return state


def _joined(a: np.ndarray, b: np.ndarray, tag: np.ndarray | int) -> np.ndarray:
    """Hash of two neighbours in order."""
    return mix(a + mix(b ^ (np.atleast_1d(np.asarray(tag, np.uint64)) * _LENGTH + _ODD)))


def run_hashes(item: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hashes of the sub-sequences [start, end) of hashed items, none of them empty.

    A run is hashed as two blocks of the same power of two that overlap and cover it, and its length; blocks of a power are made of two
    of the power below. Equal hashes mean equal runs, up to 64-bit chance.
    """
    out = np.zeros(len(start), np.uint64)
    if not len(start):
        return out
    size = end - start
    level = np.floor(np.log2(size)).astype(np.int64)
    block = item.astype(np.uint64)
    for k in range(int(level.max()) + 1):
        if k:
            half = 1 << (k - 1)
            block = _joined(block[:-half], block[half:], k)
        at = np.flatnonzero(level == k)
        out[at] = _joined(block[start[at]], block[end[at] - (1 << k)], size[at] + 64)
    return out


def words(data: np.ndarray, offsets: np.ndarray, lower: bool = True, gaps: np.ndarray = _SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words of the texts (by default [^ tab..CR]+; gaps: which bytes part them): 64-bit hashes, starts, ends, and the n+1 offsets of each text's words."""
    if not len(data):
        none = np.zeros(0, np.int64)
        return none.astype(np.uint64), none, none, np.zeros(len(offsets), np.int64)
    space = gaps[data]
    before = np.empty(len(data) + 1, bool)
    before[1:] = space
    before[0] = True
    cuts = offsets[(offsets > 0) & (offsets < len(data))]
    start_flag = ~space & before[:-1]
    start_flag[cuts] = ~space[cuts]
    after = np.empty(len(data), bool)
    after[:-1] = space[1:]
    after[-1] = True
    after[cuts - 1] = True
    start = np.flatnonzero(start_flag)
    end = np.flatnonzero(~space & after) + 1
    hashes = span_hashes(lowered(data) if lower else data, start, end)
    return hashes, start, end, np.searchsorted(start, offsets)


_ROLL = [np.uint64(x | 1) for x in (0xA24BAED4963EE407, 0x9FB21C651E98DF25, 0xD6E8FEB86659FD93, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9)]


def shingles(word: np.ndarray, at: np.ndarray, k: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all k-word runs of every text (with fewer words: the whole sequence) and the n+1 offsets."""
    count = np.diff(at)
    number = np.where(count >= k, count - k + 1, (count > 0).astype(np.int64))
    out_at = np.zeros(len(at), np.int64)
    np.cumsum(number, out=out_at[1:])
    text = np.repeat(np.arange(len(count)), number)
    first = np.arange(out_at[-1]) - out_at[text] + at[text]
    if not len(first):
        return np.zeros(0, np.uint64), out_at
    length = np.minimum(count[text], k)
    padded = np.concatenate([word, np.zeros(k, np.uint64)])
    total = length.astype(np.uint64)
    short = np.flatnonzero(length < k)
    for i in range(k):
        part = padded[first + i] * _ROLL[i % len(_ROLL)]
        if len(short):
            part[short[length[short] <= i]] = 0
        total += part
    return mix(total), out_at
