"""Dedup of repeated runs: winnowed fingerprints, joined positions, matches extended both ways, later runs deleted.

A run of min_words words is a window, wherever it begins and ends in a line. Of the hashes of its shorter runs (a third of
min_words words each) every window selects the least; equal windows select equal runs, so that every repeated window shares a
fingerprint. Neighbouring windows that select the same place form a group, the words of which reach as far to both sides as any
window around that place: equal groups are whole matches and are compared by one hash. Only one group of each content is opened, and
only where its fingerprint has other contents too: its windows are compared one by one. Every window but its first occurrence, in
order of (id, hash of the text, word), is deleted, so that deleted runs are matches extended as far as they go on both sides.

Hashes of lines in place of runs of words can't find a passage that begins or ends inside a line, hence the smaller units. Words compare exactly (case counts, white
space doesn't). Of the white space around a deleted run, that before it stays. A null text stays null and an empty one empty. Rows with a null
id are left alone; rows of one id and one text are one document and treated alike. A run repeated inside one text is
deleted there too, but no word of the first occurrence, even where both overlap. Texts below min_words words are never changed. Equal
ids with different texts go by the hash of the text. Other columns are kept, whatever their names, but for n_words and n_removed, which are replaced.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tracewalk.llm.common import light, lookup, run_hashes, steps, text_bytes, words, written

MIN_WORDS, BROADCAST_NUMBERS = 50, 4_000_000


def least(value: np.ndarray, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """Place of the (leftmost) least value in each [first, last]."""
    if not len(first):
        return first
    levels = [np.arange(len(value))]
    width = int((last - first).max()) + 1
    while (2 << (len(levels) - 1)) <= width:
        below, half = levels[-1], 1 << (len(levels) - 1)
        a, b = below[: len(below) - half], below[half:]
        levels.append(np.where(value[b] < value[a], b, a))
    level = np.floor(np.log2(last - first + 1)).astype(np.int64)
    out = np.empty(len(first), np.int64)
    for k in range(len(levels)):
        at = np.flatnonzero(level == k)
        a, b = levels[k][first[at]], levels[k][last[at] - (1 << k) + 1]
        out[at] = np.where(value[b] < value[a], b, a)
    return out


def groups(word: np.ndarray, at: np.ndarray, min_words: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of the groups of windows that select one place: text, first word in the buffer, windows, hash of the selected run."""
    run = max(1, min_words // 3)
    number = np.maximum(0, np.diff(at) - min_words + 1)
    owner = np.repeat(np.arange(len(number)), number)
    first = np.arange(number.sum()) - np.repeat(np.cumsum(number) - number, number) + at[owner]
    if not len(first):
        none = np.zeros(0, np.int64)
        return none, none, none, none
    begin = np.arange(len(word) - run + 1)
    hashes = run_hashes(word, begin, begin + run)
    chosen = least(hashes, first, first + min_words - run)
    opens = np.flatnonzero(np.diff(chosen, prepend=-1))  # selections only move ahead
    return owner[opens], first[opens], np.diff(opens, append=len(first)), hashes[chosen[opens]].view(np.int64)


def prints(source: DataFrame, min_words: int) -> DataFrame:
    """print, content (hash of all words of the group), key, mark, start and size (windows) of every group, from __key, __mark and __text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "__text"):
            word, _, _, at = words(*text_bytes(batch.column(2)), lower=False)
            owner, first, size, mine = groups(word, at, min_words)
            if len(owner):
                content = run_hashes(word, first, first + size + min_words - 1).view(np.int64)
                rows = pa.array(owner)
                yield pa.RecordBatch.from_arrays([pa.array(mine), pa.array(content), batch.column(0).take(rows), batch.column(1).take(rows), pa.array((first - at[owner]).astype(np.int32)), pa.array(size.astype(np.int32))], names=["print", "content", "key", "mark", "start", "size"])

    return source.mapInArrow(run, f"print long, content long, key {source.schema['__key'].dataType.simpleString()}, mark long, start int, size int")


def opened_windows(source: DataFrame, opened: DataFrame, min_words: int) -> DataFrame:
    """content, key, mark and start of every window of the opened groups (key, mark, start, size)."""
    per_text = opened.groupBy("key", "mark").agg(F.collect_list(F.struct("start", "size")).alias("groups"))
    per_text = light(written(per_text, "run-opened"), 2 + 2 * F.size("groups"), BROADCAST_NUMBERS)
    texts = source.join(per_text, (F.col("__key") == F.col("key")) & (F.col("__mark") == F.col("mark"))).select("__key", "__mark", "__text", "groups")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "__text"):
            word, _, _, at = words(*text_bytes(batch.column(2)), lower=False)
            lists = batch.column(3)
            flat = lists.flatten()
            owner = np.repeat(np.arange(batch.num_rows), np.diff(lists.offsets.to_numpy()))
            size = flat.field("size").to_numpy().astype(np.int64)
            begin = flat.field("start").to_numpy().astype(np.int64)
            start = np.repeat(begin, size) + np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
            owner = np.repeat(owner, size)
            first = start + at[owner]
            rows = pa.array(owner)
            yield pa.RecordBatch.from_arrays([pa.array(run_hashes(word, first, first + min_words).view(np.int64)), batch.column(0).take(rows), batch.column(1).take(rows), pa.array(start.astype(np.int32))], names=["content", "key", "mark", "start"])

    return texts.mapInArrow(run, f"content long, key {source.schema['__key'].dataType.simpleString()}, mark long, start int")


def repeated_runs(source: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """From __key, __mark (hash of the text) and __text: __key, __mark and the sorted first and last words (exclusive) of the runs to delete."""
    found = written(prints(source, min_words), "run-prints")
    several = found.groupBy("print").agg(F.count("*").alias("rows")).where("rows > 1")
    found = written(lookup(found, written(several, "run-repeated"), ["print"], "rows"), "run-groups")
    place = F.struct("key", "mark", "start")
    heads = written(found.groupBy("print", "content").agg(F.min(place).alias("head"), F.max("size").alias("size"), F.count("*").alias("rows")), "run-heads")
    kinds = heads.groupBy("print").agg(F.count("*").alias("rows")).where("rows > 1")
    # the first group of each content stands for all of them: the others repeat it as a whole
    alike = (F.col("key") == F.col("head.key")) & (F.col("mark") == F.col("head.mark"))
    followers = lookup(found, heads.where("rows > 1").select("print", "content", "head", "rows"), ["print", "content"], "rows").where(~(alike & (F.col("start") == F.col("head.start"))))
    followers = written(followers.withColumn("alike", alike), "run-followers")
    whole = followers.where(~F.col("alike")).select("key", "mark", F.col("start").alias("first"), (F.col("start") + F.col("size") + (min_words - 1)).alias("last"))
    own = followers.where("alike")
    opened = lookup(heads.select("print", "head", "size"), written(kinds, "run-kinds"), ["print"], "rows").select("head.key", "head.mark", "head.start", "size")
    opened = opened.unionByName(own.select("key", "mark", "start", "size")).unionByName(own.select("head.key", "head.mark", "head.start", "size")).distinct()
    windows = written(opened_windows(source, opened, min_words), "run-windows")
    origin = windows.groupBy("content").agg(F.min(place).alias("origin"), F.count("*").alias("rows")).where("rows > 1")
    same = (F.col("key") == F.col("origin.key")) & (F.col("mark") == F.col("origin.mark"))
    later = lookup(windows, written(origin, "run-origins"), ["content"], "rows").where(~(same & (F.col("start") == F.col("origin.start"))))
    later = later.select("key", "mark", F.when(same, F.greatest("start", F.col("origin.start") + min_words)).otherwise(F.col("start")).alias("first"), (F.col("start") + min_words).alias("last"))
    every = whole.unionByName(later)
    # runs of one text that touch become one: `upto` is the furthest end of those that begin before
    along = Window.partitionBy("key", "mark").orderBy("first", "last").rowsBetween(Window.unboundedPreceding, -1)
    opens = every.withColumn("upto", F.max("last").over(along)).withColumn("opens", F.col("upto").isNull() | (F.col("first") > F.col("upto")))
    number = Window.partitionBy("key", "mark").orderBy("first", "last").rowsBetween(Window.unboundedPreceding, 0)
    merged = opens.withColumn("run", F.sum(F.col("opens").cast("int")).over(number)).groupBy("key", "mark", "run").agg(F.min("first").alias("first"), F.max("last").alias("last"))
    runs = merged.groupBy("key", "mark").agg(F.array_sort(F.collect_list("first")).alias("__first"), F.array_sort(F.collect_list("last")).alias("__last"))
    return runs.withColumnsRenamed({"key": "__key", "mark": "__mark"})


def _without(data: bytes, start: np.ndarray, end: np.ndarray, first: list[int], last: list[int]) -> bytes:
    """data without the words of the runs; the white space before a run stays, that behind it goes (at the end of a text, the other way round)."""
    out, upto = [], 0
    for a, b in zip(first, last, strict=True):
        if b < len(start):
            out.append(data[upto : start[a]])
            upto = start[b]
        else:
            out.append(data[upto : end[a - 1]] if a else b"")
            upto = end[b - 1] if a else len(data)
    return b"".join([*out, data[upto:]])


def dedup_runs(df: DataFrame, text: str = "text", key: str = "doc_id", min_words: int = MIN_WORDS) -> DataFrame:
    """df with later repeats of any run of min_words words deleted from its text, and n_words (as it was) and n_removed.

    The first occurrence is that of the least (id, hash of the text, word). Rows of one id and text are treated alike, rows with
    a null id are left alone, a text of which no word is left becomes empty.
    """
    names = [c for c in df.columns if c not in ("n_words", "n_removed")]
    own = [f"c{i}" for i in range(len(names))]  # no name of df can clash with one used here
    place, mark = names.index(text), own[names.index(key)]
    base = df.select(*((F.col(f"`{c}`").cast("string") if c == text else F.col(f"`{c}`")).alias(o) for c, o in zip(names, own, strict=True)))
    body = F.col(own[place])
    source = base.select(F.col(mark).alias("__key"), F.xxhash64(body).alias("__mark"), body.alias("__text")).where("__key is not null and __text is not null")
    runs = written(repeated_runs(source, min_words), "runs")
    # a few changed texts meet their runs where they are; many are sent, with their runs, to other tasks
    joined = base.join(light(runs, 2 + 2 * F.size("__first"), BROADCAST_NUMBERS), (F.col(mark) == F.col("__key")) & (F.xxhash64(body) == F.col("__mark")), "left").select(*own, "__first", "__last")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, own[place]):
            column = batch.column(place)
            data, offsets = text_bytes(column)
            _, start, end, at = words(data, offsets, lower=False)
            removed, change, cut = np.zeros(batch.num_rows, np.int64), np.zeros(batch.num_rows, bool), []
            first, last = batch.column(len(own)), batch.column(len(own) + 1)
            for i in np.flatnonzero(first.is_valid().to_numpy(zero_copy_only=False)).tolist():
                a, b = first[i].as_py(), last[i].as_py()
                mine = slice(at[i], at[i + 1])
                cut.append(_without(data[offsets[i] : offsets[i + 1]].tobytes(), start[mine] - offsets[i], end[mine] - offsets[i], a, b).decode())
                removed[i], change[i] = sum(b) - sum(a), True
            texts = column if not cut else pc.replace_with_mask(column, pa.array(change), pa.array(cut, column.type))
            yield pa.RecordBatch.from_arrays([*(texts if j == place else c for j, c in enumerate(batch.columns[: len(own)])), pa.array(np.diff(at)), pa.array(removed)], names=[*own, "n_words", "n_removed"])

    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in base.schema.fields)
    return joined.mapInArrow(run, f"{fields}, n_words long, n_removed long").select(*(F.col(o).alias(c) for c, o in zip(names, own, strict=True)), "n_words", "n_removed")
