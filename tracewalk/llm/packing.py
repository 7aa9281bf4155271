"""Packing into fixed windows by Karmarkar-Karp multiway differencing.

Every document is its token ids and the end id. Whole windows are cut off it first; what is left over is pooled, POOL remainders
at a time inside a partition, and differenced into as few windows as can hold it: the two partial partitions with the largest imbalances are merged,
the fullest window of one with the emptiest of the other, until one partition is left. Where cutting is
allowed, what a window holds beyond its capacity is cut off and fills the gaps of the others; where it isn't, the window count rises
by one and the differencing is done again. Less than one window of padding is left over for each pool. The plan is
narrow: nothing is shuffled, and a lost task repeats with the same sequence ids.

A null or empty text is the end id alone. Equal remainders are taken in the order of arrival. Repeated rows are packed each
for itself. An empty table gives no pieces. Other columns are passed by.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracewalk.llm.common import steps, text_batches, text_bytes
from tracewalk.llm.tokens import piece_tokenizer, tokenizer_path

WINDOW, POOL, END = 1024, 2048, 0


def difference(sizes: list[int], k: int) -> list[list[int]]:
    """Items of k windows with near-equal sums, by multiway differencing."""
    if not sizes or k < 1:
        return [[] for _ in range(max(k, 0))]
    left: list[int] = [-1] * len(sizes)  # trees of merged windows: leaves are items
    right: list[int] = [-1] * len(sizes)
    # a partial partition: its windows' sums less the least one, largest first, and their trees (those of sum 0 come last and may be absent)
    heap = [(-s, i, np.array([s], np.int64), np.array([i], np.int64)) for i, s in enumerate(sizes)]
    heapq.heapify(heap)
    order = len(sizes)
    while len(heap) > 1:
        _, _, a, ta = heapq.heappop(heap)
        _, _, b, tb = heapq.heappop(heap)
        both = len(a) + len(b) - k
        if both <= 0:
            total, tree = np.concatenate([a, b]), np.concatenate([ta, tb])
        else:
            # a's last `both` windows meet b's last ones, the smaller of a with the larger of b
            tail_a, tail_b = ta[len(a) - both :], tb[len(b) - both :][::-1]
            first = len(left)
            left.extend(tail_a.tolist())
            right.extend(tail_b.tolist())
            total = np.concatenate([a[: len(a) - both], a[len(a) - both :] + b[len(b) - both :][::-1], b[: len(b) - both]])
            tree = np.concatenate([ta[: len(a) - both], np.arange(first, first + both), tb[: len(b) - both]])
        turn = np.argsort(-total, kind="stable")
        total, tree = total[turn], tree[turn]
        if len(total) == k:
            total = total - total[-1]
        heapq.heappush(heap, (-int(total[0] - (total[-1] if len(total) == k else 0)), order, total, tree))
        order += 1
    out = []
    for node in heap[0][3].tolist():
        items, stack = [], [node]
        while stack:
            x = stack.pop()
            if x < len(sizes):
                items.append(x)
            else:
                stack += [left[x], right[x]]
        out.append(sorted(items))
    return out + [[] for _ in range(k - len(out))]


def pack(sizes: list[int], capacity: int = WINDOW, cut: bool = True) -> list[list[tuple[int, int, int]]]:
    """Windows of (item, first token, tokens), none over capacity."""
    k = max(1, -(-sum(sizes) // capacity))
    while True:
        windows = [[(i, 0, sizes[i]) for i in items] for items in difference(sizes, k)]
        load = [sum(n for *_, n in w) for w in windows]
        if max(load) <= capacity:
            return [w for w in windows if w]
        if cut:
            break
        k += 1
    spare: list[tuple[int, int, int]] = []
    for w, total in zip(windows, load, strict=True):
        over = total - capacity
        while over > 0:
            i, at, n = w.pop()
            give = min(over, n)
            if n > give:
                w.append((i, at, n - give))
            spare.append((i, at + n - give, give))
            over -= give
    gaps = sorted(((capacity - total, j) for j, total in enumerate(load) if total < capacity), key=lambda g: (-g[0], g[1]))
    spare.sort(key=lambda p: (-p[2], p[0], p[1]))
    at = 0
    for gap, j in gaps:
        while gap and at < len(spare):
            i, start, n = spare[at]
            take = min(gap, n)
            windows[j].append((i, start, take))
            gap -= take
            if take == n:
                at += 1
            else:
                spare[at] = (i, start + take, n - take)
    return [w for w in windows if w]


def pack_documents(df: DataFrame, text: str = "text", key: str = "doc_id", window: int = WINDOW, pool: int = POOL, end: int = END, cut: bool = True, json_path: str | None = None, rank_path: str | None = None) -> DataFrame:
    """A row for each piece: key, start, length, ids_crc32, doc_tokens, sequence_id, offset."""
    json_path, rank_path = json_path or tokenizer_path("byte_bpe_50k.json"), rank_path or tokenizer_path("byte_bpe_50k.tiktoken")
    text_batches(df.sparkSession)
    source = df.select(F.col(key).alias("__key"), F.col(text).cast("string").alias("__text"))
    names = [key, "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        context = TaskContext.get()
        sequence = (context.partitionId() if context else 0) << 33
        tokenizer = piece_tokenizer(json_path, rank_path)
        kept: list[tuple] = []  # key, first token, ids, tokens of the document
        kind = None

        def rows(pieces: list[tuple]) -> pa.RecordBatch:
            columns = list(zip(*pieces, strict=True))
            return pa.RecordBatch.from_arrays([pa.array(columns[0], kind), *(pa.array(c, pa.int64()) for c in columns[1:])], names=names)

        def close() -> list[tuple]:
            nonlocal sequence
            out = []
            for w in pack([len(x[2]) for x in kept], window, cut):
                offset = 0
                for i, at, n in w:
                    name, first, ids, total = kept[i]
                    out.append((name, first + at, n, zlib.crc32(ids[at : at + n].tobytes()), total, sequence, offset))
                    offset += n
                sequence += 1
            kept.clear()
            return out

        for batch in steps(batches, "__text", keep=True):
            kind = batch.schema.field(0).type
            count, ids = tokenizer.encode(*text_bytes(batch.column(1)))
            stop = np.cumsum(count)
            pieces = []
            for name, b, n in zip(batch.column(0).to_pylist(), stop.tolist(), count.tolist(), strict=True):
                own = np.append(ids[b - n : b], end).astype("<u4")
                whole = len(own) // window * window
                for at in range(0, whole, window):
                    pieces.append((name, at, window, zlib.crc32(own[at : at + window].tobytes()), n + 1, sequence, 0))
                    sequence += 1
                if whole < len(own):
                    kept.append((name, whole, own[whole:], n + 1))
                    if len(kept) >= pool:
                        pieces += close()
            if pieces:
                yield rows(pieces)
        if kept:
            yield rows(close())

    return source.mapInArrow(run, f"`{key}` {df.schema[key].dataType.simpleString()}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long")
