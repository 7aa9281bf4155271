"""Benchmark decontamination: BM25 over an inverted index of test items, with block-max pruning.

Every text is cut into overlapping passages, each at least as long as the longest item wherever that lies. An item's score for a passage
is the BM25 sum over their common terms as a share of the item's score for itself, so that one threshold serves all
items. Document frequencies, item count and lengths are those of the whole benchmark, however many shards it has. Pruning is safe: terms are processed as in dynamic pruning by maximal impact. Each item's frequent terms, with less than
half the threshold together, can't lift a passage over it alone; the others' block maxima must reach the rest in a block of items
before the block is opened, and their exact sum before an item is scored in full. All passages of an Arrow slice take
each step together. Retrieved pairs are verified: enough of the question's word runs, and of the answer's words in order.

An item's last sentence is its answer and what precedes it its question (a single sentence is cut after two thirds of its words).
Null or empty items and texts match nothing; equal items are all reported. The index is built on the driver from shard_items
items at most and a larger benchmark is taken in several shards. Ties have no effect, as all above the threshold are kept.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracewalk.llm.common import fold, shingles, steps, text_bytes, words, written

K1, B, THRESHOLD, BLOCK, QUESTION, ANSWER, SHARD = 1.2, 0.75, 0.5, 8, 0.6, 0.6, 50_000
_GAPS = np.ones(256, bool)
_GAPS[48:58] = _GAPS[65:91] = _GAPS[97:123] = _GAPS[128:] = False
_SENTENCE = re.compile(r"(?<=[.!?])\s+")


def _word_hashes(texts: list[str]) -> list[np.ndarray]:
    data, offsets = text_bytes(pa.array(texts, pa.string()))
    word, _, _, at = words(fold(data), offsets, gaps=_GAPS)
    return [word[a:b] for a, b in zip(at[:-1], at[1:], strict=True)]


def split_item(text: str) -> tuple[str, str]:
    parts = _SENTENCE.split(text.strip())
    if len(parts) > 1:
        return " ".join(parts[:-1]), parts[-1]
    w = text.split()
    cut = max(1, len(w) * 2 // 3)
    return " ".join(w[:cut]), " ".join(w[cut:])


def _runs(word: np.ndarray, k: int) -> np.ndarray:
    return shingles(word, np.array([0, len(word)]), k)[0]


class Statistics(NamedTuple):
    """Of a whole benchmark: items, mean and largest number of words, and the sorted terms of interest with the items that hold them."""

    items: int
    mean: float
    span: int
    terms: np.ndarray
    df: np.ndarray


class ItemIndex:
    """Impacts of every term of the items, with block maxima and each term's part in the pruning; statistics: of all shards, where there are more."""

    def __init__(self, items: list[tuple[int, str]], threshold: float = THRESHOLD, statistics: Statistics | None = None):
        items = [(i, t) for i, t in items if t]
        self.threshold = threshold
        whole = _word_hashes([t for _, t in items])
        keep = [n for n, w in enumerate(whole) if len(w)]
        self.ids = [items[n][0] for n in keep]
        self.texts, self.item_words = [items[n][1] for n in keep], [whole[n] for n in keep]
        n = len(keep)
        self.span = max((len(w) for w in self.item_words), default=1)
        owner = np.repeat(np.arange(n), [len(w) for w in self.item_words])
        every = np.concatenate(self.item_words) if n else np.zeros(0, np.uint64)
        self.terms, code = np.unique(every, return_inverse=True)
        pair, tf = np.unique(code * max(n, 1) + owner, return_counts=True)
        term, item = pair // max(n, 1), pair % max(n, 1)
        df = np.bincount(term, minlength=len(self.terms))
        length = np.array([len(w) for w in self.item_words], float)
        number, mean = n, length.mean() if n else 1
        if statistics is not None:
            number, mean, self.span = statistics.items, statistics.mean, statistics.span
            df = statistics.df[np.searchsorted(statistics.terms, self.terms)] if n else df
        idf = np.log(1 + (number - df + 0.5) / (df + 0.5))
        impact = idf[term] * tf * (K1 + 1) / (tf + K1 * (1 - B + B * length[item] / max(mean, 1)))
        impact /= np.maximum(np.bincount(item, impact, n), 1e-12)[item]
        order = np.lexsort((term, -df[term], item))
        upto = np.cumsum(impact[order])
        start = np.searchsorted(item[order], np.arange(n))
        upto -= (upto - impact[order])[start][item[order]] if n else 0
        minor = np.zeros(len(pair), bool)
        minor[order] = upto < threshold / 2
        self.needed = threshold - np.bincount(item, impact * minor, n) - 1e-9  # what an item's other terms must reach
        major = ~minor
        self.all = self._postings(term, item, impact)
        self.major = self._postings(term[major], item[major], impact[major])
        block = item[major] // BLOCK
        key, back = np.unique(term[major] * (n // BLOCK + 1) + block, return_inverse=True)
        top = np.zeros(len(key))
        np.maximum.at(top, back, impact[major])
        self.blocks = self._postings(key // (n // BLOCK + 1), key % (n // BLOCK + 1), top)
        self.block_needed = np.full(n // BLOCK + 1, np.inf)
        np.minimum.at(self.block_needed, np.arange(n) // BLOCK, self.needed)
        halves = [split_item(t) for t in self.texts]
        self.questions = [np.unique(_runs(w, min(5, max(1, len(w))))) for w in _word_hashes([q for q, _ in halves])]
        self.question_runs = [min(5, max(1, len(w))) for w in _word_hashes([q for q, _ in halves])]
        self.answers = _word_hashes([a for _, a in halves])
        size = 1 << 18
        self.table = np.full(size, -1, np.int64)
        self.table[(self.terms & np.uint64(size - 1)).astype(np.int64)] = np.arange(len(self.terms))
        self.clash = len(np.unique(self.terms & np.uint64(size - 1))) < len(self.terms)

    def _postings(self, term: np.ndarray, what: np.ndarray, impact: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        order = np.argsort(term, kind="stable")
        return np.searchsorted(term[order], np.arange(len(self.terms) + 1)), what[order], impact[order]

    def term_of(self, word: np.ndarray) -> np.ndarray:
        """Number of each word's term, or -1."""
        if not len(self.terms):
            return np.full(len(word), -1)
        if self.clash:
            at = np.minimum(np.searchsorted(self.terms, word), len(self.terms) - 1)
        else:
            at = self.table[(word & np.uint64(len(self.table) - 1)).astype(np.int64)]
        return np.where((at >= 0) & (self.terms[at] == word), at, -1)

    @staticmethod
    def _expand(postings: tuple, term: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        start, what, impact = postings
        size = start[term + 1] - start[term]
        at = np.arange(size.sum()) + np.repeat(start[term] - np.cumsum(size) + size, size)
        return np.repeat(np.arange(len(term)), size), what[at], impact[at]

    @staticmethod
    def _sums(key: np.ndarray, value: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        order = np.argsort(key, kind="stable")
        key = key[order]
        first = np.flatnonzero(np.diff(key, prepend=-1))
        return key[first], np.add.reduceat(value[order], first) if len(first) else np.zeros(0)

    def retrieve(self, passage: np.ndarray, term: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(passage, item, score) of all pairs at the threshold; the input is distinct (passage, term) pairs, by passage."""
        n, n_blocks = len(self.ids), len(self.block_needed)
        row, block, top = self._expand(self.blocks, term)
        key, bound = self._sums(passage[row] * n_blocks + block, top)
        opened = key[bound >= self.block_needed[key % n_blocks]]
        none = np.zeros(0, np.int64)
        if not len(opened):
            return none, none, np.zeros(0)
        live = np.zeros(int(passage.max()) + 1, bool)
        live[opened // n_blocks] = True
        passage, term = passage[live[passage]], term[live[passage]]
        row, item, impact = self._expand(self.major, term)
        mine = passage[row] * n_blocks + item // BLOCK
        at = np.minimum(np.searchsorted(opened, mine), len(opened) - 1)
        keep = opened[at] == mine
        key, part = self._sums(passage[row[keep]] * n + item[keep], impact[keep])
        key = key[part >= self.needed[key % n]]
        if not len(key):
            return none, none, np.zeros(0)
        live[:] = False
        live[key // n] = True
        passage, term = passage[live[passage]], term[live[passage]]
        row, item, impact = self._expand(self.all, term)
        mine = passage[row] * n + item
        at = np.minimum(np.searchsorted(key, mine), len(key) - 1)
        keep = key[at] == mine
        key, score = self._sums(mine[keep], impact[keep])
        good = score >= self.threshold - 1e-9
        return key[good] // n, key[good] % n, score[good]

    def verify(self, item: int, word: np.ndarray) -> tuple[float, float]:
        """Share of the question's word runs in the passage, and of the answer's words that it has in order."""
        runs = self.questions[item]
        question = np.isin(runs, _runs(word, self.question_runs[item])).mean() if len(runs) else 1.0
        answer = self.answers[item]
        if not len(answer):
            return float(question), 1.0
        best, places = 0, {}
        for i, w in enumerate(word.tolist()):
            places.setdefault(w, []).append(i)
        run: dict[int, int] = {}
        for w in answer.tolist():  # longest run of the answer inside the passage
            run = {i: run.get(i - 1, 0) + 1 for i in places.get(w, ())}
            best = max(best, max(run.values(), default=0))
        return float(question), best / len(answer)


def passages(at: np.ndarray, span: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Text, first and last word (exclusive) of passages of 2 * span words that start every span words."""
    count = np.diff(at)
    number = np.maximum(1, -(-count // span) - 1) * (count > 0)
    text = np.repeat(np.arange(len(count)), number)
    k = np.arange(number.sum()) - np.repeat(np.cumsum(number) - number, number)
    first = at[text] + k * span
    return text, first, np.minimum(first + 2 * span, at[text + 1])


def _statistics(tests: DataFrame) -> tuple[DataFrame, tuple]:
    """term and df over all items (written), and item count, mean and largest length."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "text"):
            found = _word_hashes(batch.column(batch.schema.get_field_index("text")).to_pylist())
            distinct = [np.unique(w) for w in found]
            sizes = np.array([len(w) for w in found if len(w)], np.int64)
            term = np.concatenate([*distinct, np.zeros(0, np.uint64)]).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(term), pa.array(np.zeros(len(term), np.int64)), pa.array(np.zeros(len(term), bool))], names=["term", "words", "whole"])
            yield pa.RecordBatch.from_arrays([pa.array(np.zeros(len(sizes), np.int64)), pa.array(sizes), pa.array(np.ones(len(sizes), bool))], names=["term", "words", "whole"])

    seen = written(tests.select("text").mapInArrow(run, "term long, words long, whole boolean"), "item-terms")
    one = seen.where("whole").agg(F.count("*"), F.avg("words"), F.max("words")).first()
    return seen.where("not whole").groupBy("term").agg(F.count("*").alias("df")), (int(one[0]), float(one[1] or 1), int(one[2] or 1))


def indexes(benchmark: DataFrame, item: str = "item_id", item_text: str = "text", threshold: float = THRESHOLD, shard_items: int = SHARD) -> Iterator[ItemIndex]:
    """An index for each shard of the benchmark, all with the statistics of the whole."""
    tests = benchmark.select(F.col(item).cast("long").alias("item"), F.col(item_text).cast("string").alias("text")).where("text is not null and text != ''")
    shards = max(1, -(-tests.count() // shard_items))
    if shards > 1:
        df, whole = _statistics(tests)
        df = written(df, "item-df")
    for shard in range(shards):
        rows = [(r["item"], r["text"]) for r in tests.where(F.pmod(F.xxhash64("item", "text"), F.lit(shards)) == shard).orderBy("item", "text").collect()]
        if shards == 1:
            yield ItemIndex(rows, threshold)
            continue
        mine = np.unique(np.concatenate([*_word_hashes([t for _, t in rows]), np.zeros(0, np.uint64)]))
        found = df.join(df.sparkSession.createDataFrame(pa.table({"term": mine.view(np.int64)})), "term").toArrow()
        term, count = found.column("term").to_numpy().view(np.uint64), found.column("df").to_numpy()
        order = np.argsort(term)
        yield ItemIndex(rows, threshold, Statistics(*whole, term[order], count[order]))


def matches(df: DataFrame, benchmark: DataFrame, text: str = "text", item: str = "item_id", item_text: str = "text", threshold: float = THRESHOLD, shard_items: int = SHARD) -> DataFrame:
    """df's columns as c0, c1, ... and __hits, an array of the verified (item, score, question, answer, first word, last word).

    Shards follow one another row by row, each one's rows written before the next, so that every row of df stays one row.
    """
    own = df.select(*(F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(df.columns)))
    place, hits = f"c{df.columns.index(text)}", []
    for k, index in enumerate(indexes(benchmark, item, item_text, threshold, shard_items)):
        if k:
            own = written(own, "shard-hits")
        own = _scan(own, index, place).withColumnRenamed("__hits", f"h{k}")
        hits.append(f"h{k}")
    return own.select(*(c for c in own.columns if c not in hits), F.concat(*hits).alias("__hits"))


_HIT = pa.struct([("item", pa.int64()), ("score", pa.float64()), ("question", pa.float64()), ("answer", pa.float64()), ("first_word", pa.int64()), ("last_word", pa.int64())])


def _scan(df: DataFrame, index: ItemIndex, text: str) -> DataFrame:
    """df and the hits of its texts as __hits."""
    source = df.withColumn("__text", F.col(text).cast("string"))
    place = len(df.columns)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "__text"):
            data, offsets = text_bytes(batch.column(place))
            word, _, _, at = words(fold(data), offsets, gaps=_GAPS)
            owner, first, last = passages(at, index.span)
            hits: list[list] = [[] for _ in range(batch.num_rows)]
            term = index.term_of(word)
            found = np.flatnonzero(term >= 0)
            if len(found) and len(first):
                lo, hi = np.searchsorted(last, found, "right"), np.searchsorted(first, found, "right")
                size = hi - lo
                passage = np.arange(size.sum()) + np.repeat(lo - np.cumsum(size) + size, size)
                pair = np.sort(passage * len(index.terms) + np.repeat(term[found], size))
                pair = pair[np.diff(pair, prepend=-1) != 0]
                for p, i, score in zip(*index.retrieve(pair // len(index.terms), pair % len(index.terms)), strict=True):
                    question, answer = index.verify(int(i), word[first[p] : last[p]])
                    if question >= QUESTION and answer >= ANSWER:
                        t = int(owner[p])
                        hits[t].append({"item": index.ids[i], "score": float(score), "question": question, "answer": answer, "first_word": int(first[p] - at[t]), "last_word": int(last[p] - at[t])})
            yield pa.RecordBatch.from_arrays([*batch.columns[:place], pa.array(hits, pa.list_(_HIT))], names=[*batch.schema.names[:place], "__hits"])

    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in df.schema.fields)
    return source.mapInArrow(run, f"{fields}, __hits array<struct<item:bigint,score:double,question:double,answer:double,first_word:bigint,last_word:bigint>>")


def contamination(df: DataFrame, benchmark: DataFrame, text: str = "text", key: str = "doc_id", **options) -> DataFrame:
    """key, contaminated, n_items, items (sorted ids, comma between) and best score of every row, repeated and null keys among them; narrow for each shard."""
    rows = matches(df.select(F.col(f"`{key}`").alias("key"), F.col(f"`{text}`").alias("text")), benchmark, "text", **options)
    items = F.array_sort(F.array_distinct(F.transform("__hits", lambda h: h["item"])))
    return rows.select(F.col("c0").alias(key), (F.size("__hits") > 0).alias("contaminated"), F.size(items).alias("n_items"), F.array_join(F.transform(items, lambda x: x.cast("string")), ",").alias("items"), F.coalesce(F.array_max(F.transform("__hits", lambda h: h["score"])), F.lit(0.0)).alias("best_score"))


def clean(df: DataFrame, benchmark: DataFrame, text: str = "text", **options) -> DataFrame:
    """Rows of df without any verified hit, with df's columns."""
    found = matches(df, benchmark, text, **options).where(F.size("__hits") == 0)
    return found.select(*(F.col(f"c{i}").alias(c) for i, c in enumerate(df.columns)))
