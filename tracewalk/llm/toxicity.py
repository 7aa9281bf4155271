"""Toxicity by a factorization machine over hashed terms.

Terms are lower-cased words and their openings of 5, 7 and 9 bytes, hashed into 2^BITS buckets; a repeated term also counts as a
second one. Document counts of every bucket
for each label, over all rows of the fitting sample, select buckets in two ways: those that tell the labels apart on their own, and the most
frequent ones whatever they tell alone, as terms may matter together only. The machine learns a weight and a
vector for each of them, so that pairs of terms count beyond the sum of both.

The sample has fit_rows labelled rows at most, those of the smallest hash of the id, and the machine telling + frequent buckets at most; these bounds are
parameters. Decay and epochs are chosen by the loss on a fifth of a part of the sample. Rows with
crc32(id) mod 5 = 0 are never learnt from. A null or empty text gets the score of the bias; with no labelled row, or with
one label alone, the score is the smoothed share of label 1. Repeated ids in labels count as 1 if any says so; null labels
are left out. Repeated rows are scored alike, a null id is not held out, and clashing extra columns are never touched.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracewalk.llm.common import bounded, fold, lowered, span_hashes, steps, text_bytes, words

BITS, TELLING, FREQUENT, FACTORS, FIT_ROWS, OFTEN = 20, 3072, 1024, 8, 40_000, 3
#: Decays and most epochs to choose from, and rows that the choice is made on at most.
DECAYS, EPOCHS, CHOICE_ROWS = (1e-4, 3e-3, 0.03), 60, 4000
#: Standard errors by which a telling bucket's log-ratio must differ from none.
EVIDENCE = 3.0
_GAPS = np.ones(256, bool)
_GAPS[48:58] = _GAPS[65:91] = _GAPS[97:123] = _GAPS[128:] = False


def terms(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bucket of every term and the text it belongs to (with repeats)."""
    data = fold(data)
    word, start, end, at = words(data, offsets, gaps=_GAPS)
    text = np.repeat(np.arange(len(at) - 1), np.diff(at))
    parts, owners = [word], [text]
    if len(start):
        low = lowered(data)
        for n in (5, 7, 9):
            long = np.flatnonzero(end - start > n)
            parts.append(span_hashes(low, start[long], start[long] + n, n))
            owners.append(text[long])
    return (np.concatenate(parts) >> np.uint64(64 - BITS)).astype(np.int64), np.concatenate(owners)


def distinct_terms(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Text and bucket of the distinct terms, by text; a term that a text has OFTEN times or more counts as a second one."""
    bucket, owner = terms(data, offsets)
    key = np.sort((owner << BITS) + bucket)
    first = np.flatnonzero(np.diff(key, prepend=-1))
    often = key[first][np.diff(first, append=len(key)) >= OFTEN]
    again = (often >> BITS << BITS) + ((often * 40503 + 77) & ((1 << BITS) - 1))
    key = np.sort(np.concatenate([key[first], again]))
    key = key[np.diff(key, prepend=-1) != 0]
    return key >> BITS, key & ((1 << BITS) - 1)


def distinct_pairs(owner: np.ndarray, value: np.ndarray, values: int) -> tuple[np.ndarray, np.ndarray]:
    key = np.sort(owner * values + value)
    key = key[np.diff(key, prepend=-1) != 0]
    return key // values, key % values


class FactorizationMachine:
    """bias + sum of weights + sum over pairs of the inner products of their vectors, for sets of features."""

    def __init__(self, features: int, factors: int = FACTORS, seed: int = 7):
        self.bias, self.weight = 0.0, np.zeros(features)
        self.vector = np.random.default_rng(seed).normal(0, 0.02, (features, factors))

    def margin(self, row: np.ndarray, feature: np.ndarray, rows: int) -> np.ndarray:
        linear = np.bincount(row, self.weight[feature], rows)
        pairs = np.zeros(rows)
        for f in range(self.vector.shape[1]):
            v = self.vector[feature, f]
            pairs += np.bincount(row, v, rows) ** 2 - np.bincount(row, v * v, rows)
        return self.bias + linear + pairs / 2

    def score(self, row: np.ndarray, feature: np.ndarray, rows: int) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.margin(row, feature, rows), -30, 30)))

    def fit(self, row: np.ndarray, feature: np.ndarray, label: np.ndarray, epochs: int = 12, batch: int = 512, rate: float = 0.05, decay: float = 1e-4, seed: int = 7, watch: Callable[[int], None] | None = None) -> FactorizationMachine:
        """Adaptive-gradient descent on the logistic loss; row is sorted. watch is called with the number of epochs done after each."""
        share = (label.sum() + 1) / (len(label) + 2)
        self.bias = float(np.log(share / (1 - share)))
        if not 0 < label.sum() < len(label):
            return self
        start, rng = np.searchsorted(row, np.arange(len(label) + 1)), np.random.default_rng(seed)
        seen_w, seen_v, seen_b = np.full(len(self.weight), 1e-8), np.full(self.vector.shape, 1e-8), 1e-8
        for epoch in range(epochs):
            order = rng.permutation(len(label))
            for a in range(0, len(order), batch):
                pick = order[a : a + batch]
                size = start[pick + 1] - start[pick]
                f = feature[np.arange(size.sum()) + np.repeat(start[pick] - np.cumsum(size) + size, size)]
                r = np.repeat(np.arange(len(pick)), size)
                error = self.score(r, f, len(pick)) - label[pick]
                g = error.mean()
                seen_b += g * g
                self.bias -= rate * g / np.sqrt(seen_b)
                used, back = np.unique(f, return_inverse=True)
                each = error[r] / len(pick)
                g = np.bincount(back, each, len(used)) + decay * self.weight[used]
                seen_w[used] += g * g
                self.weight[used] -= rate * g / np.sqrt(seen_w[used])
                for k in range(self.vector.shape[1]):
                    v = self.vector[f, k]
                    total = np.bincount(r, v, len(pick))
                    g = np.bincount(back, each * (total[r] - v), len(used)) + decay * self.vector[used, k]
                    seen_v[used, k] += g * g
                    self.vector[used, k] -= rate * g / np.sqrt(seen_v[used, k])
            if watch:
                watch(epoch + 1)
        return self


def chosen_settings(row: np.ndarray, feature: np.ndarray, label: np.ndarray, features: int) -> dict:
    """Decay and epochs with the least logistic loss on every fifth row, when the others of CHOICE_ROWS rows at most are fitted."""
    rows = min(len(label), CHOICE_ROWS)
    if not 0 < label[:rows].sum() < rows or rows < 50:
        return {}
    inside = row < rows
    row, feature, label = row[inside], feature[inside], label[:rows]
    held = np.arange(rows) % 5 == 0
    place = np.where(held, np.cumsum(held), np.cumsum(~held)) - 1
    part = held[row]
    best: list[tuple[float, float, int]] = []
    for decay in DECAYS:
        machine = FactorizationMachine(features)

        def watch(epoch: int, machine: FactorizationMachine = machine, decay: float = decay) -> None:
            if epoch % 6 == 0:
                p = np.clip(machine.score(place[row[part]], feature[part], int(held.sum())), 1e-6, 1 - 1e-6)
                loss = -np.where(label[held] > 0, np.log(p), np.log(1 - p)).mean()
                best.append((round(float(loss), 6), decay, epoch))

        machine.fit(place[row[~part]], feature[~part], label[~held], epochs=EPOCHS, decay=decay, watch=watch)
    _, decay, epochs = min(best)
    return {"decay": decay, "epochs": epochs}


def fit(documents: DataFrame, labels: DataFrame, text: str = "text", key: str = "doc_id", label: str = "toxic", fit_rows: int = FIT_ROWS, telling: int = TELLING, frequent: int = FREQUENT) -> tuple[np.ndarray, FactorizationMachine]:
    """Selected feature of every bucket (-1: none) and the fitted machine."""
    learn = labels.select(F.col(key).alias("__key"), F.col(label).cast("int").alias("__label")).where("__key is not null and __label is not null")
    learn = learn.where(F.crc32(F.col("__key").cast("string")) % 5 != 0).groupBy("__key").agg(F.max("__label").alias("__label"))
    learn = learn.orderBy(F.xxhash64("__key"), "__key").limit(fit_rows)
    sample = documents.select(F.col(key).alias("__key"), F.col(text).cast("string").alias("__text")).join(bounded(learn, fit_rows), "__key").select("__key", "__text", "__label")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros((2, 1 << BITS), np.int64)
        rows = np.zeros(2, np.int64)
        for batch in steps(batches, "__text"):
            owner, bucket = distinct_terms(*text_bytes(batch.column(1)))
            mark = batch.column(2).to_numpy() > 0
            rows += [int((~mark).sum()), int(mark.sum())]
            for k in (0, 1):
                seen[k] += np.bincount(bucket[mark[owner] == bool(k)], minlength=1 << BITS)
        some = np.flatnonzero(seen.any(0))
        yield pa.RecordBatch.from_arrays([pa.array(np.append(some, -1)), pa.array(np.append(seen[0, some], rows[0])), pa.array(np.append(seen[1, some], rows[1]))], names=["bucket", "clean", "toxic"])

    counts = sample.mapInArrow(count, "bucket long, clean long, toxic long").groupBy("bucket").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))
    total = counts.where("bucket = -1").collect()
    none, some = (int(total[0]["clean"]), int(total[0]["toxic"])) if total else (0, 0)
    table = np.full(1 << BITS, -1, np.int64)
    if not none or not some:
        return table, FactorizationMachine(1).fit(np.zeros(0, np.int64), np.zeros(0, np.int64), np.repeat([0.0, 1.0], [none, some]))
    share, back = (F.col("toxic") + 0.5) / (some + 1.0), (F.col("clean") + 0.5) / (none + 1.0)
    evidence = F.abs(F.log(share / back)) / F.sqrt(1 / (F.col("toxic") + 0.5) + 1 / (F.col("clean") + 0.5))
    best = counts.where("bucket >= 0").where(evidence >= EVIDENCE).orderBy(F.round(evidence, 9).desc(), "bucket").limit(telling).collect()
    common = counts.where("bucket >= 0").orderBy((F.col("toxic") + F.col("clean")).desc(), "bucket").limit(frequent).collect()
    best = sorted({r["bucket"] for r in best} | {r["bucket"] for r in common})
    table[best] = np.arange(len(best))

    def active(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "__text"):
            owner, feature = features(table, *text_bytes(batch.column(1)))
            cut = np.searchsorted(owner, np.arange(batch.num_rows + 1))
            lists = pa.ListArray.from_arrays(pa.array(cut, pa.int32()), pa.array(feature.astype(np.int32)))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), lists], names=["key", "label", "features"])

    kind = sample.schema["__key"].dataType.simpleString()
    rows = sample.mapInArrow(active, f"key {kind}, label int, features array<int>").toArrow().combine_chunks().sort_by("key")
    lists = rows.column("features").combine_chunks()
    size = np.diff(lists.offsets.to_numpy())
    row, feature, label = np.repeat(np.arange(len(size)), size), lists.flatten().to_numpy().astype(np.int64), (rows.column("label").to_numpy() > 0).astype(float)
    number = max(1, len(best))
    return table, FactorizationMachine(number).fit(row, feature, label, **chosen_settings(row, feature, label, number))


def features(table: np.ndarray, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct selected features of the texts, by text."""
    owner, bucket = distinct_terms(data, offsets)
    feature = table[bucket]
    hit = feature >= 0
    return distinct_pairs(owner[hit], feature[hit], 1 << BITS)


def toxicity(documents: DataFrame, labels: DataFrame, text: str = "text", key: str = "doc_id", label: str = "toxic", fit_rows: int = FIT_ROWS) -> DataFrame:
    """key, held_out, score and predicted for every row; scoring is narrow."""
    table, machine = fit(documents, labels, text, key, label, fit_rows)
    source = documents.select(F.col(key).alias("__key"), F.coalesce(F.crc32(F.col(key).cast("string")) % 5 == 0, F.lit(False)).alias("__held"), F.col(text).cast("string").alias("__text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "__text"):
            owner, feature = features(table, *text_bytes(batch.column(2)))
            score = machine.score(owner, feature, batch.num_rows)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(score), pa.array((score >= 0.5).astype(np.int32))], names=[key, "held_out", "score", "predicted"])

    return source.mapInArrow(run, f"`{key}` {documents.schema[key].dataType.simpleString()}, held_out boolean, score double, predicted int")
