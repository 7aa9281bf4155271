"""URL filter: rules first, then a character language-model ratio.

Two smoothed variable-order Markov models (orders 0 to ORDER, each order resting on the one below it) are counted over
every URL that a rule allows or blocks. The models hold every context that occurs (up to equal 64-bit hashes): grouped counts that grow with the
distinct contexts of the labelled URLs, gathered as sorted arrays.
A fifth of those URLs, by crc32, is kept from the counts and calibrates the threshold of the log-likelihood difference
for each character, at the least balanced error.

A null URL or one without :// has an empty host and path; an empty URL has a difference of 0. Without rule-labelled URLs
of both kinds the threshold is 0. A difference at the threshold is allowed. Repeated rows are judged alike.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tracewalk.llm.common import mix, steps, text_bytes

ORDER, STRENGTH, STEP = 5, 2.0, 1 << 18
RULES = (("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/"))
_SPLIT = r"(?s)^.*?://([^/?#]*)([^?#]*)"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    return F.coalesce(F.translate(F.regexp_extract(url, _SPLIT, 1), _UPPER, _LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, _SPLIT, 2), F.lit(""))


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """Longest rule that fits, as text, and its verdict; nulls where none does."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for decision, domain, prefix in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == domain) | host.endswith("." + domain)) & path.startswith(prefix)
        name, verdict = F.when(fits, domain + prefix).otherwise(name), F.when(fits, decision).otherwise(verdict)
    return name, verdict


def contexts(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of (context, character) and of the context, for each order (rows) and byte; the URL of each byte.

    Contexts stop at the start of their URL, which counts as a byte 0.
    """
    owner = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    inside = np.arange(len(data)) - offsets[owner]
    joint, alone = np.zeros((ORDER + 1, len(data)), np.uint64), np.zeros((ORDER + 1, len(data)), np.uint64)
    context = np.zeros(len(data), np.uint64)
    byte = data.astype(np.uint64) + np.uint64(1)
    for k in range(ORDER + 1):
        if k:
            before = np.zeros(len(data), np.uint64)
            before[k:] = byte[:-k]
            before[inside < k] = 0
            context = mix(context * np.uint64(0x100000001B3) + before + np.uint64(k))
        base = mix(context + np.uint64(k)) * np.uint64(0x9E3779B97F4A7C15)
        alone[k], joint[k] = mix(base), mix(base + byte)  # a byte is never 0 here
    return joint.view(np.int64), alone.view(np.int64), owner


def counts_of(model: tuple[np.ndarray, np.ndarray], hashes: np.ndarray) -> np.ndarray:
    """Counts (accepted, rejected) of each hash: 0 where the model has none."""
    keys, counts = model
    if not len(keys):
        return np.zeros((2, *hashes.shape), np.int64)
    at = np.minimum(np.searchsorted(keys, hashes), len(keys) - 1)
    return counts[:, at] * (keys[at] == hashes)


def difference(model: tuple[np.ndarray, np.ndarray], data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Log-likelihood of accepted less rejected, by URL and character."""
    joint, alone, owner = contexts(data, offsets)
    p = np.full((2, len(data)), 1 / 256)
    for k in range(ORDER + 1):
        p = (counts_of(model, joint[k]) + STRENGTH * p) / (counts_of(model, alone[k]) + STRENGTH)
    return np.bincount(owner, np.log(p[0]) - np.log(p[1]), len(offsets) - 1) / np.maximum(1, np.diff(offsets))


def fit(labelled: DataFrame) -> tuple[tuple[np.ndarray, np.ndarray], float]:
    """The model (sorted hashes; accepted and rejected counts) and the threshold, from __url and __verdict."""
    held = F.crc32("__url") % 5 == 0

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "__url", STEP):
            joint, alone, owner = contexts(*text_bytes(batch.column(0)))
            blocked = np.array([v == "block" for v in batch.column(1).to_pylist()], bool)[owner]
            keys, place = np.unique(np.concatenate([joint, alone]), return_inverse=True)
            place = place.reshape(-1, len(owner))
            good, bad = (np.bincount(place[:, blocked == x].ravel(), minlength=len(keys)) for x in (False, True))
            yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(good), pa.array(bad)], names=["hash", "good", "bad"])

    counted = labelled.where(~held).mapInArrow(count, "hash long, good long, bad long").groupBy("hash").agg(F.sum("good").alias("good"), F.sum("bad").alias("bad")).toArrow()
    keys, good, bad = (counted.column(c).to_numpy() for c in ("hash", "good", "bad"))
    order = np.argsort(keys)
    model = keys[order], np.stack([good[order], bad[order]])

    def grade(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "__url", STEP):
            bins = np.clip(np.rint(difference(model, *text_bytes(batch.column(0))) * 100), -1000, 1000).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(bins), batch.column(1)], names=["bin", "verdict"])

    rows = labelled.where(held).mapInArrow(grade, "bin long, verdict string").groupBy("bin").agg(F.count_if(F.col("verdict") == "allow").alias("good"), F.count_if(F.col("verdict") == "block").alias("bad")).collect()
    good, bad = np.zeros(2001), np.zeros(2001)
    for r in rows:
        good[r["bin"] + 1000], bad[r["bin"] + 1000] = r["good"], r["bad"]
    if not good.sum() or not bad.sum():
        return model, 0.0
    error = np.append(0, np.cumsum(good))[:2001] / good.sum() + 1 - np.append(0, np.cumsum(bad))[:2001] / bad.sum()
    ties = np.flatnonzero(error <= error.min() + 1e-12)
    return model, float((ties[len(ties) // 2] - 1000.5) / 100)


def filter_urls(pages: DataFrame, url: str = "url", key: str = "page_id", rules=RULES) -> DataFrame:
    """key, host, path, rule, verdict, score and threshold of every row; scoring is narrow."""
    address = F.col(url).cast("string")
    base = pages.select(F.col(key).alias("__key"), F.coalesce(address, F.lit("")).alias("__url"), host_of(address).alias("host"), path_of(address).alias("path"))
    name, verdict = rule_of(F.col("host"), F.col("path"), rules)
    base = base.withColumns({"rule": name, "__verdict": verdict})
    model, threshold = fit(base.select("__url", "__verdict").where("__verdict is not null"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "__url", STEP):
            score = difference(model, *text_bytes(batch.column(1)))
            yield pa.RecordBatch.from_arrays([batch.column(0), *batch.columns[2:], pa.array(score)], names=[key, "host", "path", "rule", "__verdict", "score"])

    scored = base.mapInArrow(run, f"`{key}` {pages.schema[key].dataType.simpleString()}, host string, path string, rule string, __verdict string, score double")
    return scored.select(key, "host", "path", "rule", F.coalesce("__verdict", F.when(F.col("score") >= threshold, "allow").otherwise("block")).alias("verdict"), "score", F.lit(threshold).alias("threshold"))
