"""Language identification by Bayesian evidence fusion.

Four kinds of evidence meet in one posterior for each row: the likelihood of the text under byte-trigram models, the language
that the row's markup declares, the suffix of its address, and the prior of its host. The models are counted over all
rows, with the declared language as a noisy label. How far declarations and suffixes can be trusted, and the host
priors, come from grouped counts of the languages that the text models alone choose; a host's prior rests on its
suffix's, which rests on the prior of all rows.

The languages are all primary tags that are declared (en of en-US; two or three letters), in order of count and then name; most_languages bounds them above the
number of languages that have a two-letter tag. Declarations and suffixes beyond the most_values most frequent ones count as not seen before. A null
declaration, suffix or host is a value of its own; a null or empty text has no text evidence, so its likelihood is even. Ties
go to the first language in that order. An empty table, or one without any declaration, gives language und with confidence 0.
A row is accepted if it has letters, its confidence reaches min_confidence, and (if wanted is given) its language is
among those wanted. Other columns are kept as they are, whatever their names; result columns replace those of their name.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from html import unescape

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tracewalk.llm.common import bounded, steps, text_batches, text_bytes, written

BITS, EVIDENCE, HOST_WEIGHT, MIN_CONFIDENCE = 16, 40.0, 20.0, 0.5
_PRIMARY = r"^([a-z]{2,3})(?:[-_].*)?$"
#: Of a row: likelihoods of its text; the same and that of its declaration; prior by its suffix.
_ARRAYS = ("__evidence", "__declared_evidence", "__suffix_prior")
_LETTER = np.zeros(256, bool)
_LETTER[65:91] = _LETTER[97:123] = _LETTER[128:] = True


def trigrams(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Slot of every byte trigram inside a text, lower-cased, and its text."""
    if len(data) < 3:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    low = np.where((data >= 65) & (data <= 90), data + 32, data).astype(np.uint32)
    slot = (((low[:-2] << 16 | low[1:-1] << 8 | low[2:]) * np.uint32(2654435761)) >> np.uint32(32 - BITS)).astype(np.int64)
    owner = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    inside = owner[:-2] == owner[2:]
    return slot[inside], owner[:-2][inside]


def _fit_text(source: DataFrame, languages: list[str]) -> np.ndarray:
    """Log-probability of each slot under each language, counted over all rows."""
    place = {x: i for i, x in enumerate(languages)}

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[int, np.ndarray] = {}  # only of the languages that a task meets
        for batch in steps(batches, "__text"):
            mark = np.array([place.get(x, -1) for x in batch.column(1).to_pylist()])
            slot, owner = trigrams(*text_bytes(batch.column(0)))
            mine = mark[owner]
            for k in np.unique(mark[mark >= 0]).tolist():
                seen[k] = seen.get(k, 0) + np.bincount(slot[mine == k], minlength=1 << BITS)
        for k, n in seen.items():
            some = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array((k << BITS) + some), pa.array(n[some])], names=["slot", "n"])

    rows = source.select("__text", "__label").mapInArrow(count, "slot long, n long").groupBy("slot").agg(F.sum("n").alias("n")).toArrow()
    counts = np.full(len(languages) << BITS, 0.5)
    counts[rows.column("slot").to_numpy()] += rows.column("n").to_numpy()
    counts = counts.reshape(len(languages), 1 << BITS)
    return np.log(counts / counts.sum(1, keepdims=True)).astype(np.float32)


def _text_evidence(logp: np.ndarray, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Log-likelihood of each text (rows) under each language less the best one, over EVIDENCE trigrams at most; its letters."""
    slot, owner = trigrams(data, offsets)
    n = len(offsets) - 1
    total = np.stack([np.bincount(owner, row[slot], n) for row in logp], 1)
    number = np.bincount(owner, minlength=n)
    total *= (np.minimum(number, EVIDENCE) / np.maximum(number, 1))[:, None]
    letters = np.concatenate([[0], np.cumsum(_LETTER[data])])
    return total - total.max(1, keepdims=True), letters[offsets[1:]] - letters[offsets[:-1]]


def identify(df: DataFrame, text: str = "text", declared: str = "lang", host: str = "source", suffix: Column | None = None, wanted: list[str] | None = None, most_languages: int = 256, most_values: int = 20_000, min_confidence: float = MIN_CONFIDENCE, host_rows: int = 200_000) -> DataFrame:
    """df with language, confidence (of the posterior), text_language and accepted; rows stay where they are."""
    text_batches(df.sparkSession)
    names = [c for c in df.columns if c not in ("language", "confidence", "text_language", "accepted")]
    suffix = F.lit(None).cast("string") if suffix is None else suffix
    own = [f"c{i}" for i in range(len(names))]  # no name of df can clash with one used here
    base = df.select(*(F.col(f"`{c}`").alias(o) for c, o in zip(names, own, strict=True)), F.col(text).cast("string").alias("__text"), F.lower(F.col(declared).cast("string")).alias("__declared"), F.regexp_extract(F.lower(F.col(declared).cast("string")), _PRIMARY, 1).alias("__label"), F.col(host).cast("string").alias("__host"), suffix.alias("__suffix"))
    top = base.where("__label != ''").groupBy("__label").count().orderBy(F.desc("count"), "__label").limit(most_languages).collect()
    languages = [r["__label"] for r in top]
    if not languages:
        return df.select(*(F.col(f"`{c}`") for c in names)).withColumns({"language": F.lit("und"), "confidence": F.lit(0.0), "text_language": F.lit("und"), "accepted": F.lit(False)})
    logp = _fit_text(base, languages)

    def choose(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "__text"):
            evidence, letters = _text_evidence(logp, *text_bytes(batch.column(0)))
            yield pa.RecordBatch.from_arrays([pa.array(np.where(letters > 0, evidence.argmax(1), -1).astype(np.int32)), *batch.columns[1:]], names=["k", "declared", "host", "suffix"])

    chosen = base.select("__text", "__declared", "__host", "__suffix").mapInArrow(choose, "k int, declared string, host string, suffix string").where("k >= 0").groupBy("k", "declared", "host", "suffix").count()
    chosen = written(chosen, "language-votes")  # a row for each host and choice, counted once
    size = len(languages)

    def table(*by: str) -> DataFrame:
        return chosen.groupBy(*by).agg(F.array(*(F.sum(F.when(F.col("k") == k, F.col("count")).otherwise(0)).cast("double") for k in range(size))).alias("n"))

    everywhere = np.array((table().collect() or [[None]])[0][0] or [0.0] * size, dtype=float)
    prior = (everywhere + 1) / (everywhere.sum() + size)

    def likelihood(by: str, most: int) -> tuple[dict, np.ndarray]:
        """log P(value | language), smoothed, of the most frequent values; and of a value not seen."""
        rows = table(by).orderBy(F.aggregate("n", F.lit(0.0), lambda a, x: a + x).desc(), by).limit(most).collect()
        values = {r[by]: np.array(r["n"], float) for r in rows}
        whole = everywhere + len(values) + 1
        return {v: np.log((n + 1) / whole) for v, n in values.items()}, np.log(1 / whole)

    declares, undeclared = likelihood("declared", most_values)
    suffixes, _ = likelihood("suffix", most_values)
    numbers = lambda xs: F.array(*(F.lit(float(x)) for x in xs))
    by_suffix = {v: np.exp(n) * prior for v, n in suffixes.items()}
    by_suffix = {v: p / p.sum() for v, p in by_suffix.items()}
    total = lambda c: F.aggregate(c, F.lit(0.0), lambda a, x: a + x)
    # as an Arrow table: rows of a list go through Python workers of another kind, which the executors would hold beside those of the batches
    rests = df.sparkSession.createDataFrame(pa.table({"s_suffix": pa.array(list(by_suffix), pa.string()), "rest": pa.array([p.tolist() for p in by_suffix.values()], pa.list_(pa.float64()))}))
    hosts = table("host", "suffix").join(F.broadcast(rests), F.col("suffix").eqNullSafe(F.col("s_suffix")), "left").withColumn("rest", F.coalesce("rest", numbers(prior)))
    hosts = hosts.withColumn("host_prior", F.zip_with("n", "rest", lambda n, p: n + HOST_WEIGHT * p))
    hosts = hosts.select(F.col("host").alias("h_host"), F.col("suffix").alias("h_suffix"), F.transform("host_prior", lambda x: F.log(x / total(F.col("host_prior")))).alias("host_prior"))

    declared_rows = {v: i for i, v in enumerate(declares)}
    declared_table = np.stack([*declares.values(), undeclared])
    suffix_rows = {v: i for i, v in enumerate(by_suffix)}
    suffix_table = np.log(np.stack([*by_suffix.values(), prior]))

    def weigh(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "__text"):
            place = batch.schema.get_field_index("__text")
            evidence, letters = _text_evidence(logp, *text_bytes(batch.column(place)))
            row_of = lambda name, rows: np.array([rows.get(v, len(rows)) for v in batch.column(batch.schema.get_field_index(name)).to_pylist()], int)  # noqa: B023, E731
            ends = pa.array(np.arange(len(evidence) + 1) * size, pa.int32())
            lists = [pa.ListArray.from_arrays(ends, pa.array(x.ravel().astype(np.float64))) for x in (evidence, evidence + declared_table[row_of("__declared", declared_rows)], suffix_table[row_of("__suffix", suffix_rows)])]
            kept = [c for i, c in enumerate(batch.columns) if i != place]
            yield pa.RecordBatch.from_arrays([*kept, *lists, pa.array(letters)], names=[*(n for n in batch.schema.names if n != "__text"), *_ARRAYS, "__letters"])

    fields = [f for f in base.schema.fields if f.name != "__text"]
    schema = T.StructType([*fields, *(T.StructField(n, T.ArrayType(T.DoubleType())) for n in _ARRAYS), T.StructField("__letters", T.LongType())])
    weighed = base.mapInArrow(weigh, schema)
    joined = weighed.join(bounded(hosts, host_rows), F.col("__host").eqNullSafe(F.col("h_host")) & F.col("__suffix").eqNullSafe(F.col("h_suffix")), "left")
    logit = F.zip_with("__declared_evidence", F.coalesce("host_prior", "__suffix_prior"), lambda a, b: a + b)
    joined = joined.withColumn("__logit", F.transform(logit, lambda x: F.round(x, 9)))
    joined = joined.withColumn("__best", F.array_max("__logit"))
    joined = joined.withColumn("confidence", 1 / F.aggregate("__logit", F.lit(0.0), lambda a, x: a + F.exp(x - F.col("__best"))))
    name = lambda row: F.element_at(F.array(*map(F.lit, languages)), F.array_position(row, F.array_max(row)).cast("int"))
    accepted = (F.col("__letters") > 0) & (F.col("confidence") >= min_confidence)
    joined = joined.withColumns({"language": name(F.col("__logit")), "text_language": F.when(F.col("__letters") > 0, name(F.col("__evidence"))).otherwise("und")})
    if wanted is not None:
        accepted = accepted & F.col("language").isin(wanted)
    return joined.select(*(F.col(o).alias(c) for c, o in zip(names, own, strict=True)), "language", "confidence", "text_language", accepted.alias("accepted"))


_UNSEEN = re.compile(r"(?is)<!--.*?-->|<(script|style)\b.*?</\1\s*>")
_TAG = re.compile(r"(?s)<[^>]*>")
_LANG = r"(?is)<html\b[^>]*?\slang\s*=\s*[\"']?([a-z]+)"


def identify_pages(pages: DataFrame, url: str = "url", html: str = "html", **options) -> DataFrame:
    """identify() on web pages, with all four kinds of evidence: visible text, lang of <html> (its primary tag), and host and suffix of the address."""
    from tracewalk.llm.urls import host_of

    seen = F.udf(lambda x: None if x is None else " ".join(unescape(_TAG.sub(" ", _UNSEEN.sub(" ", x))).split()), "string")
    host = F.regexp_replace(F.regexp_replace(host_of(F.col(url).cast("string")), r"^.*@", ""), r":[0-9]*$", "")
    names = pages.columns
    own = {"__page_text": seen(F.col(html).cast("string")), "__page_lang": F.nullif(F.regexp_extract(F.col(html).cast("string"), _LANG, 1), F.lit("")), "__page_host": F.nullif(host, F.lit(""))}
    got = identify(pages.withColumns(own), "__page_text", "__page_lang", "__page_host", F.nullif(F.regexp_extract("__page_host", r"\.([a-z][a-z0-9-]*)\.?$", 1), F.lit("")), **options)
    return got.select(*(F.col(f"`{c}`") for c in names if c not in ("language", "confidence", "text_language", "accepted")), "language", "confidence", "text_language", "accepted")
