"""Corpus pipeline over documents: language, repeated lines, near duplicates, benchmark passages, packing.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; all but the last return the columns of
documents. Rejected documents go, repeated runs are cut out of the texts (and n_chars follows the text; a document of
which nothing is left goes), one document of each group of near copies stays, documents that hold a test item go, and what is
left is packed into windows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tracewalk.llm.common import table, written
from tracewalk.llm.decontaminate import clean
from tracewalk.llm.language import identify
from tracewalk.llm.lines import dedup_runs
from tracewalk.llm.ngram_join import one_of_each
from tracewalk.llm.packing import pack_documents


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with letters whose language is known with a confidence of one half; null and empty texts go, repeated rows stay, an empty table stays empty."""
    return identify(docs).where("accepted").select(*docs.columns)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without later repeats of runs of 50 words; those of which nothing is left go, null texts and ids stay as they are."""
    cut = dedup_runs(docs).where((F.col("n_removed") == 0) | (F.col("n_removed") < F.col("n_words")))
    kept = {c: F.col(c) for c in docs.columns}
    if "n_chars" in kept:
        kept["n_chars"] = F.when(F.col("n_removed") > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars"))
    return cut.select(*(c.alias(name) for name, c in kept.items()))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the least id of each group of near copies; empty texts and null ids are groups of their own, rows of one id stay together."""
    return one_of_each(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no benchmark item is verified; null and empty texts stay."""
    return clean(docs, table(spark, sf_dir, "benchmark"))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents in windows of 1024 tokens; a null or empty text is the end id alone."""
    return pack_documents(docs)


STAGES = [
    ("language ID", language),
    ("line dedup", line_dedup),
    ("n-gram Jaccard join", near_copies),
    ("benchmark decontamination", decontamination),
    ("packing", packing),
]

#: SQL has no tokenizer or trained language model, so the pipeline is tested against brute-force versions of its stages (tests/llm/test_pipeline.py).
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages over documents; each one's rows are written to the shared folder and read again."""
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = written(docs, f"stage-{k}")
    return docs
