"""Driver queries of the ten operators, with their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tracewalk.llm import sql
from tracewalk.llm.common import table


def op1_jpeg_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Texts of all documents stored as baseline JPEG and read back; null is empty."""
    from tracewalk.llm.media import media_columns

    return media_columns(table(spark, sf_dir, "documents"))


def op2_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Component of every document under 5-word shingles and a Jaccard similarity of .8; texts without words link with nothing, a null id has no component."""
    from tracewalk.llm.ngram_join import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"))


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity score of every document, by a machine that never learns from rows with crc32(doc_id) mod 5 = 0."""
    from tracewalk.llm.toxicity import toxicity

    return toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pieces of all documents in windows of 1024 tokens; null is empty."""
    from tracewalk.llm.packing import pack_documents

    return pack_documents(table(spark, sf_dir, "documents"))


def op5_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rule or model verdict of every page address; null or without :// has an empty host and path."""
    from tracewalk.llm.urls import filter_urls

    return filter_urls(table(spark, sf_dir, "pages"))


def op6_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every document by text, declaration and source; documents have no address."""
    from tracewalk.llm.language import identify

    return identify(table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")).select("doc_id", "language", "text_language", F.round("confidence", 6).alias("confidence"), "accepted")


def op6_page_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages, whose addresses give suffix and host."""
    from tracewalk.llm.language import identify_pages

    return identify_pages(table(spark, sf_dir, "pages").select("page_id", "url", "html")).select("page_id", "language", "text_language", F.round("confidence", 6).alias("confidence"), "accepted")


def op7_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """License notices of every document; null and empty texts have none."""
    from tracewalk.llm.licenses import scan

    return scan(table(spark, sf_dir, "documents")).select("doc_id", "n_blocks", "licenses")


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token count of every document, as the library gives it; null is empty."""
    from tracewalk.llm.tokens import count_tokens

    return count_tokens(table(spark, sf_dir, "documents"))


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Texts without later repeats of runs of 50 words."""
    from tracewalk.llm.lines import dedup_runs

    return dedup_runs(table(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id", "n_words", "n_removed", "text")


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Benchmark items that every document holds; null and empty texts hold none."""
    from tracewalk.llm.decontaminate import contamination

    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def queries() -> dict:
    return {
        "op1_jpeg_media": op1_jpeg_media,
        "op2_ngram_join": op2_ngram_join,
        "op3_toxicity": op3_toxicity,
        "op4_packing": op4_packing,
        "op5_url_filter": op5_url_filter,
        "op6_language": op6_language,
        "op6_page_language": op6_page_language,
        "op7_license_scan": op7_license_scan,
        "op8_token_counts": op8_token_counts,
        "op9_line_dedup": op9_line_dedup,
        "op10_decontamination": op10_decontamination,
    }


def oracle_sql() -> dict[str, str]:
    return {"op2_ngram_join": sql.NGRAM_JOIN, "op9_line_dedup": sql.RUN_DEDUP}
