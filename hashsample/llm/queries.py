"""The opN_ queries: each applies one operator, with production parameters, to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .decontaminate import find_matches
from .embeddings import embedding_duplicates
from .html_text import extract_main_text
from .language_model import score_held_out
from .mixing import ORACLE as MIXING_ORACLE
from .mixing import schedule, taken_words
from .near_duplicates import near_duplicates
from .quality import accepted, fit
from .substrings import remove_repeated_passages
from .suffixes import remove_repeated_bytes
from .warc import deduplicated_archives


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _removed_total() -> F.Column:
    return F.aggregate(F.zip_with("starts", "ends", lambda s, e: (e - s).cast("long")), F.lit(0).cast("long"), lambda a, x: a + x)


def op1_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    # the score of two words is what the query has always returned; that of the three words counted follows, and perplexity is of these
    found = score_held_out(table(spark, sf_dir, "documents"), order=3)
    return found.select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", F.col("scores")[0].alias("score"), F.col("scores")[1].alias("score_three"), "perplexity")


def op2_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), shingle=3, percent=85)


def op3_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = remove_repeated_passages(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_words", _removed_total().alias("n_removed"), F.sha2(F.col("kept").cast("binary"), 256).alias("kept_sha256"))


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = deduplicated_archives(table(spark, sf_dir, "pages"))
    return found.select("page_id", "payload_bytes", "payload_digest", F.col("kind").alias("record_type"), "refers_to")


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return accepted(docs, fit(docs, table(spark, sf_dir, "labels")))


def op6_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_duplicates(table(spark, sf_dir, "embeddings"))


def op7_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_main_text(table(spark, sf_dir, "pages"))


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = schedule(table(spark, sf_dir, "documents"))
    return mixed.select("doc_id", "size", "source_size", F.round("target", 6).alias("target"), taken_words().alias("taken"))


def op9_suffixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = remove_repeated_bytes(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_bytes", _removed_total().alias("n_removed"), F.size("starts").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


def op10_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_matches(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id", "n_words", _removed_total().alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ",").cast("binary"), 256).alias("items_sha256"), (F.size("starts") > 0).alias("contaminated"), F.col("longest").alias("longest_match"),
    )


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_language_model": op1_language_model,
    "op2_near_duplicates": op2_near_duplicates,
    "op3_substrings": op3_substrings,
    "op4_warc": op4_warc,
    "op5_quality": op5_quality,
    "op6_embeddings": op6_embeddings,
    "op7_html_text": op7_html_text,
    "op8_mixing": op8_mixing,
    "op9_suffixes": op9_suffixes,
    "op10_decontaminate": op10_decontaminate,
}
ORACLES: dict[str, str] = {
    "op8_mixing": MIXING_ORACLE,
}
