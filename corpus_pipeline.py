"""A corpus pipeline of five stages over ``documents``.

Each stage takes (spark, docs, sf_dir) and works on all documents that the one
before kept; what it decides is what the next one sees. All but the last return
the columns of documents, of the same types. ``run`` writes each stage's result
as Parquet into the shared folder, reads it again, and removes a stage's files
once the next one is written.

Every stage is defined for every input, and returns an empty table for one:

* quality: a null or empty text has importance 0; equal texts of one id fare
  alike, and texts of several ids by their own draws; without labels of both
  kinds all are kept.
* near duplicates: a null or empty text, and a null doc_id, is in no group and
  stays; rows that repeat an id that stays all stay.
* repeated bytes: a null text stays null; a null doc_id loses nothing; an id is
  taken to identify a text.
* decontamination: a null or empty text has no window and stays; with an empty
  benchmark all are kept.
* mixing: a null text has size 0; a null source is one of its own.

Very long texts are worked on whole. Other columns, whatever their names, pass
through the first four stages.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hashsample.llm.decontaminate import without_contaminated
from hashsample.llm.mixing import schedule, taken_words
from hashsample.llm.near_duplicates import near_duplicates
from hashsample.llm.quality import filter_quality
from hashsample.llm.suffixes import without_repeated_bytes
from hashsample.session import remove_folder, shared_folder

#: Five-word shingles and a similarity of 0.8, in percent.
SHINGLE, PERCENT = 5, 80


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier accepts."""
    return filter_quality(docs, _table(spark, sf_dir, "labels"))


def near_duplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates, that of least doc_id."""
    found = near_duplicates(docs.select("doc_id", "text"), SHINGLE, PERCENT)
    gone = found.where(~F.col("kept")).select(F.col("doc_id").alias("gone_id")).distinct()
    return docs.join(gone, docs["doc_id"] == gone["gone_id"], "left_anti")


def repeated_bytes(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the byte strings that repeat from smaller documents; runs shrink to whole characters."""
    return without_repeated_bytes(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no window of the benchmark occurs."""
    return without_contaminated(docs, _table(spark, sf_dir, "benchmark"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """What the mix takes of each document: doc_id, source, size, target of the source, turns and words taken."""
    return schedule(docs).select("doc_id", "source", "size", "source_size", F.round("target", 6).alias("target"), F.size("turns").cast("long").alias("n_turns"), taken_words().alias("taken"))


STAGES = [("quality classifier", quality), ("near duplicates", near_duplicate), ("repeated bytes", repeated_bytes), ("decontamination", decontaminate), ("mixing", mix)]

#: Trained models and similarity joins have no SQL form; tests hold the pipeline against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    docs = _table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}")
        docs = spark.read.parquet(f"{folder}/{k}")
        if k:
            remove_folder(spark, f"{folder}/{k - 1}")
    return docs
