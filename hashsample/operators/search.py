"""Exact answers, re-ranking of candidates, and how good they are."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..families.base import rows_of
from ..functions.vectors import jaccard, r4

HIGH = {"cosine": True, "dot": True, "l2": False, "jaccard": True}


def _blocks(queries: DataFrame, block_rows: int):
    """(part of the queries, broadcast ids in order, broadcast vectors) of the small side, in blocks of about ``block_rows``."""
    spark = queries.sparkSession
    blocks = max(1, -(-queries.count() // block_rows))
    for b in range(blocks):
        rows = sorted(((r.id, r.vec) for r in queries.where(F.pmod(F.xxhash64("id"), F.lit(blocks)) == b).select("id", "vec").collect()), key=lambda r: r[0])
        if rows:
            yield F.pmod(F.xxhash64("query_id"), F.lit(blocks)) == b, spark.sparkContext.broadcast(np.array([i for i, _ in rows], np.int64)), spark.sparkContext.broadcast(rows_of(pa.array([v for _, v in rows]), len(rows[0][1] or ())))


def _scores(q: np.ndarray, v: np.ndarray, metric: str) -> np.ndarray:
    """To four decimals, of rows of both; a cosine with a zero vector is no number."""
    if metric == "l2":
        return np.round(np.sqrt(((q - v) ** 2).sum(1)), 4) + 0.0
    s = (q * v).sum(1)
    if metric == "cosine":
        with np.errstate(invalid="ignore", divide="ignore"):
            s = s / np.sqrt((q * q).sum(1) * (v * v).sum(1))
    return np.round(s, 4) + 0.0


def rerank(cands: DataFrame, queries: DataFrame, items: DataFrame, k: int, metric: str = "cosine", block_rows: int = 50_000) -> DataFrame:
    """(query_id, item_id, score, rank): the k best candidates; scores are ranked and given to four decimals."""
    w = Window.partitionBy("query_id").orderBy(F.col("score").desc() if HIGH[metric] else F.col("score"), "item_id")
    return scored(cands, queries, items, metric, block_rows).withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= k)


def scored(cands: DataFrame, queries: DataFrame, items: DataFrame, metric: str = "cosine", block_rows: int = 50_000) -> DataFrame:
    """(query_id, item_id, score) of candidates, to four decimals.

    The queries are the small side. Candidates meet each item once, as a list of
    at most ``block_rows`` queries, and are scored in batches. For ``jaccard``,
    vec holds a set.
    """
    if metric == "jaccard":
        q, i = queries.select(F.col("id").alias("query_id"), F.col("vec").alias("q")), items.select(F.col("id").alias("item_id"), F.col("vec").alias("v"))
        return cands.join(q, "query_id").join(i, "item_id").select("query_id", "item_id", r4(jaccard(F.col("q"), F.col("v"))).alias("score"))
    out = None
    for mine, ids, vectors in _blocks(queries, block_rows):
        asked = cands.where(mine).groupBy("item_id").agg(F.collect_list("query_id").alias("asking"))

        def run(batches, ids=ids, vectors=vectors):
            for batch in batches:
                asking, v = batch.column(1), rows_of(batch.column(2), vectors.value.shape[1])
                item = np.repeat(np.arange(batch.num_rows), pc.list_value_length(asking).to_numpy(zero_copy_only=False))
                query = asking.flatten().to_numpy(zero_copy_only=False)
                at = np.minimum(np.searchsorted(ids.value, query), len(ids.value) - 1)
                known = np.flatnonzero(ids.value[at] == query)
                for i in range(0, len(known), 1 << 15):
                    some = known[i : i + (1 << 15)]
                    s = _scores(vectors.value[at[some]], v[item[some]], metric)
                    yield pa.record_batch([pa.array(query[some]), batch.column(0).take(pa.array(item[some])), pa.array(s)], names=["query_id", "item_id", "score"])

        part = asked.join(items.select(F.col("id").alias("item_id"), "vec"), "item_id").select("item_id", "asking", "vec").mapInArrow(run, "query_id long, item_id long, score double")
        out = part if out is None else out.unionByName(part)
    if out is None:
        return cands.limit(0).select("query_id", "item_id", F.lit(0.0).alias("score"))
    return out.withColumn("score", F.when(~F.isnan("score"), F.col("score")))


def exact_topk(queries: DataFrame, items: DataFrame, k: int, block_rows: int = 50_000) -> DataFrame:
    """(query_id, item_id, score, rank) by a scan of all items.

    The queries are the small side: they go to the workers in blocks of
    ``block_rows``, each block meets all items by matrix products, and only each
    batch's k best leave a task.
    """
    out = None
    for _, names, vectors in _blocks(queries, block_rows):

        def run(batches, names=names, vectors=vectors):
            ids, q = names.value, vectors.value
            qn = np.linalg.norm(q, axis=1)
            for batch in batches:
                if not batch.num_rows:
                    continue
                item, v = batch.column(0).to_numpy(zero_copy_only=False), rows_of(batch.column(1), q.shape[1])
                with np.errstate(invalid="ignore", divide="ignore"):
                    s = np.round(q @ v.T / (qn[:, None] * np.linalg.norm(v, axis=1)), 4) + 0.0
                order = np.lexsort((np.broadcast_to(item, s.shape), -s), axis=1)[:, :k]
                yield pa.record_batch([pa.array(np.repeat(ids, order.shape[1])), pa.array(item[order].ravel()), pa.array(np.take_along_axis(s, order, 1).ravel())], names=["query_id", "item_id", "score"])

        part = items.select("id", "vec").mapInArrow(run, "query_id long, item_id long, score double")
        out = part if out is None else out.unionByName(part)
    if out is None:
        return queries.select(F.col("id").alias("query_id"), F.col("id").alias("item_id"), F.lit(0.0).alias("score"), F.lit(1).cast("long").alias("rank")).limit(0)
    w = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "item_id")
    return out.where("not isnan(score)").withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= k)


def exact_pairs(queries: DataFrame, items: DataFrame, least: float = -1.0, block_rows: int = 50_000, step: int = 1024) -> DataFrame:
    """(query_id, item_id, score) of all pairs of at least this score, however many a query has."""
    out = None
    for _, names, vectors in _blocks(queries, block_rows):

        def run(batches, names=names, vectors=vectors):
            ids, q = names.value, vectors.value
            qn = np.linalg.norm(q, axis=1)
            for batch in batches:
                if not batch.num_rows:
                    continue
                item, v = batch.column(0).to_numpy(zero_copy_only=False), rows_of(batch.column(1), q.shape[1])
                vn = np.linalg.norm(v, axis=1)
                for i in range(0, len(ids), step):
                    with np.errstate(invalid="ignore", divide="ignore"):
                        s = np.round(q[i : i + step] @ v.T / (qn[i : i + step, None] * vn), 4) + 0.0
                    a, x = np.nonzero(s >= least)  # a score that is no number is in no pair
                    yield pa.record_batch([pa.array(ids[i + a]), pa.array(item[x]), pa.array(s[a, x])], names=["query_id", "item_id", "score"])

        part = items.select("id", "vec").mapInArrow(run, "query_id long, item_id long, score double")
        out = part if out is None else out.unionByName(part)
    if out is None:
        return queries.select(F.col("id").alias("query_id"), F.col("id").alias("item_id"), F.lit(0.0).alias("score")).limit(0)
    return out


def recall_at_k(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: pairs in truth, and how many of them were found."""
    return truth.select("query_id", "item_id").join(found.select("query_id", "item_id", F.lit(1).alias("hit")), ["query_id", "item_id"], "left").agg(F.count("*").alias("relevant"), F.count("hit").alias("found"))
