"""Candidates and active sets from probed buckets.

probes: (query_id, table_id, item_id), one row for each table whose bucket
holds the item. Ties go to the smaller id everywhere.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.draws import u60


def probe(qcodes: DataFrame, entries: DataFrame) -> DataFrame:
    """qcodes: (query_id, table_id, code)."""
    return qcodes.join(entries, ["table_id", "code"]).select("query_id", "table_id", "item_id")


def frequencies(probes: DataFrame) -> DataFrame:
    return probes.groupBy("query_id", "item_id").agg(F.count("*").alias("freq"))


def candidates(probes: DataFrame, combine: str = "union", tables: int | None = None) -> DataFrame:
    """union: in some bucket; intersection: in all ``tables``."""
    if combine == "union":
        return probes.select("query_id", "item_id").distinct()
    return frequencies(probes).where(F.col("freq") == tables).select("query_id", "item_id")


def running_totals(new: DataFrame, tables: int) -> DataFrame:
    """(tables, candidates, found) of the first 1, 2, ... tables, from what each adds: (t, candidates, found)."""
    upto = F.explode(F.sequence(F.col("t").cast("int") + 1, F.lit(tables))).alias("tables")
    return new.select("candidates", "found", upto).groupBy("tables").agg(F.sum("candidates").alias("candidates"), F.sum("found").alias("found"))


def table_order(qcodes: DataFrame, seed: int) -> DataFrame:
    """(query_id, table_id, rank) from 1: each query visits tables in its own random order."""
    draw = u60(seed, F.col("query_id"), F.col("table_id"))
    w = Window.partitionBy("query_id").orderBy("draw", "table_id")
    return qcodes.select("query_id", "table_id").distinct().withColumn("draw", draw).withColumn("rank", F.row_number().over(w).cast("long")).drop("draw")


def first_ranks(probes: DataFrame, order: DataFrame) -> DataFrame:
    return probes.join(order, ["query_id", "table_id"]).groupBy("query_id", "item_id").agg(F.min("rank").alias("first_rank"))


def stopping_rank(first: DataFrame, beta: int) -> DataFrame:
    """(query_id, tau): the least rank by which beta distinct items are found; absent where none is."""
    per = first.groupBy("query_id", "first_rank").agg(F.count("*").alias("n"))
    upto = Window.partitionBy("query_id").orderBy("first_rank").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return per.withColumn("total", F.sum("n").over(upto)).where(F.col("total") >= beta).groupBy("query_id").agg(F.min("first_rank").alias("tau"))


def sample_vanilla(probes: DataFrame, qcodes: DataFrame, beta: int, seed: int = 3, overflow: str = "keep") -> DataFrame:
    """(query_id, item_id, first_rank): random tables until beta distinct items are found or all are visited.

    keep: the last bucket counts whole; trim: beta items, the last bucket's by a draw.
    """
    if beta <= 0:
        return probes.limit(0).select("query_id", "item_id", F.lit(1).cast("long").alias("first_rank"))
    first = first_ranks(probes, table_order(qcodes, seed))
    stop = stopping_rank(first, beta)
    kept = first.join(stop, "query_id", "left").where(F.col("tau").isNull() | (F.col("first_rank") <= F.col("tau"))).select("query_id", "item_id", "first_rank")
    if overflow == "keep":
        return kept
    w = Window.partitionBy("query_id").orderBy("first_rank", "draw", "item_id")
    return kept.withColumn("draw", u60(seed, F.col("query_id"), F.col("item_id"))).withColumn("n", F.row_number().over(w)).where(F.col("n") <= beta).select("query_id", "item_id", "first_rank")


def sample_vanilla_staged(entries: DataFrame, qcodes: DataFrame, beta: int, wave: int = 2, seed: int = 3) -> DataFrame:
    """As ``sample_vanilla``, but buckets are read a few tables at a time and satisfied queries drop out, so rows read follow beta and not L."""
    if beta <= 0:
        return sample_vanilla(probe(qcodes, entries), qcodes, beta, seed)
    ranked = qcodes.join(table_order(qcodes, seed), ["query_id", "table_id"]).checkpoint()
    most = ranked.agg(F.max("rank")).first()[0] or 0
    found, open_ = None, ranked.select("query_id").distinct()
    for low in range(0, most, wave):
        now = ranked.where((F.col("rank") > low) & (F.col("rank") <= low + wave)).join(open_, "query_id", "left_semi")
        rows = now.join(entries, ["table_id", "code"]).select("query_id", "item_id", "rank")
        rows = rows if found is None else rows.unionByName(found.withColumnRenamed("first_rank", "rank"))
        found = rows.groupBy("query_id", "item_id").agg(F.min("rank").alias("first_rank")).checkpoint()
        open_ = open_.join(stopping_rank(found, beta), "query_id", "left_anti").checkpoint()
        if open_.isEmpty():
            break
    if found is None:
        return ranked.select("query_id", F.col("table_id").alias("item_id"), F.col("rank").alias("first_rank"))
    return found.join(stopping_rank(found, beta), "query_id", "left").where(F.col("tau").isNull() | (F.col("first_rank") <= F.col("tau"))).select("query_id", "item_id", "first_rank")


def sample_top_frequency(probes: DataFrame, beta: int) -> DataFrame:
    """(query_id, item_id, freq): the beta items found in most tables. One exchange serves the counts and the ranks."""
    w = Window.partitionBy("query_id").orderBy(F.col("freq").desc(), "item_id")
    return frequencies(probes).withColumn("n", F.row_number().over(w)).where(F.col("n") <= beta).select("query_id", "item_id", "freq")


def sample_hard_threshold(probes: DataFrame, min_freq: int) -> DataFrame:
    """(query_id, item_id, freq): items found in min_freq tables or more. No sort."""
    return frequencies(probes).where(F.col("freq") >= min_freq)


def sample_uniform(query_ids: DataFrame, item_ids: DataFrame, sizes: DataFrame, seed: int) -> DataFrame:
    """A control that is not adaptive: as many items as ``sizes`` (query_id, n) says, by draw.

    Draws are made per query, over the items' places in order of ids.
    """
    ids = item_ids.select("item_id").distinct()
    total = ids.count()
    # k-th place along a full cycle of the places: a random start, and the first step from a random one on that has no divisor in common
    divisors = prime_divisors(total)
    first = u60(seed + 1, F.col("query_id")) % max(1, total - 1) + 1
    alone = lambda x: reduce(lambda a, b: a & b, [x % p != 0 for p in divisors], F.lit(True))
    start, step = u60(seed, F.col("query_id")) % max(1, total), F.filter(F.sequence(first, first + F.lit(FAR)), alone)[0]
    drawn = sizes.where("n > 0").join(query_ids, "query_id").select("query_id", F.least(F.col("n"), F.lit(total)).alias("n"), start.alias("start"), step.alias("step"))
    if total * 8 <= PLACES_BYTES:
        places = ids.sparkSession.sparkContext.broadcast(np.sort(ids.toArrow().column(0).to_numpy()))

        def run(batches):
            for b in batches:
                for query, n, at, by in zip(*(c.to_pylist() for c in b.columns)):
                    got = places.value[(at + np.arange(1, n + 1) * by) % total]
                    yield pa.record_batch([pa.array(np.full(n, query, np.int64)), pa.array(got)], names=["query_id", "item_id"])

        return drawn.mapInArrow(run, "query_id long, item_id long")
    placed = ids.withColumn("place", (F.row_number().over(Window.orderBy("item_id")) - 1).cast("long"))
    each = drawn.select("*", F.explode(F.sequence(F.lit(1).cast("long"), F.col("n"))).alias("k"))
    return each.select("query_id", ((F.col("start") + F.col("k") * F.col("step")) % max(1, total)).alias("place")).join(placed, "place").select("query_id", "item_id")


#: Items' places are sent to the workers up to this size, and joined beyond it.
PLACES_BYTES = 256 << 20
#: Among so many numbers in a row, one at least has no divisor in common with a number below 2**63.
FAR = 512


def prime_divisors(n: int) -> list[int]:
    out, p = [], 2
    while p * p <= n:
        if n % p == 0:
            out.append(p)
            while n % p == 0:
                n //= p
        p += 1
    return out + [n] * (n > 1)


def frequency_profile(probes: DataFrame) -> DataFrame:
    """(freq, pairs): to choose min_freq."""
    return frequencies(probes).groupBy("freq").agg(F.count("*").alias("pairs"))


def probe_cost(probes: DataFrame, vanilla: DataFrame, qcodes: DataFrame, beta: int, seed: int) -> DataFrame:
    """Per query: rows in all probed buckets, distinct candidates, and the tables that vanilla sampling visits."""
    first = first_ranks(probes, table_order(qcodes, seed))
    tables = qcodes.groupBy("query_id").agg(F.count("*").alias("tables"))
    rows = probes.groupBy("query_id").agg(F.count("*").alias("rows"), F.countDistinct("item_id").alias("distinct_items"))
    got = vanilla.groupBy("query_id").agg(F.count("*").alias("selected"))
    out = tables.join(rows, "query_id", "left").join(stopping_rank(first, beta), "query_id", "left").join(got, "query_id", "left")
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return out.select("query_id", zero("rows"), zero("distinct_items"), F.coalesce("tau", "tables").alias("tau"), zero("selected"))
