"""What a full bucket keeps: set-wise forms that give what an arrival loop would.

entries: (table_id, code, item_id, arrival), arrivals counted from 1 in a bucket.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.draws import u60

BUCKET = ("table_id", "code")


def numbered(entries: DataFrame) -> DataFrame:
    """Arrival numbers by item id, bucket by bucket."""
    return entries.withColumn("arrival", F.row_number().over(Window.partitionBy(*BUCKET).orderBy("item_id")).cast("long"))


def slots(entries: DataFrame, cap: int | Column, policy: str, seed: int) -> DataFrame:
    """Adds the slot that each arrival writes, null where it is turned away."""
    i = F.col("arrival")
    if policy == "fifo":
        return entries.withColumn("slot", (i - 1) % cap)
    draw = u60(seed, F.col("table_id"), F.col("code"), i) % i
    return entries.withColumn("slot", F.when(i <= cap, i - 1).otherwise(F.when(draw < cap, draw)))


def retain(entries: DataFrame, cap: int, policy: str, seed: int = 0) -> DataFrame:
    """(table_id, code, slot, item_id).

    reservoir: the last writer of each slot, an associative maximum. fifo: the
    last ``cap`` arrivals, limited before the shuffle. priority: the ``cap``
    least draws, which needs no arrival order and limits a hot bucket likewise.
    all: no cap.
    """
    if policy == "reservoir":
        w = slots(entries, cap, policy, seed).where("slot is not null")
        return w.groupBy(*BUCKET, "slot").agg(F.max_by("item_id", "arrival").alias("item_id"))
    if policy == "fifo":
        last = Window.partitionBy(*BUCKET).orderBy(F.col("arrival").desc())
        return entries.withColumn("n", F.row_number().over(last)).where(F.col("n") <= cap).select(*BUCKET, ((F.col("arrival") - 1) % cap).alias("slot"), "item_id")
    if policy == "priority":
        least = Window.partitionBy(*BUCKET).orderBy("draw", "item_id")
        d = entries.withColumn("draw", u60(seed, F.col("table_id"), F.col("code"), F.col("item_id")))
        return d.withColumn("n", F.row_number().over(least)).where(F.col("n") <= cap).select(*BUCKET, (F.col("n") - 1).cast("long").alias("slot"), "item_id")
    if policy == "all":
        return entries.select(*BUCKET, (F.col("arrival") - 1).alias("slot"), "item_id")
    raise ValueError(f"unknown policy {policy}")


def write_cost(entries: DataFrame, cap: int, seed: int) -> DataFrame:
    """Slot writes of both policies over all buckets."""
    r = slots(entries, cap, "reservoir", seed)
    return r.agg(F.count("*").alias("arrivals"), F.count("slot").alias("reservoir_writes"), F.count("*").alias("fifo_writes"))


def bucket_stats(entries: DataFrame, cap: int) -> DataFrame:
    """Per table: buckets, largest, mean size, buckets over the cap."""
    sizes = entries.groupBy(*BUCKET).agg(F.count("*").alias("n"))
    over: Column = F.sum((F.col("n") > cap).cast("long"))
    return sizes.groupBy("table_id").agg(F.count("*").alias("buckets"), F.max("n").alias("largest"), (F.round(F.avg("n"), 4) + 0.0).alias("mean_size"), over.alias("over_cap"))
