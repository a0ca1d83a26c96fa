"""The (K, L) index: ids by (table, code), with capped buckets; vectors stay outside."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..families.base import HashFamily
from ..families.bin_argmax import BinArgmax
from ..families.oph import OPH
from ..families.srp import SRP, L2Buckets
from .retention import numbered, retain

FAMILIES = {f.__name__: f for f in (SRP, BinArgmax, OPH, L2Buckets)}


def build_entries(codes: DataFrame) -> DataFrame:
    """(table_id, code, item_id) from (id, table_id, code)."""
    return codes.select("table_id", "code", F.col("id").alias("item_id"))


def bucket_moves(old: DataFrame, new: DataFrame) -> DataFrame:
    """(item_id, table_id, old_code, new_code) where a code changed; null where an item is new or gone."""
    o, n = old.withColumnRenamed("code", "old_code"), new.withColumnRenamed("code", "new_code")
    return o.join(n, ["id", "table_id"], "full").where(~F.col("old_code").eqNullSafe(F.col("new_code"))).select(F.col("id").alias("item_id"), "table_id", "old_code", "new_code")


def reindex(entries: DataFrame, moves: DataFrame) -> DataFrame:
    """Entries after the moves: old places left, new ones taken."""
    gone = moves.select("item_id", "table_id")
    came = moves.where("new_code is not null").select("table_id", F.col("new_code").alias("code"), "item_id")
    return entries.join(gone, ["item_id", "table_id"], "left_anti").select("table_id", "code", "item_id").unionByName(came)


@dataclass
class LshIndex:
    family: HashFamily
    buckets: DataFrame
    cap: int
    retention: str
    seed: int

    @staticmethod
    def build(items: DataFrame, family: HashFamily, cap: int = 32, retention: str = "fifo", seed: int = 7) -> LshIndex:
        """items: (id, vec)."""
        entries = numbered(build_entries(family.dense_codes(items)))
        return LshIndex(family, retain(entries, cap, retention, seed).select("table_id", "code", "item_id"), cap, retention, seed)

    def probe(self, queries: DataFrame) -> DataFrame:
        """(query_id, table_id, item_id) from (id, vec)."""
        codes = self.family.dense_codes(queries).withColumnRenamed("id", "query_id")
        return codes.join(self.buckets, ["table_id", "code"]).select("query_id", "table_id", "item_id")

    def update(self, old: DataFrame, new: DataFrame) -> LshIndex:
        """The index after items (id, vec) changed from ``old`` to ``new``; items in ``new`` alone come in, those in ``old`` alone go.

        Only changed codes move. A bucket that is full keeps the places of items
        that stay, as arrivals before those that come.
        """
        moves = bucket_moves(self.family.dense_codes(old), self.family.dense_codes(new))
        stays = self.buckets.join(moves.select("item_id", "table_id"), ["item_id", "table_id"], "left_anti").withColumn("late", F.lit(0))
        comes = moves.where("new_code is not null").select("item_id", "table_id", F.col("new_code").alias("code"), F.lit(1).alias("late"))
        by_arrival = Window.partitionBy("table_id", "code").orderBy("late", "item_id")
        entries = stays.unionByName(comes).withColumn("arrival", F.row_number().over(by_arrival).cast("long")).drop("late")
        return LshIndex(self.family, retain(entries, self.cap, self.retention, self.seed).select("table_id", "code", "item_id"), self.cap, self.retention, self.seed)

    def insert(self, items: DataFrame) -> LshIndex:
        """The index after new items (id, vec) have come, such as a micro-batch of a stream (``foreachBatch``)."""
        return self.update(items.limit(0), items)

    def save(self, path: str) -> None:
        """Buckets by table and sorted by code, so equal codes pack and skip well."""
        self.buckets.repartitionByRange("table_id", "code").sortWithinPartitions("table_id", "code").write.mode("overwrite").partitionBy("table_id").parquet(f"{path}/buckets")
        about = {"family": type(self.family).__name__, "of": asdict(self.family), "cap": self.cap, "retention": self.retention, "seed": self.seed}
        self.buckets.sparkSession.createDataFrame([(json.dumps(about),)], "about string").coalesce(1).write.mode("overwrite").parquet(f"{path}/about")

    @staticmethod
    def load(spark: SparkSession, path: str) -> LshIndex:
        a = json.loads(spark.read.parquet(f"{path}/about").first()[0])
        buckets = spark.read.parquet(f"{path}/buckets").select(F.col("table_id").cast("long").alias("table_id"), "code", "item_id")
        return LshIndex(FAMILIES[a["family"]](**a["of"]), buckets, a["cap"], a["retention"], a["seed"])
