"""One-permutation minwise hashing of sets, and the cut of weights to sets."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.draws import u60
from ..functions.vectors import to_long
from .bin_argmax import densified_codes, densify_rotate


def universe(spark: SparkSession, dims: int, seed: int) -> DataFrame:
    """(idx, pos): one permutation of the universe."""
    return spark.range(dims).select(F.col("id").alias("idx"), u60(seed, F.col("id")).alias("draw")).select("idx", (F.row_number().over(Window.orderBy("draw", "idx")) - 1).cast("long").alias("pos"))


def bin_minima(sets: DataFrame, dims: int, codes: int, seed: int) -> DataFrame:
    """(id, h, val): least offset of a set in each bin of the permuted universe."""
    width = dims // codes
    placed = sets.join(F.broadcast(universe(sets.sparkSession, dims, seed)), "idx")
    return placed.groupBy("id", F.floor(F.col("pos") / width).cast("long").alias("h")).agg(F.min(F.col("pos") % width).alias("val")).where(F.col("h") < codes)


def oph_codes(sets: DataFrame, dims: int, codes: int, seed: int) -> DataFrame:
    """(id, h, val) with empty bins filled by rotation."""
    return densify_rotate(bin_minima(sets, dims, codes, seed), codes, dims // codes)


def _key(by: str) -> Column:
    return F.abs("val") if by == "magnitude" else F.col("val")


def topk_threshold(long: DataFrame, k: int, by: str = "value", engine: str = "rank") -> DataFrame:
    """(id, idx): the k largest entries of each vector, smaller index first if tied.

    rank: a bounded heap a group, through the limit on ranks; sort: all entries
    sorted; arrow: a partial partition in numpy.
    """
    if engine == "rank":
        order = Window.partitionBy("id").orderBy(_key(by).desc(), "idx")
        return long.withColumn("n", F.row_number().over(order)).where(F.col("n") <= k).select("id", "idx")
    if engine == "sort":
        listed = long.groupBy("id").agg(F.sort_array(F.collect_list(F.struct((-_key(by)).alias("v"), "idx"))).alias("all"))
        return listed.select("id", F.explode(F.slice("all", 1, k)).alias("x")).select("id", F.col("x.idx").alias("idx"))

    listed = long.groupBy("id").agg(F.collect_list(F.struct("idx", "val")).alias("all"))

    def run(batches):
        for b in batches:
            ids, places = [], []
            ends = b.column(1).offsets.to_numpy()
            idx, val = (x.to_numpy(zero_copy_only=False) for x in b.column(1).flatten().flatten())
            for key, i, j in zip(b.column(0).to_pylist(), (ends - ends[0])[:-1].tolist(), (ends - ends[0])[1:].tolist()):
                v, at = np.abs(val[i:j]) if by == "magnitude" else val[i:j], idx[i:j]
                if len(v) > k:  # all that reach the k-th value, then order only those
                    some = v >= np.partition(v, len(v) - k)[len(v) - k]
                    v, at = v[some], at[some]
                ids.append(np.full(min(k, len(v)), key)), places.append(at[np.lexsort((at, -v))[:k]])
            if ids:
                yield pa.record_batch([pa.array(np.concatenate(ids)), pa.array(np.concatenate(places))], names=["id", "idx"])

    return listed.mapInArrow(run, "id long, idx long")


@dataclass
class OPH:
    """Minima of one permutation's bins over the ``top`` largest components; empty bins are filled by rotation."""

    d: int
    K: int
    L: int
    seed: int = 11
    top: int = 16

    def elementary(self, long: DataFrame) -> DataFrame:
        return oph_codes(topk_threshold(long, self.top), self.d, self.K * self.L, self.seed)

    def codes(self, long: DataFrame) -> DataFrame:
        return self.set_codes(topk_threshold(long, self.top))

    def set_codes(self, sets: DataFrame) -> DataFrame:
        """(id, table_id, code) of sets (id, idx)."""
        n = self.K * self.L
        return densified_codes(bin_minima(sets, self.d, n, self.seed), self.K, self.L, (self.d // n + 1) * 2 * n, "rotate", self.d // n)

    def dense_codes(self, dense: DataFrame) -> DataFrame:
        return self.codes(to_long(dense, "id", "vec"))

    def collision_prob(self, similarity: Column) -> Column:
        """Of the Jaccard similarity of the sets."""
        return similarity
