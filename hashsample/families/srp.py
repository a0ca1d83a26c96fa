"""Signed random projections: dense signs, a third of them, memoised sums and cheap updates."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.draws import grid, u60
from ..functions.theory import srp_collision
from ..functions.vectors import to_long
from .base import lists_of, meta_hash, packed_codes, rows_of


def coefficients(spark: SparkSession, d: int, codes: int, seed: int, density: float = 1 / 3, nnz: str = "exact") -> DataFrame:
    """(h, idx, c): signs of each projection; zero ones are left out.

    exact: floor(d * density) components a projection, those of least draw;
    bernoulli: each with that chance.
    """
    g = grid(spark, codes, d, ("h", "idx")).withColumn("c", F.lit(1) - F.lit(2) * (u60(seed, F.col("h"), F.col("idx")) % 2))
    if density >= 1:
        return g
    if nnz == "bernoulli":
        return g.where(u60(seed + 1, F.col("h"), F.col("idx")) < F.lit(int(density * (1 << 60))))
    by_draw = Window.partitionBy("h").orderBy("draw", "idx")
    return g.withColumn("draw", u60(seed + 1, F.col("h"), F.col("idx"))).withColumn("n", F.row_number().over(by_draw)).where(F.col("n") <= int(d * density)).select("h", "idx", "c")


def accumulators(long: DataFrame, coef: DataFrame) -> DataFrame:
    """(id, h, acc): fixed-point inner products; zero vectors give none."""
    live = long.where("q <> 0")
    return live.join(F.broadcast(coef), "idx").groupBy("id", "h").agg(F.sum(F.col("q") * F.col("c")).alias("acc"))


def signs(acc: DataFrame) -> DataFrame:
    return acc.select("id", "h", (F.col("acc") >= 0).cast("long").alias("val"))


def all_signs(long: DataFrame, coef: DataFrame, codes: int) -> DataFrame:
    """Signs of every (id, h), also where no component of a sparse vector meets the projection (sum 0, sign 1)."""
    ids = long.where("q <> 0").select("id").distinct()
    every = ids.select("id", F.explode(F.sequence(F.lit(0), F.lit(codes - 1)).cast("array<long>")).alias("h"))
    return every.join(accumulators(long, coef), ["id", "h"], "left").select("id", "h", (F.coalesce("acc", F.lit(0)) >= 0).cast("long").alias("val"))


@dataclass
class SRP:
    d: int
    K: int
    L: int
    seed: int = 11
    density: float = 1 / 3

    def coef(self, spark: SparkSession) -> DataFrame:
        return coefficients(spark, self.d, self.K * self.L, self.seed, self.density)

    def matrix(self, spark: SparkSession) -> np.ndarray:
        """(d, K*L) on the driver: its size depends on the family alone."""
        m = np.zeros((self.d, self.K * self.L))
        for r in self.coef(spark).collect():
            m[r.idx, r.h] = r.c
        return m

    def elementary(self, long: DataFrame) -> DataFrame:
        return all_signs(long, self.coef(long.sparkSession), self.K * self.L)

    def codes(self, long: DataFrame) -> DataFrame:
        return meta_hash(self.elementary(long), self.K, 2)

    def dense_codes(self, dense: DataFrame) -> DataFrame:
        """(id, table_id, code) from (id, vec) by one matrix product a batch; equal to ``codes`` bit for bit.

        Sums of fixed-point components stay below 2**53, so doubles hold them exactly.
        """
        m = dense.sparkSession.sparkContext.broadcast(self.matrix(dense.sparkSession))
        K, L, d = self.K, self.L, self.d

        def run(batches):
            powers = 1 << np.arange(K, dtype=np.int64)
            for b in batches:
                if not b.num_rows:
                    continue
                q = np.floor(rows_of(b.column(1), d) * (1 << 20))
                live = q.any(1)
                yield packed_codes(b.column(0).filter(pa.array(live)), (q[live] @ m.value >= 0).reshape(-1, L, K), powers)

        return dense.select("id", "vec").mapInArrow(run, "id long, table_id long, code long")

    def dense_sums(self, dense: DataFrame) -> DataFrame:
        """(id, sums) from (id, vec): the fixed-point sums of all projections, to store beside the codes."""
        m, d = dense.sparkSession.sparkContext.broadcast(self.matrix(dense.sparkSession)), self.d

        def run(batches):
            for b in batches:
                q = np.floor(rows_of(b.column(1), d) * (1 << 20))
                live = q.any(1)
                yield pa.record_batch([b.column(0).filter(pa.array(live)), lists_of((q[live] @ m.value).astype(np.int64))], names=["id", "sums"])

        return dense.select("id", "vec").mapInArrow(run, "id long, sums array<long>")

    def updated_codes(self, sums: DataFrame, changes: DataFrame) -> DataFrame:
        """(id, table_id, code) from stored (id, sums) and (id, idx, dq) of changed components: work follows the changes, not the length of vectors."""
        m, K, L = sums.sparkSession.sparkContext.broadcast(self.matrix(sums.sparkSession)), self.K, self.L
        listed = changes.groupBy("id").agg(F.collect_list(F.struct("idx", "dq")).alias("moved"))

        def run(batches):
            for b in batches:
                if not b.num_rows:
                    continue
                acc = b.column(1).flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, K * L).astype(np.float64)
                moved = b.column(2)
                row = np.repeat(np.arange(b.num_rows), pc.fill_null(pc.list_value_length(moved), 0).to_numpy(zero_copy_only=False))
                idx, dq = (x.to_numpy(zero_copy_only=False) for x in moved.flatten().flatten())
                np.add.at(acc, row, m.value[idx] * dq[:, None])
                yield packed_codes(b.column(0), (acc >= 0).reshape(-1, L, K), 1 << np.arange(K, dtype=np.int64))

        return sums.join(listed, "id", "left").select("id", "sums", "moved").mapInArrow(run, "id long, table_id long, code long")

    def collision_prob(self, cos: Column) -> Column:
        return srp_collision(cos)


def updated(acc: DataFrame, deltas: DataFrame, coef: DataFrame) -> DataFrame:
    """Accumulators after changes (id, idx, dq) of some components: only touched sums move."""
    move = deltas.join(F.broadcast(coef), "idx").groupBy("id", "h").agg(F.sum(F.col("dq") * F.col("c")).alias("move"))
    return acc.join(move, ["id", "h"], "full").select("id", "h", (F.coalesce("acc", F.lit(0)) + F.coalesce("move", F.lit(0))).alias("acc"))


def l2_codes(long: DataFrame, coef: DataFrame, codes: int, seed: int, r: float) -> DataFrame:
    """(id, h, val): floor((a.x + b) / r) with random signs a and shift b in [0, r), in fixed point."""
    width = int(r * (1 << 20))
    acc = long.join(F.broadcast(coef), "idx").groupBy("id", "h").agg(F.sum(F.col("q") * F.col("c")).alias("acc"))
    return acc.select("id", "h", F.floor((F.col("acc") + u60(seed, F.col("h")) % width) / F.lit(float(width))).cast("long").alias("val"))


@dataclass
class L2Buckets:
    """Random projections with shifts, cut into steps of ``r``."""

    d: int
    K: int
    L: int
    seed: int = 11
    r: float = 2.5

    def elementary(self, long: DataFrame) -> DataFrame:
        return l2_codes(long, coefficients(long.sparkSession, self.d, self.K * self.L, self.seed, 1.0), self.K * self.L, self.seed + 1, self.r)

    def codes(self, long: DataFrame) -> DataFrame:
        return meta_hash(self.elementary(long), self.K, 1 << 62)

    def dense_codes(self, dense: DataFrame) -> DataFrame:
        return self.codes(to_long(dense, "id", "vec"))

    def collision_prob(self, distance: Column) -> Column:
        """Of one step, for signs in place of normal draws: the share of shifts that no difference crosses, on average over a normal difference."""
        c = F.lit(self.r) / F.greatest(distance, F.lit(1e-12))
        x = c / F.sqrt(F.lit(2.0))
        t = 1 / (1 + 0.3275911 * x)
        erf = 1 - t * (0.254829592 + t * (-0.284496736 + t * (1.421413741 + t * (-1.453152027 + t * 1.061405429)))) * F.exp(-x * x)
        return erf - F.sqrt(F.lit(2.0) / F.pi()) / c * (1 - F.exp(-c * c / 2))
