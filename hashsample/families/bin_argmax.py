"""Argmax of permuted bins, with shared permutations, and its form for sparse inputs."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.draws import grid, u60
from ..functions.vectors import to_long
from .base import meta_hash, packed_codes, rows_of


def permutation_bins(spark: SparkSession, d: int, width: int, codes: int, seed: int, mode: str = "shared_perm") -> DataFrame:
    """(p, idx, pos, bin, off, h): shared_perm cuts every permutation into floor(d / width) bins of a code each, as many permutations as the codes need; full_perm has one a code and uses its first bin."""
    bins = d // width
    perms = codes if mode == "full_perm" else math.ceil(codes / bins)
    order = Window.partitionBy("p").orderBy("draw", "idx")
    g = grid(spark, perms, d, ("p", "idx")).withColumn("draw", u60(seed, F.col("p"), F.col("idx"))).withColumn("pos", (F.row_number().over(order) - 1).cast("long"))
    g = g.select("p", "idx", "pos", F.floor(F.col("pos") / width).cast("long").alias("bin"), (F.col("pos") % width).cast("long").alias("off"))
    if mode == "full_perm":
        return g.where("bin = 0").withColumn("h", F.col("p"))
    return g.where(F.col("bin") < bins).withColumn("h", F.col("p") * bins + F.col("bin")).where(F.col("h") < codes)


def bin_codes(long: DataFrame, layout: DataFrame, value: str = "q") -> DataFrame:
    """(id, h, val): offset of the largest entry of each bin, the smallest offset if tied; only given entries compete."""
    best = F.max(F.struct(F.col(value).alias("v"), (-F.col("off")).alias("o")))
    return long.join(F.broadcast(layout), "idx").groupBy("id", "h").agg(best.alias("best")).select("id", "h", (-F.col("best.o")).alias("val"))


def every_bin(filled: DataFrame, codes: int) -> DataFrame:
    """(id, h, val) with null for empty bins of ids that have a full one."""
    ids = filled.select("id").distinct().select("id", F.explode(F.sequence(F.lit(0), F.lit(codes - 1)).cast("array<long>")).alias("h"))
    return ids.join(filled, ["id", "h"], "left")


def bins_of(filled: DataFrame) -> DataFrame:
    """(id, bins): the full bins of each id in one row; there are at most as many as codes."""
    return filled.groupBy("id").agg(F.collect_list(F.struct(F.col("h").cast("long").alias("h"), F.col("val").cast("long").alias("val"))).alias("bins"))


def _matrix(bins: pa.Array, codes: int) -> tuple[np.ndarray, np.ndarray]:
    """(rows, codes) values, and which bins are full."""
    row = np.repeat(np.arange(len(bins)), pc.list_value_length(bins).to_numpy(zero_copy_only=False))
    h, val = (x.to_numpy(zero_copy_only=False) for x in bins.flatten().flatten())
    out, full = np.zeros((len(bins), codes), np.int64), np.zeros((len(bins), codes), bool)
    out[row, h], full[row, h] = val, True
    return out, full


def _rotated(values: np.ndarray, full: np.ndarray, step: int) -> np.ndarray:
    codes = values.shape[1]
    at = np.where(full, np.arange(codes), 4 * codes)
    ahead = np.minimum.accumulate(np.concatenate([at, at + codes], 1)[:, ::-1], 1)[:, ::-1][:, :codes]
    return np.take_along_axis(values, ahead % codes, 1) + (ahead - np.arange(codes)) * step


def _probed(values: np.ndarray, full: np.ndarray, path: np.ndarray) -> np.ndarray:
    out, open_ = np.where(full, values, _rotated(values, full, 0)), ~full
    for target in path.T:
        hit = open_ & full[:, target]
        out = np.where(hit, values[:, target], out)
        open_ &= ~hit
    return out


def probe_path(spark: SparkSession, codes: int, seed: int, most: int = 16) -> np.ndarray:
    """(codes, most): the bins that an empty bin asks in turn; its size depends on the family alone."""
    rows = grid(spark, codes, most, ("h", "a")).select("h", "a", (u60(seed, F.col("h"), F.col("a") + 1) % codes).alias("target")).collect()
    path = np.zeros((codes, most), np.int64)
    for r in rows:
        path[r.h, r.a] = r.target
    return path


def _filler(spark: SparkSession, codes: int, scheme: str, reach: int | None, seed: int):
    if scheme == "probe":
        path = spark.sparkContext.broadcast(probe_path(spark, codes, seed))
        return lambda values, full: _probed(values, full, path.value)
    step = 0 if reach is None else reach + 1
    return lambda values, full: _rotated(values, full, step)


def densified(filled: DataFrame, codes: int, scheme: str = "rotate", reach: int | None = None, seed: int = 23) -> DataFrame:
    """(id, h, val) of every bin of ids that have a full one.

    rotate: an empty bin takes the next full one's value clockwise, plus
    distance * (reach + 1) so that borrowed codes differ; ``reach`` None borrows
    the bare value. probe: it copies the first full one along a seeded sequence
    of bins, or else the next one clockwise.
    """
    fill = _filler(filled.sparkSession, codes, scheme, reach, seed)

    def run(batches):
        for b in batches:
            if b.num_rows:
                out = fill(*_matrix(b.column(1), codes))
                yield pa.record_batch([pa.array(np.repeat(b.column(0).to_numpy(zero_copy_only=False), codes)), pa.array(np.tile(np.arange(codes), len(out))), pa.array(out.ravel())], names=["id", "h", "val"])

    return bins_of(filled).mapInArrow(run, "id long, h long, val long")


def densified_codes(filled: DataFrame, K: int, L: int, radix: int, scheme: str = "rotate", reach: int | None = None, seed: int = 23) -> DataFrame:
    """(id, table_id, code) of densified bins, without another exchange where 62 bits hold a code."""
    if radix**K >= 1 << 62:
        return meta_hash(densified(filled, K * L, scheme, reach, seed), K, radix)
    fill, powers = _filler(filled.sparkSession, K * L, scheme, reach, seed), radix ** np.arange(K, dtype=np.int64)

    def run(batches):
        for b in batches:
            if b.num_rows:
                yield packed_codes(b.column(0), fill(*_matrix(b.column(1), K * L)).reshape(-1, L, K), powers)

    return bins_of(filled).mapInArrow(run, "id long, table_id long, code long")


def densify_probe(filled: DataFrame, codes: int, seed: int) -> DataFrame:
    return densified(filled, codes, "probe", None, seed)


def densify_rotate(filled: DataFrame, codes: int, reach: int | None) -> DataFrame:
    return densified(filled, codes, "rotate", reach)


@dataclass
class BinArgmax:
    """Argmax of bins of ``width`` permuted components; with ``densify``, empty bins of sparse inputs are filled."""

    d: int
    K: int
    L: int
    seed: int = 11
    width: int = 8
    mode: str = "shared_perm"
    densify: str = ""

    def layout(self, spark: SparkSession) -> DataFrame:
        return permutation_bins(spark, self.d, self.width, self.K * self.L, self.seed, self.mode)

    def elementary(self, long: DataFrame) -> DataFrame:
        found = bin_codes(long, self.layout(long.sparkSession))
        return densified(found, self.K * self.L, self.densify) if self.densify else found

    def codes(self, long: DataFrame) -> DataFrame:
        if self.densify:
            return densified_codes(bin_codes(long, self.layout(long.sparkSession)), self.K, self.L, self.width, self.densify)
        return meta_hash(self.elementary(long), self.K, self.width)

    def dense_codes(self, dense: DataFrame) -> DataFrame:
        """(id, table_id, code) from (id, vec): dense vectors have no empty bins; K * L * width components are read."""
        if self.width**self.K >= 1 << 62:
            return self.codes(to_long(dense, "id", "vec"))
        spark, d, K, L = dense.sparkSession, self.d, self.K, self.L
        place = np.zeros((K * L, self.width), np.int64)
        for r in self.layout(spark).collect():
            place[r.h, r.off] = r.idx
        place, powers = spark.sparkContext.broadcast(place), self.width ** np.arange(K, dtype=np.int64)

        def run(batches):
            for b in batches:
                q = np.floor(rows_of(b.column(1), d) * (1 << 20))
                yield packed_codes(b.column(0), q[:, place.value].argmax(2).reshape(-1, L, K), powers)

        return dense.select("id", "vec").mapInArrow(run, "id long, table_id long, code long")

    def collision_prob(self, share: Column) -> Column:
        """``share``: of bins of this width in which both have their largest component in one place (``bin_argmax_agreement``)."""
        return share


def bin_argmax_agreement(x, y, width: int) -> float:
    """Chance that two dense vectors have their largest of ``width`` random components in one place: for each component, the ways to choose the others among those below it in both."""
    x, y = np.asarray(x), np.asarray(y)
    below = ((x[None, :] < x[:, None]) & (y[None, :] < y[:, None])).sum(1)
    return sum(math.comb(int(n), width - 1) for n in below) / math.comb(len(x), width)
