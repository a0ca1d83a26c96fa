"""What a hash family offers, and the joining of its elementary codes into one code a table."""

from __future__ import annotations

from typing import Protocol

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class HashFamily(Protocol):
    """Codes that collide the more often, the more similar two inputs are."""

    K: int
    L: int

    def elementary(self, vectors: DataFrame) -> DataFrame:
        """(id, h, val) with h = table * K + place."""

    def collision_prob(self, similarity: Column) -> Column:
        """Chance that one elementary code agrees."""


def meta_hash(elementary: DataFrame, K: int, radix: int) -> DataFrame:
    """(id, table_id, code): K codes as digits of one number, or hashed where 62 bits do not hold them."""
    table = F.floor(F.col("h") / K).cast("long").alias("table_id")
    if radix**K < 1 << 62:
        return elementary.groupBy("id", table).agg(F.sum(F.col("val") * F.pow(F.lit(float(radix)), F.col("h") % K).cast("long")).cast("long").alias("code"))
    listed = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("h", "val"))), lambda x: x.val.cast("string")), ",")
    return elementary.groupBy("id", table).agg(F.conv(F.substring(F.md5(listed), 1, 15), 16, 10).cast("long").alias("code"))


def rows_of(column: pa.Array, d: int) -> np.ndarray:
    """(rows, d) of a column of vectors; a null, one that holds a null, or one of another length is an error."""
    flat = column.flatten()
    if column.null_count or flat.null_count or len(flat) != d * len(column) or not (np.diff(column.offsets.to_numpy()) == d).all():
        raise ValueError(f"vectors must be arrays of {d} numbers and not null")
    return flat.to_numpy(zero_copy_only=False).reshape(-1, d).astype(np.float64)


def lists_of(rows: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.arange(len(rows) + 1, dtype=np.int32) * rows.shape[1]), pa.array(rows.ravel()))


CODES = pa.schema([("id", pa.int64()), ("table_id", pa.int64()), ("code", pa.int64())])


def packed_codes(ids: pa.Array, digits: np.ndarray, powers: np.ndarray) -> pa.RecordBatch:
    """Rows (id, table_id, code) of (ids, tables, places) digits."""
    n, tables, _ = digits.shape
    return pa.record_batch([pa.array(np.repeat(ids.to_numpy(zero_copy_only=False).astype(np.int64), tables)), pa.array(np.tile(np.arange(tables), n)), pa.array((digits * powers).sum(2).ravel().astype(np.int64))], schema=CODES)
