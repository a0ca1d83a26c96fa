"""Dense and sparse vectors: checks, long form (id, idx, val, q), and fixed point.

q = floor(value * 2**20) as a bigint. Scaling by a power of two is exact and
integer sums have no order, so hash signs are the same in every engine.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SCALE = float(1 << 20)


def require_columns(df: DataFrame, *names: str) -> DataFrame:
    missing = [n for n in names if n not in df.columns]
    if missing:
        raise ValueError(f"missing columns {missing}; there are {df.columns}")
    return df


def require_dense(df: DataFrame, d: int, vec: str = "vec") -> DataFrame:
    """Raises when the plan runs if a vector is null or has another length."""
    require_columns(df, vec)
    return df.withColumn(vec, F.when(F.size(vec) == d, F.col(vec)).otherwise(F.raise_error(F.lit(f"{vec} must be an array of {d} numbers and not null")).cast(df.schema[vec].dataType)))


def fixed(value: Column) -> Column:
    return F.floor(value.cast("double") * F.lit(SCALE)).cast("long")


def to_long(df: DataFrame, id_col: str, vec: str) -> DataFrame:
    """(id, idx, val, q) of every component."""
    return df.select(F.col(id_col).alias("id"), F.posexplode(vec).alias("i", "v")).select("id", F.col("i").cast("long").alias("idx"), F.col("v").cast("double").alias("val"), fixed(F.col("v")).alias("q"))


def to_dense(long: DataFrame, d: int) -> DataFrame:
    """(id, vec) from sparse rows; absent components are 0."""
    m = long.groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("idx", F.col("val")))).alias("m"))
    return m.select("id", F.transform(F.sequence(F.lit(0), F.lit(d - 1)), lambda i: F.coalesce(F.element_at("m", i.cast("long")), F.lit(0.0))).alias("vec"))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def cosine(a: Column, b: Column) -> Column:
    """Null if either is a zero vector."""
    return F.try_divide(dot(a, b), norm(a) * norm(b))


def l2(a: Column, b: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double"))), F.lit(0.0), lambda s, x: s + x))


def jaccard(a: Column, b: Column) -> Column:
    """Of two arrays as sets; null if both are empty."""
    return F.try_divide(F.size(F.array_intersect(a, b)), F.size(F.array_union(a, b)))


def r4(c: Column) -> Column:
    """Four decimals without a negative zero."""
    return F.round(c, 4) + F.lit(0.0)
