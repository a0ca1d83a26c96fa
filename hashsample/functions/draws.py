"""Random draws as pure functions of a seed and coordinates: safe to retry, and the same in any SQL engine."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TWO60 = float(1 << 60)


def u60(seed: int, *parts: Column) -> Column:
    """60 bits: the first 15 hexadecimal digits of the md5 of the parts joined by '|'."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), *[p.cast("string") for p in parts])), 1, 15), 16, 10).cast("long")


def uniform(seed: int, *parts: Column) -> Column:
    """In [0, 1)."""
    return u60(seed, *parts) / F.lit(TWO60)


def grid(spark: SparkSession, rows: int, columns: int, names: tuple[str, str]) -> DataFrame:
    """All pairs of two small ranges, without a join."""
    return spark.range(rows).select(F.col("id").alias(names[0]), F.explode(F.sequence(F.lit(0), F.lit(columns - 1)).cast("array<long>")).alias(names[1]))
