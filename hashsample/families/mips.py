"""Asymmetric maps under which collisions grow with the inner product."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.vectors import dot, norm

U, POWERS = 0.83, 3


def largest_norm(items: DataFrame) -> float:
    """One number to the driver."""
    return items.agg(F.max(norm(F.col("vec")))).first()[0] or 1.0


def _scaled(vec, by):
    return F.transform(vec, lambda x: x.cast("double") / by)


def map_items(items: DataFrame, scheme: str, top: float, u: float = U, powers: int = POWERS) -> DataFrame:
    """norm_completion: scaled by the largest norm, plus what is missing to length 1; norm_powers: scaled to at most u, plus norm**2, norm**4, ..."""
    if scheme == "norm_completion":
        s = items.withColumn("vec", _scaled(F.col("vec"), F.lit(top)))
        return s.withColumn("vec", F.concat("vec", F.array(F.sqrt(F.greatest(F.lit(0.0), F.lit(1.0) - dot(F.col("vec"), F.col("vec")))))))
    s = items.withColumn("vec", _scaled(F.col("vec"), F.lit(top / u))).withColumn("n", dot(F.col("vec"), F.col("vec")))
    return s.withColumn("vec", F.concat("vec", F.array(*[F.pow("n", F.lit(float(2**i))) for i in range(powers)]))).drop("n")


def map_queries(queries: DataFrame, scheme: str, powers: int = POWERS) -> DataFrame:
    """Unit length, plus 0 or halves."""
    s = queries.withColumn("n", norm(F.col("vec"))).withColumn("vec", F.transform("vec", lambda x: F.coalesce(F.try_divide(x.cast("double"), F.col("n")), F.lit(0.0)))).drop("n")
    tail = [F.lit(0.0)] if scheme == "norm_completion" else [F.lit(0.5)] * powers
    return s.withColumn("vec", F.concat("vec", F.array(*tail)))
