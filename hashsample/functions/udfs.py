"""Functions to register for SQL: batched codes, mean vectors, probe sequences."""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType, LongType

from ..families.srp import SRP


def srp_code_udf(family: SRP, spark: SparkSession):
    """array<double> -> array<long>: the L codes of a vector; null for a zero one."""
    m, K, L = family.matrix(spark), family.K, family.L

    @F.pandas_udf(ArrayType(LongType()))
    def codes(v: pd.Series) -> pd.Series:
        out = []
        for x in v:
            q = None if x is None else np.floor(np.asarray(x, np.float64) * (1 << 20))
            out.append(None if q is None or not q.any() else ((q @ m >= 0).reshape(L, K) * (1 << np.arange(K))).sum(1))
        return pd.Series(out)

    return codes


@F.pandas_udf(ArrayType(DoubleType()))
def vector_mean(v: pd.Series) -> list:
    """Mean vector of a group."""
    return np.mean(np.stack([np.asarray(x, np.float64) for x in v]), 0).tolist()


@F.udtf(returnType="attempt: bigint, target: bigint")
class ProbeSequence:
    """Bins that an empty bin asks in turn."""

    def eval(self, seed: int, bin: int, bins: int, most: int):
        for a in range(1, most + 1):
            yield a, int(hashlib.md5(f"{seed}|{bin}|{a}".encode()).hexdigest()[:15], 16) % bins


def register(spark: SparkSession, family: SRP) -> None:
    spark.udf.register("srp_codes", srp_code_udf(family, spark))
    spark.udf.register("vector_mean", vector_mean)
    spark.udtf.register("probe_sequence", ProbeSequence)
