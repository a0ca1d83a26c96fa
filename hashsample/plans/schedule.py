"""When to hash again: gaps between rebuilds grow by a constant factor."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def rehash_schedule(spark: SparkSession, n0: float, lam: float, rebuilds: int) -> DataFrame:
    """(t, due_at, fire_iter): the t-th rebuild is due after the sum of gaps n0 * exp(lam * i), and fires at the first iteration from then on."""
    upto = Window.orderBy("t").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    due = spark.range(1, rebuilds + 1).withColumnRenamed("id", "t").withColumn("due_at", F.sum(F.lit(float(n0)) * F.exp(F.lit(float(lam)) * (F.col("t") - 1))).over(upto))
    return due.select("t", (F.round("due_at", 4) + 0.0).alias("due_at"), F.ceil(F.round("due_at", 9)).cast("long").alias("fire_iter"))


class Rehash:
    """The same rule in a training loop's driver."""

    def __init__(self, n0: float = 50, lam: float = 0.1):
        self.n0, self.lam, self.t, self.due_at = n0, lam, 0, n0

    def due(self, iteration: int) -> bool:
        """True if a rebuild fires at this iteration; several overdue ones fire as one."""
        if iteration < math.ceil(round(self.due_at, 9)):
            return False
        while iteration >= math.ceil(round(self.due_at, 9)):
            self.t += 1
            self.due_at += self.n0 * math.exp(self.lam * self.t)
        return True
