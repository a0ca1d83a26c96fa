"""Connected components by contracting links inside tasks and shortcutting them between tasks, each round cut by a checkpoint."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hashsample.session import shared_folder, shuffle_width

LINKS = "u long, v long"
_LINKS = pa.schema([("u", pa.int64()), ("v", pa.int64())])
ENOUGH = 1 << 20


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(id, least id of its component) of every id of some links but the least ones."""
    ids, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    parent = np.arange(len(ids))
    while True:
        p, q = parent[x], parent[y]
        apart = p != q
        if not apart.any():
            break
        x, y, p, q = x[apart], y[apart], p[apart], q[apart]
        np.minimum.at(parent, np.maximum(p, q), np.minimum(p, q))
        while True:
            up = parent[parent]
            if (up == parent).all():
                break
            parent = up
    own = np.flatnonzero(parent != np.arange(len(ids)))
    return ids[own], ids[parent[own]]


def _contracted(batches):
    """Links of a task as stars about least ids; more than ``ENOUGH`` are contracted part by part."""
    held, n = [], 0

    def stars():
        u, v = forest(*(np.concatenate(x) for x in zip(*held)))
        return [pa.record_batch([pa.array(u[i : i + 100_000]), pa.array(v[i : i + 100_000])], schema=_LINKS) for i in range(0, len(u), 100_000)]

    for b in batches:
        if b.num_rows:
            held.append((b.column(0).to_numpy(zero_copy_only=False), b.column(1).to_numpy(zero_copy_only=False)))
            n += b.num_rows
        if n >= ENOUGH:
            yield from stars()
            held, n = [], 0
    if held:
        yield from stars()


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(id, component) of every id in ``edges(a, b)``; a component is named by its least id.

    Each task first makes stars of its own links, so an id sends one link from
    a task however many it has; links then meet by their greater end, and a
    join replaces an end that has a lesser one itself. An end with very many
    links is on the side of that join which adaptive execution may split.
    """
    spark = edges.sparkSession
    shared_folder(spark)
    width = shuffle_width(spark)

    def met(links: DataFrame) -> DataFrame:
        return links.mapInArrow(_contracted, LINKS).repartition(width, "u").mapInArrow(_contracted, LINKS).checkpoint()

    e = met(edges.where("a is not null and b is not null").select("a", "b"))
    for _ in range(most_rounds):
        ends = e.select(F.col("u").alias("id"), F.lit(1).alias("up"), F.lit(0).alias("down")).unionByName(e.select(F.col("v").alias("id"), F.lit(0).alias("up"), F.lit(1).alias("down")))
        open_ = ends.groupBy("id").agg(F.sum("up").alias("up"), F.max("down").alias("down")).where("up > 1 or (up = 1 and down = 1)")
        if open_.isEmpty():
            break
        to = e.select(F.col("u").alias("at"), F.col("v").alias("to"))
        e = met(e.join(to, F.col("v") == F.col("at"), "left").select("u", F.coalesce("to", "v").alias("v")))
    else:
        raise RuntimeError("components did not settle")
    return e.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(e.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct())
