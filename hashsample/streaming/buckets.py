"""Upkeep of capped buckets from a stream, and windows over events."""

from __future__ import annotations

import hashlib

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle


def draw60(seed: int, *parts) -> int:
    return int(hashlib.md5("|".join(map(str, (seed, *parts))).encode()).hexdigest()[:15], 16)


class BucketState(StatefulProcessor):
    """A bucket's slots and its number of arrivals; a batch's arrivals come in order of (arrival_ts, item_id).

    The state is a few ids a bucket, so it grows with buckets and not with arrivals.
    """

    def __init__(self, cap: int, policy: str, seed: int):
        self.cap, self.policy, self.seed = cap, policy, seed

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("bucket", "seen long, items array<long>")

    def handleInputRows(self, key, rows, timerValues):
        seen, items = self.state.get() if self.state.exists() else (0, [])
        items = list(items)
        arrived = pd.concat(list(rows)).sort_values(["arrival_ts", "item_id"])
        for item in arrived["item_id"].tolist():
            seen += 1
            if seen <= self.cap:
                items.append(item)
                continue
            slot = (seen - 1) % self.cap if self.policy == "fifo" else draw60(self.seed, key[0], key[1], seen) % seen
            if slot < self.cap:
                items[slot] = item
        self.state.update((seen, items))
        yield pd.DataFrame({"table_id": [key[0]], "code": [key[1]], "n_seen": [seen], "items": [items]})

    def close(self) -> None:
        pass


def maintained(arrivals: DataFrame, cap: int, policy: str, seed: int = 7) -> DataFrame:
    """Changed buckets (table_id, code, n_seen, items), in update mode, from a stream of (table_id, code, item_id, arrival_ts)."""
    return arrivals.groupBy("table_id", "code").transformWithStateInPandas(BucketState(cap, policy, seed), "table_id long, code long, n_seen long, items array<long>", "Update", "None")


def tumbling(events: DataFrame, width: str = "1 day", late: str = "2 days") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def sliding(events: DataFrame, width: str = "1 day", step: str = "6 hours", late: str = "2 days") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, step), "event_type").agg(F.count("*").alias("n"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "2 days") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def window_start(name: str) -> Column:
    return F.col(f"{name}.start").alias("start")


def first_of_each(events: DataFrame, key: str, late: str = "2 days") -> DataFrame:
    """Repeats within the watermark dropped."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def probes_of_stream(codes: DataFrame, entries: DataFrame) -> DataFrame:
    """A stream of (query_id, table_id, code) against a stored index."""
    return codes.join(entries, ["table_id", "code"]).select("query_id", "table_id", "item_id")


def probes_between_streams(codes: DataFrame, entries: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """A stream of (query_id, table_id, code, ts) against a stream of (item_id, table_id, code, ts): items that came at most ``within`` before the query.

    Both watermarks and the bound on times let the state of old rows go.
    """
    q = codes.withWatermark("ts", late).select("query_id", "table_id", "code", F.col("ts").alias("asked"))
    i = entries.withWatermark("ts", late).select("item_id", F.col("table_id").alias("t"), F.col("code").alias("c"), F.col("ts").alias("came"))
    near = (F.col("came") <= F.col("asked")) & (F.col("came") >= F.col("asked") - F.expr(f"INTERVAL {within}"))
    return q.join(i, (F.col("table_id") == F.col("t")) & (F.col("code") == F.col("c")) & near).select("query_id", "table_id", "item_id", "asked")
