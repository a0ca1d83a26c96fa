"""Streams against their batch twins."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from hashsample.operators.retention import numbered, retain
from hashsample.sources.tables import read_table, stream_table, upsert
from hashsample.streaming.buckets import maintained, probes_of_stream, tumbling


@pytest.mark.parametrize("policy", ["fifo", "reservoir"])
@pytest.mark.parametrize("parts", [1, 4])
def test_buckets(spark, tmp_path, policy, parts):
    t0 = dt.datetime(2024, 1, 1)
    data = [(t, i % 3, i, t0 + dt.timedelta(seconds=i)) for i in range(100) for t in (0, 1)]
    d = spark.createDataFrame(data, "table_id long, code long, item_id long, arrival_ts timestamp")
    for k in range(parts):
        d.where((F.col("item_id") >= k * 100 // parts) & (F.col("item_id") < (k + 1) * 100 // parts)).coalesce(1).write.parquet(f"{tmp_path}/in/{k:02d}")
    s = spark.readStream.schema(d.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in/*")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        q = maintained(s, 8, policy, 7).writeStream.foreachBatch(upsert(f"{tmp_path}/out", ["table_id", "code"])).outputMode("update").option("checkpointLocation", f"{tmp_path}/ck").trigger(availableNow=True).start()
        q.awaitTermination()
        assert q.exception() is None
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")
    last = max(int(p.name) for p in (tmp_path / "out").iterdir())
    got = {(r.table_id, r.code): (r.n_seen, r["items"]) for r in spark.read.parquet(f"{tmp_path}/out/{last}").collect()}
    want: dict = {}
    for r in retain(numbered(d.select("table_id", "code", "item_id")), 8, policy, 7).collect():
        want.setdefault((r.table_id, r.code), {})[r.slot] = r.item_id
    assert {k: dict(enumerate(v[1])) for k, v in got.items()} == want


def test_windows_and_probes(spark, sf, tmp_path):
    e = read_table(spark, sf, "events", ["ts", "event_type", "value"]).withColumn("ts", F.col("ts").cast("timestamp"))
    e.repartition(3).write.parquet(f"{tmp_path}/e")
    s = stream_table(spark, f"{tmp_path}/e", e.schema, 10)
    tumbling(s).writeStream.format("memory").queryName("tw").outputMode("complete").trigger(availableNow=True).start().awaitTermination()
    twin = e.groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    assert sorted((r.window.start, r.event_type, r.n) for r in spark.table("tw").collect()) == sorted((r.window.start, r.event_type, r.n) for r in twin.collect())
    codes = spark.range(5).select(F.col("id").alias("query_id"), F.lit(0).cast("long").alias("table_id"), (F.col("id") % 2).alias("code"))
    codes.write.parquet(f"{tmp_path}/c")
    entries = spark.createDataFrame([(0, 0, 7), (0, 0, 8), (0, 1, 9)], "table_id long, code long, item_id long")
    probes_of_stream(stream_table(spark, f"{tmp_path}/c", codes.schema, 10), entries).writeStream.format("memory").queryName("pr").trigger(availableNow=True).start().awaitTermination()
    assert spark.table("pr").count() == 3 * 2 + 2


def test_sources(spark, sf, tmp_path):
    n = read_table(spark, sf, "nation")
    n.write.json(f"{tmp_path}/n.json")
    n.write.option("header", True).csv(f"{tmp_path}/n.csv")
    n.write.orc(f"{tmp_path}/n.orc")
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in n.schema)
    for kind in ("json", "csv", "orc"):
        assert sorted(map(tuple, read_table(spark, str(tmp_path), "n", n.columns, kind, schema).collect())) == sorted(map(tuple, n.collect()))
    with pytest.raises(ValueError):
        read_table(spark, str(tmp_path), "n", kind="csv")


def test_two_streams(spark, tmp_path):
    from hashsample.streaming.buckets import probes_between_streams

    t0 = dt.datetime(2024, 1, 1)
    at = lambda minutes: t0 + dt.timedelta(minutes=minutes)
    codes = spark.createDataFrame([(i, 0, i % 2, at(30 * i)) for i in range(8)], "query_id long, table_id long, code long, ts timestamp")
    entries = spark.createDataFrame([(100 + i, 0, i % 2, at(20 * i)) for i in range(12)], "item_id long, table_id long, code long, ts timestamp")
    codes.write.parquet(f"{tmp_path}/q")
    entries.write.parquet(f"{tmp_path}/i")
    s = probes_between_streams(stream_table(spark, f"{tmp_path}/q", codes.schema, 10), stream_table(spark, f"{tmp_path}/i", entries.schema, 10))
    s.writeStream.format("memory").queryName("two").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    want = sorted((i, 100 + k) for i in range(8) for k in range(12) if i % 2 == k % 2 and 0 <= 30 * i - 20 * k <= 60)
    assert sorted((r.query_id, r.item_id) for r in spark.table("two").collect()) == want
