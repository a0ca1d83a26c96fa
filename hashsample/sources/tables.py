"""Reading and writing tables with explicit schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def read_table(spark: SparkSession, folder: str, name: str, columns: list[str] | None = None, kind: str = "parquet", schema: str | None = None) -> DataFrame:
    """A table of a folder; text formats need a schema, and nothing is inferred."""
    path = f"{folder}/{name}.{kind}"
    if kind in ("csv", "json"):
        if schema is None:
            raise ValueError(f"{kind} needs a schema")
        reader = spark.read.schema(schema)
        df = reader.option("header", True).csv(path) if kind == "csv" else reader.json(path)
    else:
        df = spark.read.format(kind).load(path)
    return df.select(*columns) if columns else df


def stream_table(spark: SparkSession, folder: str, schema, files_per_batch: int = 1) -> DataFrame:
    """A stream over a folder of Parquet files."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def upsert(target: str, key: list[str]):
    """A foreachBatch sink: the latest row of each key, as a new snapshot of ``target`` a batch."""

    def write(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        latest = batch.dropDuplicates(key)
        try:
            before = spark.read.parquet(f"{target}/{number - 1}").join(latest.select(*key), key, "left_anti")
            latest = before.unionByName(latest)
        except Exception as e:  # the first snapshot has none before it
            if "PATH_NOT_FOUND" not in str(e):
                raise
        latest.write.mode("overwrite").parquet(f"{target}/{number}")

    return write
