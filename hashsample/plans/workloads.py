"""Inputs of the experiments, derived from the given tables, and the experiments' settings."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..families.srp import SRP
from ..functions.draws import u60
from ..functions.text import hashed_counts, tokens
from ..functions.vectors import to_dense
from ..operators.index import build_entries
from ..operators.meeting import Meeting, meet
from ..operators.sampling import probe
from ..session import shuffle_width
from ..sources.tables import read_table

D, K, L, SEED, CAP, BETA, MIN_FREQ, WIDTH = 64, 6, 10, 11, 32, 20, 2, 8
DIMS = 4096
PLANTS = ((0, 0), (1, 4), (2, 8), (3, 16))  # (number, flipped leading components)
FAMILY = SRP(D, K, L, SEED)
MANY = SRP(D, K, 30, SEED)  # its first tables are those of FAMILY


def items(spark: SparkSession, sf: str) -> DataFrame:
    """(id, vec): the searchable collection."""
    return read_table(spark, sf, "embeddings", ["vec_id", "embedding"]).select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("vec"))


def planted(spark: SparkSession, sf: str, of: DataFrame | None = None) -> DataFrame:
    """(id, target_id, s, vec): every item with its first s components negated, so that its neighbour is known."""
    plants = F.explode(F.array(*[F.struct(F.lit(n).alias("n"), F.lit(s).alias("s")) for n, s in PLANTS]))
    q = (items(spark, sf) if of is None else of).withColumn("p", plants)
    return q.select((F.col("id") * 4 + F.col("p.n")).cast("long").alias("id"), F.col("id").alias("target_id"), F.col("p.s").alias("s"), F.transform("vec", lambda x, i: F.when(i < F.col("p.s"), -x).otherwise(x)).alias("vec"))


def entries(spark: SparkSession, sf: str, family: SRP = FAMILY) -> DataFrame:
    return build_entries(family.dense_codes(items(spark, sf)))


def query_codes(spark: SparkSession, sf: str, family: SRP = FAMILY) -> DataFrame:
    return family.dense_codes(planted(spark, sf)).withColumnRenamed("id", "query_id")


def probes(spark: SparkSession, sf: str, family: SRP = FAMILY) -> DataFrame:
    return probe(query_codes(spark, sf, family), entries(spark, sf, family))


def spread(df: DataFrame) -> DataFrame:
    """Small rows that much work waits for, over all cores."""
    spark = df.sparkSession
    return df.repartition(max(shuffle_width(spark), 4 * spark.sparkContext.defaultParallelism))


def meeting(spark: SparkSession, sf: str, vectors: str | None = None, plain: bool = False, family: SRP = FAMILY) -> Meeting | None:
    """Planted queries (``plain``: those without a flip) and the index in one place; None where it is too large for that."""
    q = planted(spark, sf, spread(items(spark, sf)))
    return meet(family, q.where("s = 0") if plain else q, items(spark, sf), vectors)


def sparse_documents(spark: SparkSession, sf: str, dims: int = DIMS) -> DataFrame:
    """(id, idx, val): hashed token counts of every document."""
    return hashed_counts(read_table(spark, sf, "documents", ["doc_id", "text"]), "doc_id", tokens(F.col("text")), dims, 5)


def purchases(spark: SparkSession, sf: str) -> DataFrame:
    """(custkey, partkey, orderkey, line)."""
    o = read_table(spark, sf, "orders", ["o_orderkey", "o_custkey"])
    line = read_table(spark, sf, "lineitem", ["l_orderkey", "l_partkey", "l_linenumber"])
    return line.join(o, line.l_orderkey == o.o_orderkey).select(F.col("o_custkey").alias("custkey"), F.col("l_partkey").alias("partkey"), F.col("l_orderkey").alias("orderkey"), F.col("l_linenumber").alias("line"))


def part_neurons(spark: SparkSession, sf: str) -> DataFrame:
    """(id, idx, val): an output neuron a part, from the customers that buy it, with hashed places and signs."""
    draw = u60(13, F.col("custkey"))
    sign = F.lit(1.0) - F.lit(2.0) * (F.shiftright(draw, 6) % 2)  # the next bit after the place among 64
    p = purchases(spark, sf).select(F.col("partkey").alias("id"), (draw % D).alias("idx"), sign.alias("v"))
    return p.groupBy("id", "idx").agg(F.sum("v").alias("val")).where("val <> 0")


def baskets(spark: SparkSession, sf: str, hold_out: bool = False) -> DataFrame:
    """(id, idx, val): the mean neuron of each customer's parts, without the last one bought where it is held out."""
    bought = purchases(spark, sf)
    if hold_out:
        last = bought.groupBy("custkey").agg(F.max(F.struct("orderkey", "line")).alias("last"))
        bought = bought.join(last, "custkey").where(F.struct("orderkey", "line") < F.col("last"))
    b = bought.select("custkey", "partkey").join(part_neurons(spark, sf).withColumnRenamed("id", "partkey"), "partkey")
    n = bought.groupBy("custkey").agg(F.count("*").alias("n"))
    return b.groupBy("custkey", "idx").agg(F.sum("val").alias("t")).join(n, "custkey").select(F.col("custkey").alias("id"), "idx", (F.col("t") / F.col("n")).alias("val"))


def scaled_items(spark: SparkSession, sf: str) -> DataFrame:
    """(id, vec): items of varying length, so that inner product and cosine differ."""
    e = read_table(spark, sf, "embeddings", ["vec_id", "embedding", "label"])
    return e.select(F.col("vec_id").alias("id"), F.transform(F.col("embedding").cast("array<double>"), lambda x: x * (F.col("label") + 1)).alias("vec"))


def user_days(spark: SparkSession, sf: str) -> DataFrame:
    """(user_id, day, idx, val): activity vectors of a user's day."""
    e = read_table(spark, sf, "events", ["ts", "user_id", "event_type", "value"])
    return e.groupBy("user_id", F.date_trunc("day", "ts").alias("day"), (u60(17, F.col("event_type"), F.hour("ts")) % D).alias("idx")).agg(F.sum("value").alias("val"))


def training_vectors(spark: SparkSession, sf: str, dims: int = 64) -> DataFrame:
    """(id, vec): square roots of hashed token counts to unit length."""
    x = to_dense(sparse_documents(spark, sf, dims), dims)
    root = F.transform("vec", lambda v: F.sqrt(v))
    n = F.sqrt(F.aggregate("vec", F.lit(0.0), lambda a, v: a + v))
    return x.select("id", F.transform(root, lambda v: v / n).alias("vec"))


def training_table(spark: SparkSession, sf: str, label: str = "lang", dims: int = 64, vectors: DataFrame | None = None) -> DataFrame:
    """(id, vec, labels): vectors of documents, and the class of a column."""
    d = read_table(spark, sf, "labels" if label in ("quality", "toxic") else "documents", ["doc_id", label])
    classes = d.select(label).distinct()
    from pyspark.sql import Window

    numbered = classes.withColumn("k", (F.row_number().over(Window.orderBy(label)) - 1).cast("long"))
    y = d.join(numbered, label).select("doc_id", F.array("k").alias("labels"))
    x = training_vectors(spark, sf, dims) if vectors is None else vectors
    return x.join(y, F.col("id") == F.col("doc_id")).select("id", "vec", "labels")
