"""Mixing sources to target weights by weighted fair queueing, in DataFrame operations only.

Documents of a source queue in a random order that depends on their id alone. A
turn's virtual finish time is the source's words up to its end divided by the
source's target; a source that must give more words than it has queues again, up
to three times. A turn that is in service at virtual time 1, when its source has
given its target, is preempted there, and its rest finishes later. All turns of
all sources are then put in one order, by ranges of finish time, and the mix ends
at the turn with which the total budget is spent, cut to what is left of it.

Running totals come from bins of the random order, and of finish time: sums of
bins, then totals inside a bin, so no task sees a whole source. Of the global
order, only the range of finish times that spends the budget has to be sorted:
all before it is taken whole, and nothing after it.

Results are defined for every input: null text has size 0 and is never taken;
a null source is a source, and comes last; a null doc_id queues by its text;
repeated rows are taken separately; an empty table gives no rows; other columns
are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hashsample.session import shared_folder

WORD = r"[^\x20\x09-\x0D]+"
REPEATS, BIN_ROWS = 3, 4096
CYCLE = 3  # weights 1, 2, 3, repeating


def _order() -> tuple:
    """The order of service: by finish time; at one time by source, null last."""
    return F.col("finish"), F.col("source").isNull(), F.coalesce("source", F.lit("")), F.col("at")


def random_place(seed: int, *parts: Column) -> Column:
    """A 60-bit draw that any engine can repeat: hexadecimal digits of an md5."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), *[F.coalesce(p.cast("string"), F.lit("")) for p in parts])), 1, 15), 16, 10).cast("long")


def source_targets(sizes: DataFrame, total: str = "source_size") -> DataFrame:
    """Adds weight and target per source (one row each).

    The level at which capped sources stop rises with their cap per weight: the
    right one is the first that the next source's cap does not fall under.
    """
    by_name, by_cap = Window.orderBy(F.col("source").asc_nulls_last()), Window.orderBy("cap_per_weight", F.col("source").asc_nulls_last())
    s = sizes.withColumn("weight", (F.row_number().over(by_name) - 1) % CYCLE + 1)
    s = s.withColumn("cap", (F.lit(REPEATS) * F.col(total)).cast("double")).withColumn("cap_per_weight", F.col("cap") / F.col("weight"))
    everything = Window.partitionBy()
    before = by_cap.rowsBetween(Window.unboundedPreceding, -1)
    s = s.withColumn("capped_before", F.coalesce(F.sum("cap").over(before), F.lit(0.0))).withColumn("weight_before", F.coalesce(F.sum("weight").over(before), F.lit(0)))
    s = s.withColumn("level", (F.sum(total).over(everything) - F.col("capped_before")) / (F.sum("weight").over(everything) - F.col("weight_before")))
    s = s.withColumn("fits", F.min(F.when(F.col("level") <= F.col("cap_per_weight"), F.struct("cap_per_weight", "level"))).over(everything))
    target = F.least(F.col("cap"), F.col("fits.level") * F.col("weight"))
    return s.select("source", total, "weight", F.coalesce(target, F.col("cap")).alias("target"))


def _turns(extra: int) -> Column:
    """Turns (finish, at, words) of a row, in the parts before and after virtual time 1; ``at`` is the source's words given before.

    Of later ones, only those whose source has given fewer than ``extra`` words by then.
    """
    quota = F.floor("target")

    def epoch(e: Column) -> Column:
        start = F.col("start") + e * F.col("source_size")
        within = F.greatest(F.lit(0), F.least(F.col("size"), quota - start)).cast("long")
        part = lambda at, words: F.struct(F.try_divide((at + words).cast("double"), F.col("target")).alias("finish"), at.cast("long").alias("at"), words.cast("long").alias("words"))
        return F.array(part(start, within), part(start + within, F.col("size") - within))

    return F.filter(F.flatten(F.transform(F.sequence(F.lit(0), F.lit(REPEATS - 1)), epoch)), lambda t: (t.words > 0) & (t.at < quota + extra))


def _cut(queued: DataFrame, ranges: int, budget: int):
    """(finish, source, at, words) of the turn that spends the budget, and its words within it; None if all turns do not."""
    place = F.floor(F.least(F.col("t.finish"), F.lit(2.0)) * ranges)
    turns = queued.select("source", F.explode("turns").alias("t")).select("source", "t", place.alias("range"))
    # totals of ranges, in two steps, so that their number is no task's
    sums = turns.groupBy("range").agg(F.sum("t.words").alias("words")).withColumn("step", F.floor(F.col("range") / BIN_ROWS))
    steps = sums.groupBy("step").agg(F.sum("words").alias("step_words"))
    upto = Window.orderBy("step").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    step = steps.withColumn("upto", F.sum("step_words").over(upto)).where(F.col("upto") >= budget).orderBy("step").limit(1).first()
    if step is None:
        return None
    upto = Window.partitionBy("step").orderBy("range").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    before = step.upto - step.step_words
    at = sums.where(F.col("step") == step.step).withColumn("upto", F.sum("words").over(upto) + before).where(F.col("upto") >= budget).orderBy("range").limit(1).first()
    upto = Window.partitionBy("range").orderBy(*_order()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    last = turns.where(F.col("range") == at["range"]).select("source", "range", "t.*").withColumn("upto", F.sum("words").over(upto) + (at.upto - at.words)).where(F.col("upto") >= budget)
    return last.select("finish", "source", "at", (F.lit(budget) - F.col("upto") + F.col("words")).alias("words")).orderBy(*_order()).limit(1).first()


def schedule(docs: DataFrame, seed: int = 0) -> DataFrame:
    """Per row of ``docs``: doc_id, source, size, source_size, target, turns (finish, at, words).

    ``turns`` are the parts of it that the mix takes, with virtual finish times and words.
    """
    shared_folder(docs.sparkSession)
    text = F.col("text").cast("string")
    size = F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")
    rows = docs.select(F.col("doc_id"), F.col("source").cast("string").alias("source"), size.alias("size"), random_place(seed, F.coalesce(F.col("doc_id").cast("string"), F.md5(text.cast("binary")))).alias("place")).checkpoint()
    sources = rows.groupBy("source").agg(F.sum("size").alias("source_size"), F.ceil(F.count("*") / BIN_ROWS).alias("bins")).checkpoint()
    # one row a source
    budget, bins, names = sources.agg(F.coalesce(F.sum("source_size"), F.lit(0)), F.coalesce(F.sum("bins"), F.lit(0)), F.count("*")).first()
    targets = source_targets(sources.select("source", "source_size"))
    known = targets.join(sources.select(F.col("source").alias("s"), "bins"), F.col("source").eqNullSafe(F.col("s"))).drop("s").withColumnRenamed("source", "of")
    binned = rows.join(known, F.col("source").eqNullSafe(F.col("of"))).drop("of").withColumn("bin", F.floor(F.col("place") / F.lit(float(1 << 60)) * F.col("bins")))
    of_bin = binned.groupBy("source", "bin").agg(F.sum("size").alias("words"))
    before = Window.partitionBy("source").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    starts = of_bin.select(F.col("source").alias("of"), F.col("bin").alias("at_bin"), F.coalesce(F.sum("words").over(before), F.lit(0)).alias("bin_start"))
    placed = binned.join(starts, F.col("source").eqNullSafe(F.col("of")) & (F.col("bin") == F.col("at_bin")))
    inside = Window.partitionBy("source", "bin").orderBy("place", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    placed = placed.withColumn("start", F.col("bin_start") + F.coalesce(F.sum("size").over(inside), F.lit(0)))
    # rounding targets down leaves less than a word a source of the budget: those go to the first turns after time 1
    queued = placed.select("doc_id", "source", "size", "source_size", "target", _turns(names + 1).alias("turns")).checkpoint()
    cut = _cut(queued, REPEATS * max(1, bins), budget)
    if cut is None:
        return queued
    key = lambda finish, source, at: F.struct(finish, source.isNull(), F.coalesce(source, F.lit("")), at)
    last = key(F.lit(cut.finish), F.lit(cut.source).cast("string"), F.lit(cut["at"]).cast("long"))
    place = lambda t: key(t.finish, F.col("source"), t["at"])
    words = lambda t: F.when(place(t) < last, t.words).when(place(t) == last, F.lit(cut.words).cast("long")).otherwise(F.lit(0).cast("long"))
    taken = F.filter(F.transform("turns", lambda t: F.struct(t.finish.alias("finish"), t["at"].alias("at"), words(t).alias("words"))), lambda t: t.words > 0)
    return queued.withColumn("turns", taken)


def taken_words() -> Column:
    return F.aggregate("turns", F.lit(0).cast("long"), lambda a, t: a + t.words)


def in_service_order(scheduled: DataFrame) -> DataFrame:
    """One row a turn, range-sorted by virtual finish time."""
    return scheduled.select("doc_id", "source", "size", F.explode("turns").alias("t")).select("doc_id", "source", "size", "t.*").orderBy(*_order())


ORACLE = r"""
WITH d AS (
  SELECT doc_id, source, CASE WHEN text IS NULL THEN 0 ELSE len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')) END AS size,
         CAST('0x' || substr(md5('0|' || coalesce(CAST(doc_id AS VARCHAR), md5(text), '')), 1, 15) AS BIGINT) AS place, row_number() OVER () AS n
  FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS weight FROM s),
-- the level of the capped share-out, by trying every source as the last capped one
l AS (SELECT DISTINCT 3.0::DOUBLE * source_size / weight AS edge FROM w),
c AS (SELECT edge, (SELECT sum(source_size)::DOUBLE FROM w) - coalesce(sum(3 * source_size) FILTER (3.0::DOUBLE * source_size / weight < edge), 0) AS rest,
             sum(weight) FILTER (3.0::DOUBLE * source_size / weight >= edge) AS open FROM l, w GROUP BY edge),
v AS (SELECT min_by(rest / open, edge) AS level FROM c WHERE rest / open <= edge),
t AS (SELECT w.*, least(3.0::DOUBLE * source_size, coalesce(level * weight, 3.0::DOUBLE * source_size)) AS target FROM w, v),
p AS (SELECT d.*, t.source_size, t.target, floor(t.target)::BIGINT AS quota,
             coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY place, doc_id NULLS FIRST, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS start
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source),
e AS (SELECT n, source, target, size, quota, start + k * source_size AS given FROM p, range(3) r(k) WHERE size > 0),
-- turns, preempted at virtual time 1
q AS (SELECT n, source, given, least(size, quota - given) AS words, (given + least(size, quota - given)) / target AS finish FROM e WHERE given < quota
      UNION ALL SELECT n, source, greatest(given, quota), given + size - greatest(given, quota), (given + size) / target FROM e WHERE given + size > quota),
g AS (SELECT n, words, sum(words) OVER (ORDER BY finish, source IS NULL, coalesce(source, ''), given ROWS UNBOUNDED PRECEDING) AS upto FROM q),
k AS (SELECT n, sum(greatest(0, least(words, (SELECT sum(size) FROM d) - upto + words)))::BIGINT AS taken FROM g GROUP BY n)
SELECT doc_id, size::BIGINT AS size, source_size, round(target, 6) AS target, coalesce(taken, 0)::BIGINT AS taken
FROM p LEFT JOIN k USING (n)
"""
