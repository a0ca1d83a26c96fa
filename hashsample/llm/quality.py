"""Quality classifier by importance resampling over hashed n-grams.

Two generative models of hashed words and word pairs: the target, fitted on a
bounded sample of labelled good documents, and the raw text, counted over all
documents. A document's log importance is the sum, over its words and pairs, of
the log ratio of the two, where counts make it sure that they differ, less half of
what target text has on average. The sum counts up to 0 only: that a long document has many words of the target does not
make it better than one that has none against it. Words that hardly any target
document has, while documents with other labels have more of them than raw text,
are added apart, once a document and by counts of documents, so that nothing
outweighs them.

Selection is Gumbel top-k: each document's log importance, plus standard Gumbel
noise that depends on its id alone, is its key, and the k largest keys are kept.
k is the number of documents at least as important as a cut fitted on the
labelled sample (the cut of least balanced error over documents that the folds
hold out), so the share kept follows the corpus.

The one bound: at most ``LABELLED`` labelled documents, those of least hash, fit
the target model and the cut. Everything else covers all rows.

Results are defined for every input: null or empty text has importance 0; a
null doc_id draws the noise of the empty string; repeated rows get equal
results; with no good or no other label, everything is kept; other columns pass
through untouched; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from hashsample.session import shared_folder

from .blocks import U64, Words, blocks, mix64
from .mixing import random_place

BUCKETS = 1 << 18
LABELLED = 20_000
FOLDS = 5
#: Standard errors by which a count must be off; how many times rarer in target documents a strong word is, and how much commoner with other labels.
SURE, STRONG, COMMONER = 3.0, 20.0, 1.5
#: Of the mean log ratio of target text, what any text has to reach.
SHARE = 0.5


def features(buf: np.ndarray, off: np.ndarray):
    """(bucket, document) of every word and every pair of neighbouring words."""
    w = Words(buf, off, lower=True)
    doc = w.document()
    one = mix64(w.code ^ U64(0x51ED270B0A1F39C1))
    inside = doc[1:] == doc[:-1]
    two = mix64(mix64(w.code[:-1] + U64(0x2545F4914F6CDD1D)) + w.code[1:])[inside]
    # words and pairs have a half of the buckets each, so that the many rare pairs do not blur words
    bucket = np.concatenate([one & U64(BUCKETS // 2 - 1), two & U64(BUCKETS // 2 - 1) | U64(BUCKETS // 2)])
    return bucket.astype(np.int64), np.concatenate([doc, doc[:-1][inside]])


COUNTS = "part int, counts binary"
_COUNTS = pa.schema([("part", pa.int32()), ("counts", pa.binary())])
_PARTS = 16


def _packed(counts: np.ndarray) -> bytes:
    """Low bytes of all counts, then the next: high ones are mostly zero and compress away."""
    return np.ascontiguousarray(counts.astype("<i8").view(np.uint8).reshape(-1, 8).T).tobytes()


def _unpacked(raw: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(8, -1).T).view("<i8").ravel()


def _counted(batches):
    """Bucket counts of a task by group, of tokens and of documents, in parts."""
    total: dict[int, np.ndarray] = {}
    for buf, off, (group,) in blocks(batches, ["part"]):
        bucket, doc = features(buf, off)
        group = group.to_numpy(zero_copy_only=False).astype(np.int64)
        once = np.unique(doc * BUCKETS + bucket)
        for kind, (b, d) in enumerate(((bucket, doc), (once % BUCKETS, once // BUCKETS))):
            for g in np.unique(group).tolist():
                total[2 * g + kind] = total.get(2 * g + kind, 0) + np.bincount(b[group[d] == g], minlength=BUCKETS)
    for g, counts in total.items():
        yield pa.record_batch([pa.array(g * _PARTS + np.arange(_PARTS), pa.int32()), pa.array([_packed(x) for x in counts.reshape(_PARTS, -1)], pa.binary())], schema=_COUNTS)


def _summed(batches):
    held: dict[int, np.ndarray] = {}
    for b in batches:
        for part, raw in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            held[part] = held.get(part, 0) + _unpacked(raw)
    if held:
        yield pa.record_batch([pa.array(list(held), pa.int32()), pa.array([_packed(x) for x in held.values()], pa.binary())], schema=_COUNTS)


def bucket_counts(texts: DataFrame, groups: int = 1) -> np.ndarray:
    """(groups, 2, buckets): counts of tokens and of documents over all texts by their column ``part``; what reaches the driver has the size of the model."""
    rows = texts.select(F.col("text").cast("string").alias("text"), F.col("part").cast("int").alias("part")).mapInArrow(_counted, COUNTS).repartition(_PARTS, "part").mapInArrow(_summed, COUNTS).collect()
    out = np.zeros((2 * groups * _PARTS, BUCKETS // _PARTS), np.int64)
    for r in rows:
        out[r.part] = _unpacked(r.counts)
    return out.reshape(groups, 2, BUCKETS)


def log_ratio(target: np.ndarray, other: np.ndarray, raw: np.ndarray) -> np.ndarray:
    """(2, buckets) from counts of tokens and of documents: log of target over raw probability, of strong words by documents and of all else by tokens; 0 where it is not sure.

    Of all tokens' ratios a share of what target text has on average is taken
    off, so that text without any of its words is not as good as it.
    """
    p = (raw + 0.5) / (raw.sum(1, keepdims=True) + 0.5 * raw.shape[1])
    mean, rest = np.maximum(1, target.sum(1, keepdims=True)) * p, np.maximum(1, other.sum(1, keepdims=True)) * p
    ratio = np.log((target + 0.5) / (mean + 0.5))
    sure = np.abs(target - mean) > SURE * np.sqrt(mean + 1)
    word = np.arange(raw.shape[1]) < raw.shape[1] // 2
    strong = word & sure[1] & (ratio[1] < -np.log(STRONG)) & (other[1] > COMMONER * rest[1])
    rest = np.where(sure[0] & ~strong, ratio[0], 0.0)
    return np.stack([np.where(strong, ratio[1], 0.0), rest - max(0.0, SHARE * float(rest @ target[0]) / max(1, target[0].sum()))])


def scores(buf: np.ndarray, off: np.ndarray, weights: np.ndarray, of: np.ndarray | None = None) -> np.ndarray:
    """Log importance of documents: strong buckets, each once, and the sum over the rest, at most 0; ``of`` names each document's row of weights."""
    bucket, doc = features(buf, off)
    strong, rest = weights[:, bucket] if of is None else weights[of[doc], :, bucket].T
    n = len(off) - 1
    some = np.flatnonzero(strong)
    _, first = np.unique(doc[some] * BUCKETS + bucket[some], return_index=True)
    return np.bincount(doc[some[first]], strong[some[first]], n) + np.minimum(np.bincount(doc, rest, n), 0.0)


def best_cut(score: np.ndarray, good: np.ndarray) -> float:
    """The cut of least balanced error; scores at or above it count as good."""
    if not good.any() or good.all():
        return -np.inf
    o = np.argsort(score, kind="stable")
    s, g = score[o], good[o]
    below_good = np.concatenate([[0], np.cumsum(g)]) / g.sum()
    below_bad = np.concatenate([[0], np.cumsum(~g)]) / (~g).sum()
    error = below_good + 1 - below_bad
    edge = np.concatenate([[True], s[1:] != s[:-1], [True]])
    error[~edge] = 9
    least = np.flatnonzero(error <= error.min() + 1e-12)
    k = int(least[len(least) // 2])
    return -np.inf if k == 0 else float((s[k - 1] + s[k]) / 2 if k < len(s) else np.inf)


class Model:
    def __init__(self, weights: np.ndarray, cut: float, labelled: int):
        self.weights, self.cut, self.labelled = weights, cut, labelled


def labelled_texts(docs: DataFrame, labels: DataFrame, most: int = LABELLED) -> DataFrame:
    """(text, good, part) of at most ``most`` labelled documents; their ids, a bounded number, are broadcast, so that no text is exchanged."""
    chosen = labels.where("doc_id is not null and quality is not null").groupBy(F.col("doc_id").alias("labelled_id")).agg(F.min(((F.col("quality") == 1) & (F.coalesce("toxic", F.lit(0)) == 0))).alias("good"))
    chosen = chosen.orderBy(F.xxhash64("labelled_id"), "labelled_id").limit(most)
    fold = F.pmod(F.xxhash64("labelled_id", F.lit(3)), F.lit(FOLDS))
    texts = docs.select("doc_id", F.col("text").cast("string").alias("text"))
    return texts.join(F.broadcast(chosen), F.col("doc_id") == F.col("labelled_id")).select("text", "good", (2 * fold + F.col("good").cast("int")).cast("int").alias("part"))


def fit(docs: DataFrame, labels: DataFrame, most: int = LABELLED) -> Model:
    """Target model and cut from at most ``most`` labelled documents; raw model from all documents."""
    shared_folder(docs.sparkSession)
    known = labelled_texts(docs, labels, most).checkpoint()
    raw = bucket_counts(docs.select("text", F.lit(0).alias("part")))[0]
    by_fold = bucket_counts(known, 2 * FOLDS).reshape(FOLDS, 2, 2, BUCKETS)
    total = by_fold.sum(0)
    if not total[0].any() or not total[1].any():
        return Model(np.zeros((2, BUCKETS)), -np.inf, 0)
    # a fold's documents are scored without their own counts
    shared = docs.sparkSession.sparkContext.broadcast(np.stack([log_ratio(total[1] - own[1], total[0] - own[0], raw) for own in by_fold]))

    def held_out(batches):
        for buf, off, (good, part) in blocks(batches, ["good", "part"]):
            s = scores(buf, off, shared.value, part.to_numpy(zero_copy_only=False) // 2)
            yield pa.record_batch([pa.array(s), good.cast(pa.bool_())], names=["score", "good"])

    rows = known.mapInArrow(held_out, "score double, good boolean").collect()
    cut = best_cut(np.array([r.score for r in rows]), np.array([r.good for r in rows], bool))
    return Model(log_ratio(total[1], total[0], raw), cut, len(rows))


def importance(docs: DataFrame, model: Model) -> DataFrame:
    """``docs`` with log_importance, selection_key and accepted (Gumbel top-k); every column of docs stays."""
    names = {c.lower() for c in docs.columns}
    free = lambda c: c if c not in names else free(c + "_")
    score, key = free("log_importance"), free("selection_key")
    weights = docs.sparkSession.sparkContext.broadcast(model.weights)
    schema = StructType([*docs.schema.fields, StructField(score, DoubleType())])

    def run(batches):
        for batch in batches:
            s = [scores(buf, off, weights.value) for buf, off, _ in blocks([batch.select(["text"])], [])]
            yield pa.record_batch([*batch.columns, pa.array(np.concatenate(s) if s else np.zeros(0))], names=[*batch.schema.names, score])

    scored = docs.mapInArrow(run, schema)
    u = (random_place(17, F.col("doc_id")) + 0.5) / float(1 << 60)
    return scored.withColumn(key, F.col(score) - F.log(-F.log(u)))


def kth_largest(keys: DataFrame, column: str, k: int) -> float:
    """The k-th largest value, by ever finer histograms; counts alone reach the driver."""
    low, high, n = (keys.agg(F.min(column), F.max(column), F.count(column)).first())
    if k <= 0:
        return float("inf")
    if k >= n:
        return float("-inf")
    above = 0
    for _ in range(40):
        if not low < high:
            break
        step = (high - low) / 1024
        if low + step <= low or high - step >= high:
            break
        place = F.least(F.floor((F.col(column) - low) / step), F.lit(1023))
        rows = sorted(((r[0], r[1], r[2], r[3]) for r in keys.where(F.col(column).between(low, high)).groupBy(place).agg(F.count("*"), F.min(column), F.max(column)).collect()), reverse=True)
        for _, c, a, b in rows:
            if above + c >= k:
                low, high = a, b
                break
            above += c
    if low == high:
        return low
    # values too close for a finer histogram: few distinct ones, however many rows
    for value, c in sorted(((r[0], r[1]) for r in keys.where(F.col(column).between(low, high)).groupBy(column).count().collect()), reverse=True):
        above += c
        if above >= k:
            return value
    return low


def accepted(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, log_importance, selection_key, accepted of every row."""
    slim = importance(docs.select("doc_id", F.col("text").cast("string").alias("text")), model).drop("text").checkpoint()
    k = slim.where(F.col("log_importance") >= F.lit(float(model.cut))).count()
    least = kth_largest(slim, "selection_key", k)
    return slim.withColumn("accepted", F.col("selection_key") >= F.lit(least))


def filter_quality(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Documents that Gumbel top-k accepts, with their columns."""
    model = fit(docs, labels)
    columns = docs.columns
    scored = importance(docs, model)
    score, key = scored.columns[-2:]
    keys = scored.select(score, key).checkpoint()
    least = kth_largest(keys, key, keys.where(F.col(score) >= F.lit(float(model.cut))).count())
    return scored.where(F.col(key) >= F.lit(least)).select(*columns)
