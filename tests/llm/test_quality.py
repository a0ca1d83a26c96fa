import random

import numpy as np
import pytest

from hashsample.llm.quality import BUCKETS, accepted, best_cut, filter_quality, fit, importance, kth_largest, labelled_texts, log_ratio, scores


def corpus(n=900):
    r = random.Random(1)
    plain = [f"w{i}" for i in range(300)]
    docs, labels = [], []
    for i in range(n):
        kind = r.choice(["good"] * 4 + ["junk", "toxic"])
        words = r.choices(plain, k=r.randint(30, 90))
        if kind == "junk":
            words = [w + r.choice(["***", "$$$"]) for w in words]
        if kind == "toxic":
            for _ in range(8):
                words.insert(r.randint(0, len(words)), r.choice(["idiot", "loser"]))
        docs.append((i, " ".join(words), kind))
        if r.random() < 0.6:
            labels.append((i, 0 if kind == "junk" else 1, 1 if kind == "toxic" else 0))
    return docs, labels


@pytest.fixture(scope="module")
def frames(spark):
    docs, labels = corpus()
    extra = [(5000, None, "none"), (5001, "", "none"), (None, docs[0][1], "none")]
    return (
        spark.createDataFrame([(*d, "x", 0.5) for d in docs + extra], "doc_id long, text string, kind string, score string, log_importance double").repartition(4),
        spark.createDataFrame(labels + [(None, 1, 0), (7, None, None)], "doc_id long, quality int, toxic int"),
    )


def test_held_out_accuracy(frames):
    docs, labels = frames
    got = accepted(docs, fit(docs, labels)).join(docs.select("doc_id", "kind"), "doc_id").collect()
    known = {r.doc_id for r in labels.collect()}
    share = lambda kind: np.mean([r.accepted for r in got if r.kind == kind and r.doc_id not in known])
    assert share("good") > 0.95 and share("junk") < 0.05 and share("toxic") < 0.1


def test_filter_keeps_columns_and_agrees(frames):
    docs, labels = frames
    kept = filter_quality(docs, labels)
    assert kept.columns == docs.columns
    a = sorted(str(r.doc_id) for r in kept.collect())
    b = sorted(str(r.doc_id) for r in accepted(docs, fit(docs, labels)).where("accepted").collect())
    assert a == b


def test_no_labels_keep_all(frames):
    docs, labels = frames
    assert filter_quality(docs, labels.limit(0)).count() == docs.count()
    assert filter_quality(docs.limit(0), labels).count() == 0


def test_no_text_is_exchanged_for_labels(spark, frames):
    docs, labels = frames
    was = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")  # as for tables too large to be sent by their size
    try:
        known = labelled_texts(docs, labels)
        plan = known._jdf.queryExecution().executedPlan().toString()
        have = {r.labelled for r in labels.where("doc_id is not null and quality is not null").selectExpr("doc_id AS labelled").collect()}
        assert "SortMergeJoin" not in plan and "BroadcastHashJoin" in plan
        assert known.count() == docs.where(docs.doc_id.isin(list(have))).count()
        assert labelled_texts(docs, labels, 7).count() == 7
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", was)


def test_importance_is_the_sum_of_ratios(spark):
    docs = [(1, "a b a"), (2, "B"), (3, None)]
    weights = np.stack([np.zeros(BUCKETS), -np.random.default_rng(0).random(BUCKETS)])

    class M:
        pass

    m = M()
    m.weights = weights
    got = {r.doc_id: r.log_importance for r in importance(spark.createDataFrame(docs, "doc_id long, text string"), m).collect()}
    one = lambda t: scores(np.frombuffer(t, np.uint8), np.array([0, len(t)]), weights)[0]
    assert got[1] == pytest.approx(one(b"a b a")) and got[2] == pytest.approx(one(b"b")) and got[3] == 0


@pytest.mark.parametrize("k", [0, 1, 2, 57, 500, 999, 1000, 5000])
def test_kth_largest(spark, k):
    r = np.random.default_rng(2)
    x = np.concatenate([r.standard_normal(500), np.full(300, 0.25), r.standard_normal(200) * 1e6])
    least = kth_largest(spark.createDataFrame([(float(v),) for v in x], "x double"), "x", k)
    want = np.inf if k == 0 else -np.inf if k >= len(x) else np.sort(x)[::-1][k - 1]
    assert least == want


def test_cut_and_ratio():
    assert best_cut(np.array([1.0, 2, 3, 4]), np.array([False, False, True, True])) == 2.5
    assert best_cut(np.array([1.0]), np.array([True])) == -np.inf
    many = np.full((2, 1000), 1000)
    target, other = many // 10, many // 50
    target[:, :3], other[:, :3] = [[0], [0]] + np.array([0, 300, 60]), [[0], [0]] + np.array([200, 2, 25])
    w = log_ratio(target, other, many)
    off = w[1, 5]
    assert -0.01 < off < 0 and (w[1, 3:] == off).all() and (w[0, 1:] == 0).all()
    assert w[0, 0] < -3 and w[1, 0] == off and w[1, 1] > 0.9 and -0.6 < w[1, 2] < -0.4
    none = np.zeros((2, 6), int)
    assert (log_ratio(none, none, none) == 0).all()
