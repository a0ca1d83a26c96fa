import random
import re

import duckdb
import pytest

from hashsample.llm.mixing import ORACLE, in_service_order, schedule, taken_words

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def iterated(sizes):
    """Targets by sharing, capping and sharing the excess again."""
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: i % 3 + 1 for i, s in enumerate(names)}
    total, open_, target = sum(sizes.values()), set(names), {}
    while open_:
        w = sum(weight[s] for s in open_)
        share = {s: total * weight[s] / w for s in open_}
        over = [s for s in open_ if share[s] > 3 * sizes[s]]
        if not over:
            return target | share
        for s in over:
            target[s] = 3.0 * sizes[s]
            total -= target[s]
            open_.discard(s)
    return target


@pytest.fixture(scope="module")
def rows():
    r = random.Random(8)
    out = []
    for i in range(900):
        s = "big" if r.random() < 0.4 else r.choice(["a", "b", "é", "Z", None, "tiny"] if i % 9 == 0 else ["a", "b"])
        out.append((i, " ".join("w" * r.randint(1, 5) for _ in range(r.randint(0, 60))), s))
    return out + [(1, None, "a"), (None, "x y", None), (None, None, "null only"), (5, out[5][1], out[5][2])]


def test_targets_and_words(spark, rows):
    d = spark.createDataFrame([(*x, 9, 1) for x in rows], "doc_id long, text string, source string, size int, bin int")
    got = schedule(d).withColumn("taken", taken_words()).collect()
    assert len(got) == len(rows)
    sizes = {}
    for _, t, s in rows:
        sizes[s] = sizes.get(s, 0) + len(WORD.findall(t or ""))
    want, taken = iterated(sizes), {}
    for x in got:
        assert x.target == pytest.approx(want[x.source]) and x.source_size == sizes[x.source] and 0 <= x.taken <= 3 * x["size"]
        taken[x.source] = taken.get(x.source, 0) + x.taken
    # the budget is spent to the word: what rounding leaves goes to the next in service
    assert sum(taken.values()) == sum(sizes.values()) and all(-1 < taken[s] - want[s] < len(want) for s in want)
    assert any(want[s] == 3 * sizes[s] > 0 for s in want)
    order = [x.finish for x in in_service_order(schedule(d)).collect()]
    assert order == sorted(order) and sum(x.words for x in in_service_order(schedule(d)).collect()) == sum(taken.values())


def test_bins_do_not_matter(spark, rows, monkeypatch):
    import hashsample.llm.mixing as m

    d = spark.createDataFrame(rows, "doc_id long, text string, source string")
    one = sorted(map(str, schedule(d).drop("turns").withColumn("t", m.F.lit(1)).collect())), sorted(map(str, schedule(d).select("doc_id", "size", taken_words()).collect()))
    monkeypatch.setattr(m, "BIN_ROWS", 7)
    two = sorted(map(str, schedule(d).drop("turns").withColumn("t", m.F.lit(1)).collect())), sorted(map(str, schedule(d).select("doc_id", "size", taken_words()).collect()))
    assert one == two


def test_oracle(spark, rows):
    documents = spark.createDataFrame(rows, "doc_id long, text string, source string").toPandas()
    documents["doc_id"] = documents["doc_id"].astype("Int64")
    want = duckdb.query(ORACLE).fetchall()
    d = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = [(x.doc_id, x["size"], x.source_size, round(x.target, 6), x.t) for x in schedule(d).withColumn("t", taken_words()).collect()]
    assert sorted(map(str, got)) == sorted(map(str, want))
    assert len(documents) == len(rows)


def test_empty(spark):
    assert schedule(spark.createDataFrame([], "doc_id long, text string, source string")).count() == 0
    assert [x.turns for x in schedule(spark.createDataFrame([(1, None, "a")], "doc_id long, text string, source string")).collect()] == [[]]
