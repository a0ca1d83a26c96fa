"""Each stage on its own input against brute force, and the pipeline as a whole."""

import corpus_pipeline as p
import pytest
from test_decontaminate import brute as brute_hits
from test_near_duplicates import brute as brute_links
from test_repeats import brute as brute_windows


@pytest.fixture(scope="module")
def stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    out = [docs.toPandas()]
    schema = docs.schema
    for _, f in p.STAGES:
        docs = f(spark, docs, sf).checkpoint()
        out.append(docs.toPandas())
        if f is not p.mix:
            assert [(x.name, x.dataType) for x in docs.schema] == [(x.name, x.dataType) for x in schema]
    return out


def rows(frame):
    return list(zip(frame["doc_id"].tolist(), frame["text"].tolist()))


def test_quality_drops_few(stages):
    assert 0.5 * len(stages[0]) < len(stages[1]) < len(stages[0])
    assert set(rows(stages[1])) <= set(rows(stages[0]))


def test_near_duplicates(stages):
    want = brute_links(rows(stages[1]), 5, 80)
    assert sorted(stages[2]["doc_id"]) == sorted(i for i, (_, c) in want.items() if i == c)


def test_repeated_bytes(stages):
    gone = dict(brute_windows([(i, t.encode()) for i, t in rows(stages[2])], 50, bytes))
    after = dict(rows(stages[3]))
    assert len(after) == len(stages[2])
    changed = 0
    for i, t in rows(stages[2]):
        b = t.encode()
        # a character stays if any of its bytes stays
        want, at = [], 0
        for c in t:
            n = len(c.encode())
            if not all(k in gone[i] for k in range(at, at + n)):
                want.append(c)
            at += n
        assert at == len(b) and after[i] == "".join(want)
        changed += after[i] != t
    assert changed
    assert (stages[3]["n_chars"] == stages[3]["text"].str.len()).all()


def test_decontamination(spark, sf, stages):
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    want = [i for i, _, hit, _ in brute_hits(items, rows(stages[3])) if not hit]
    assert sorted(stages[4]["doc_id"]) == want and len(want) < len(stages[3])


def test_mix(stages):
    assert sorted(stages[5]["doc_id"]) == sorted(stages[4]["doc_id"])
    total = stages[5]["size"].sum()
    assert abs(stages[5]["taken"].sum() - total) <= stages[5]["source"].nunique() and (stages[5]["taken"] <= 3 * stages[5]["size"]).all()


def test_run(spark, sf, stages):
    got = p.run(spark, sf).toPandas()
    key = ["doc_id", "size", "taken"]
    assert sorted(map(tuple, got[key].values.tolist())) == sorted(map(tuple, stages[5][key].values.tolist()))
