import random
import re

import numpy as np

from hashsample.llm.components import components
from hashsample.llm.near_duplicates import linked, near_duplicates

WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def sets_of(text, k):
    w = WORD.findall(bytes(c + 32 if 65 <= c <= 90 else c for c in (text or "").encode()))
    return {tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} if w else set()


def brute(rows, k, percent):
    s = {i: sets_of(t, k) for i, t in rows if i is not None}
    root = {i: i for i in s}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(s)
    for x, a in enumerate(ids):
        for b in ids[x + 1 :]:
            n = len(s[a] & s[b])
            if n and 100 * n >= percent * len(s[a] | s[b]):
                p, q = sorted((find(a), find(b)))
                root[q] = p
    return {i: (len(s[i]), find(i)) for i in ids}


def corpus():
    r = random.Random(2)
    fresh = lambda n: [f"W{r.randint(0, 5000)}" for _ in range(n)]
    rows, bases = [], [fresh(n) for n in (60, 90, 150, 40, 8, 2, 1)]
    for i in range(120):
        rows.append((1000 + i, " ".join(fresh(r.randint(0, 90)))))
    for i in range(180):  # a hot group
        b = list(bases[0])
        for _ in range(r.randint(0, 2)):
            b[r.randint(0, 59)] = f"n{r.randint(0, 999)}"
        rows.append((2000 + i, " ".join(b)))
    for i in range(60):
        b = list(bases[1 + i % 6])
        if len(b) > 8:
            for _ in range(r.randint(0, len(b) // 25)):
                b[r.randint(0, len(b) - 1)] = "z"
        rows.append((3000 + i, " ".join(b).upper() if i % 2 else "\n".join(b)))
    rows += [(5, None), (6, ""), (7, "  "), (8, None), (None, " ".join(bases[0])), (3000, rows[300][1])]
    r.shuffle(rows)
    return rows


def test_links(spark):
    rows = corpus()
    d = spark.createDataFrame([(t, i, 1, "x") for i, t in rows], "text string, doc_id long, rep int, node string")
    for k, percent in ((3, 85), (5, 80)):
        got = near_duplicates(d, k, percent).collect()
        assert len(got) == len(rows)
        want = brute(rows, k, percent)
        assert {r.doc_id: (r.n_shingles, r.component_id) for r in got if r.doc_id is not None} == want
        assert all(r.kept == (r.doc_id == r.component_id) for r in got if r.doc_id is not None)
        assert [r.kept for r in got if r.doc_id is None] == [True]


def test_empty(spark):
    d = spark.createDataFrame([], "doc_id long, text string")
    assert near_duplicates(d).count() == 0


def test_linked_exact():
    r = np.random.default_rng(1)
    sets = [np.unique(r.integers(0, 12, 10)).astype(np.uint64) for _ in range(64)]
    root = linked(sets, 70)
    name = list(range(64))
    for _ in range(64):
        for i in range(64):
            for j in range(64):
                a, b = set(sets[i].tolist()), set(sets[j].tolist())
                if 100 * len(a & b) >= 70 * len(a | b):
                    name[i] = name[j] = min(name[i], name[j])
    assert root.tolist() == name


def test_components(spark):
    chain = [(i, i + 1) for i in range(0, 40)] + [(100, 200), (300, 200), (7, 7), (500, 501)]
    got = {r.id: r.component for r in components(spark.createDataFrame(chain, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(41)) and got[300] == got[200] == got[100] == 100 and got[501] == 500 == got[500]


def test_star(spark):
    """Copies of one long text that are similar to it alone, and to no leader of their group."""
    r = random.Random(7)
    base = [f"w{i}" for i in range(300)]
    rows = [(900_000, " ".join(base))]
    for i in range(2500):
        b = list(base)
        for k in r.sample(range(1, 299, 3), 10):
            b[k] = f"n{i}x{k}"
        rows.append((1000 + i, " ".join(b)))
    rows += [(10 + i, " ".join(f"q{r.randint(0, 9999)}" for _ in range(50))) for i in range(100)]
    # of 298 shingles a change takes three: 268 of 328 in common with the text, about 241 of 355 with another copy
    d = spark.createDataFrame(rows, "doc_id long, text string").repartition(8)
    got = {x.doc_id: x.component_id for x in near_duplicates(d, 3, 80).collect()}
    assert {i for i, c in got.items() if c == 1000} == {i for i, _ in rows if i >= 1000}
    assert all(got[i] == i for i, _ in rows if i < 1000)


def test_linked_many():
    r = np.random.default_rng(3)
    sets = [np.unique(r.integers(0, 40, 30)).astype(np.uint64) for _ in range(200)]
    name = list(range(200))
    of = [set(s.tolist()) for s in sets]
    for _ in range(200):
        before = list(name)
        for i in range(200):
            for j in range(200):
                if 100 * len(of[i] & of[j]) >= 70 * len(of[i] | of[j]):
                    name[i] = name[j] = min(name[i], name[j])
        if name == before:
            break
    assert linked(sets, 70).tolist() == name


def boilerplate():
    """Twins at a similarity of 0.88 among texts that share so much that all others are just under 0.8."""
    r = random.Random(5)
    base, rows = [f"b{i}" for i in range(446)], []
    for i in range(300):
        own = [f"o{i}x{k}" for k in range(56)]
        rows.append((2 * i, " ".join(base + own)))
        for k in r.sample(range(0, 56), 10):
            own[k] = f"t{i}x{k}"
        rows.append((2 * i + 1, " ".join(base + own)))
    return rows


def test_twins_in_boilerplate(spark):
    rows = boilerplate()
    want = brute(rows, 3, 85)
    assert sum(c != i for i, (_, c) in want.items()) == 300
    got = near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 3, 85).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == want


def test_hot_nodes(spark, monkeypatch):
    """Nodes that no task may hold branch in Spark, and the last ones are compared in pairs of blocks."""
    import hashsample.llm.near_duplicates as m

    monkeypatch.setattr(m, "BIG", 100)
    monkeypatch.setattr(m, "BLOCK", 60)
    rows = boilerplate() + [(i + 10_000, t) for i, t in corpus()[:200] if i]
    got = near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 3, 85).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == brute(rows, 3, 85)


def test_agreeing():
    r = np.random.default_rng(4)
    from hashsample.llm.near_duplicates import agreeing, least_labels

    for m in (5, 200):
        t = r.integers(0, 3, (m, 64)).astype(np.uint32)
        t[m // 2 :] = t[r.integers(0, m // 2, m - m // 2)]
        t[m // 2 :, :9] += 5
        assert agreeing(t, 0.8).tolist() == least_labels((t[:, None, :] == t[None, :, :]).mean(2) >= 0.8).tolist()
