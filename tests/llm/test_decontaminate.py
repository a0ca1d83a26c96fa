import random
import re

import numpy as np
import pyarrow as pa
import pytest

from hashsample.llm.blocks import NOT_WORD, Words, utf8
from hashsample.llm.decontaminate import Suffixes, find_matches, without_contaminated

WORD = re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def lower(text):
    return bytes(c + 32 if 65 <= c <= 90 else c for c in (text or "").encode())


def data():
    r = random.Random(9)
    word = lambda: r.choice(["the", "of", "Éa", "x1", "in"]) if r.random() < 0.4 else f"w{r.randint(0, 300)}"
    text = lambda n: " ".join(word() for _ in range(n))
    items = [(i, text(r.randint(12, 40))) for i in range(20)] + [(50, "Zq zr zs"), (51, "Solo"), (52, None), (53, ".. !"), (54, "the of in"), (2, text(15))]
    docs = []
    for i in range(80):
        t = text(r.randint(0, 120))
        if i % 4 == 0:
            b = items[r.randint(0, 19)][1].split()
            a = r.randint(0, len(b) - 8)
            t += " -- " + ", ".join(b[a : a + r.randint(8, 14)]).upper().replace("É", "É") + ". " + text(5)
        if i % 9 == 0:
            t += " zQ-zr, ZS"
        if i == 40:
            t += " solo solos"
        docs.append((i, t))
    docs += [(200, None), (201, ""), (None, docs[0][1]), (202, docs[0][1]), (202, docs[0][1]), (203, items[0][1] + " " + items[0][1])]
    return items, docs


def brute(items, docs, window=10):
    wins = {}
    for i, t in items:
        w = WORD.findall(lower(t))
        n = min(window, len(w))
        for k in range(len(w) - n + 1) if n else []:
            wins.setdefault(tuple(w[k : k + n]), set()).add(str(i))
    sizes = {len(w) for w in wins}
    out = []
    for i, t in docs:
        w = WORD.findall(lower(t))
        hit, names = set(), set()
        for n in sizes:
            for k in range(len(w) - n + 1):
                if (x := tuple(w[k : k + n])) in wins:
                    hit.update(range(k, k + n))
                    names |= wins[x]
        out.append((-1 if i is None else i, len(w), len(hit), sorted(names)))
    return sorted(out)


@pytest.mark.parametrize("block", [8 << 20, 300])
def test_matches(spark, block):
    items, docs = data()
    d = spark.createDataFrame([(t, i, 7) for i, t in docs], "text string, doc_id long, items int")
    b = spark.createDataFrame(items, "item_id long, text string")
    got = sorted((-1 if r.doc_id is None else r.doc_id, r.n_words, sum(r.ends) - sum(r.starts), r["items"]) for r in find_matches(d, b, block_bytes=block).collect())
    want = brute(items, docs)
    assert got == want
    assert sum(1 for x in want if x[2]) > 15
    kept = without_contaminated(d, b, block_bytes=block)
    assert kept.columns == d.columns and kept.count() == sum(1 for x in want if not x[2])


def test_empty(spark):
    d = spark.createDataFrame([(1, "a b"), (2, None)], "doc_id long, text string")
    b = spark.createDataFrame([], "item_id long, text string")
    assert sorted((r.doc_id, r.n_words, r["items"]) for r in find_matches(d, b).collect()) == [(1, 2, []), (2, 0, [])]
    assert find_matches(d.limit(0), d.withColumnRenamed("doc_id", "item_id")).count() == 0


@pytest.mark.parametrize("seed", range(6))
def test_suffix_array_is_sorted(seed):
    r = random.Random(seed)
    texts = [" ".join(r.choice(["a", "b"]) for _ in range(r.randint(0, 60))) for _ in range(20)]
    texts += texts[:5]
    buf, off = utf8(pa.array(texts))
    s = Suffixes(Words(buf, off, NOT_WORD))
    assert sorted(s.order) == list(s.at)
    key = [tuple(s.short[p : s.first[s.doc[p] + 1] - 1]) for p in s.order]
    assert key == sorted(key)


def test_longest(spark):
    item = " ".join(f"k{i}" for i in range(30))
    d = spark.createDataFrame([(1, "x " + " ".join(f"k{i}" for i in range(3, 24)) + " y")], "doc_id long, text string")
    b = spark.createDataFrame([(1, item)], "item_id long, text string")
    r = find_matches(d, b).first()
    assert r.longest == 21 and r.starts == [1] and r.ends == [22]
