import math
import random
import re
import zlib
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from hashsample.llm.language_model import discounts, score_held_out, score, train

WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def tokens(t):
    return WORD.findall(bytes(c + 32 if 65 <= c <= 90 else c for c in (t or "").encode())) + ["END"]


def corpus():
    r = random.Random(5)
    words = [f"W{i}" for i in range(120)]
    weights = [1 / (i + 1) for i in range(120)]
    rows = [(i, " ".join(r.choices(words, weights, k=r.randint(0, 60)))) for i in range(150)]
    return rows + [(1000, None), (1001, ""), (None, "w1 w2"), (3, rows[3][1]), (1002, "Never seen wörds"), (1003, "x" * 5000)]


def brute(rows, order=2):
    held = [zlib.crc32(("" if i is None else str(i)).encode()) % 10 == 0 for i, _ in rows]
    grams = lambda s, m: [tuple((["BEGIN"] * (m - 1) + s)[k : k + m]) for k in range(len(s))]
    count, uni = {order: Counter()}, Counter()
    for (_, t), h in zip(rows, held):
        if not h:
            s = tokens(t)
            uni.update(s)
            count[order].update(grams(s, order))
    for m in range(order - 1, 0, -1):
        count[m] = Counter(g[1:] for g in count[m + 1])
    follow = {m: defaultdict(list) for m in count}
    for m in count:
        for g, c in count[m].items():
            follow[m][g[:-1]].append(c)
    d = {m: discounts(*(sum(1 for x in count[m].values() if x == k) for k in (1, 2, 3, 4))) for m in count}
    n, v_size = sum(uni.values()), len(uni)

    def p(g):
        m = len(g)
        if not m:
            return 1 / (v_size + 1)
        low, c, after = p(g[1:]), count[m][g], follow[m].get(g[:-1])
        if not after:
            return low
        return max(c - d[m][min(c, 3)], 0) / sum(after) + sum(d[m][min(x, 3)] for x in after) / sum(after) * low

    out = []
    for (i, t), h in zip(rows, held):
        s = tokens(t)
        out.append((-1 if i is None else i, h, len(s), sum(uni[w] > 0 for w in s), n, sum(math.log10((uni[w] + 0.1) / (n + 0.1 * (v_size + 1))) for w in s), sum(math.log10(p(g)) for g in grams(s, order))))
    for v in list(follow[order])[:10] + [("new",) * (order - 1)]:
        assert sum(p((*v, w)) for w in uni) + p((*v, "unseen")) == pytest.approx(1, abs=1e-9)
    return sorted(out)


@pytest.mark.parametrize("order", [2, 3, 4])
def test_scores(spark, order):
    rows = corpus()
    d = spark.createDataFrame([(t, i, 4, "s") for i, t in rows], "text string, doc_id long, stats int, block string").repartition(4)
    got = sorted((-1 if r.doc_id is None else r.doc_id, r.held_out, r.n_tokens, r.n_known, r.train_tokens, r.base_score, r.score) for r in score_held_out(d, order).collect())
    want = brute(rows, order)
    assert [g[:5] for g in got] == [w[:5] for w in want]
    for g, w in zip(got, want):
        assert g[5:] == pytest.approx(w[5:], rel=1e-9)


def test_nothing_to_learn(spark):
    d = spark.createDataFrame([(1, "a b")], "doc_id long, text string")
    r = score(d, train(d.limit(0)), F.lit(True)).first()
    assert r.n_tokens == 3 and r.n_known == 0 and r.train_tokens == 0 and r.score == 0.0
    assert score_held_out(d.limit(0)).count() == 0


def test_missing_files_fail(spark):
    import os

    d = spark.createDataFrame([(i, t) for i, t in corpus() if i is not None], "doc_id long, text string")
    model = train(d)
    os.remove(next(f"{model.folder}/{f}" for f in sorted(os.listdir(model.folder)) if f.startswith("2-key-")))
    with pytest.raises(Exception, match="No such file"):
        score(d, model, F.lit(True)).collect()


def test_wide_counts():
    import numpy as np

    from hashsample.llm.language_model import Grams

    v, w, c = np.array([5, 5, 9], np.uint64), np.array([1, 2, 1], np.uint64), np.array([1 << 33, 3, 1 << 40])
    one = np.ones(3, np.int64)
    for n in (c, one):
        g = Grams.joined([Grams.load(Grams(v, w, n, c, [v + np.uint64(7)]).dump(0, 3))] * 2)
        assert g.c.tolist() == (2 * c).tolist() and g.n.tolist() == (2 * n).tolist() and g.shorter[0].tolist() == [12, 12, 16]


def test_query_counts_three_words(spark, tmp_path):
    from hashsample.llm.queries import QUERIES

    rows = [(i, t) for i, t in corpus() if i is not None]
    spark.createDataFrame([(i, t) for i, t in rows], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = sorted((r.doc_id, r.score, r.score_three, r.perplexity, r.n_tokens) for r in QUERIES["op1_language_model"](spark, str(tmp_path)).collect())
    two, three = brute(rows, 2), brute(rows, 3)
    assert len(got) == len(rows)
    for g, a, b in zip(got, two, three):
        assert g[0] == a[0] == b[0]
        assert g[1:3] == pytest.approx((a[6], b[6]), rel=1e-9)
        assert g[3] == pytest.approx(10 ** (-b[6] / g[4]), rel=1e-6)


def test_repeats_are_looked_up_once(spark, monkeypatch):
    import numpy as np

    from hashsample.llm import language_model as m

    d = spark.createDataFrame([(i, t) for i, t in corpus() if i is not None], "doc_id long, text string")
    reader, text = m.Reader(train(d)), b"w0 w1 w2 w3 w0 w1 never seen "
    asked, search = [], m.lower_bound

    def counted(*args):
        asked.append(len(args[-1]))
        return search(*args)

    monkeypatch.setattr(m, "lower_bound", counted)

    def searched(times):
        code, _, place = m.coded(np.frombuffer(text * times, np.uint8), np.arange(times + 1) * len(text))
        ids, _, at = reader.numbers(code)
        asked.clear()
        scores = reader.log10(m.contexts_of(ids[at], place, 3, reader.model.bits), ids[at], np.ones(len(at), np.int64))
        return sum(asked), [x.reshape(times, -1) for x in scores]

    (once, want), (often, got) = searched(1), searched(50)
    assert once == often > 0
    assert all((g == w).all() for g, w in zip(got, want))


def test_numbers_in_planes():
    import numpy as np

    from hashsample.llm.language_model import Planes, in_planes, lower_bound

    r = np.random.default_rng(4)
    for wide in range(1, 9):
        top = (1 << 8 * wide) - 1
        x = np.sort(np.append(r.integers(0, top, 500, np.uint64, endpoint=True), np.array([0, top], np.uint64)))
        have = Planes(in_planes("x", x, wide), "x")
        assert len(have) == len(x) and (have[np.arange(len(x))] == x).all()
        want = np.concatenate([x, r.integers(0, top, 500, np.uint64, endpoint=True)])
        low = r.integers(0, len(x) + 1, len(want))
        size = r.integers(0, len(x) + 1 - low)
        assert lower_bound(have, low, size, want).tolist() == [a + int(np.searchsorted(x[a : a + n], w)) for a, n, w in zip(low, size, want)]


def test_order_of_grams():
    import numpy as np

    from hashsample.llm.language_model import gram_order

    r = np.random.default_rng(5)
    for most in (9, 1 << 32, 1 << 44, (1 << 64) - 1):
        v = r.integers(0, most, 60, np.uint64)[r.integers(0, 60, 2000)]
        w = r.choice(np.array([0, 1, 7, (1 << 32) - 1], np.uint64), 2000)
        o, new = gram_order(v, w)
        assert sorted(o.tolist()) == list(range(2000))
        pairs = list(zip(v[o].tolist(), w[o].tolist()))
        assert pairs == sorted(pairs) and new.tolist() == [k == 0 or pairs[k] != pairs[k - 1] for k in range(2000)]
    o, new = gram_order(v[:0], w[:0])
    assert len(o) == len(new) == 0


def test_large_blocks_are_split_into_words_in_parts(monkeypatch):
    import numpy as np

    from hashsample.llm import language_model as m

    texts = [(t or "").encode() for _, t in corpus()]
    buf, off = np.frombuffer(b"".join(texts), np.uint8), np.cumsum([0, *map(len, texts)])
    want = m.coded(buf, off)
    monkeypatch.setattr(m, "cut", lambda o: [(i, min(i + 7, len(o) - 1)) for i in range(0, len(o) - 1, 7)])
    assert all((a == b).all() for a, b in zip(m.coded_in_parts(buf, off), want))


def test_mapped_files_are_not_held_open(tmp_path):
    import os

    import numpy as np

    from hashsample.llm.language_model import mapped, save_all

    save_all(str(tmp_path), "a", {"x": np.arange(9), "none": np.zeros(0), "y": np.arange(3, dtype=np.uint8)})
    before = len(os.listdir("/proc/self/fd"))
    held = [mapped(f"{tmp_path}/a.bin") for _ in range(20)]
    assert len(os.listdir("/proc/self/fd")) == before
    assert all(f["x"].tolist() == list(range(9)) and len(f["none"]) == 0 and f["y"].tolist() == [0, 1, 2] for f in held)
