"""Passage and byte-string removal against brute force."""

import hashlib
import random
import re

import numpy as np
import pytest

from hashsample.llm.blocks import BYTE_CODE, PrefixHash, mix64
from hashsample.llm.substrings import recompress, remove_repeated_passages
from hashsample.llm.suffixes import equal_suffixes, remove_repeated_bytes, suffix_sort, valid_text

WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def brute(rows, length, pieces):
    """Removed positions by document: rows of (id, sequence)."""
    first = {}
    for i, seq in rows:
        if i is None:
            continue
        for k in range(len(seq) - length + 1):
            w = pieces(seq[k : k + length])
            first[w] = min(first.get(w, i), i)
    out = []
    for i, seq in rows:
        gone = set()
        if i is not None:
            for k in range(len(seq) - length + 1):
                if first[pieces(seq[k : k + length])] < i:
                    gone.update(range(k, k + length))
        out.append((i, gone))
    return out


def corpus():
    r = random.Random(4)
    vocabulary = [f"w{i}" for i in range(400)] + ["é", "the", "of"] * 20
    fresh = lambda n: [r.choice(vocabulary) for _ in range(n)]
    shared, long = fresh(75), fresh(300)
    rows = []
    for i in range(60):
        words = fresh(r.randint(0, 160))
        if i % 3 == 0:
            k = r.randint(0, len(words))
            a = r.randint(0, 20)
            words[k:k] = shared[a : a + r.randint(45, 75)]
        if i % 7 == 0:
            words += long[r.randint(0, 100) :]
        if i % 11 == 0:
            words = ["run"] * r.randint(40, 90) + words
        if i % 13 == 0:
            words += ["ab", "cd"] * r.randint(20, 50)
        rows.append((i * 3 + 1, " ".join(words)))
    rows += [(900, rows[3][1]), (901, rows[3][1]), (902, None), (903, ""), (904, " \n\t "), (905, "x" * 300), (906, "y" + "x" * 120 + "z"), (None, rows[3][1]), (907, " ".join(["nb"] * 70))]
    r.shuffle(rows)
    return rows


@pytest.fixture(scope="module")
def frame(spark):
    return spark.createDataFrame([(t, i, "n", 3) for i, t in corpus()], "text string, doc_id long, block string, places int")


def test_passages(spark, frame):
    rows = [(i, WORD.findall((t or "").encode())) for i, t in corpus()]
    want = sorted((i or -1, len(s), hashlib.sha256(b" ".join(w for k, w in enumerate(s) if k not in g)).hexdigest()) for (i, s), (_, g) in zip(rows, brute(rows, 50, tuple)))
    got = sorted((r.doc_id or -1, r.n_words, hashlib.sha256(r.kept.encode()).hexdigest()) for r in remove_repeated_passages(frame).collect())
    assert got == want
    assert sum(len(g) for _, g in brute(rows, 50, tuple)) > 1000


def test_bytes(spark, frame):
    rows = [(i, (t or "").encode()) for i, t in corpus()]
    want = sorted((i or -1, len(s), bytes(c for k, c in enumerate(s) if k not in g)) for (i, s), (_, g) in zip(rows, brute(rows, 50, bytes)))
    got = sorted((r.doc_id or -1, r.n_bytes, bytes(r.kept)) for r in remove_repeated_bytes(frame).collect())
    assert got == want


def test_empty_tables(spark, frame):
    assert remove_repeated_passages(frame.limit(0)).count() == 0
    assert remove_repeated_bytes(frame.limit(0)).count() == 0


@pytest.mark.parametrize("seed", range(5))
def test_suffix_sort(seed):
    r = np.random.default_rng(seed)
    buf = r.integers(97, 99, 3000).astype(np.uint8)
    at = r.integers(0, 2900, 700)
    kind = r.integers(0, 5, 700)
    order = suffix_sort(buf, at, kind, 12)
    keys = [(kind[o], buf[at[o] : at[o] + 12].tobytes()) for o in order]
    assert sorted(order) == list(range(700)) and keys == sorted(keys)
    order, same = equal_suffixes(buf, at, kind, 12)
    groups = {}
    for o, g in zip(order, same):
        groups.setdefault(g, set()).add((kind[o], buf[at[o] : at[o] + 12].tobytes()))
    assert all(len(v) == 1 for v in groups.values()) and len(groups) == len(set(keys))


@pytest.mark.parametrize("seed", range(30))
def test_parse_agrees_inside(seed):
    """Symbols inside a shared window, 12 words from its ends, are the same wherever it stands."""
    r = np.random.default_rng(seed)
    inner = r.integers(1, [3, 8, 50][seed % 3], 50).astype(np.uint64)
    found = []
    for _ in range(4):
        left, right = (r.integers(1, 4, n).astype(np.uint64) for n in r.integers(0, 30, 2))
        seq = np.concatenate([left, inner, right])
        s, at, size = recompress(seq, np.zeros(len(seq), int))
        at = at - len(left)
        inside = (at >= 12) & (at + size <= 38)
        assert inside.any() and size.max() <= 8
        found.append(list(zip(s[inside], at[inside], size[inside])))
    assert all(f == found[0] for f in found)


def test_valid_text():
    b = np.frombuffer("aéßz".encode(), np.uint8)
    assert valid_text(b, [2], [4]).decode() == "aéßz"
    assert valid_text(b, [1], [4]).decode() == "aßz"


def test_bytes_of_colliding_contexts(spark):
    """Two documents of 50 bytes around one gram, whose contexts differ but agree in the 32 bits that travel of their hash."""
    r = np.random.default_rng(12)
    pool = r.integers(97, 123, (1 << 18, 16)).astype(np.uint8)
    least = pool[np.argmin(PrefixHash(BYTE_CODE[pool.ravel()]).fixed(16)[::16])]
    texts = r.integers(97, 123, (1 << 19, 50)).astype(np.uint8)
    texts[:, 17:33] = least
    at = np.arange(len(texts)) * 50
    mark = (PrefixHash(BYTE_CODE[texts.ravel()]).of(at, at + 50) ^ mix64(np.array([17], np.uint64))) & np.uint64(0xFFFFFFFF)
    o = np.argsort(mark)
    twins = np.flatnonzero(mark[o][1:] == mark[o][:-1])
    assert len(twins)
    rows = [(2 * k + j, texts[o[i + j]].tobytes().decode()) for k, i in enumerate(twins.tolist()) for j in (0, 1)]
    rows += [(10_000 + i, t) for i, t in rows]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    for parts in (1, 5):
        got = {x.doc_id: bytes(x.kept).decode() for x in remove_repeated_bytes(d.repartition(parts)).collect()}
        assert got == {i: t if i < 10_000 else "" for i, t in rows}


def test_passages_of_colliding_keys(spark, monkeypatch):
    """With keys and window hashes narrowed to a few bits, bytes alone decide."""
    from hashsample.llm import substrings

    def part(texts, window=50):
        fields, data = [[], [], [], [], [], []], b""
        for i, t in enumerate(texts):
            w = t.split()
            spaced = (" ".join(w) + " ").encode()
            for f, x in zip(fields, (7, i, 0, len(w) - window + 1, 12, len(spaced))):
                f.append(x)
            data += spaced
        return substrings.Passages([np.array(f, t) for f, (_, t) in zip(fields, substrings.Passages.FIELDS)], np.frombuffer(data, np.uint8), window)

    r = random.Random(3)
    base = [r.choice("ab") for _ in range(60)]
    texts = []
    for i in range(40):
        w = list(base)
        if i % 3:
            w[r.choice([0, 2, 55, 58])] = "c"
        texts.append(" ".join(w[r.randint(0, 3) :]))
    want = {(i, k) for i, t in enumerate(texts) for k in range(len(t.split()) - 49) if any(t.split()[k : k + 50] == u.split()[x : x + 50] for u in texts[:i] for x in range(len(u.split()) - 49))}
    narrow = PrefixHash.fixed

    def got():
        out = set()
        for d, s, c in substrings.repeated_windows(part(texts)):
            out |= {(x, y + k) for x, y, z in zip(d.tolist(), s.tolist(), c.tolist()) for k in range(z)}
        return out

    assert got() == want and len(want) > 50
    monkeypatch.setattr(PrefixHash, "fixed", lambda self, n: narrow(self, n) & np.uint64(1))
    of = PrefixHash.of
    assert got() == want
    monkeypatch.setattr(PrefixHash, "of", lambda self, a, b: of(self, a, b) & np.uint64(3))
    assert got() == want
