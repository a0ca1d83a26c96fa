"""Benchmark decontamination: suffix arrays over training words, searched for every test suffix.

Every block of whole training documents gets a suffix array of its words (prefix
doubling over the suffixes that are still tied). Each suffix of each benchmark
item is then binary-searched: a range of the array narrows word by word until it
is empty, which gives the longest verbatim match and all its locations. Matches
of at least a window (10 words, or the whole of a shorter item) hit the document
words that they cover.

The benchmark is the small side: it goes to the workers in blocks of a checked
size, which all search the one suffix array of a block of training text. Blocks
are broadcast up to ``BROADCAST`` bytes in all; beyond, workers read them from
the shared folder, one at a time.

Results are defined for every input: null and empty texts have no words; an item
without words matches nothing; a null item_id reads as the empty string; equal
item_ids count as one item; a null doc_id is kept as it is; other columns are
not read.
"""

from __future__ import annotations

import os
import pickle
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hashsample.session import shared_folder

from .blocks import NOT_WORD, U64, PrefixHash, Words, cut, merged, segments, utf8
from .warc import local_path

SHIFT = U64(32)
LOW = U64(0xFFFFFFFF)


class Suffixes:
    """Suffix array of a block's words; no suffix reaches past its document."""

    def __init__(self, words: Words):
        docs, n = len(words.count), len(words.code)
        self.at = np.arange(n) + words.document()  # place of each word among words and document ends
        self.doc = np.repeat(np.arange(docs), words.count + 1)
        self.first = words.first + np.arange(docs + 1)
        self.code = np.zeros(n + docs + 1, U64)
        self.code[self.at] = words.code | U64(1)
        self.short = self.code >> SHIFT
        pair = (self.short[:-1] << SHIFT) | self.short[1:]
        order = self.at[np.argsort(pair[self.at])]
        self.key = pair[order]
        # rank: the first place of the tied group; ends come before all words
        rank = np.full(len(self.code) + 1, -1, np.int64)
        cuts = segments(self.key)
        sizes = np.diff(cuts)
        rank[order] = np.repeat(cuts[:-1], sizes)
        tied = np.flatnonzero(np.repeat(sizes > 1, sizes))
        h = 2
        while len(tied):
            pos = order[tied]
            # suffixes that reach their document's end before h words are equal to the end: nothing tells them apart
            ahead = np.minimum(pos + h, len(rank) - 1)
            inside = self.doc[np.minimum(ahead, len(self.doc) - 1)] == self.doc[pos]
            after = np.where(inside & (ahead < len(self.doc)), rank[ahead], -1)
            group = rank[pos]
            o = np.lexsort((after, group))
            order[tied] = pos[o]
            g, a = group[o], after[o]
            new = np.flatnonzero(np.concatenate([[True], (g[1:] != g[:-1]) | (a[1:] != a[:-1])]))
            sizes = np.diff(np.append(new, len(g)))
            rank[order[tied]] = np.repeat(tied[new], sizes)
            still = np.repeat((sizes > 1) & (a[new] >= 0), sizes)
            tied = tied[still]
            h *= 2
        self.order = order

    def narrow(self, low: np.ndarray, high: np.ndarray, depth: int, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Sub-ranges whose suffixes have the wanted word at this depth."""
        out = []
        for above in (False, True):
            a, b = low.copy(), high.copy()
            open_ = np.flatnonzero(a < b)
            while len(open_):
                mid = (a[open_] + b[open_]) >> 1
                here = self.short[np.minimum(self.order[mid] + depth, len(self.short) - 1)]
                goes = here <= wanted[open_] if above else here < wanted[open_]
                a[open_] = np.where(goes, mid + 1, a[open_])
                b[open_] = np.where(goes, b[open_], mid)
                open_ = open_[a[open_] < b[open_]]
            out.append(a)
        return out[0], out[1]


class TestSuffixes:
    """Every suffix of a block of items that can hold a window, with the words it needs."""

    def __init__(self, ids: list[str], texts: list, window: int):
        buf, off = utf8(pa.array(texts, pa.string()))
        w = Words(buf, off, NOT_WORD, lower=True)
        self.ids = ids
        doc, n = w.document(), len(w.code)
        left = np.repeat(w.first[1:], w.count) - np.arange(n)
        need = np.minimum(window, np.repeat(w.count, w.count))
        keep = np.flatnonzero(left >= need)
        self.item, self.need, self.left, self.start = doc[keep], need[keep], left[keep], keep
        code = np.append(w.code | U64(1), np.zeros(1, U64))
        self.short, self.prefix = code >> SHIFT, PrefixHash(code)
        self.full = self.prefix.of(keep, keep + self.need)


def search(array: Suffixes, tests: TestSuffixes):
    """(test, place, longest): a place for every occurrence of a window, and per test the longest match in words."""
    t = np.arange(len(tests.start))
    longest, at_longest = np.zeros(len(t), np.int64), np.zeros(len(t), np.int64)
    first = tests.short[tests.start]
    two = tests.need >= 2
    second = tests.short[np.minimum(tests.start + 1, len(tests.short) - 1)]
    low = np.searchsorted(array.key, (first << SHIFT) | np.where(two, second, U64(0)), "left")
    high = np.searchsorted(array.key, (first << SHIFT) | np.where(two, second, LOW), "right")
    depth = np.where(two, 2, 1)
    found_test, found_place = [], []
    live = np.flatnonzero(low < high)
    t, low, high, depth = t[live], low[live], high[live], depth[live]
    d = 1
    while len(t):
        done = (depth == d) & (tests.need[t] == d)
        if done.any():
            n = high[done] - low[done]
            places = array.order[np.repeat(low[done] - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())]
            found_test.append(np.repeat(t[done], n)), found_place.append(places)
        longest[t[depth == d]], at_longest[t[depth == d]] = d, array.order[low[depth == d]]
        more = (depth > d) | (tests.left[t] > d)
        t, low, high, depth = t[more], low[more], high[more], depth[more]
        at = np.flatnonzero(depth == d)
        if len(at):
            low[at], high[at] = array.narrow(low[at], high[at], d, tests.short[tests.start[t[at]] + d])
            depth[at] = d + 1
        keep = low < high
        t, low, high, depth = t[keep], low[keep], high[keep], depth[keep]
        d += 1
    test = np.concatenate(found_test) if found_test else np.zeros(0, np.int64)
    place = np.concatenate(found_place) if found_place else np.zeros(0, np.int64)
    # by all 64 bits of every word
    prefix = PrefixHash(array.code)
    ok = prefix.of(place, place + tests.need[test]) == tests.full[test]
    look = np.flatnonzero(longest)
    while len(look):
        differs = prefix.of(at_longest[look], at_longest[look] + longest[look]) != tests.prefix.of(tests.start[look], tests.start[look] + longest[look])
        look = look[differs]
        longest[look] -= 1
        look = look[longest[look] > 0]
    return test[ok], place[ok], longest


def hits(buf: np.ndarray, off: np.ndarray, parts):
    """Per document of a block: number of words, merged hit ranges, item ids, longest match, by all parts of the benchmark."""
    words = Words(buf, off, NOT_WORD, lower=True)
    out = [[int(n), [], [], set(), 0] for n in words.count]
    array = None
    for tests in parts:
        if not len(words.code) or not len(tests.start):
            continue
        array = array or Suffixes(words)
        test, place, longest = search(array, tests)
        doc = array.doc[place]
        o = np.argsort(doc, kind="stable")
        test, place, doc = test[o], place[o], doc[o]
        cuts = segments(doc)
        for a, b in zip(cuts[:-1], cuts[1:]):
            if b > a:
                k = int(doc[a])
                p = place[a:b] - array.first[k]
                s, e = merged(np.concatenate([out[k][1], p]).astype(np.int64), np.concatenate([out[k][2], p + tests.need[test[a:b]]]).astype(np.int64))
                out[k][1:5] = s.tolist(), e.tolist(), out[k][3] | {tests.ids[i] for i in np.unique(tests.item[test[a:b]])}, max(out[k][4], int(longest[test[a:b]].max()))
    return out


BROADCAST = 64 << 20


class OnDisk:
    """A block of the benchmark in the shared folder, read when it is used."""

    def __init__(self, path: str, tests: TestSuffixes):
        self.path = path
        with open(path, "wb") as f:
            pickle.dump(tests, f)

    @property
    def value(self) -> TestSuffixes:
        with open(self.path, "rb") as f:
            return pickle.load(f)  # noqa: S301 - written by this job


def benchmark_blocks(benchmark: DataFrame, window: int, block_bytes: int) -> list:
    """Blocks of the benchmark, each of about ``block_bytes`` at most, broadcast or in files."""
    spark = benchmark.sparkSession
    items = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("item_id"), F.col("text").cast("string").alias("text"))
    size = items.agg(F.sum(F.octet_length("text") + 16)).first()[0] or 0
    n = max(1, -(-size // block_bytes))
    folder = f"{local_path(shared_folder(spark))}/benchmark-{uuid.uuid4().hex}"
    out = []
    for k in range(n):
        some = (items if n == 1 else items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k)).collect()
        tests = TestSuffixes([r.item_id for r in some], [r.text for r in some], window)
        if size > BROADCAST:
            os.makedirs(folder, exist_ok=True)
        out.append(spark.sparkContext.broadcast(tests) if size <= BROADCAST else OnDisk(f"{folder}/{k}", tests))
    return out


OUT = "doc_id long, n_words long, starts array<int>, ends array<int>, items array<string>, longest int"
_OUT = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("starts", pa.list_(pa.int32())), ("ends", pa.list_(pa.int32())), ("items", pa.list_(pa.string())), ("longest", pa.int32())])
BLOCK = 4 << 20


def _batch_hits(column, shared):
    buf, off = utf8(column)
    for i, j in cut(off, BLOCK):
        yield from hits(buf[off[i] : off[j]], off[i : j + 1] - off[i], (b.value for b in shared))


def find_matches(docs: DataFrame, benchmark: DataFrame, window: int = 10, block_bytes: int = 8 << 20) -> DataFrame:
    """Per document: n_words, merged ranges of hit words, ids of items with occurring windows, longest match in words."""
    shared = benchmark_blocks(benchmark, window, block_bytes)

    def run(batches):
        for batch in batches:
            total = list(_batch_hits(batch.column(1), shared))
            cols = list(zip(*total)) if total else [[]] * 5
            yield pa.record_batch([batch.column(0), pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.list_(pa.int32())), pa.array(cols[2], pa.list_(pa.int32())), pa.array([sorted(x) for x in cols[3]], pa.list_(pa.string())), pa.array(cols[4], pa.int32())], schema=_OUT)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, OUT)


def without_contaminated(docs: DataFrame, benchmark: DataFrame, window: int = 10, block_bytes: int = 8 << 20) -> DataFrame:
    """Documents, all columns, in which no benchmark window occurs."""
    shared = benchmark_blocks(benchmark, window, block_bytes)
    text = docs.columns.index("text")

    def run(batches):
        for batch in batches:
            yield batch.filter(pa.array([not x[1] for x in _batch_hits(batch.column(text), shared)], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
