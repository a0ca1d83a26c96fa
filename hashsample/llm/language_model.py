"""Interpolated modified Kneser-Ney n-gram model, counted in Spark and scored from mapped files.

Words are counted first and numbered by the order of their 64-bit hashes, so that
n-grams travel and are kept as short whole numbers. Tasks count n-grams (context,
word) of their recent texts and deal them by the context. The task that holds a
range of contexts adds them up, writes one file of them to the shared folder, and
passes on, for the n-grams of one word less, how many different words came before
each. Those continuation counts are added up and written likewise, down to single
words. Workers then map the files and look up all tokens of a block of texts at
once. A list of all files and their lengths is part of the model, so a file that is
missing or cut short fails the task that needs it.

Contexts of one and two words are told by the numbers of their words, longer ones
by 64 bits. In a file contexts stand in order, cut to the bytes that their bucket
does not tell; a context's words stand behind each other, and where they begin
follows from how many there are in all contexts before.

Probability of w after a context v, with modified discounts D from counts of
counts: (c(v w) - D) / c(v) + gamma(v) * p(w after v without its first word); c is
a count of tokens at full length and of continuations below, and the recursion
ends in a uniform share among all words and one unknown. A text begins after as
many begin marks as the longest context has words. N-grams of less than full
length keep both counts, so that the models of all smaller orders are scored from
the same files.

Results are defined for every input: null or empty text is the end token alone;
a null doc_id counts as the empty string; repeated rows count as often as they
stand; with nothing to learn from, all tokens share the uniform probability;
other columns are not read; an empty table gives no rows. More than 2**32 - 2
different words are an error.
"""

from __future__ import annotations

import gc
import json
import mmap
import os
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hashsample.session import shared_folder, shuffle_width

from .blocks import U64, Words, blocks, cut, mix64, segments
from .postings import SHARDED, as_bytes, batch_of, from_bytes
from .warc import local_path

ORDER = 3
SCORED_BYTES = 8 << 20
#: Hash of the end token, number of the begin mark; words are numbered from 1.
END, BEGIN = mix64(np.array([0x0123456789ABCDEF], U64))[0], 0
_ODD = (0xBF58476D1CE4E5B9, 0x94D049BB133111EB)


def coded(buf: np.ndarray, off: np.ndarray):
    """(hash, document, place in it) of every token of a block; every text ends in an end token."""
    w = Words(buf, off, lower=True)
    docs = len(w.count)
    doc = np.repeat(np.arange(docs), w.count + 1)
    out = np.full(len(doc), END, U64)
    out[np.arange(len(w.code)) + w.document()] = w.code
    return out, doc, np.arange(len(doc)) - np.repeat(w.first[:-1] + np.arange(docs), w.count + 1)


def coded_in_parts(buf: np.ndarray, off: np.ndarray):
    """The same of a large block, of which the hashes of all bytes are not held at once."""
    code, doc, place = zip(*(coded(buf[off[i] : off[j]], off[i : j + 1] - off[i]) for i, j in cut(off)))
    first = np.cumsum([0, *(d[-1] + 1 for d in doc[:-1])])
    return np.concatenate(code), np.concatenate([d + a for d, a in zip(doc, first)]), np.concatenate(place)


def scrambled(x: np.ndarray, bits: int) -> np.ndarray:
    """A bijection of numbers of so many bits, which spreads neighbours."""
    half, mask = U64((bits + 1) // 2), U64((1 << bits) - 1)
    for k in _ODD:
        x = (x ^ (x >> half)) * U64(k) & mask
    return x ^ (x >> half)


def unscrambled(x: np.ndarray, bits: int) -> np.ndarray:
    half, mask = U64((bits + 1) // 2), U64((1 << bits) - 1)
    x = x ^ (x >> half)
    for k in _ODD[::-1]:
        x = x * U64(pow(k, -1, 1 << 64)) & mask
        x = x ^ (x >> half)
    return x


def contexts_of(ids: np.ndarray, place: np.ndarray, order: int, bits: int) -> list[np.ndarray]:
    """Contexts of 1 to ``order`` - 1 words of tokens numbered in ``bits`` bits."""
    out = []
    for k in range(1, order):
        b = np.full(len(ids), BEGIN, U64)
        b[k:] = np.where(place[k:] >= k, ids[:-k], U64(BEGIN))
        out.append(b if k == 1 else scrambled(b << U64(bits) | out[0], 2 * bits) if k == 2 else mix64(mix64(b + U64(0x9E3779B97F4A7C15)) + out[-1]))
    return out


def context_bits(level: int, bits: int) -> int:
    """Bits of the contexts of n-grams of ``level`` words."""
    return min(level - 1, 2) * bits if level < 4 else 64


def range_shard(x: np.ndarray, shards: int, bits: int) -> np.ndarray:
    """Shards of ascending numbers of so many bits ascend."""
    cut = max(0, bits - 48)
    return (((x >> U64(cut)) * U64(shards)) >> U64(bits - cut)).astype(np.int64)


def packed(*arrays: np.ndarray) -> bytes:
    """Whole numbers by planes of bytes, of which high ones are mostly zero, compressed."""
    wide = [max(1, (int(x.max()).bit_length() + 7) // 8) if len(x) else 1 for x in arrays]
    raw = b"".join([np.array([len(arrays), *(y for x, k in zip(arrays, wide) for y in (len(x), k))], np.int64).tobytes(), *(np.ascontiguousarray(as_bytes(x, k).T).tobytes() for x, k in zip(arrays, wide))])
    return np.int64(len(raw)).tobytes() + pa.compress(raw, "zstd", asbytes=True)


def unpacked(block) -> list[np.ndarray]:
    raw = pa.decompress(pa.py_buffer(block)[8:], int(np.frombuffer(block, np.int64, 1)[0]), "zstd")
    n = int(np.frombuffer(raw, np.int64, 1)[0])
    about, at, out = np.frombuffer(raw, np.int64, 2 * n, 8).reshape(n, 2).tolist(), 8 + 16 * n, []
    for count, k in about:
        out.append(from_bytes(np.frombuffer(raw, np.uint8, count * k, at).reshape(k, count).T))
        at += count * k
    return out


def gram_order(context: np.ndarray, word: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order by context and word, which in that order are the first of their kind); words are below 2**32."""
    new = np.ones(len(context), bool)
    if len(context) and int(context.max()) >> 32:
        o = np.argsort(context)
        v = context[o]
        new[1:] = v[1:] != v[:-1]
        key = np.cumsum(new).astype(U64) << U64(32) | word[o]
        by = np.argsort(key)
        o, key = o[by], key[by]
    else:
        key = context << U64(32) | word
        o = np.argsort(key)
        key = key[o]
    new[1:] = key[1:] != key[:-1]
    return o, new


class Grams:
    """Distinct (context, word) in order, with counts ``n`` that the model takes and ``c`` of tokens; ``shorter`` has each record's contexts of fewer words, longest first."""

    def __init__(self, context: np.ndarray, word: np.ndarray, n: np.ndarray, c: np.ndarray, shorter: list[np.ndarray]):
        o, new = gram_order(context, word)
        first = np.flatnonzero(new)
        total = lambda x: np.add.reduceat(x[o], first) if len(o) else x
        at = o[first]
        self.context, self.word, self.c = context[at], word[at], total(c)
        self.n = self.c if n is c else total(n)
        self.shorter = [x[at] for x in shorter]

    @staticmethod
    def joined(parts: list[tuple]) -> Grams:
        """Of (context, word, n, c, shorter) parts."""
        v, w, n, c = (np.concatenate([p[k] for p in parts]) for k in range(4))
        return Grams(v, w, c if all(p[2] is p[3] for p in parts) else n, c, [np.concatenate(x) for x in zip(*(p[4] for p in parts))])

    def dump(self, a: int, b: int) -> bytes:
        """Records [a, b): contexts once each and by their differences."""
        v, n, c = self.context[a:b], self.n[a:b], self.c[a:b]
        cuts = segments(v)
        at = cuts[:-1]
        one = self.n is self.c
        return packed(np.array([one]), np.diff(v[at], prepend=U64(0)), np.diff(cuts), self.word[a:b], c, *(() if one else (n,)), *(s[a:b][at] for s in self.shorter))

    @staticmethod
    def load(raw) -> tuple:
        one, v, sizes, word, c, *rest = unpacked(raw)
        sizes, c = sizes.astype(np.int64), c.astype(np.int64)
        n = c if one[0] else rest.pop(0).astype(np.int64)
        return np.repeat(np.cumsum(v, dtype=U64), sizes), word, n, c, [np.repeat(x, sizes) for x in rest]

    def by_shard(self, shards: int, bits: int):
        cuts = np.searchsorted(range_shard(self.context, shards, bits), np.arange(shards + 1))
        return [(s, self.dump(a, b)) for s, (a, b) in enumerate(zip(cuts[:-1].tolist(), cuts[1:].tolist())) if b > a]


def _words_counted(shards: int, enough: int = 4_000_000):
    def summed(held):
        code, n = (np.concatenate(x) for x in zip(*held))
        code, at = np.unique(code, return_inverse=True)
        return code, np.bincount(at, n, len(code)).astype(np.int64)

    def given(held):
        code, n = summed(held)
        cuts = np.searchsorted(range_shard(code, shards, 64), np.arange(shards + 1))
        return batch_of([(s, packed(np.diff(code[a:b], prepend=U64(0)), n[a:b])) for s, (a, b) in enumerate(zip(cuts[:-1].tolist(), cuts[1:].tolist())) if b > a])

    def run(batches):
        held, tokens = [], 0
        for buf, off, _ in blocks(batches, []):
            held.append(np.unique(coded(buf, off)[0], return_counts=True))
            tokens += int(held[-1][1].sum())
            if tokens >= enough:
                yield given(held)
                held, tokens = [], 0
        if held:
            yield given(held)

    return run


def _counted(model: Model, enough: int = 2_000_000):
    def run(batches):
        reader, held, n = Reader(model), [], 0
        bits, given = context_bits(model.order, model.bits), lambda: batch_of(Grams.joined(held).by_shard(model.shards, bits))
        for buf, off, _ in blocks(batches, []):
            code, _, place = coded(buf, off)
            ids, _, at = reader.numbers(code)
            contexts = contexts_of(ids[at], place, model.order, model.bits)
            one = np.ones(len(at), np.int64)
            held.append((contexts[-1], ids[at], one, one, contexts[-2:0:-1] if model.order > 3 else []))
            n += len(at)
            if n >= enough:
                yield given()
                held, n = [], 0
        if n:
            yield given()

    return run


def save(folder: str, name: str, array: np.ndarray) -> None:
    """Written whole under another name first: a task that runs twice leaves one file."""
    os.makedirs(folder, exist_ok=True)
    own = f"{folder}/{name}.{uuid.uuid4().hex}.part"
    with open(own, "wb") as f:
        np.save(f, array)
    os.replace(own, f"{folder}/{name}.npy")


def save_all(folder: str, name: str, arrays: dict[str, np.ndarray]) -> int:
    """Arrays in one file, written as ``save`` does; its length."""
    os.makedirs(folder, exist_ok=True)
    about, at = {}, 0
    for k, x in arrays.items():
        about[k] = (x.dtype.str, x.shape, at)
        at += -(-x.nbytes // 8) * 8
    head = json.dumps(about).encode()
    head += b" " * (-len(head) % 8)
    own = f"{folder}/{name}.{uuid.uuid4().hex}.part"
    with open(own, "wb") as f:
        f.write(np.int64(len(head)).tobytes() + head)
        for x in arrays.values():
            f.write(np.ascontiguousarray(x).tobytes() + bytes(-x.nbytes % 8))
    os.replace(own, f"{folder}/{name}.bin")
    return 8 + len(head) + at


def mapped(path: str) -> dict[str, np.ndarray]:
    with open(path, "rb") as f:  # not held open: a worker maps more files than it may open
        raw = np.frombuffer(mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ, trackfd=False), np.uint8)
    size = 8 + int(raw[:8].view(np.int64)[0])
    return {k: raw[size + at : size + at + int(np.prod(shape)) * np.dtype(t).itemsize].view(t).reshape(shape) for k, (t, shape, at) in json.loads(bytes(raw[8:size])).items()}


def narrow(x: np.ndarray) -> np.ndarray:
    return x.astype(np.min_scalar_type(int(x.max()) if len(x) else 0))


def in_planes(name: str, x: np.ndarray, wide: int) -> dict[str, np.ndarray]:
    """Numbers of so many bytes, low bytes first, as arrays of four, two and one bytes: each is read in one step."""
    out, at = {}, 0
    for size in (4, 2, 1):
        while wide - at >= size:
            out[f"{name}{at}"] = (x.astype(U64) >> U64(8 * at)).astype(f"<u{size}")
            at += size
    return out


class Planes:
    """Numbers kept by ``in_planes``."""

    def __init__(self, f: dict[str, np.ndarray], name: str):
        self.parts = [(k, f[f"{name}{k}"]) for k in range(8) if f"{name}{k}" in f]
        top, last = self.parts[-1]
        self.type = np.uint32 if top + last.itemsize <= 4 else U64

    def __len__(self) -> int:
        return len(self.parts[0][1])

    def __getitem__(self, at: np.ndarray) -> np.ndarray:
        """At given places; those past the end count as the last."""
        (k, top), *rest = self.parts[::-1]
        out = top.take(at, mode="clip").astype(self.type)
        for low, part in rest:
            out <<= self.type(8 * (k - low))
            out |= part.take(at, mode="clip")
            k = low
        return out


def lower_bound(have: Planes, low: np.ndarray, size: np.ndarray, want: np.ndarray) -> np.ndarray:
    """The first place of [low, low + size) whose number, ascending there, is not below the wanted one."""
    out = low.copy()
    live = np.flatnonzero(size)
    low, size, want = low[live], size[live], want[live].astype(have.type)
    while len(live):
        half = size >> 1
        middle = low + half
        less = have[middle] < want
        less &= size > 0
        low = np.where(less, middle + 1, low)
        size = np.where(less, size - half - 1, half)
        more = size > 0
        if 4 * np.count_nonzero(more) < 3 * len(live):
            out[live] = low
            live, low, size, want = live[more], low[more], size[more], want[more]
    return out


def _shards(batches):
    """(shard, its blocks) from rows that come sorted by shard."""
    at, held = None, []
    for b in batches:
        for shard, raw in zip(b.column(0).to_pylist(), b.column(1)):
            if shard != at and held:
                yield at, held
                held = []
            at = shard
            held.append(raw.as_buffer())
    if held:
        yield at, held


STATS = "shard int, block binary, stats array<long>"
_STATS = pa.schema([("shard", pa.int32()), ("block", pa.binary()), ("stats", pa.list_(pa.int64()))])


def _about(level: int, shard: int, length: int, *counts: np.ndarray) -> pa.RecordBatch:
    """A file's row: level, shard, length, entries; of each kind of counts the total and how many are 1 to 4."""
    about = [level, shard, length, len(counts[0]), *(int(y) for n in counts for y in (n.sum(), *((n == k).sum() for k in (1, 2, 3, 4))))]
    return pa.record_batch([pa.array([-1], pa.int32()), pa.array([b""], pa.binary()), pa.array([about], pa.list_(pa.int64()))], schema=_STATS)


def _vocabulary_written(folder: str):
    """Files of a shard's words and how often they stand."""

    def run(batches):
        for shard, raw in _shards(batches):
            code, n = (np.concatenate(x) for x in zip(*((np.cumsum(c, dtype=U64), n) for c, n in map(unpacked, raw))))
            code, at = np.unique(code, return_inverse=True)
            n = np.bincount(at, n.astype(np.int64), len(code)).astype(np.int64)
            yield _about(0, shard, save_all(folder, f"0-key-{shard}", {"key": code, "count": narrow(n)}), n)

    return run


#: Contexts of a file whose words are counted from one mark to the next.
STEP = 16
_MUCH = 255
_STEPS = np.arange(STEP)


def _kinds(n: np.ndarray, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(each context's kind, filled up to whole steps, kinds): total, and how many counts are 1, 2, and more."""
    stats = np.stack([np.add.reduceat(n, cuts), *(np.add.reduceat(x.astype(np.int64), cuts) for x in (n == 1, n == 2, n > 2))], 1)
    key = np.zeros(len(stats), U64)
    for k in range(4):
        key = mix64(key * U64(0x9E3779B97F4A7C15) + stats[:, k].astype(U64))
    _, first, at = np.unique(key, return_index=True, return_inverse=True)
    kinds = stats[first]
    if not (kinds[at] == stats).all():
        kinds, at = np.unique(stats, axis=0, return_inverse=True)
    return np.pad(narrow(at.ravel()), (0, -len(at) % STEP)), kinds


def _counts(name: str, n: np.ndarray) -> dict[str, np.ndarray]:
    """A byte a count, and large counts apart."""
    large = np.flatnonzero(n >= _MUCH)
    return {name: np.minimum(n, _MUCH).astype(np.uint8), f"{name}_at": large, f"{name}_large": n[large]}


def _count_at(f: dict[str, np.ndarray], name: str, at: np.ndarray) -> np.ndarray:
    out = f[name].take(at).astype(np.int64)
    large = np.flatnonzero(out == _MUCH)
    out[large] = f[f"{name}_large"][np.searchsorted(f[f"{name}_at"], at[large])]
    return out


def gram_arrays(g: Grams, bits: int, word_bits: int) -> dict[str, np.ndarray]:
    """The arrays of a file of n-grams."""
    cuts = segments(g.context)[:-1]
    v, sizes = g.context[cuts], np.diff(cuts, append=len(g.context))
    for shift in range(8, max(9, bits), 8):
        bucket = (v >> U64(shift)).astype(np.int64)
        if bucket[-1] - bucket[0] < max(16, len(v) // 8):
            break
    out = {"shift": np.array([shift, bucket[0]]), "bucket": narrow(np.searchsorted(bucket, np.arange(bucket[0], bucket[-1] + 2)))}
    out |= in_planes("key", v & U64((1 << shift) - 1), shift // 8) | {"sum": narrow(cuts[::STEP])} | in_planes("word", g.word, -(-word_bits // 8))
    for name, n in (("n", g.n),) if g.n is g.c else (("n", g.n), ("c", g.c)):
        out[f"{name}_kind"], out[f"{name}_kinds"] = _kinds(n, cuts)
        out |= _counts(name, n)
    return out


def _grams_written(model: Model, level: int, enough: int = 4_000_000):
    """Files of a shard's n-grams and contexts; on go continuations of what is one word shorter, and a row about the files."""
    folder, shards, bits = model.folder, model.shards, model.bits

    def given(held):
        rows = Grams.joined(held).by_shard(shards, context_bits(level - 1, bits) if level > 2 else bits)
        return pa.record_batch([pa.array([s for s, _ in rows], pa.int32()), pa.array([b for _, b in rows], pa.binary()), pa.array([None] * len(rows), pa.list_(pa.int64()))], schema=_STATS)

    def run(batches):
        after, held = [], 0
        for shard, raw in _shards(batches):
            g = Grams.joined([Grams.load(r) for r in raw])
            yield _about(level, shard, save_all(folder, f"{level}-key-{shard}", gram_arrays(g, context_bits(level, bits), bits)), g.n, g.c)
            one = np.ones(len(g.word), np.int64)
            if level == 2:
                after.append((g.word, np.zeros_like(g.word), one, one, []))
            elif level == 3:
                after.append((unscrambled(g.context, 2 * bits) & U64((1 << bits) - 1), g.word, one, g.c, []))
            else:
                after.append((g.shorter[0], g.word, one, g.c, g.shorter[1:]))
            held += len(one)
            if held >= enough:
                yield given(after)
                after, held = [], 0
        if after:
            yield given(after)

    return run


def _words_written(model: Model):
    """Files of a shard's words, with continuations."""

    def run(batches):
        for shard, raw in _shards(batches):
            g = Grams.joined([Grams.load(r) for r in raw])
            yield _about(1, shard, save_all(model.folder, f"1-key-{shard}", {"key": narrow(g.context), "n": narrow(g.n)}), g.n)

    return run


def discounts(n1: int, n2: int, n3: int, n4: int) -> np.ndarray:
    """Modified Kneser-Ney discounts for counts 0, 1, 2 and 3 or more; half of the count where counts of counts give none within (0, count], so that some probability is always left for what was not seen."""
    d = [0.0, 0.5, 1.0, 1.5]
    if n1 and n2:
        y = n1 / (n1 + 2 * n2)
        for k, (a, b) in enumerate(((n1, n2), (n2, n3), (n3, n4)), 1):
            if a and b and 0 < (x := k - (k + 1) * y * b / a) <= k:
                d[k] = x
    return np.array(d)


class Model:
    """Where the files are and how long, and the numbers that all lookups share."""

    def __init__(self, folder: str, order: int, shards: int, words: list[list[int]]):
        self.folder, self.order, self.shards = folder, order, shards
        self.lengths = {}
        entries = np.zeros(shards + 1, np.int64)
        for level, shard, length, n, total, *_ in words:
            self.lengths[level, shard] = length
            entries[shard + 1] = n
        self.before = np.cumsum(entries)
        self.words, self.tokens = int(entries.sum()), sum(row[4] for row in words)
        self.bits = (self.words + 1).bit_length()
        if self.bits > 32:
            raise ValueError(f"{self.words} different words are too many")

    def filled(self, about: list[list[int]]) -> Model:
        """With the n-grams' files."""
        self.lengths |= {(level, shard): length for level, shard, length, *_ in about}
        of = lambda level, k: sum(row[k] for row in about if row[0] == level)
        self.discount = {m: discounts(*(of(m, k) for k in (5, 6, 7, 8))) for m in range(1, self.order + 1)}
        self.full_discount = {m: discounts(*(of(m, k) for k in (10, 11, 12, 13))) for m in range(2, self.order + 1)}
        d, n1, n2 = self.discount[1], of(1, 5), of(1, 6)
        self.kinds = of(1, 4)
        self.word_rest = (d[1] * n1 + d[2] * n2 + d[3] * (self.words - n1 - n2)) / self.kinds if self.kinds else 1.0
        return self


class Reader:
    """Sorted arrays of a model, mapped into this worker."""

    def __init__(self, model: Model):
        self.model, self.maps = model, {}

    def _map(self, level: int, shard: int) -> dict[str, np.ndarray]:
        if (level, shard) not in self.maps:
            path, length = f"{self.model.folder}/{level}-key-{shard}.bin", self.model.lengths[level, shard]
            if (have := os.stat(path).st_size) != length:
                raise ValueError(f"{path}: {have} bytes are not {length}")
            self.maps[level, shard] = mapped(path)
        return self.maps[level, shard]

    def _parts(self, level: int, ids: np.ndarray, bits: int):
        """(first, last, arrays, shard) for ascending ids, where there is a file."""
        cuts = np.searchsorted(range_shard(ids, self.model.shards, bits), np.arange(self.model.shards + 1))
        for s in np.flatnonzero(np.diff(cuts)).tolist():
            if (level, s) in self.model.lengths:
                yield cuts[s], cuts[s + 1], self._map(level, s), s

    def numbers(self, codes: np.ndarray):
        """(numbers of distinct words, their counts, each code's place among them); unknown words have the number after the last."""
        distinct, at = np.unique(codes, return_inverse=True)
        ids, counts = np.full(len(distinct), self.model.words + 1, U64), np.zeros(len(distinct), np.int64)
        for a, b, f, s in self._parts(0, distinct, 64):
            p = np.searchsorted(f["key"], distinct[a:b])
            p[p == len(f["key"])] = 0
            hit = np.flatnonzero(f["key"][p] == distinct[a:b])
            ids[a + hit] = (self.model.before[s] + p[hit] + 1).astype(U64)
            counts[a + hit] = f["count"][p[hit]]
        return ids, counts, at

    def continuations(self, ids: np.ndarray) -> np.ndarray:
        """Of ids in any order."""
        o = np.argsort(ids)
        w, out = ids[o], np.zeros(len(ids), np.int64)
        for a, b, f, _ in self._parts(1, w, self.model.bits):
            p = np.searchsorted(f["key"], w[a:b].astype(f["key"].dtype))
            p[p == len(f["key"])] = 0
            hit = np.flatnonzero(f["key"][p] == w[a:b])
            out[o[a + hit]] = f["n"][p[hit]]
        return out

    def _file(self, level: int, f: dict[str, np.ndarray]) -> dict[str, object]:
        """What the look-ups of a block in a file of n-grams take from it, not held beyond the block, as files are many: numbers by planes, and of each kind of context the n-grams, the total of counts and the share left to fewer words."""
        kept = {"key": Planes(f, "key"), "word": Planes(f, "word"), "sizes": f["n_kinds"][:, 1:].sum(1)}
        for name, d in self.discounts(level).items():
            kinds = f[f"{name}_kinds"]
            total = np.maximum(kinds[:, 0], 1).astype(float)
            kept[name] = total, (kinds[:, 1:] * d[1:]).sum(1) / total
        return kept

    def discounts(self, level: int) -> dict[str, np.ndarray]:
        """Of each kind of counts; at full length there are those of tokens only."""
        m = self.model
        return {"n": m.full_discount[level]} if level == m.order else {"n": m.discount[level], "c": m.full_discount[level]}

    def shares(self, level: int, v: np.ndarray, w: np.ndarray) -> dict[str, tuple[np.ndarray, np.ndarray]]:
        """For each kind of counts (own share, share left to fewer words) of every n-gram; each distinct one is looked up once."""
        o, new = gram_order(v, w)
        at = o[new]
        vs, ws = v[at], w[at]
        starts = segments(vs)
        d, each = vs[starts[:-1]], np.diff(starts)
        out = {k: (np.zeros(len(at)), np.ones(len(at))) for k in self.discounts(level)}
        for a, b, f, _ in self._parts(level, d, context_bits(level, self.model.bits)):
            kept = self._file(level, f)
            shift, least = f["shift"].tolist()
            bucket = (d[a:b] >> U64(shift)).astype(np.int64) - least
            x, y = np.searchsorted(bucket, (0, len(f["bucket"]) - 1)).tolist()
            a, b, bucket = a + x, a + y, bucket[x:y]
            low = f["bucket"].take(bucket).astype(np.int64)
            high = f["bucket"].take(bucket + 1).astype(np.int64)
            rest = d[a:b] & U64((1 << shift) - 1)
            p = lower_bound(kept["key"], low, high - low, rest)
            hit = np.flatnonzero((p < high) & (kept["key"][p] == rest))
            if not len(hit):
                continue
            p = p[hit]
            # where words begin: what lies between the last mark and this context is added up
            begin = f["sum"].take(p // STEP).astype(np.int64)
            row = f["n_kind"].reshape(-1, STEP).take(p // STEP, axis=0)
            begin += (kept["sizes"].take(row) * (_STEPS < (p % STEP)[:, None])).sum(1)
            kinds = {k: f[f"{k}_kind"].take(p) for k in out}
            size = kept["sizes"].take(kinds["n"])
            # the n-grams of the contexts that are there
            many = each[a:b][hit]
            from_ = np.repeat(np.arange(len(hit)), many)
            grams = np.arange(len(from_)) + np.repeat(starts[a:b][hit] - np.cumsum(many) + many, many)
            begin, size, want = begin[from_], size[from_], ws[grams]
            q = lower_bound(kept["word"], begin, size, want)
            some = np.flatnonzero((q < begin + size) & (kept["word"][q] == want))
            q, gram, from_some = q[some], grams[some], from_[some]
            for k, (own, left) in out.items():
                total, share = kept[k]
                left[grams] = share.take(kinds[k])[from_]
                count = _count_at(f, k, q)
                own[gram] = (count - self.discounts(level)[k].take(np.minimum(count, 3))) / total.take(kinds[k])[from_some]
        place = np.empty(len(o), np.int64)
        place[o] = np.cumsum(new) - 1
        return {k: (own.take(place), left.take(place)) for k, (own, left) in out.items()}

    def log10(self, contexts: list[np.ndarray], ids: np.ndarray, p: np.ndarray) -> list[np.ndarray]:
        """Of tokens with single-word probabilities p: the probability under the models of two words and more, up to the order."""
        out = []
        for level, v in enumerate(contexts, 2):
            found = self.shares(level, v, ids)
            own, left = found.get("c", found["n"])
            out.append(np.log10(own + left * p))
            own, left = found["n"]
            p = own + left * p
        return out

    def single(self, ids: np.ndarray) -> np.ndarray:
        """Probabilities of words by their continuations."""
        m, n = self.model, self.continuations(ids)
        return np.maximum(n - m.discount[1][np.minimum(n, 3)], 0) / max(1, m.kinds) + m.word_rest / (m.words + 1)


def train(texts: DataFrame, folder: str | None = None, order: int = ORDER) -> Model:
    """Count and write a model of all ``texts``."""
    if order < 2:
        raise ValueError("order: two words at least")
    spark = texts.sparkSession
    width = shuffle_width(spark)
    shards = min(4 * width, 1 << 16)
    folder = local_path(folder or f"{shared_folder(spark)}/model-{uuid.uuid4().hex}")
    shared_folder(spark)
    dealt = lambda rows: rows.repartition(width, "shard").sortWithinPartitions("shard")
    texts = texts.select(F.col("text").cast("string").alias("text"))
    # one row a file, and at most 65536 files of a level
    words = dealt(texts.mapInArrow(_words_counted(shards), SHARDED)).mapInArrow(_vocabulary_written(folder), STATS).select("stats").collect()
    model = Model(folder, order, shards, [r.stats for r in words])
    _forgotten(spark)
    rows, about = texts.mapInArrow(_counted(model), SHARDED), []
    for level in range(order, 0, -1):
        rows = dealt(rows).mapInArrow(_grams_written(model, level) if level > 1 else _words_written(model), STATS).checkpoint()
        about += [r.stats for r in rows.where("shard < 0").select("stats").collect()]
        rows = rows.where("shard >= 0").select("shard", "block")
        _forgotten(spark)
    return model.filled(about)


def _forgotten(spark) -> None:
    """Spark deletes the files of an exchange once the driver has collected what refers to it."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


SCORED = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, scores array<double>"
_SCORED = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("train_tokens", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64()), ("scores", pa.list_(pa.float64()))])


def score(docs: DataFrame, model: Model, held_out: Column) -> DataFrame:
    """Per row: tokens, known ones, the log10 probability under smoothed word counts and under the model; ``scores`` has it for models of two words, three and so on."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # a few numbers a file

    def run(batches):
        model = shared.value
        reader = Reader(model)
        # a look-up goes through all files, so blocks are larger here
        for buf, off, (ids, held) in blocks(batches, ["doc_id", "held_out"], most=SCORED_BYTES):
            code, doc, place = coded_in_parts(buf, off)
            word, counts, at = reader.numbers(code)
            docs_ = len(off) - 1
            base = np.log10((counts + 0.1) / (model.tokens + 0.1 * (model.words + 1)))
            per = lambda x: np.bincount(doc, x, docs_)
            contexts = contexts_of(word[at], place, model.order, model.bits)
            scores = np.stack([per(x) for x in reader.log10(contexts, word[at], reader.single(word)[at])], 1)
            yield pa.record_batch(
                [ids, held, pa.array(np.bincount(doc, minlength=docs_), pa.int64()), pa.array(per((counts > 0)[at]).astype(np.int64)), pa.array(np.full(docs_, model.tokens), pa.int64()), pa.array(per(base[at])), pa.array(scores[:, -1]), pa.array(list(scores), pa.list_(pa.float64()))],
                schema=_SCORED,
            )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), held_out.alias("held_out")).mapInArrow(run, SCORED)


def score_held_out(docs: DataFrame, order: int = ORDER) -> DataFrame:
    """Scores of all rows, learning from those whose crc32 of the id is no multiple of ten; perplexity is of the model."""
    held = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 10 == 0
    model = train(docs.where(~held), order=order)
    return score(docs, model, held).withColumn("perplexity", F.pow(F.lit(10.0), -F.col("score") / F.col("n_tokens")))
