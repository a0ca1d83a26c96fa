"""Removal of byte strings that repeat across documents, by a hash-compared suffix sort.

Suffixes are compared by their longest common extension, found by binary search
over prefix polynomial hashes, so one comparison costs log(length) steps; a
bottom-up mergesort orders them, and neighbours that look equal are verified
byte by byte.

To sort only suffixes that can match, every string of 50 bytes is stood for by
one of its 16-byte grams, that of least hash. A gram travels with a hash of its
context, which is the union of the strings that it stands for. Grams in one
document only are dropped. All contexts of the others travel as bytes: hashes
only say where to look. Those whose bytes equal a smaller document's are removed,
in the task that gathers them or in that which holds the gram, and the suffixes
in the rest, in classes of equal gram and equal distance to it, are sorted there.

Results are defined for every input: null text is empty; a null doc_id has no
smaller one and loses nothing; repeated rows get equal results (an id is taken
to identify a text); other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hashsample.session import shuffle_width

from .blocks import BYTE_CODE, U64, PrefixHash, blocks, chosen_positions, merged, mix64, segments, utf8
from .postings import FOLLOWED, SHARDED, Sharder, as_bytes, batch_of, gathered, one_row_a_document, pack, places_of, split_followed, unpack, to_documents

GRAM = 16


def common_extension(prefix: PrefixHash, a: np.ndarray, b: np.ndarray, depth: int) -> np.ndarray:
    """Longest common extension of suffix pairs, at most ``depth`` bytes."""
    low, high = np.zeros(len(a), np.int64), np.full(len(a), depth, np.int64)
    for _ in range(int(depth).bit_length()):
        mid = (low + high + 1) >> 1
        same = prefix.raw(a, a + mid) == prefix.raw(b, b + mid)
        low, high = np.where(same, mid, low), np.where(same, high, mid - 1)
    return low


def _precedes(buf, prefix, a, b, depth, or_equal):
    n = common_extension(prefix, a, b, depth)
    more = n < depth
    at = np.minimum(n, depth - 1)
    return np.where(more, buf[a + at] < buf[b + at], or_equal)


def suffix_sort(buf: np.ndarray, at: np.ndarray, kind: np.ndarray, depth: int, prefix: PrefixHash | None = None) -> np.ndarray:
    """Order of suffixes by (kind, first ``depth`` bytes); every suffix has ``depth`` bytes.

    Bottom-up mergesort: at each level all suffixes find their rank in the
    sibling run at once.
    """
    prefix = prefix or PrefixHash(BYTE_CODE[buf])
    order = np.argsort(kind, kind="stable")
    cuts = segments(kind[order])
    sizes = np.diff(cuts)
    first, size = np.repeat(cuts[:-1], sizes), np.repeat(sizes, sizes)
    run = 1
    while run < (sizes.max() if len(sizes) else 0):
        me = np.flatnonzero(size > run)
        own = me - first[me]
        block = own // run
        sibling = first[me] + (block ^ 1) * run
        end = np.minimum(sibling + run, first[me] + size[me])
        low, high = np.minimum(sibling, end), end.copy()
        is_right = (block & 1).astype(bool)
        mine = at[order[me]]
        open_ = np.flatnonzero(low < high)
        while len(open_):
            mid = (low[open_] + high[open_]) >> 1
            # ties keep the left run first
            goes = _precedes(buf, prefix, at[order[mid]], mine[open_], depth, is_right[open_])
            low[open_] = np.where(goes, mid + 1, low[open_])
            high[open_] = np.where(goes, high[open_], mid)
            open_ = open_[low[open_] < high[open_]]
        rank = low - np.minimum(sibling, end)
        place = first[me] + (block >> 1) * 2 * run + own % run + rank
        moved = order[me]
        order[place] = moved
        run *= 2
    return order


def same_bytes(buf: np.ndarray, a: np.ndarray, b: np.ndarray, depth: int, step: int = 1 << 17) -> np.ndarray:
    out = np.empty(len(a), bool)
    along = np.arange(depth)
    for i in range(0, len(a), step):
        out[i : i + step] = (buf[a[i : i + step, None] + along] == buf[b[i : i + step, None] + along]).all(1)
    return out


def equal_suffixes(buf: np.ndarray, at: np.ndarray, kind: np.ndarray, depth: int, prefix: PrefixHash | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Suffix order, and for each place in it the number of its group of equal (kind, first bytes)."""
    prefix = prefix or PrefixHash(BYTE_CODE[buf])
    order = suffix_sort(buf, at, kind, depth, prefix)
    if not len(order):
        return order, order
    a, b = at[order[:-1]], at[order[1:]]
    same = kind[order[:-1]] == kind[order[1:]]
    look = np.flatnonzero(same)
    look = look[prefix.raw(a[look], a[look] + depth) == prefix.raw(b[look], b[look] + depth)]
    look = look[same_bytes(buf, a[look], b[look], depth)]
    new = np.ones(len(order), bool)
    new[look + 1] = False
    return order, np.cumsum(new) - 1


def _windows(buf: np.ndarray, off: np.ndarray, length: int):
    """Chosen places with their first and last string, and gram hashes."""
    n = len(buf)
    prefix = PrefixHash(BYTE_CODE[buf])
    gram = prefix.fixed(GRAM)
    doc_end = np.repeat(off[1:], np.diff(off))
    valid = np.arange(n) + length <= doc_end
    return gram, prefix, chosen_positions(gram, length - GRAM + 1, valid)


def _document(off: np.ndarray, at: np.ndarray) -> np.ndarray:
    return np.searchsorted(off, at, "right") - 1


def _anchors(shards: int, length: int):
    def run(batches):
        out = Sharder(shards, split_followed)
        for buf, off, (ids,) in blocks(batches, ["doc_id"]):
            gram, prefix, (at, lo, hi) = _windows(buf, off, length)
            d = _document(off, at)
            mark = prefix.of(lo, hi + length) ^ mix64((at - lo).astype(U64))
            yield from out.add(ids.to_numpy(zero_copy_only=False)[d], at - off[d], gram[at], mark)
        yield from out.flush()

    return run


def _by_gram(shards: int):
    """Reducer: places of grams that several documents hold; no place is removed by hashes."""

    def reduce(batches):
        (doc, place, key), (done_doc, done_place) = gathered(batches)
        at = np.zeros(0, np.int64)
        if len(doc):
            followed = key & U64(FOLLOWED)
            key ^= followed  # grams that agree in the bits that travel are told apart once their contexts meet
            o = np.argsort(key, kind="stable")
            d = doc[o]
            cuts = segments(key[o])
            several = np.maximum.reduceat(d, cuts[:-1]) > np.minimum.reduceat(d, cuts[:-1])
            # the others of a gram may have stayed behind in the task that found them equal
            several |= np.maximum.reduceat(followed[o], cuts[:-1]) > 0
            at = o[np.repeat(several, np.diff(cuts))]
        found = np.concatenate([done_doc, doc[at]])
        yield from to_documents(found, np.concatenate([done_place, place[at]]), np.zeros((len(found), 0), np.uint8), shards)

    return reduce


def spread(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """All of [start, start + size) in turn."""
    return np.repeat(starts - np.concatenate([[0], np.cumsum(sizes)[:-1]]), sizes) + np.arange(sizes.sum()) if len(sizes) else np.zeros(0, np.int64)


class Contexts:
    """Per chosen place: gram hash, document, first string's start, number of strings, distance of the gram, and bytes."""

    FIELDS = (("key", U64), ("doc", np.int64), ("start", np.uint32), ("count", np.uint8), ("shift", np.uint8))

    def __init__(self, fields: list[np.ndarray], data: np.ndarray, length: int):
        self.fields, self.data, self.length = fields, data, length
        self.key, self.doc, self.start, self.count, self.shift = fields[:5]
        self.size = self.sizes()
        self.off = np.concatenate([[0], np.cumsum(self.size)])

    def sizes(self) -> np.ndarray:
        return self.count.astype(np.int64) + self.length - 1

    def take(self, rows: np.ndarray) -> Contexts:
        return type(self)([f[rows] for f in self.fields], self.data[spread(self.off[rows], self.size[rows])], self.length)

    @classmethod
    def joined(cls, parts: list[Contexts]) -> Contexts:
        return cls([np.concatenate(x) for x in zip(*(p.fields for p in parts))], np.concatenate([p.data for p in parts]), parts[0].length)

    def dump(self) -> bytes:
        data = self.data.tobytes()
        head = np.array([len(self.doc), len(data)], np.int64).tobytes()
        return b"".join([head, *(np.ascontiguousarray(f.astype(t)).tobytes() for f, (_, t) in zip(self.fields, self.FIELDS)), pa.compress(data, codec="zstd", asbytes=True)])

    @classmethod
    def load(cls, block: bytes, length: int) -> Contexts:
        (n, size), at, fields = (int(x) for x in np.frombuffer(block, np.int64, 2)), 16, []
        for _, t in cls.FIELDS:
            fields.append(np.frombuffer(block, t, n, at))
            at += n * np.dtype(t).itemsize
        data = pa.decompress(memoryview(block)[at:], decompressed_size=size, codec="zstd", asbytes=True) if size else b""
        return cls(fields, np.frombuffer(data, np.uint8), length)

    def copies(self) -> tuple[np.ndarray, np.ndarray]:
        """(rows whose bytes, verified, also stand in a smaller document here; the other rows)."""
        if not len(self.doc):
            z = np.zeros(0, np.int64)
            return z, z
        h = PrefixHash(BYTE_CODE[self.data]).of(self.off[:-1], self.off[1:])
        h ^= self.key * U64(0x9E3779B97F4A7C15) + self.shift.astype(U64)
        o = np.lexsort((self.doc, h))
        cuts = segments(h[o])
        lead = np.repeat(o[cuts[:-1]], np.diff(cuts))
        later = np.flatnonzero(self.doc[o] > self.doc[lead])
        ok = np.ones(len(later), bool)
        for size in np.unique(self.size[o[later]]):
            of = self.size[o[later]] == size
            x, y = o[later][of], lead[later][of]
            ok[of] = (self.size[y] == size) & same_bytes(self.data, self.off[x], np.minimum(self.off[y], len(self.data) - size), int(size))
        gone = np.zeros(len(o), bool)
        gone[o[later[ok]]] = True
        return np.flatnonzero(gone), np.flatnonzero(~gone)


def sharded(held: list[Contexts], shards: int) -> pa.RecordBatch:
    """Contexts by gram, and ranges of those that a smaller document has among the contexts gathered here, by document, below zero."""
    all_ = held[0].joined(held)
    gone, left = all_.copies()
    shard = ((all_.key[left] >> U64(48)) % U64(shards)).astype(np.int64)
    o = np.argsort(shard, kind="stable")
    cuts = segments(shard[o])
    rows = [(int(shard[o[a]]), all_.take(left[o[a:b]]).dump()) for a, b in zip(cuts[:-1], cuts[1:]) if b > a]
    doc, start, count = all_.doc[gone], all_.start[gone].astype(np.int64), all_.count[gone]
    o = np.lexsort((start, doc))
    if len(o):
        rows.append((-1 - int(doc[o[0]] % shards), pack(doc[o], start[o], as_bytes(count[o], 1))))
    return batch_of(rows)


def _context_blocks(shards: int, length: int, enough: int = 6 << 20):
    def run(batches):
        held, n = [], 0
        for buf, off, (ids, places) in blocks(batches, ["doc_id", "places"]):
            gram, _, (at, lo, hi) = _windows(buf, off, length)
            wanted = np.zeros(len(buf), bool)
            for k, value in enumerate(places.to_pylist()):
                p = places_of(value) + off[k]
                wanted[p[p < off[k + 1]]] = True
            ids = ids.to_numpy(zero_copy_only=False)
            of = wanted[at]
            a, x, y = at[of], lo[of], hi[of]
            if not len(a):
                continue
            d = _document(off, a)
            held.append(Contexts([gram[a], ids[d], x - off[d], (y - x + 1).astype(np.uint8), (a - x).astype(np.uint8)], buf[spread(x, y - x + length)], length))
            n += len(held[-1].data)
            if n >= enough:
                yield sharded(held, shards)
                held, n = [], 0
        if n:
            yield sharded(held, shards)

    return run


def _compared(part: Contexts):
    """(document, start, count) of strings that also start in a smaller document, for whole groups of one gram."""
    gone, left = part.copies()
    yield part.doc[gone], part.start[gone], part.count[gone]
    left = left[np.argsort(part.key[left], kind="stable")]
    if not len(left):
        return
    cuts = segments(part.key[left])
    several = np.maximum.reduceat(part.doc[left], cuts[:-1]) > np.minimum.reduceat(part.doc[left], cuts[:-1])
    part = part.take(left[np.repeat(several, np.diff(cuts))])
    n = part.count.astype(np.int64)
    if not len(n):
        return
    row = np.repeat(np.arange(len(n)), n)
    step = spread(np.zeros(len(n), np.int64), n)
    group = np.cumsum(np.concatenate([[0], part.key[1:] != part.key[:-1]]))
    # a class: one gram at one distance
    kind = group[row] * 256 + (part.shift[row].astype(np.int64) - step)
    # a suffix whose hash no other document's has in its class can equal none: only the rest is sorted
    at, prefix = part.off[row] + step, PrefixHash(BYTE_CODE[part.data])
    h = mix64(prefix.raw(at, at + part.length)) ^ mix64(kind.astype(U64))
    o = np.argsort(h, kind="stable")
    cut = segments(h[o])
    d = part.doc[row[o]]
    meets = np.sort(o[np.repeat(np.maximum.reduceat(d, cut[:-1]) > np.minimum.reduceat(d, cut[:-1]), np.diff(cut))])
    if not len(meets):
        return
    row, step, kind = row[meets], step[meets], kind[meets]
    order, same = equal_suffixes(part.data, at[meets], kind, part.length, prefix)
    d = part.doc[row[order]]
    cut = segments(same)
    of = order[d > np.repeat(np.minimum.reduceat(d, cut[:-1]), np.diff(cut))]
    yield part.doc[row[of]], part.start[row[of]].astype(np.int64) + step[of], np.ones(len(of), np.uint8)


def by_groups(kind: type, compared, length: int, shards: int, some: int = 2 << 20):
    """Reducer over contexts of a ``kind``: whole groups of one key go to ``compared``, which tells what to remove."""

    def run(batches):
        held, done = [], []
        for batch in batches:
            for shard, block in zip(batch.column(0).to_pylist(), batch.column(1)):
                raw = block.as_buffer()
                if shard < 0:
                    d, p, x = unpack(raw)
                    done.append((d, p, x[:, 0]))
                else:
                    held.append(kind.load(raw, length))
        if held:
            all_ = kind.joined(held)
            held.clear()
            by_gram = np.argsort(all_.key, kind="stable")
            cuts = segments(all_.key[by_gram])
            total = np.concatenate([[0], np.cumsum(all_.size[by_gram])])[cuts]
            i = 0
            while i < len(cuts) - 1:  # whole groups of one gram, as many as make some bytes
                j = max(i + 1, int(np.searchsorted(total, total[i] + some, "right")) - 1)
                done += compared(all_.take(by_gram[cuts[i] : cuts[j]]))
                i = j
        if done:
            doc, start, count = (np.concatenate(x) for x in zip(*done))
            yield from to_documents(doc, start.astype(np.int64), as_bytes(count, 1), shards)

    return run


OUT = "doc_id long, n_bytes long, kept binary, starts array<int>, ends array<int>"
_OUT = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("kept", pa.binary()), ("starts", pa.list_(pa.int32())), ("ends", pa.list_(pa.int32()))])


def _removed(length: int):
    def run(batches):
        for batch in batches:
            buf, off = utf8(batch.column(1))
            kept, starts, ends = [], [], []
            for k, (value, count) in enumerate(zip(batch.column(2).to_pylist(), batch.column(3).to_pylist())):
                text, p = buf[off[k] : off[k + 1]], places_of(value)
                s, e = merged(p, p + np.frombuffer(count or b"", np.uint8) + length - 1)
                if len(s):
                    left = np.ones(len(text), bool)
                    for x, y in zip(s, e):
                        left[x:y] = False
                    text = text[left]
                kept.append(text.tobytes()), starts.append(s.astype(np.int32)), ends.append(e.astype(np.int32))
            yield pa.record_batch([batch.column(0), pa.array(np.diff(off), pa.int64()), pa.array(kept, pa.binary()), pa.array(starts, pa.list_(pa.int32())), pa.array(ends, pa.list_(pa.int32()))], schema=_OUT)

    return run


def _repeats(known: DataFrame, dealt: DataFrame, length: int, width: int) -> DataFrame:
    if not GRAM < length <= 200:
        raise ValueError(f"length: over {GRAM}, at most 200")
    shards = min(4 * width, 60_000)
    shared = known.mapInArrow(_anchors(shards, length), SHARDED).repartition(width, "shard").mapInArrow(_by_gram(shards), SHARDED)
    repeats = dealt.join(one_row_a_document(shared, width), "doc_id").mapInArrow(_context_blocks(shards, length), SHARDED).repartition(width, "shard").mapInArrow(by_groups(Contexts, _compared, length, shards), SHARDED)
    return one_row_a_document(repeats, width)


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def remove_repeated_bytes(docs: DataFrame, length: int = 50) -> DataFrame:
    """Per document: n_bytes, kept bytes, and removed runs as starts and ends.

    A byte goes if a string of ``length`` bytes that covers it also starts in a
    document with a smaller doc_id.
    """
    width = shuffle_width(docs.sparkSession)
    texts = _texts(docs)
    known = texts.where(F.col("doc_id").isNotNull())
    dealt = known.repartition(width, "doc_id")
    found = _repeats(known, dealt, length, width)
    rest = texts.where(F.col("doc_id").isNull()).select("*", F.lit(None).cast("binary").alias("places"), F.lit(None).cast("binary").alias("extra"))
    # each side is mapped by itself: a union of the inputs would rename columns, and the text would be dealt out twice
    return dealt.join(found, "doc_id", "left").mapInArrow(_removed(length), OUT).unionByName(rest.mapInArrow(_removed(length), OUT))


def without_repeated_bytes(docs: DataFrame, length: int = 50) -> DataFrame:
    """``docs``, all rows and columns, with shorter texts: removed runs shrink to whole characters, so that what is left is UTF-8.

    Null texts stay null. A column ``n_chars``, where there is one of a whole
    number, gets the new length of texts that change.
    """
    known = _texts(docs).where(F.col("doc_id").isNotNull())
    width, columns = shuffle_width(docs.sparkSession), docs.columns
    found = _repeats(known, known.repartition(width, "doc_id"), length, width)
    taken = {c.lower() for c in columns}
    free = lambda c: c if c not in taken else free(c + "_")
    key, places, extra = free("cut_id"), free("cut_places"), free("cut_extra")
    found = found.toDF(key, places, extra)
    at = columns.index("text")
    size = columns.index("n_chars") if "n_chars" in columns and docs.schema["n_chars"].dataType.typeName() in ("long", "integer") else None

    def run(batches):
        k = len(columns)
        for b in batches:
            old = b.column(at).to_pylist()
            new = []
            for text, value, count in zip(old, b.column(k).to_pylist(), b.column(k + 1).to_pylist()):
                if text is not None and value:
                    p, raw = places_of(value), np.frombuffer(text.encode(), np.uint8)
                    s, e = merged(p, p + np.frombuffer(count, np.uint8) + length - 1)
                    text = valid_text(raw, np.minimum(s, len(raw)), np.minimum(e, len(raw))).decode()
                new.append(text)
            out = list(b.columns[:k])
            out[at] = pa.array(new, b.column(at).type)
            if size is not None:
                out[size] = pa.array([n if t is u else len(u) for t, u, n in zip(old, new, b.column(size).to_pylist())], b.column(size).type)
            yield pa.record_batch(out, names=columns)

    joined = docs.join(found, docs["doc_id"].cast("long") == found[key], "left").select(*[docs[c] for c in columns], places, extra)
    return joined.mapInArrow(run, docs.schema)


def valid_text(kept_of: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> bytes:
    """A text without the given runs, each shrunk to whole characters, so that what is left is UTF-8."""
    left = np.ones(len(kept_of), bool)
    inner = (kept_of & 0xC0) == 0x80
    for s, e in zip(starts, ends):
        while s < e and inner[s]:
            s += 1
        while e > s and e < len(kept_of) and inner[e]:
            e -= 1
        left[s:e] = False
    return kept_of[left].tobytes()
