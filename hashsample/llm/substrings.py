"""Removal of long passages that repeat across documents, by recompression.

Rounds rename runs of equal symbols, then pairs of a left-class symbol followed
by a right-class one. A name is a 64-bit hash of what it stands for, so every
task gives equal content the same global name without a dictionary to shuffle.
Lengths are bounded (2 words a run and 4 a pair in round one, 4 and 8 in round
two), so the parse of a passage agrees wherever it stands, but for 12 words at
either end: 2 + 2 + 4 + 4, one run and one symbol a round. A window of 50 words
hence holds shared symbols that start in [12, 31) of it; the least of them by
hash stands for the window, and 32 words about it are its key.

Names and keys only say where to look. Keys in one document only are dropped;
of the others, the context travels: the words of all windows that the symbol
stands for. Contexts whose bytes equal a smaller document's are removed in the
task that gathers them or in that which holds the key; windows of the rest that
agree in a hash are compared byte by byte there.

Results are defined for every input: null or empty text has no words; a null
doc_id has no smaller one and loses nothing; repeated rows get equal results
(an id is taken to identify a text); other columns are not read; an empty table
gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hashsample.session import shuffle_width

from .blocks import U64, NONE, PrefixHash, Words, blocks, chosen_positions, merged, mix64, segments, utf8
from .postings import SHARDED, Sharder, one_row_a_document, places_of, resolve, split_shared
from .suffixes import Contexts, by_groups, same_bytes, sharded, spread

MARGIN, SPREAD = 12, 19  # of a window of 50: words whose parse may differ at an end, and starts among which one is chosen
RUN_CAPS, PAIR_CAPS = (2, 4), (4, 8)


def name_runs(symbol, start, length, joined, cap):
    """Runs of equal symbols of at most ``cap`` words become one symbol; longer runs stay as they are."""
    same = np.zeros(len(symbol), bool)
    same[1:] = (symbol[1:] == symbol[:-1]) & joined[:-1]
    head = np.flatnonzero(~same)
    count = np.diff(np.append(head, len(symbol)))
    folds = (count > 1) & (count * length[head] <= cap)
    keep = ~same | ~np.repeat(folds, count)
    out, size = symbol.copy(), length.copy()
    out[head[folds]] = mix64(symbol[head[folds]] + count[folds].astype(U64) * U64(0xC2B2AE3D27D4EB4F))
    size[head[folds]] *= count[folds]
    return out[keep], start[keep], size[keep]


def name_pairs(symbol, start, length, joined, cap, salt):
    """A left-class symbol and the right-class one after it become one symbol."""
    right = (mix64(symbol ^ U64(salt)) & U64(1)).astype(bool)
    pair = np.zeros(len(symbol), bool)
    pair[:-1] = ~right[:-1] & right[1:] & joined[:-1] & (length[:-1] + length[1:] <= cap)
    second = np.zeros(len(symbol), bool)
    second[1:] = pair[:-1]
    at = np.flatnonzero(pair)
    out, size = symbol.copy(), length.copy()
    out[at] = mix64(mix64(symbol[at] + U64(0x165667B19E3779F9)) * U64(3) + symbol[at + 1])
    size[at] += length[at + 1]
    return out[~second], start[~second], size[~second]


def recompress(code: np.ndarray, doc: np.ndarray, rounds: int = 2):
    """(symbol, first word, words) after some rounds; no symbol crosses documents."""
    symbol, start, length = code, np.arange(len(code)), np.ones(len(code), np.int64)
    for r in range(rounds):
        for step in ("runs", "pairs"):
            of = doc[start]
            joined = np.append(of[1:] == of[:-1], False) if len(of) else np.zeros(0, bool)
            if step == "runs":
                symbol, start, length = name_runs(symbol, start, length, joined, RUN_CAPS[r])
            else:
                symbol, start, length = name_pairs(symbol, start, length, joined, PAIR_CAPS[r], 0x9E3779B97F4A7C15 + r)
    return symbol, start, length


def _windows(words: Words, window: int):
    """Per window of a document: which symbol start stands for it."""
    doc = words.document()
    n = len(doc)
    symbol, start, _ = recompress(words.code, doc)
    order = np.full(n, NONE, U64)
    order[start] = mix64(symbol)
    valid = np.zeros(n, bool)
    if n >= window:
        valid[: n - window + 1] = doc[: n - window + 1] == doc[window - 1 :]
    spread = SPREAD + window - 50
    return doc, chosen_positions(order, spread, valid, MARGIN)


def _keys(words: Words, at: np.ndarray, window: int) -> np.ndarray:
    return PrefixHash(words.code).of(at - MARGIN, at + window - MARGIN - SPREAD - (window - 50) + 1)


def _anchors(shards: int, window: int):
    def run(batches):
        out = Sharder(shards, split_shared)
        for buf, off, (ids,) in blocks(batches, ["doc_id"]):
            w = Words(buf, off)
            doc, (at, _, _) = _windows(w, window)
            if not len(at):
                continue
            d = doc[at]
            yield from out.add(ids.to_numpy(zero_copy_only=False)[d], at - w.first[d], _keys(w, at, window))
        yield from out.flush()

    return run


class Passages(Contexts):
    """As contexts of bytes, in words, each followed by one space: ``start``, ``count`` and ``shift`` count words."""

    FIELDS = (*Contexts.FIELDS, ("bytes", np.uint32))

    def sizes(self) -> np.ndarray:
        return self.fields[5].astype(np.int64)


def _context_blocks(shards: int, window: int, enough: int = 6 << 20):
    def run(batches):
        held, total = [], 0
        for buf, off, (ids, places) in blocks(batches, ["doc_id", "places"]):
            w = Words(buf, off)
            doc, (at, lo, hi) = _windows(w, window)
            if not len(at):
                continue
            wanted = np.zeros(len(doc), bool)
            for k, value in enumerate(places.to_pylist()):
                p = places_of(value)
                wanted[(p + w.first[k])[p < w.count[k]]] = True
            of = wanted[at]
            at, lo, hi = at[of], lo[of], hi[of]
            if not len(at):
                continue
            size = w.end - w.start
            place = np.concatenate([[0], np.cumsum(size + 1)])
            spaced = np.full(place[-1], 0x20, np.uint8)
            spaced[spread(place[:-1], size)] = buf[spread(w.start, size)]
            d, first, after = doc[at], place[lo], place[hi + window]
            fields = [_keys(w, at, window), ids.to_numpy(zero_copy_only=False)[d], lo - w.first[d], (hi - lo + 1).astype(np.uint8), (at - lo).astype(np.uint8), after - first]
            held.append(Passages(fields, spaced[spread(first, after - first)], window))
            total += len(held[-1].data)
            if total >= enough:
                yield sharded(held, shards)
                held, total = [], 0
        if total:
            yield sharded(held, shards)

    return run


def repeated_windows(part: Passages):
    """(document, first word, 1) of windows that also start in a smaller document, for whole groups of one key."""
    gone, left = part.copies()
    yield part.doc[gone], part.start[gone].astype(np.int64), part.count[gone]
    if not len(left):
        return
    part = part.take(left)
    words = Words(part.data, part.off)
    n = part.count.astype(np.int64)
    row = np.repeat(np.arange(len(n)), n)
    step = spread(np.zeros(len(n), np.int64), n)
    first = words.first[row] + step
    a, b = words.start[first], words.end[first + part.length - 1]
    h, doc = PrefixHash(words.code).fixed(part.length)[first], part.doc[row]
    while len(h):
        o = np.lexsort((doc, h))
        cuts = segments(h[o])
        lead = np.repeat(o[cuts[:-1]], np.diff(cuts))
        size = b - a
        same = size[o] == size[lead]
        for k in np.unique(size[o[same]]).tolist():
            at = np.flatnonzero(same & (size[o] == k))
            at = at[o[at] != lead[at]]
            same[at] = same_bytes(part.data, a[o[at]], a[lead[at]], k)
        found = o[same & (doc[o] > doc[lead])]
        yield doc[found], part.start[row[found]].astype(np.int64) + step[found], np.ones(len(found), np.uint8)
        # windows of one hash and other bytes are compared among themselves
        again = o[~same]
        h, doc, a, b, row, step = h[again], doc[again], a[again], b[again], row[again], step[again]


OUT = "doc_id long, n_words long, kept string, starts array<int>, ends array<int>"
_OUT = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("kept", pa.string()), ("starts", pa.list_(pa.int32())), ("ends", pa.list_(pa.int32()))])


def _removed(window: int):
    def run(batches):
        for batch in batches:
            buf, off = utf8(batch.column(1))
            w = Words(buf, off, code=False)
            raw = buf.tobytes()
            kept, starts, ends = [], [], []
            for k, (value, count) in enumerate(zip(batch.column(2).to_pylist(), batch.column(3).to_pylist())):
                p = places_of(value)
                s, e = merged(p, p + np.frombuffer(count or b"", np.uint8) + window - 1)
                starts.append(s.astype(np.int32)), ends.append(e.astype(np.int32))
                a, b = w.first[k], w.first[k + 1]
                left = np.ones(b - a, bool)
                for x, y in zip(s, e):
                    left[x:y] = False
                kept.append(b" ".join(raw[x:y] for x, y in zip(w.start[a:b][left].tolist(), w.end[a:b][left].tolist())).decode("utf-8", "replace"))
            yield pa.record_batch([batch.column(0), pa.array(w.count, pa.int64()), pa.array(kept, pa.string()), pa.array(starts, pa.list_(pa.int32())), pa.array(ends, pa.list_(pa.int32()))], schema=_OUT)

    return run


def remove_repeated_passages(docs: DataFrame, window: int = 50) -> DataFrame:
    """Per document: n_words, the kept words joined by one space, and removed ranges of words.

    A word goes if a window of ``window`` words (50 at least, at most 80) that
    covers it also starts in a document with a smaller doc_id.
    """
    if not 50 <= window <= 80:
        raise ValueError("the parse is proven for windows of 50 to 80 words")
    width = shuffle_width(docs.sparkSession)
    shards = min(4 * width, 60_000)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    known = texts.where(F.col("doc_id").isNotNull())
    dealt = known.repartition(width, "doc_id")
    shared = known.mapInArrow(_anchors(shards, window), SHARDED).repartition(width, "shard").mapInArrow(resolve(split_shared, shards), SHARDED)
    repeats = dealt.join(one_row_a_document(shared, width), "doc_id").mapInArrow(_context_blocks(shards, window), SHARDED).repartition(width, "shard").mapInArrow(by_groups(Passages, repeated_windows, window, shards), SHARDED)
    found = one_row_a_document(repeats, width)
    rest = texts.where(F.col("doc_id").isNull()).select("*", F.lit(None).cast("binary").alias("places"), F.lit(None).cast("binary").alias("extra"))
    # each side is mapped by itself: a union of the inputs would rename columns, and the text would be dealt out twice
    return dealt.join(found, "doc_id", "left").mapInArrow(_removed(window), OUT).unionByName(rest.mapInArrow(_removed(window), OUT))
