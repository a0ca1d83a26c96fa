"""Postings (document, place, bytes) moved between tasks as compact blocks, not as rows.

A block holds the postings of one shard from one task's recent documents:
document ids with counts, places as differences, and a few bytes each, such as
a key cut to 48 bits. The task that makes them settles what it can alone, so a
key that a third of all documents share sends one posting from each such task,
not one a document. Blocks make rows grow with tasks, and not with documents
times tasks.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .blocks import U64, segments

KEY_BYTES = 6
FOLLOWED = 1 << 31
SHARDED = "shard int, block binary"
SHARDED_ARROW = pa.schema([("shard", pa.int32()), ("block", pa.binary())])
PLACED = "doc_id long, places binary, extra binary"
PLACED_ARROW = pa.schema([("doc_id", pa.int64()), ("places", pa.binary()), ("extra", pa.binary())])


def pack(doc: np.ndarray, place: np.ndarray, extra: np.ndarray) -> bytes:
    """Postings with documents together and places ascending in them; extra: (n, bytes)."""
    cuts = segments(doc)
    ids, counts = doc[cuts[:-1]].astype(np.int64), np.diff(cuts).astype(np.uint32)
    step = np.diff(place, prepend=0)
    step[cuts[:-1]] = place[cuts[:-1]]
    return b"".join([np.array([len(ids), len(doc), extra.shape[1]], np.int64).tobytes(), ids.tobytes(), counts.tobytes(), step.astype(np.uint32).tobytes(), np.ascontiguousarray(extra).tobytes()])


def unpack(block) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    m, n, w = (int(x) for x in np.frombuffer(block, np.int64, 3))
    at = 24
    ids = np.frombuffer(block, np.int64, m, at)
    counts = np.frombuffer(block, np.uint32, m, at + 8 * m).astype(np.int64)
    step = np.frombuffer(block, np.uint32, n, at + 12 * m).astype(np.int64)
    extra = np.frombuffer(block, np.uint8, w * n, at + 12 * m + 4 * n).reshape(n, w)
    total = np.cumsum(step)
    if m:
        first = np.concatenate([[0], np.cumsum(counts)[:-1]])
        total = (total - np.repeat(total[first] - step[first], counts)) & 0xFFFFFFFF  # repeated rows step back
    return np.repeat(ids, counts), total, extra


def as_bytes(values: np.ndarray, width: int) -> np.ndarray:
    return np.ascontiguousarray(values).astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width]


def from_bytes(extra: np.ndarray) -> np.ndarray:
    out = np.zeros((len(extra), 8), np.uint8)
    out[:, : extra.shape[1]] = extra
    return out.view("<u8").ravel()


def rows_by_shard(doc, place, extra, shard) -> list[tuple[int, bytes]]:
    o = np.argsort(shard, kind="stable")
    doc, place, extra, shard = doc[o], place[o], extra[o], shard[o]
    cuts = segments(shard)
    return [(int(shard[a]), pack(doc[a:b], place[a:b], extra[a:b])) for a, b in zip(cuts[:-1], cuts[1:]) if b > a]


def batch_of(rows: list[tuple[int, bytes]]) -> pa.RecordBatch:
    return pa.record_batch([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.binary())], schema=SHARDED_ARROW)


def split_shared(doc, key):
    """(settled, kept): settled postings share their key with another document here; one document stands for each key."""
    o = np.argsort(key, kind="stable")
    cuts = segments(key[o])
    d = doc[o]
    least = np.repeat(np.minimum.reduceat(d, cuts[:-1]), np.diff(cuts))
    many = np.repeat(np.maximum.reduceat(d, cuts[:-1]), np.diff(cuts)) > least
    settled, kept = np.empty(len(doc), bool), np.empty(len(doc), bool)
    settled[o], kept[o] = many, d == least
    return settled, kept


def split_smaller(doc, key):
    """(settled, kept): settled postings have their key in a smaller document here."""
    o = np.argsort(key, kind="stable")
    cuts = segments(key[o])
    d = doc[o]
    least = np.repeat(np.minimum.reduceat(d, cuts[:-1]), np.diff(cuts))
    settled = np.empty(len(doc), bool)
    settled[o] = d > least
    return settled, ~settled


def split_followed(doc, key):
    """(settled, kept, followed): as ``split_smaller``; kept postings are followed where others of their key are settled."""
    o = np.argsort(key, kind="stable")
    cuts = segments(key[o])
    d = doc[o]
    low, size = np.minimum.reduceat(d, cuts[:-1]), np.diff(cuts)
    many = np.maximum.reduceat(d, cuts[:-1]) > low
    settled, followed = np.empty(len(doc), bool), np.empty(len(doc), bool)
    settled[o], followed[o] = d > np.repeat(low, size), np.repeat(many, size)
    return settled, ~settled, followed


class Sharder:
    """Gathers postings of a task and gives them out by shard once there are enough.

    ``split(doc, key)`` tells which are settled here, and which to keep for
    comparison with other tasks' postings.
    """

    def __init__(self, shards: int, split, enough: int = 1_000_000):
        self.shards, self.split, self.enough, self.held, self.n = shards, split, enough, [], 0

    def add(self, *columns: np.ndarray):
        """doc, place, key, and perhaps a mark: then ``split`` also tells of kept postings whether settled ones follow them, and only that and 31 bits of the key travel."""
        if len(columns[0]):
            self.held.append(columns)
            self.n += len(columns[0])
        if self.n >= self.enough:
            yield from self.flush()

    def flush(self):
        if not self.n:
            return
        doc, place, key, *mark = (np.concatenate(x) for x in zip(*self.held))
        self.held, self.n = [], 0
        settled, kept, *followed = self.split(doc, key if not mark else key ^ mark[0].astype(U64) * U64(0x9E3779B97F4A7C15))
        # six bytes are kept of a key: its shard comes from the two others; settled ones need no key and go below zero by document
        shard = ((key >> U64(48)) % U64(self.shards)).astype(np.int32)
        extra = as_bytes(key & U64(FOLLOWED - 1) | followed[0].astype(U64) * U64(FOLLOWED), 4) if followed else as_bytes(key, KEY_BYTES)
        at = np.flatnonzero(kept)
        rows = rows_by_shard(doc[at], place[at], extra[at], shard[at])
        at = np.flatnonzero(settled)
        yield batch_of(rows + rows_by_shard(doc[at], place[at], extra[at, :0], (-1 - doc[at] % self.shards).astype(np.int32)))


def gathered(batches):
    """(doc, place, key) of a partition with the shard worked into the key, and (doc, place) of settled ones."""
    open_, done = [], []
    for batch in batches:
        for shard, block in zip(batch.column(0).to_pylist(), batch.column(1)):
            d, p, x = unpack(block.as_buffer())
            if shard < 0:
                done.append((d, p))
            else:
                open_.append((d, p, from_bytes(x) | U64(shard & 0xFFFF) << U64(48)))
    z = np.zeros(0, np.int64)
    one = tuple(np.concatenate(x) for x in zip(*open_)) if open_ else (z, z, z.astype(U64))
    return one, (tuple(np.concatenate(x) for x in zip(*done)) if done else (z, z))


def to_documents(doc, place, extra, shards: int, most: int = 2_000_000):
    """Blocks dealt by document."""
    for i in range(0, len(doc), most):
        d, p, x = doc[i : i + most], place[i : i + most], extra[i : i + most]
        o = np.lexsort((p, d))
        yield batch_of(rows_by_shard(d[o], p[o], x[o], (d[o] % shards).astype(np.int32)))


def resolve(split, shards: int):
    """Reducer: settled postings, and those that ``split`` settles over all tasks' postings, dealt by document."""

    def reduce(batches):
        (doc, place, key), (done_doc, done_place) = gathered(batches)
        if len(doc):
            found = split(doc, key)[0]
            done_doc, done_place = np.concatenate([done_doc, doc[found]]), np.concatenate([done_place, place[found]])
        yield from to_documents(done_doc, done_place, np.zeros((len(done_doc), 0), np.uint8), shards)

    return reduce


def _merged_documents(batches):
    docs, places, extras = [], [], []
    for batch in batches:
        for block in batch.column(1):
            d, p, x = unpack(block.as_buffer())
            docs.append(d), places.append(p), extras.append(x)
    if not docs:
        return
    doc, place, extra = np.concatenate(docs), np.concatenate(places), np.concatenate(extras)
    o = np.lexsort((place, doc))
    doc, place, extra = doc[o], place[o].astype(np.uint32), extra[o]
    cuts = segments(doc)
    for i in range(0, len(cuts) - 1, 20_000):
        some = cuts[i : i + 20_001]
        ends = list(zip(some[:-1].tolist(), some[1:].tolist()))
        yield pa.record_batch([pa.array(doc[some[:-1]], pa.int64()), pa.array([place[a:b].tobytes() for a, b in ends], pa.binary()), pa.array([extra[a:b].tobytes() for a, b in ends], pa.binary())], schema=PLACED_ARROW)


def one_row_a_document(blocks: DataFrame, width: int) -> DataFrame:
    """(doc_id, places as uint32, extra bytes) of each document from blocks dealt by document."""
    return blocks.repartition(width, "shard").mapInArrow(_merged_documents, PLACED)


def places_of(value: bytes | None) -> np.ndarray:
    return np.frombuffer(value or b"", np.uint32).astype(np.int64)
