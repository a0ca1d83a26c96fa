"""Vectorised work on whole UTF-8 texts: blocks, words and prefix hashes in numpy.

A block is a group of whole documents of one Arrow batch, as one byte buffer
with offsets. Texts are never cut: a document longer than the block size is a
block of its own. Null texts count as empty.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

BLOCK_BYTES = 1 << 20
U64 = np.uint64
NONE = np.uint64(0xFFFFFFFFFFFFFFFF)

WHITE = np.zeros(256, bool)
WHITE[[0x20, *range(0x09, 0x0E)]] = True
#: Everything but ASCII letters, digits and bytes of non-ASCII characters, after lower-casing.
NOT_WORD = np.zeros(256, bool)
NOT_WORD[[*range(0x00, 0x30), *range(0x3A, 0x61), *range(0x7B, 0x80)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit integers (the splitmix finaliser)."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


BYTE_CODE = mix64(np.arange(1, 257, dtype=U64) * U64(0x9E3779B97F4A7C15))
BASE = 0xD6E8FEB86659FD93  # odd, hence invertible modulo 2**64
BASE_INVERSE = pow(BASE, -1, 1 << 64)
_POWERS: dict[str, np.ndarray] = {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if "up" not in _POWERS or len(_POWERS["up"]) < n:
        size = max(n, 1 << 16)
        for name, base in (("up", BASE), ("down", BASE_INVERSE)):
            p = np.full(size, base, U64)
            p[0] = 1
            _POWERS[name] = np.multiply.accumulate(p)
    return _POWERS["up"], _POWERS["down"]


class PrefixHash:
    """Polynomial prefix hashes modulo 2**64 of a sequence of 64-bit codes."""

    def __init__(self, codes: np.ndarray):
        up, _ = _powers(len(codes) + 1)
        self.prefix = np.empty(len(codes) + 1, U64)
        self.prefix[0] = 0
        np.multiply(codes, up[: len(codes)], out=self.prefix[1:])
        np.cumsum(self.prefix[1:], out=self.prefix[1:])

    def raw(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Equal for equal code sequences [start, end)."""
        _, down = _powers(len(self.prefix))
        return (self.prefix[end] - self.prefix[start]) * down[start]

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix64(self.raw(start, end) ^ ((end - start).astype(U64) * U64(0xA24BAED4963EE407)))

    def fixed(self, width: int) -> np.ndarray:
        """Hash of every [i, i + width)."""
        n = len(self.prefix) - width
        if n <= 0:
            return np.zeros(0, U64)
        _, down = _powers(len(self.prefix))
        return mix64((self.prefix[width:] - self.prefix[:n]) * down[:n] ^ U64(width * 0x5851F42D4C957F2D & 0xFFFFFFFFFFFFFFFF))


def utf8(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string or binary column; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if pa.types.is_string(column.type) or pa.types.is_large_string(column.type):
        column = column.cast(pa.large_binary()) if not pa.types.is_large_string(column.type) else column.view(pa.large_binary())
    elif not pa.types.is_large_binary(column.type):
        column = column.cast(pa.large_binary())
    if column.null_count:
        column = pc.fill_null(column, b"")
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    buf = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None and data.size else np.zeros(0, np.uint8)
    return buf, off - off[0]


def cut(offsets: np.ndarray, most: int = BLOCK_BYTES) -> Iterator[tuple[int, int]]:
    """Ranges of rows whose bytes stay within ``most``, one row at least."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + most, "right")) - 1)
        yield i, min(j, n)
        i = min(j, n)


def blocks(batches, columns: list[str], text: str = "text", most: int = BLOCK_BYTES):
    """(buffer, offsets, other columns) of each block of documents."""
    for batch in batches:
        buf, off = utf8(batch.column(batch.schema.get_field_index(text)))
        rest = [batch.column(batch.schema.get_field_index(c)) for c in columns]
        for i, j in cut(off, most):
            yield buf[off[i] : off[j]], off[i : j + 1] - off[i], [c.slice(i, j - i) for c in rest]


class Words:
    """Words of a block: ``start``, ``end`` in bytes, ``first`` (per document, the index of its first word) and 64-bit codes."""

    def __init__(self, buf: np.ndarray, off: np.ndarray, separators: np.ndarray = WHITE, lower: bool = False, code: bool = True):
        if lower:
            buf = LOWER[buf]
        self.buf = buf
        inside = ~separators[buf]
        n = len(buf)
        before = np.empty(n, bool)
        before[1:] = inside[:-1]
        edges = off[off < n]
        before[edges] = False
        self.start = np.flatnonzero(inside & ~before)
        after = np.empty(n, bool)
        after[:-1] = inside[1:]
        after[off[off > 0] - 1] = False
        self.end = np.flatnonzero(inside & ~after) + 1
        self.first = np.searchsorted(self.start, off)
        self.count = np.diff(self.first)
        if code:
            self.code = PrefixHash(BYTE_CODE[buf]).of(self.start, self.end)

    def document(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.count)), self.count)


def sliding_min(values: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every ``width`` neighbours."""
    if len(values) < width:
        return values[:0]
    out, have = values, 1
    while have * 2 <= width:
        out = np.minimum(out[: len(out) - have], out[have:])
        have *= 2
    if have < width:
        rest = width - have
        out = np.minimum(out[: len(out) - rest], out[rest:])
    return out


def chosen_positions(order: np.ndarray, width: int, valid: np.ndarray, shift: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For every valid window i, the place of the least ``order`` in [i + shift, i + shift + width), leftmost if tied.

    Returns places with the first and the last window that choose each. Windows
    of equal content choose the same place, so long as ``order`` there depends
    on that content alone.
    """
    bits = max(1, int(len(order)).bit_length())
    place = np.arange(len(order), dtype=U64)
    packed = (order >> U64(bits) << U64(bits)) | place
    least = sliding_min(packed, width)[shift:]
    least = least[: len(valid)]
    windows = np.flatnonzero(valid[: len(least)])
    at = (least[windows] & U64((1 << bits) - 1)).astype(np.int64)
    if not len(at):
        z = np.zeros(0, np.int64)
        return z, z, z
    new = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
    last = np.concatenate([new[1:], [len(at)]]) - 1
    return at[new], windows[new], windows[last]


def segments(sorted_keys: np.ndarray) -> np.ndarray:
    """Starts of runs of equal keys, and the end."""
    if not len(sorted_keys):
        return np.zeros(1, np.int64)
    return np.concatenate([[0], np.flatnonzero(sorted_keys[1:] != sorted_keys[:-1]) + 1, [len(sorted_keys)]])


def merged(starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Union of half-open ranges as maximal runs, in order."""
    if not len(starts):
        return starts, ends
    o = np.argsort(starts, kind="stable")
    s, e = starts[o], np.maximum.accumulate(ends[o])
    new = np.flatnonzero(np.concatenate([[True], s[1:] > e[:-1]]))
    return s[new], e[np.concatenate([new[1:], [len(s)]]) - 1]


def binary_column(parts: list[bytes]) -> pa.Array:
    return pa.array(parts, pa.binary())
