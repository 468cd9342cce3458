"""Vectorised text primitives over Arrow string arrays.

Words are maximal runs of bytes outside 0x20 and 0x09-0x0D, as byte slices of the
UTF-8 text; nothing else is changed.  All functions work on whole texts.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_SPACE = np.zeros(256, dtype=bool)
_SPACE[[32, *range(9, 14)]] = True
_MIX = np.uint64(0x9E3779B97F4A7C15)
_R = np.uint64(0xD6E8FEB86659FD93)
_R_INV = np.uint64(pow(int(_R), -1, 1 << 64))
_BYTE = (np.arange(1, 257, dtype=np.uint64) * np.uint64(0xA0761D6478BD642F)) ^ (np.arange(1, 257, dtype=np.uint64) << np.uint64(47))


#: What empties the caches of a worker, by the name of their owner.
CACHES: dict[str, Callable[[], None]] = {}


def slices(batch: pa.RecordBatch, text: str = "text", most: int = 3 << 20, keep: str = "") -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows of about ``most`` bytes of text (one row at least).

    Workers are used again by other operators: caches of any owner but ``keep`` are emptied.
    """
    for owner, empty in CACHES.items():
        if owner != keep:
            empty()
    col = batch.column(batch.schema.get_field_index(text))
    size = np.asarray(pc.fill_null(pc.binary_length(col), 0), dtype=np.int64)
    group = (np.cumsum(size) - size) // most
    edges = np.flatnonzero(np.diff(group)) + 1
    at = 0
    for end in [*edges.tolist(), batch.num_rows]:
        if end > at:
            yield batch.slice(at, end - at)
        at = end
    give_back()


def give_back() -> None:
    """Return what a worker has freed to the system: workers live as long as the executor."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def plain(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, row offsets) of a string column, nulls as empty."""
    col = pc.fill_null(col.cast(pa.large_string()), "")
    off = np.frombuffer(col.buffers()[1], dtype=np.int64)[col.offset : col.offset + len(col) + 1]
    raw = col.buffers()[2]
    data = np.frombuffer(raw, dtype=np.uint8)[off[0] : off[-1]] if raw is not None and len(col) else np.zeros(0, np.uint8)
    return data, off - off[0] if len(col) else np.zeros(1, np.int64)


class WordTable:
    """Places of the words that were added, found by 64-bit hashes in order and compared byte by byte."""

    def __init__(self, kind: pa.DataType):
        self.kind = kind
        self.clear()

    def clear(self) -> None:
        self.words = pa.array([], self.kind)
        self.key, self.place = np.zeros(0, np.uint64), np.zeros(0, np.int64)

    def __len__(self) -> int:
        return len(self.words)

    @staticmethod
    def _hash(words: pa.Array) -> np.ndarray:
        if not len(words):
            return np.zeros(0, np.uint64)
        off = np.frombuffer(words.buffers()[1], dtype=np.int64)[words.offset : words.offset + len(words) + 1]
        raw = words.buffers()[2]
        data = np.frombuffer(raw, dtype=np.uint8)[off[0] : off[-1]] if raw is not None else np.zeros(0, np.uint8)
        return word_hashes(data, off - off[0])

    def find(self, words: pa.Array) -> np.ndarray:
        """Place of each word, -1 for one that was not added."""
        h = self._hash(words)
        out = np.full(len(h), -1, dtype=np.int64)
        if len(self.key):
            at = np.minimum(np.searchsorted(self.key, h), len(self.key) - 1)
            hit = np.flatnonzero(self.key[at] == h)
            place = self.place[at[hit]]
            same = np.asarray(pc.equal(self.words.take(pa.array(place)), words.take(pa.array(hit))))
            out[hit[same]] = place[same]
        return out

    def add(self, words: pa.Array) -> None:
        """New words get the places from ``len(self)`` on."""
        h, base = self._hash(words), len(self)
        order = np.argsort(h, kind="stable")
        at = np.searchsorted(self.key, h[order])
        self.key, self.place = np.insert(self.key, at, h[order]), np.insert(self.place, at, base + order)
        self.words = pa.concat_arrays([self.words, words])


def fresh(columns: list[str], name: str) -> str:
    """``name``, with underscores in front until no column is called so."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name = "_" + name
    return name


class Words:
    """Words of each row: ``start``/``end`` byte positions in ``data``, row r has words rows[r]:rows[r+1]."""

    def __init__(self, col: pa.Array, lower: bool = False):
        data, off = plain(col)
        if lower:
            data = np.where((data >= 65) & (data <= 90), data + 32, data).astype(np.uint8)
        self.data, self.off = data, off
        solid = ~_SPACE[data]
        first = np.ones(len(data) + 1, dtype=bool)
        first[1:] = ~np.append(solid, False)[:-1]
        first[off] = True
        self.start = np.flatnonzero(solid & first[:-1])
        last = np.ones(len(data), dtype=bool)
        if len(data):
            last[:-1] = ~solid[1:]
            inner = off[1:][off[1:] > 0] - 1
            last[inner] = True
        self.end = np.flatnonzero(solid & last) + 1
        self.rows = np.searchsorted(self.start, off)
        self._solid = solid

    def __len__(self) -> int:
        return len(self.start)

    def packed(self) -> tuple[np.ndarray, np.ndarray]:
        """All words without the space between them: (bytes, offsets)."""
        off = np.zeros(len(self.start) + 1, dtype=np.int64)
        np.cumsum(self.end - self.start, out=off[1:])
        return self.data[self._solid], off

    def arrow(self) -> pa.Array:
        data, off = self.packed()
        return pa.Array.from_buffers(pa.large_binary(), len(self.start), [None, pa.py_buffer(off), pa.py_buffer(np.ascontiguousarray(data))])

    def joined(self) -> tuple[np.ndarray, np.ndarray]:
        """Words of each row joined by one space: (bytes, start of each word there)."""
        size = self.end - self.start
        at = np.zeros(len(size) + 1, dtype=np.int64)
        np.cumsum(size + 1, out=at[1:])
        out = np.full(at[-1], 32, dtype=np.uint8)
        data, off = self.packed()
        out[np.arange(len(data)) + np.repeat(np.arange(len(size)), size)] = data
        return out, at


def mix(h: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every bit of a 64-bit value."""
    h = h ^ (h >> np.uint64(32))
    h = h * np.uint64(0xD6E8FEB86659FD93)
    h = h ^ (h >> np.uint64(29))
    h = h * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(32))


def _powers(base: np.uint64, n: int) -> np.ndarray:
    out = np.full(n, base, dtype=np.uint64)
    if n:
        out[0] = 1
    return np.multiply.accumulate(out)


def run_hashes(values: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hash of values[start:end] for many runs, by one prefix sum."""
    n = len(values)
    prefix = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum(values * _powers(_R, n), dtype=np.uint64, out=prefix[1:])
    inv = _powers(_R_INV, n + 1)
    return mix((prefix[end] - prefix[start]) * inv[start] + (end - start).astype(np.uint64) * _MIX)


def word_hashes(data: np.ndarray, off: np.ndarray) -> np.ndarray:
    """64-bit hash of each byte slice data[off[i]:off[i+1]]."""
    return run_hashes(_BYTE[data], off[:-1], off[1:])


def signed(h: np.ndarray) -> np.ndarray:
    return h.view(np.int64)
