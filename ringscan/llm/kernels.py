"""Vectorised text kernels over Arrow string columns.

Every kernel works on the UTF-8 bytes of a slice of rows at once, so a task's memory is
bounded by the slice size and not by the partition.  Words are cut on byte classes, hashed to
64 bits and never materialised as Python strings; word windows are hashed by combining the
word hashes with doubling.  Equal byte strings give equal hashes on every machine.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Text bytes handled at once inside a task (one longer text is a slice of its own).
SLICE_BYTES = 1 << 20

_P = 0x9E3779B97F4A7C15
_Q = 0xD1342543DE82EF95
_MASK = (1 << 64) - 1


@functools.lru_cache(maxsize=4)
def _power_table(n: int) -> np.ndarray:
    return np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(n, _P, np.uint64)]))


def _powers(n: int) -> np.ndarray:
    """At least n powers of the base, modulo 2**64."""
    return _power_table(max(256, 1 << (n - 1).bit_length()))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64-bit words (multiply and xor-shift)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


#: True for the bytes that separate words.
SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
#: True for the bytes between words of letters, digits and non-ASCII characters, after lower-casing.
NOT_ALNUM = np.zeros(256, bool)
NOT_ALNUM[[*range(0x00, 0x30), *range(0x3A, 0x61), *range(0x7B, 0x80)]] = True
#: Lower-cases A-Z and leaves all other bytes.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def flat(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column and the n+1 offsets of its rows; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks() if column.num_chunks != 1 else column.chunk(0)
    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], column.type)
    if column.null_count:
        column = column.fill_null("" if not pa.types.is_binary(column.type) else b"")
    if not pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string() if pa.types.is_string(column.type) else pa.large_binary())
    _, offsets, data = column.buffers()
    if offsets is None or not len(column):
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    off = np.frombuffer(offsets, np.int64, len(column) + 1, column.offset * 8)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int | None = None) -> Iterator[pa.RecordBatch]:
    """Cuts record batches so that each holds about SLICE_BYTES of the column at most."""
    limit = limit or SLICE_BYTES
    for batch in batches:
        if not batch.num_rows:
            continue
        _, off = flat(batch.column(batch.schema.get_field_index(column)))
        at = 0
        while at < batch.num_rows:
            end = max(at + 1, int(np.searchsorted(off, off[at] + limit, "right")) - 1)
            yield batch.slice(at, min(end, batch.num_rows) - at)
            at = end


class Words:
    """The words of a slice of texts: byte start and end, 64-bit hash, and each row's range of words."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, gap: np.ndarray = SPACE, lower: bool = False):
        self.raw, self.offsets = data, offsets
        if lower:
            data = LOWER[data]
        n = len(data)
        inside = ~gap[data]
        before = np.zeros(n, bool)
        before[1:] = inside[:-1]
        firsts = offsets[:-1][offsets[:-1] < n]
        before[firsts] = False
        self.start = np.flatnonzero(inside & ~before)
        after = np.zeros(n, bool)
        after[:-1] = inside[1:]
        lasts = offsets[1:] - 1
        after[lasts[(lasts >= 0)]] = False
        self.end = np.flatnonzero(inside & ~after) + 1
        self.first = np.searchsorted(self.start, offsets[:-1])
        self.last = np.searchsorted(self.start, offsets[1:])
        self.data = data
        self._hash: np.ndarray | None = None

    def __len__(self) -> int:
        return len(self.start)

    @property
    def counts(self) -> np.ndarray:
        """Words of each row."""
        return self.last - self.first

    @property
    def hash(self) -> np.ndarray:
        if self._hash is None:
            self._hash = hash_spans(self.data, self.start, self.end)
        return self._hash

    def row(self) -> np.ndarray:
        """The row of each word."""
        return np.repeat(np.arange(len(self.first)), self.counts)


def hash_spans(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hashes of disjoint ascending non-empty byte spans, SLICE_BYTES of them at a time: a very long text takes no more room."""
    out = np.empty(len(start), np.uint64)
    ends, at = np.cumsum(end - start), 0
    while at < len(start):
        upto = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + SLICE_BYTES, "right")))
        out[at:upto] = _hashed(data, start[at:upto], end[at:upto])
        at = upto
    return out


def _hashed(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    size = end - start
    total = int(size.sum())
    heads = np.zeros(len(size), np.int64)
    np.cumsum(size[:-1], out=heads[1:])
    place = np.arange(total, dtype=np.int64) - np.repeat(heads, size)
    at = place + np.repeat(start, size)
    value = (data[at].astype(np.uint64) + np.uint64(1)) * _powers(int(size.max()) + 1)[place]
    return mix(np.add.reduceat(value, heads) + size.astype(np.uint64) * np.uint64(_Q))


def windows(words: np.ndarray, k: int) -> np.ndarray:
    """Hash of the k words from each word on (meaningful where k words follow in the same row)."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out, done, scale = np.zeros(n, np.uint64), 0, 1
    power, width, step = words, 1, _Q
    while True:  # out covers the lowest bits of k so far, power the next power of two
        if k & width:
            out += power[done : done + n] * np.uint64(scale)
            scale = scale * step & _MASK
            done += width
        if done == k:
            return mix(out)
        power = power[: len(power) - width] + power[width:] * np.uint64(step)
        step = step * step & _MASK
        width *= 2


def starts(words: Words, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions (word indexes) at which k words of one row start, and those windows' rows."""
    room = np.maximum(words.counts - k + 1, 0)
    row = np.repeat(np.arange(len(room)), room)
    heads = np.cumsum(room) - room
    at = np.arange(int(room.sum())) - np.repeat(heads, room) + np.repeat(words.first, room)
    return at, row


def cover(n: int, start: np.ndarray, length: np.ndarray | int) -> np.ndarray:
    """True for the places in [start, start + length) of any span, among n places."""
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, start, 1)
    np.add.at(edge, np.minimum(start + length, n), -1)
    return np.cumsum(edge[:-1]) > 0


def per_row(flags: np.ndarray, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """Sum of flags over each row's range."""
    total = np.concatenate([[0], np.cumsum(flags, dtype=np.int64)])
    return total[last] - total[first]
