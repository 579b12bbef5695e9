"""Pairs on the move: every pair is made at its address-day and goes to its pair's place, in packed messages.

A place is a pair of ranges of users (``blocks``).  A message holds rows (u1, unit, number of pairs) and then the u2 of every
pair, compressed.  No pair is left out of it, but users of one address-day meet the same users one after another, and what
repeats takes next to no room in a message, where as rows of a table it takes several bytes a pair.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ringscan.components import local

from . import blocks

#: Records of whole address-days that are paired at once, pairs of one message, and pairs that one place is to count.
PAIRED, PACKED, MOVED = 1 << 19, 1 << 22, 20_000_000


def _codec() -> pa.Codec:
    return pa.Codec("zstd", compression_level=1)


def _whole_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Records in the order of their address-days, some ``PAIRED`` at a time, but all of an address-day at once."""
    held, n, limit = [], 0, PAIRED
    for b in batches:
        held.append(b)
        n += b.num_rows
        if n >= limit:
            t = pa.Table.from_batches(held)
            key = blocks._codes(t["ip"], t["day"])
            other = np.flatnonzero(key != key[-1])
            cut = int(other[-1]) + 1 if len(other) else 0
            if cut:
                yield t.slice(0, cut)
            held, n = t.slice(cut).to_batches(), len(t) - cut
            limit = max(PAIRED, 2 * n)
    if n:
        yield pa.Table.from_batches(held)


def _units(units: pa.Array | pa.ChunkedArray) -> np.ndarray:
    """One number for each distinct unit, which may be a struct."""
    return blocks._codes(*units.flatten()) if pa.types.is_struct(units.type) else blocks._codes(units)


def making(bounds: np.ndarray):
    """Batches of records (user, ip, day, unit) to messages (place, heads, n_rows, n_pairs, pairs) of all their pairs u1 < u2."""

    def made(t: pa.Table) -> Iterator[pa.RecordBatch]:
        user, key, code = t["user"].to_numpy(), blocks._codes(t["ip"], t["day"]), _units(t["unit"]).astype(np.int32)
        unit, codec, k = t["unit"].combine_chunks(), _codec(), len(bounds) + 1
        order = np.lexsort((user, key))
        user, key, code = user[order], key[order], code[order]
        heads, first = np.unique(code, return_index=True)
        named = order[first]  # a record of each unit, by its number
        r = np.searchsorted(bounds, user)
        cells = np.searchsorted(key * k + r, np.arange((int(key[-1]) + 1) * k + 1))
        runs = np.flatnonzero(np.r_[True, (user[1:] != user[:-1]) | (key[1:] != key[:-1])])
        after = np.repeat(np.r_[runs[1:], len(user)], np.diff(np.r_[runs, len(user)]))
        for a in range(k):
            rows = np.flatnonzero(r == a)
            for b in range(a, k):
                cell = key[rows] * k + b
                start = after[rows] if a == b else cells[cell]
                n = cells[cell + 1] - start
                some = n > 0
                mine, start, n = rows[some], start[some], n[some]
                ends = np.cumsum(n)
                at = 0
                while at < len(mine):
                    to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + PACKED, "right")))
                    who, s, m = mine[at:to], start[at:to], n[at:to]
                    own, row_code = np.unique(code[who], return_inverse=True)
                    later = user[blocks._expanded(s, m)]
                    text = b"".join(x.tobytes() for x in (user[who], row_code.astype(np.int32), m.astype(np.int32), later))
                    head = unit.take(pa.array(named[np.searchsorted(heads, own)]))
                    one = pa.ListArray.from_arrays(pa.array([0, len(head)], pa.int32()), head)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([b * (b + 1) // 2 + a], pa.int32()), one, pa.array([len(who)], pa.int32()), pa.array([len(later)], pa.int32()), pa.array([codec.compress(text, asbytes=True)], pa.binary())],
                        names=["place", "heads", "n_rows", "n_pairs", "pairs"],
                    )
                    at = to

    def make(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _whole_keys(batches):
            yield from made(t)

    return make


def opened(messages: pa.Table, kind: type) -> tuple[np.ndarray, ...]:
    """The rows (user, unit, number of pairs) of a place's messages, units as numbers, and the later user of every pair."""
    heads, n_heads = blocks._flat(messages["heads"])
    unit = _units(heads)
    codec, size = _codec(), np.dtype(kind).itemsize
    ends = np.cumsum(messages["n_pairs"].to_numpy(), dtype=np.int64)
    later = np.empty(ends[-1], kind)
    rows = []
    for text, n, m, end, base in zip(messages["pairs"], messages["n_rows"].to_pylist(), messages["n_pairs"].to_pylist(), ends, np.cumsum(n_heads) - n_heads, strict=True):
        text = codec.decompress(text.as_buffer(), decompressed_size=n * (size + 8) + m * size)
        rows.append((np.frombuffer(text, kind, n), unit[base + np.frombuffer(text, np.int32, n, n * size)], np.frombuffer(text, np.int32, n, n * (size + 4))))
        later[end - m : end] = np.frombuffer(text, kind, m, n * (size + 8))
    user, unit, n = map(np.concatenate, zip(*rows, strict=True))
    return user, unit, n.astype(np.int64), later


def counting(w_min: int, least: int, kind: type):
    """Batches of messages to the edges of their places."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        if not held:
            return
        every = pa.Table.from_batches(held)
        del held
        at = every["place"].to_numpy()
        for p in np.unique(at):
            user, unit, n, later = opened(every.filter(pa.array(at == p)), kind)
            users, row = np.unique(user, return_inverse=True)
            others, cols, _ = local._numbered(later, later[:1])
            del later
            for r, c, w in blocks.counted(row, unit, np.cumsum(n) - n, n, cols, len(others), w_min):
                yield pa.RecordBatch.from_arrays([pa.array(users[r] + np.int64(least)), pa.array(others[c] + np.int64(least)), pa.array(w)], names=["u1", "u2", "w"])

    return count


def messages(records: DataFrame, n) -> tuple[DataFrame, int, type]:
    """The messages of all pairs of records (user, ip, day, unit) whose totals are n, the number of places, and the kind of users in them."""
    cores = records.sparkSession.sparkContext.defaultParallelism
    even = min(2 * math.sqrt(cores), math.sqrt(2 * n["pairs"] / blocks.FEW))
    want = min(blocks.RANGES, max(1, math.ceil(even), math.ceil(math.sqrt(2 * n["pairs"] / MOVED))))
    bounds = np.unique([int(n["bounds"][i * blocks.RANGES // want - 1]) - int(n["least"]) for i in range(1, want)]).astype(np.int64)
    k = len(bounds) + 1
    small = n["most"] - n["least"] < 1 << 31
    kinds = dict(records.dtypes)
    x = records.where("day IS NOT NULL").selectExpr(f"CAST(user - {n['least']}L AS {'INT' if small else 'BIGINT'}) AS user", "ip", "day", "unit")
    tasks = max(2 * cores, math.ceil(n["n"] / PAIRED))
    made = x.repartition(tasks, "ip", "day").sortWithinPartitions("ip", "day").mapInArrow(making(bounds), f"place int, heads array<{kinds['unit']}>, n_rows int, n_pairs int, pairs binary")
    return made, k * (k + 1) // 2, np.int32 if small else np.int64


def build(records: DataFrame, w_min: int, n) -> DataFrame:
    """Edges (u1, u2, w) of records whose totals are n: a pair counts its distinct units of u1 where it arrives."""
    made, places, kind = messages(records, n)
    return made.repartitionById(places, "place").mapInArrow(counting(w_min, int(n["least"]), kind), blocks.EDGES)
