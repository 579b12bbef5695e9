"""Lists by blocks: users are cut into ranges, and a pair of ranges is one place that counts the pairs between them.

An address-day ships the list of its users of a range once to each place of that range where it has users to meet, not to
each of its users, so a hot log moves at most as many times its records as there are ranges, where pairs or lists by user grow with the square of the address-days.
A place counts in rows of a table of its own, a unit of a user at a time, and no pair leaves it before it is an edge.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ringscan.components import local

from . import stats

EDGES = "u1 long, u2 long, w long"
#: What places tell: every edge; a maximum spanning forest of each place's own edges, which has their components at every
#: threshold; or counts by user and by weight, which are added up over the places.
TOLD = {"edges": EDGES, "forest": EDGES, "degrees": "user long, degree long", "weights": "w long, n_edges long"}
#: Pairs and records that one place is to count, and the most ranges.
PAIRS, RECORDS, RANGES = 100_000_000, 2_000_000, 512
#: Pairs below which a place is not worth splitting.
FEW = 4_000_000
#: Pairs made at once in a place, and cells of its table.
CHUNK, CELLS = 1 << 19, 1 << 24
#: Weights at which a growing forest's components are kept.
LEVELS = 24


def _expanded(start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """The places start, start + 1, ... of every run."""
    return np.arange(length.sum()) + np.repeat(start - (np.cumsum(length) - length), length)


def counted(row: np.ndarray, unit: np.ndarray, start: np.ndarray, length: np.ndarray, cols: np.ndarray, n_cols: int, w_min: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(row, column, w) of w_min and more distinct units: a record of a row has a unit and meets the columns cols[start : start + length]."""
    met = length > 0
    row, unit, start, length = row[met], unit[met], start[met], length[met]
    if not len(row):
        return
    order = np.lexsort((unit, row))
    row, unit, start, length = row[order], unit[order], start[order], length[order]
    first = np.r_[True, row[1:] != row[:-1]]
    unit_at = np.cumsum(first | np.r_[True, unit[1:] != unit[:-1]])
    rows_at = np.flatnonzero(first)
    own = np.cumsum(first) - 1
    rank = unit_at - unit_at[rows_at][own]
    n_ranks, w_min = int(rank.max()) + 1, max(w_min, 1)
    table = np.zeros(max(CELLS, n_cols), np.uint8 if n_ranks < 256 else np.int32)
    ends = np.r_[rows_at, len(row)]
    pairs = np.r_[0, np.cumsum(length)][ends]
    at = 0
    while at < len(rows_at):
        to = max(at + 1, int(np.searchsorted(pairs, pairs[at] + CHUNK, "right")) - 1)
        dense = 16 * (pairs[to] - pairs[at]) >= (to - at) * n_cols
        if dense:
            to = min(to, at + max(1, CELLS // n_cols))
        some = slice(ends[at], ends[to])
        line, r, s, n = own[some] - at, rank[some], start[some], length[some]
        if dense:
            table[: (to - at) * n_cols] = 0
            by = np.argsort(r, kind="stable")
            for k in np.split(by, np.cumsum(np.bincount(r))[:-1]):
                # every row has one unit here, so a pair that comes twice counts once
                table[cols[_expanded(s[k], n[k])] + np.repeat(line[k] * n_cols, n[k])] += 1
            hit = np.flatnonzero(table[: (to - at) * n_cols] >= w_min)
            w = table[hit].astype(np.int64)
        else:
            key = (cols[_expanded(s, n)] + np.repeat(line * n_cols, n)) * n_ranks + np.repeat(r, n)
            key.sort()
            key = key[np.r_[True, key[1:] != key[:-1]]] // n_ranks
            cut = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
            w = np.diff(np.r_[cut, len(key)])
            hit, w = key[cut][w >= w_min], w[w >= w_min]
        if len(hit):
            line = hit // n_cols
            yield row[rows_at][at + line], hit - line * n_cols, w
        at = to


def _codes(*columns: pa.Array | pa.ChunkedArray) -> np.ndarray:
    """One number for each distinct row of the columns."""
    out = None
    for c in columns:
        c = c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c
        c = c.dictionary_encode("encode").indices.to_numpy(zero_copy_only=False).astype(np.int64)
        out = c if out is None else np.unique(out * (c.max(initial=0) + 1) + c, return_inverse=True)[1]
    return out


def _flat(lists: pa.ChunkedArray) -> tuple[pa.Array, np.ndarray]:
    one = lists.combine_chunks()
    return one.flatten(), one.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)


Counted = Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]


def tabled(lists: pa.Table, w_min: int, both_ways: bool = False) -> tuple[np.ndarray, np.ndarray, Counted]:
    """The users of the rows and of the columns of a place, and its edges (row, column, w).

    Of its lists (side, ip, day, unit, users) rows' users (side 0, 2 or 3) meet larger columns' users (1 or 2) of their
    address-day, and rows' users of side 0 all of them where ``both_ways``.  Without a unit the address-day is it."""
    side, key = lists["side"].to_numpy(), _codes(lists["ip"], lists["day"])
    rows, columns = side != 1, (side == 1) | (side == 2)
    mine, theirs = lists.filter(pa.array(rows)), lists.filter(pa.array(columns))
    (u, n_u), (v, n_v) = _flat(mine["users"]), _flat(theirs["users"])
    if not len(u) or not len(v):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), iter(())
    key_u, key_v = np.repeat(key[rows], n_u), np.repeat(key[columns], n_v)
    users, row = np.unique(u.to_numpy(), return_inverse=True)
    others, col = np.unique(v.to_numpy(), return_inverse=True)
    n = len(others)
    met = np.unique(key_v * n + col)
    above = np.searchsorted(others, users, "right")[row]
    if both_ways:
        above = np.where(np.repeat(side[rows] == 0, n_u), 0, above)
    start = np.searchsorted(met, key_u * n + above)
    length = np.searchsorted(met, (key_u + 1) * n) - start
    unit = np.repeat(_codes(mine["unit"]), n_u) if "unit" in lists.column_names else key_u
    return users, others, counted(row, unit, start, length, met % n, n, w_min)


def _all(users: np.ndarray, others: np.ndarray, edges: Counted) -> Iterator[tuple[np.ndarray, ...]]:
    for r, c, w in edges:
        a, b = users[r], others[c]
        yield np.minimum(a, b), np.maximum(a, b), w


def _forest(users: np.ndarray, others: np.ndarray, edges: Counted) -> Iterator[tuple[np.ndarray, ...]]:
    """The forest of all edges, held with at most GATHER edges more.  An edge whose ends heavier edges join already is dropped at once."""
    ids = np.union1d(users, others)
    x, y = np.searchsorted(ids, users), np.searchsorted(ids, others)
    held, rows, limit = [], 0, local.GATHER
    joined = levels = None  # the components of the forest at a few weights, and none at a weight above all
    for r, c, w in edges:
        a, b = x[r], y[c]
        if joined is not None:
            at = np.searchsorted(levels, w, "right") * len(ids)
            new = joined[at + a] != joined[at + b]
            a, b, w = a[new], b[new], w[new]
        held.append((np.minimum(a, b), np.maximum(a, b), w))
        rows += len(a)
        if rows > limit:
            a, b, w = map(np.concatenate, zip(*held, strict=True))
            best = local.spanning(a, b, w)
            held, rows = [(a[best], b[best], w[best])], len(best)
            limit = max(local.GATHER, 2 * rows)
            every = np.unique(w[best])
            levels = every[np.unique(np.linspace(0, len(every) - 1, min(len(every), LEVELS)).astype(np.int64))]
            joined = np.tile(np.arange(len(ids)), len(levels) + 1)
            for i, t in enumerate(levels):
                own, root = local.labels(*(z[best][w[best] >= t] for z in (a, b)))
                joined[i * len(ids) + own] = root
    if held:
        a, b, w = map(np.concatenate, zip(*held, strict=True))
        best = local.spanning(a, b, w)
        yield ids[a[best]], ids[b[best]], w[best]


def _degrees(users: np.ndarray, others: np.ndarray, edges: Counted) -> Iterator[tuple[np.ndarray, ...]]:
    n, m = np.zeros(len(users), np.int64), np.zeros(len(others), np.int64)
    for r, c, _ in edges:
        n += np.bincount(r, minlength=len(n))
        m += np.bincount(c, minlength=len(m))
    for who, k in ((users, n), (others, m)):
        yield who[k > 0], k[k > 0]


def _weights(users: np.ndarray, others: np.ndarray, edges: Counted) -> Iterator[tuple[np.ndarray, ...]]:
    n = np.zeros(1, np.int64)
    for _, _, w in edges:
        more = np.bincount(w, minlength=len(n))
        more[: len(n)] += n
        n = more
    yield np.flatnonzero(n), n[n > 0]


def places(w_min: int, least: int, both_ways: bool = False, tell: str = "edges", opened=lambda lists: lists):
    """Batches of lists of one place or more to what is told of their edges; ``opened`` unpacks a place's lists."""
    told = {"edges": _all, "forest": _forest, "degrees": _degrees, "weights": _weights}[tell]
    names = [c.split()[0] for c in TOLD[tell].split(", ")]

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        if not held:
            return
        every = pa.Table.from_batches(held)
        del held
        at = every["place"].to_numpy()
        for p in np.unique(at):
            for columns in told(*tabled(opened(every.filter(pa.array(at == p))), w_min, both_ways)):
                own = (c.astype(np.int64) + (least if k in ("u1", "u2", "user") else 0) for k, c in zip(names, columns, strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in own], names=names)

    return count


def _range(bounds: list[int], lo: int = 0) -> str:
    """SQL for the range of a user: how many of the ascending bounds lie below it."""
    if not bounds:
        return str(lo)
    m = len(bounds) // 2
    return f"IF(user > {bounds[m]}L, {_range(bounds[m + 1 :], lo + m + 1)}, {_range(bounds[:m], lo)})"


def shipped_unit(records: DataFrame) -> list[str]:
    """The unit column where it must go along; a struct unit is the address-day itself."""
    return [] if "struct" in dict(records.dtypes)["unit"] else ["unit"]


def totals(records: DataFrame):
    """One row: records (user, ip, day, unit, c), the pairs that they make, and the quantiles of their users."""
    at = [i / RANGES for i in range(1, RANGES)]
    return records.agg(F.count("*").alias("n"), (F.sum(F.col("c").cast("double") - 1) / 2).alias("pairs"), F.min("user").alias("least"), F.max("user").alias("most"), F.percentile_approx("user", at).alias("bounds")).first()


def sent(records: DataFrame, n, ranges: int | None = None) -> tuple[DataFrame, int]:
    """The lists (place, side, ip, day, unit, users) of records whose totals are n, and the number of places."""
    cores = records.sparkSession.sparkContext.defaultParallelism
    even = min(2 * math.sqrt(cores), math.sqrt(2 * n["pairs"] / FEW))  # some two places a core
    want = ranges or max(1, math.ceil(even), math.ceil(math.sqrt(2 * n["pairs"] / PAIRS)), math.ceil(2 * n["n"] / RECORDS))
    want = min(want, RANGES)
    bounds = sorted({int(n["bounds"][i * RANGES // want - 1]) for i in range(1, want)})
    k = len(bounds) + 1
    kind = "INT" if n["most"] - n["least"] < 1 << 31 else "BIGINT"
    unit = shipped_unit(records)
    x = records.where("day IS NOT NULL").selectExpr("ip", "day", f"{_range(bounds)} AS r", f"CAST(user - {n['least']}L AS {kind}) AS user", *unit)
    lists = x.groupBy("ip", "day", "r", *unit).agg(F.collect_list("user").alias("users"))
    lists = lists.withColumn("own", F.expr("sum(size(users)) OVER (PARTITION BY ip, day, r)")).withColumn("met", F.expr("collect_set(r) OVER (PARTITION BY ip, day)"))
    # the place of ranges a <= b is b * (b + 1) / 2 + a
    at = "transform(filter(met, o -> o <> r OR own > 1), o -> struct(CAST(greatest(r, o) * (greatest(r, o) + 1) div 2 + least(r, o) AS INT) AS place, CASE WHEN r = o THEN 2 WHEN r < o THEN 0 ELSE 1 END AS side))"
    return lists.selectExpr("*", f"inline({at})").drop("r", "own", "met"), k * (k + 1) // 2


def build(records: DataFrame, w_min: int, n, ranges: int | None = None, tell: str = "edges") -> DataFrame:
    """Edges (u1, u2, w) of records whose totals are n, or what is told of them (``TOLD``)."""
    lists, k = sent(records, n, ranges)
    own = lists.repartitionById(k, "place").mapInArrow(places(w_min, int(n["least"]), tell=tell), TOLD[tell])
    return own if tell in ("edges", "forest") else summed(own)


def summed(told: DataFrame) -> DataFrame:
    """Counts (key, n) of several places added up."""
    key, n = told.columns
    return told.groupBy(key).agg(F.sum(n).alias(n))


def told(edges: DataFrame, tell: str) -> DataFrame:
    """The same of edges that a table holds (all of them where a forest is asked for, which has the same components)."""
    if tell in ("edges", "forest"):
        return edges
    return stats.degrees(edges) if tell == "degrees" else stats.weight_distribution(edges)
