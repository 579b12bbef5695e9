"""Vectorised kernels over the edges of one task: connected components and the maximum spanning forest.

Both hook every root to a neighbouring root and compress paths until no edge joins two roots, so a
round at least halves the roots of a component.  Memory is linear in the edges handed in.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

#: Edges a task gathers before it contracts them to a forest.
GATHER = 2_000_000


def _compressed(parent: np.ndarray) -> np.ndarray:
    while True:
        up = parent[parent]
        if np.array_equal(up, parent):
            return parent
        parent = up


def _numbered(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The distinct vertices ascending, and the places of a and of b among them."""
    if not len(a):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    low, high = int(min(a.min(), b.min())), int(max(a.max(), b.max()))
    if high - low < 8 * len(a):
        seen = np.zeros(high - low + 1, bool)
        seen[a - low] = seen[b - low] = True
        at = np.cumsum(seen) - 1
        return np.flatnonzero(seen) + low, at[a - low], at[b - low]
    ids = np.unique(np.concatenate([a, b]))
    return ids, np.searchsorted(ids, a), np.searchsorted(ids, b)


def labels(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(vertex, smallest vertex of its component) of the edges (a, b), vertices ascending."""
    ids, x, y = _numbered(a, b)
    parent = np.arange(len(ids))
    while True:
        x, y = parent[x], parent[y]
        apart = x != y
        if not apart.any():
            return ids, ids[parent]
        x, y = x[apart], y[apart]
        np.minimum.at(parent, np.maximum(x, y), np.minimum(x, y))
        parent = _compressed(parent)


def _strict_order(x: np.ndarray, y: np.ndarray, w: np.ndarray, n: int) -> np.ndarray:
    """Places by falling w, then x, then y; by one packed number where it fits, which sorts much faster."""
    down = int(w.max(initial=0)) - w
    bits = max(1, (n - 1).bit_length())
    if int(down.max(initial=0)).bit_length() + 2 * bits < 63:
        return np.argsort((down << 2 * bits) | (x << bits) | y)
    return np.lexsort((y, x, down))


def spanning(a: np.ndarray, b: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Places of the edges of a maximum spanning forest; of equal weights the smaller (a, b) goes first.

    The first few edges a vertex are searched before the others, most of which then join nothing."""
    ids, x, y = _numbered(a, b)
    order = _strict_order(x, y, w, len(ids))
    x, y = x[order], y[order]
    parent, chosen = np.arange(len(ids)), np.zeros(len(a), bool)
    for some in (np.arange(min(len(a), 4 * len(ids))), np.arange(4 * len(ids), len(a))):
        while True:
            px, py = parent[x[some]], parent[y[some]]
            apart = px != py
            px, py, some = px[apart], py[apart], some[apart]
            if not len(some):
                break
            best = np.full(len(ids), len(a))
            np.minimum.at(best, px, some)
            np.minimum.at(best, py, some)
            own = np.unique(best[best < len(a)])
            chosen[own] = True
            # the chosen edges make no cycle, since the order of edges is strict
            px, py = parent[x[own]], parent[y[own]]
            while len(px):
                np.minimum.at(parent, np.maximum(px, py), np.minimum(px, py))
                parent = _compressed(parent)
                px, py = parent[px], parent[py]
                far = px != py
                px, py = px[far], py[far]
    return order[chosen]


def _columns(batch: pa.RecordBatch) -> list[np.ndarray]:
    return [c.to_numpy(zero_copy_only=False).astype(np.int64) for c in batch.columns]


def gathered(batches: Iterator[pa.RecordBatch], shrink: Callable[..., tuple[np.ndarray, ...]], width: int) -> tuple[np.ndarray, ...]:
    """The columns of all batches, shrunk whenever GATHER rows have come together: at most that and one forest are held."""
    kept: list[list[np.ndarray]] = []
    rows = limit = 0
    for batch in batches:
        kept.append(_columns(batch))
        rows += batch.num_rows
        if rows > max(GATHER, limit):
            own = shrink(*map(np.concatenate, zip(*kept, strict=True)))
            kept, rows = [list(own)], len(own[0])
            limit = 2 * rows  # so that shrinking stays linear in all that comes
    if not kept:
        return tuple(np.zeros(0, np.int64) for _ in range(width))
    return tuple(map(np.concatenate, zip(*kept, strict=True)))


def star_edges(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """One edge (smallest vertex, vertex) for every other vertex of a component."""
    own, root = labels(a, b)
    other = own != root
    return root[other], own[other]


def contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges (u1, u2) of a task to the stars of its own components."""
    a, b = gathered(batches, star_edges, 2)
    if len(a):
        a, b = star_edges(a, b)
        yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["u1", "u2"])


def label(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges (u1, u2) of a task to (user, comp)."""
    a, b = gathered(batches, star_edges, 2)
    if len(a):
        own, root = labels(a, b)
        yield pa.RecordBatch.from_arrays([pa.array(own), pa.array(root)], names=["user", "comp"])


def _forest(a: np.ndarray, b: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    at = spanning(a, b, w)
    return a[at], b[at], w[at]


def strongest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges (u1, u2, w) of a task to its own maximum spanning forest: no other edge is in the forest of all edges."""
    a, b, w = gathered(batches, _forest, 3)
    if len(a):
        a, b, w = _forest(a, b, w)
        yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), pa.array(w)], names=["u1", "u2", "w"])
