"""Packing by cutting stock with column generation.

Documents are cut at multiples of the sequence length; what remains of each is a piece to pack.
Pieces are counted by length class (a histogram of at most ``limit / GRID`` classes, whatever the
input).  A linear program over packing patterns is solved by column generation: a revised simplex
keeps the basis, and a knapsack dynamic program prices new patterns.  Rounded-down patterns are
given to the pieces by their rank in their class; the few pieces left over are packed first-fit
on counts.  Slots are ranges of ranks, so pieces find theirs by a join with a bounded table.

Defined results: null texts are empty texts and have the end id alone; repeated rows are packed
each for itself; an empty table gives no rows; no piece is longer than the limit.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import kernels as K
from .common import keyed, table, written
from .tokens import VOCABULARY, encoded

LIMIT, GRID = 2048, 8
#: Pieces that are ranked in one task, about: a length class has as many groups as that needs.
RANKED = 100_000


def price(sizes: np.ndarray, value: np.ndarray, room: int) -> tuple[float, np.ndarray]:
    """The most valuable pattern: an unbounded knapsack over sizes."""
    best, pick = np.zeros(room + 1), np.full(room + 1, -1)
    for c in range(1, room + 1):
        fit = sizes[: np.searchsorted(sizes, c, "right")]
        best[c] = best[c - 1]
        if len(fit):
            got = best[c - fit] + value[: len(fit)]
            j = int(got.argmax())
            if got[j] > best[c] + 1e-12:
                best[c], pick[c] = got[j], j
    out, c = np.zeros(len(sizes), np.int64), room
    while c > 0:
        if pick[c] < 0:
            c -= 1
        else:
            out[pick[c]] += 1
            c -= sizes[pick[c]]
    return float(best[room]), out


def patterns(sizes: np.ndarray, demand: np.ndarray, room: int, rounds: int = 4000, gap: float = 1e-4) -> list[tuple[np.ndarray, float]]:
    """Patterns and how often each is used in the linear program's solution (basic columns only)."""
    n = len(sizes)
    basis = np.diag(room // sizes).astype(float)
    inverse, x = np.diag(1 / np.diag(basis)), demand / np.diag(basis)
    for _ in range(rounds):
        dual = inverse.sum(0)
        worth, column = price(sizes, dual, room)
        if worth <= 1 + gap:
            break
        step = inverse @ column
        with np.errstate(divide="ignore", invalid="ignore"):
            ratio = np.where(step > 1e-9, x / step, np.inf)
        out = int(ratio.argmin())
        if not np.isfinite(ratio[out]):
            break
        by = ratio[out]
        x = np.maximum(x - by * step, 0)
        x[out] = by
        row = inverse[out] / step[out]
        inverse -= np.outer(step, row)
        inverse[out] = row
        basis[:, out] = column
    return [(basis[:, j].astype(np.int64), float(x[j])) for j in range(n) if x[j] > 1e-9]


def plan(counts: dict[int, int], limit: int = LIMIT, grid: int = GRID) -> list[tuple[dict[int, int], int]]:
    """Sequences for pieces counted by length class (1 .. limit/grid): (pieces of each class, times), covering all of them."""
    left = Counter({k: v for k, v in counts.items() if v})
    if not left:
        return []
    sizes = np.array(sorted(left))
    out: list[tuple[dict[int, int], int]] = []
    for column, times in patterns(sizes, np.array([left[s] for s in sizes.tolist()], float), limit // grid):
        own = {int(s): int(a) for s, a in zip(sizes, column, strict=True) if a}
        times = min(int(times + 1e-6), *(left[s] // a for s, a in own.items()))
        if times > 0:
            out.append((own, times))
            left.subtract({s: a * times for s, a in own.items()})
    rest = sorted((s for s, c in left.items() for _ in range(c)), reverse=True)
    open_: list[tuple[int, Counter]] = []
    for s in rest:  # a bounded rest: fewer than classes times pieces of a pattern
        i = min((i for i, (room, _) in enumerate(open_) if room >= s), key=lambda i: open_[i][0], default=None)
        if i is None:
            open_.append((limit // grid, Counter()))
            i = len(open_) - 1
        open_[i][1][s] += 1
        open_[i] = (open_[i][0] - s, open_[i][1])
    return out + [(dict(c), 1) for _, c in open_]


def cut(docs: DataFrame, name: str = VOCABULARY, end: int = 1, limit: int = LIMIT) -> DataFrame:
    """Pieces: doc_id, start, length, ids_crc32, doc_tokens."""

    def pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in K.slices(batches):
            rows = []
            for d, ids in zip(batch.column(0).to_pylist(), encoded([t or "" for t in batch.column(1).to_pylist()], name), strict=True):
                ids = np.append(ids, np.uint32(end)).astype("<u4")
                rows += [(d, a, min(limit, len(ids) - a), zlib.crc32(ids[a : a + limit].tobytes()), len(ids)) for a in range(0, len(ids), limit)]
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*rows, strict=True)], names=["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    return keyed(docs).mapInArrow(pieces, "doc_id long, start long, length long, ids_crc32 long, doc_tokens long")


def packed(docs: DataFrame, name: str = VOCABULARY, end: int = 1, limit: int = LIMIT, grid: int = GRID) -> DataFrame:
    """Pieces with their sequence_id and offset."""
    spark = docs.sparkSession
    kind = F.ceil(F.col("length") / grid).cast("int")
    found = written(cut(docs, name, end, limit).withColumn("kind", kind), "pieces")
    parts = found.groupBy("kind").agg(F.expr(f"CAST(greatest(8, ceil(count(*) / {RANKED})) AS INT)").alias("parts"))  # at most limit / grid rows
    found = found.join(F.broadcast(parts), "kind").withColumn("part", F.expr("pmod(hash(doc_id, start, ids_crc32), parts)")).drop("parts")
    groups = {(r.kind, r.part): r.n for r in found.groupBy("kind", "part").agg(F.count("*").alias("n")).collect()}  # a row for RANKED pieces, and for each class
    before, total = [], Counter()
    for (k, p), n in sorted(groups.items()):
        before.append((k, p, total[k]))
        total[k] += n
    slots, sequence, used = [], 0, Counter()
    for own, times in plan(dict(total), limit, grid):
        at = 0
        for k, a in sorted(own.items(), reverse=True):
            slots.append((k, used[k], used[k] + a * times, a, sequence, at))
            used[k] += a * times
            at += a
        sequence += times
    ranked = found.join(F.broadcast(spark.createDataFrame(before, "kind int, part int, base long")), ["kind", "part"]) if before else found.withColumn("base", F.lit(0).cast("long"))
    ranked = ranked.withColumn("rank", F.col("base") + F.row_number().over(Window.partitionBy("kind", "part").orderBy("doc_id", "start", "ids_crc32")) - 1)
    table_ = F.broadcast(spark.createDataFrame(slots, "kind int, low long, high long, a long, sequence long, place long"))
    put = ranked.join(table_, "kind").where("rank >= low AND rank < high").selectExpr("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence + (rank - low) div a AS sequence_id", "place + (rank - low) % a AS place")
    offset = F.sum("length").over(Window.partitionBy("sequence_id").orderBy("place").rowsBetween(Window.unboundedPreceding, -1))
    return put.withColumn("offset", F.coalesce(offset, F.lit(0)).cast("long")).drop("place")


def op4_packing(spark, sf_dir: str) -> DataFrame:
    return packed(table(spark, sf_dir, "documents"))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packed(docs)
