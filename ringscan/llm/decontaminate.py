"""Benchmark decontamination: a broadcast hash set of normalised test n-grams, probed by every training token window.

A text is lower-cased (A-Z) and cut into runs of letters, digits and non-ASCII characters.
Each benchmark item gives its windows of ``n`` words (an item of fewer words gives itself).  A
task hashes all word windows of its documents at once, looks them up in the sorted hash set,
verifies every hit on the words themselves, and marks the words a verified window covers.

What is broadcast is bounded: at most ``BLOCK`` windows (and one item) at once.  A larger benchmark is
read in blocks; each is broadcast and probed on its own, its hits are written to the shared folder and it is freed
again, and the hits of all blocks are put together row by row.

Defined results: null and empty texts have no words and are clean; an item without words or without an id is
never found; repeated rows are judged each for itself, and rows with a null id like others; an empty benchmark
finds nothing; an empty table gives no rows.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .common import ROW, matched, rows, table, written

N = 13
#: Windows in one broadcast block (hashes, words and items: about 100 bytes each, 50 MB in all).
BLOCK = 500_000


@dataclass
class Grams:
    """Windows of one length: sorted hashes, the different windows of each (``first`` to the next one's first), their words as
    bytes (``at``), and their items (``of``)."""

    hashes: np.ndarray
    first: np.ndarray
    words: bytes
    at: np.ndarray
    items: np.ndarray
    of: np.ndarray

    def lookup(self, place: int, gram: bytes) -> np.ndarray | None:
        """The items of a window under the hash at that place."""
        for i in range(int(self.first[place]), int(self.first[place + 1])):
            if self.words[self.at[i] : self.at[i + 1]] == gram:
                return self.items[self.of[i] : self.of[i + 1]]
        return None


def grams(items: list[tuple[int, str | None]], n: int = N) -> dict[int, Grams]:
    """The windows of benchmark items, by their number of words."""
    data, off = K.flat(pa.array([t or "" for _, t in items], pa.large_string()))
    words = K.Words(data, off, K.NOT_ALNUM, lower=True)
    raw = words.data.tobytes()
    out = {}
    for size in sorted({min(n, int(c)) for c in words.counts if c}):
        at, row = K.starts(words, size)
        fit = np.minimum(words.counts, n)[row] == size
        at, row = at[fit], row[fit]
        own: dict[tuple[int, bytes], list[int]] = defaultdict(list)
        for h, a, r in zip(K.windows(words.hash, size)[at].tolist(), at.tolist(), row.tolist(), strict=True):
            of = own[h, b" ".join(raw[s:e] for s, e in zip(words.start[a : a + size], words.end[a : a + size], strict=True))]
            if not of or of[-1] != items[r][0]:
                of.append(items[r][0])
        known = sorted(own)
        hashes, first = np.unique(np.array([h for h, _ in known], np.uint64), return_index=True)
        out[size] = Grams(
            hashes,
            np.append(first, len(known)),
            b"".join(g for _, g in known),
            np.cumsum([0, *(len(g) for _, g in known)]),
            np.array([i for k in known for i in own[k]], np.int64),
            np.cumsum([0, *(len(own[k]) for k in known)]),
        )
    return out


def blocks(benchmark: DataFrame, block: int | None = None) -> Iterator[list[tuple[int, str]]]:
    """The items, in blocks of no more than BLOCK words (or one item); one block is on the driver at a time."""
    own, total = [], 0
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text"))
    for item, text in items.where("item_id IS NOT NULL AND text IS NOT NULL").orderBy("item_id", "text").toLocalIterator():
        size = len(text.split()) + 1
        if own and total + size > (block or BLOCK):
            yield own
            own, total = [], 0
        own.append((item, text))
        total += size
    if own:
        yield own


def _hits(words: K.Words, known: dict[int, Grams]) -> Iterator[tuple[int, int, int, np.ndarray]]:
    """(row, word, words, items) of every verified window."""
    raw = None
    for size, g in known.items():
        at, row = K.starts(words, size)
        if not len(at):
            continue
        h = K.windows(words.hash, size)[at]
        place = np.minimum(np.searchsorted(g.hashes, h), len(g.hashes) - 1)
        for i in np.flatnonzero(g.hashes[place] == h).tolist():
            raw = raw or words.data.tobytes()
            a = int(at[i])
            gram = b" ".join(raw[s:e] for s, e in zip(words.start[a : a + size], words.end[a : a + size], strict=True))
            if (items := g.lookup(int(place[i]), gram)) is not None:
                yield int(row[i]), a, size, items


RESULT = "doc_id long, n_words long, n_hit long, items array<long>, clean_text string, key long, hash long"
SPAN = "key long, hash long, at array<int>, size array<int>, items array<long>"


def _told(batch: pa.RecordBatch, words: K.Words, covered: np.ndarray, found: dict[int, set[int]], cut: bool) -> pa.RecordBatch:
    texts = [None] * batch.num_rows
    if cut:
        for r in range(batch.num_rows):
            own = words.raw[words.offsets[r] : words.offsets[r + 1]]
            if r in found:
                keep, base = np.ones(len(own), bool), words.offsets[r]
                for i in np.flatnonzero(covered[words.first[r] : words.last[r]]) + words.first[r]:
                    keep[words.start[i] - base : words.end[i] - base] = False
                own = own[keep]
            texts[r] = own.tobytes().decode("utf-8", "replace")
    return pa.RecordBatch.from_arrays(
        [batch.column(0), pa.array(words.counts, pa.int64()), pa.array(K.per_row(covered, words.first, words.last), pa.int64()), pa.array([sorted(found.get(r, ())) for r in range(batch.num_rows)], pa.list_(pa.int64())), pa.array(texts, pa.string()), batch.column(2), batch.column(3)],
        names=["doc_id", "n_words", "n_hit", "items", "clean_text", "key", "hash"],
    )


def _scanned(docs: DataFrame, benchmark: DataFrame, n: int = N, cut: bool = False, block: int | None = None) -> DataFrame:
    sc, some = docs.sparkSession.sparkContext, blocks(benchmark, block)
    first, second = next(some, []), next(some, None)

    def probe(known):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in K.slices(batches):
                words = K.Words(*K.flat(batch.column(1)), K.NOT_ALNUM, lower=True)
                covered, found = np.zeros(len(words), bool), defaultdict(set)
                for row, at, size, items in _hits(words, known.value):
                    covered[at : at + size] = True
                    found[row].update(items.tolist())
                yield _told(batch, words, covered, found, cut)

        return run

    if second is None:
        return rows(docs).mapInArrow(probe(sc.broadcast(grams(first, n))), RESULT)

    def spans(known):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in K.slices(batches):
                words = K.Words(*K.flat(batch.column(1)), K.NOT_ALNUM, lower=True)
                own: dict[int, tuple[list, list, set]] = defaultdict(lambda: ([], [], set()))
                for row, at, size, items in _hits(words, known.value):
                    a, s, i = own[row]
                    a.append(at - int(words.first[row]))
                    s.append(size)
                    i.update(items.tolist())
                at = sorted(own)
                yield pa.RecordBatch.from_arrays([batch.column(2).take(pa.array(at, pa.int64())), batch.column(3).take(pa.array(at, pa.int64())), pa.array([own[r][0] for r in at], pa.list_(pa.int32())), pa.array([own[r][1] for r in at], pa.list_(pa.int32())), pa.array([sorted(own[r][2]) for r in at], pa.list_(pa.int64()))], names=["key", "hash", "at", "size", "items"])

        return run

    hits = []
    for own in (x for part in ((first, second), some) for x in part):
        known = sc.broadcast(grams(own, n))
        hits.append(written(rows(docs).mapInArrow(spans(known), SPAN).dropDuplicates(ROW), "hits"))
        known.destroy()
    every = reduce(DataFrame.unionByName, hits).groupBy(*ROW).agg(*(F.flatten(F.collect_list(c)).alias(c) for c in ("at", "size", "items")))

    def put(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in K.slices(batches):
            words = K.Words(*K.flat(batch.column(1)), K.NOT_ALNUM, lower=True)
            covered, found = np.zeros(len(words), bool), defaultdict(set)
            for r, (at, size, items) in enumerate(zip(*(batch.column(i).to_pylist() for i in (4, 5, 6)), strict=True)):
                for a, s in zip(at or (), size or (), strict=True):
                    covered[words.first[r] + a : words.first[r] + a + s] = True
                if items:
                    found[r].update(items)
            yield _told(batch, words, covered, found, cut)

    return rows(docs).join(every, ROW, "left").select("doc_id", "text", *ROW, "at", "size", "items").mapInArrow(put, RESULT)


def scan(docs: DataFrame, benchmark: DataFrame, n: int = N, cut: bool = False, block: int | None = None) -> DataFrame:
    """One row per document: its words, the words hit, the items found, and (with ``cut``) the text without the hit spans."""
    return _scanned(docs, benchmark, n, cut, block).drop(*ROW)


def contaminated(n_hit: str = "n_hit", n_words: str = "n_words"):
    """The rule for a whole document: a twentieth of its words or more are hit."""
    return (F.col(n_hit) > 0) & (20 * F.col(n_hit) >= F.col(n_words))


def op3_decontaminate(spark, sf_dir: str) -> DataFrame:
    found = scan(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    ids = F.array_join(F.array_sort(F.transform("items", lambda x: x.cast("string"))), ",")
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(ids.cast("binary"), 256).alias("items_sha256"), contaminated().alias("contaminated"))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rule calls contaminated go; the others stay as they are."""
    bad = _scanned(docs, table(spark, sf_dir, "benchmark")).where(contaminated()).select(*ROW).distinct()
    return matched(docs, bad, "left_anti").select(*docs.columns)


#: Letters that normalisation lower-cases.
_UP, _LOW = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"

ORACLE = f"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UP}', '{_LOW}'), '{_WORD}') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), '{_UP}', '{_LOW}'), '{_WORD}') AS w FROM benchmark),
bg AS (SELECT DISTINCT item_id, least(len(w), {N}) AS k, array_to_string(w[i:i + least(len(w), {N}) - 1], ' ') AS g
       FROM (SELECT item_id, w, unnest(range(1, len(w) - least(len(w), {N}) + 2)) AS i FROM b WHERE len(w) > 0)),
ks AS (SELECT DISTINCT k FROM bg),
dg AS (SELECT doc_id, k, i, array_to_string(w[i:i + k - 1], ' ') AS g
       FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM d, ks WHERE len(w) >= k)),
hits AS (SELECT dg.doc_id, dg.i, dg.k, bg.item_id FROM dg JOIN bg ON dg.k = bg.k AND dg.g = bg.g),
cov AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS p FROM hits) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n_items, string_agg(CAST(item_id AS VARCHAR), ',' ORDER BY CAST(item_id AS VARCHAR)) AS ids
        FROM (SELECT DISTINCT doc_id, item_id FROM hits) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(d.w) AS contaminated
FROM d LEFT JOIN cov USING (doc_id) LEFT JOIN its USING (doc_id)
"""
