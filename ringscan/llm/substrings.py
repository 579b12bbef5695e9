"""Substring dedup with an FM-index per shard.

Every window of ``LENGTH`` words contains an anchor, the smallest hash among its runs of ``ANCHOR``
words; windows of one document that have one anchor form a segment.  Equal windows have equal
anchors, so segments are dealt to shards by the anchor, and only those whose anchor occurs twice
go on.  Equal segments are one entry with a multiplicity.  A shard's FM-index is searched
backwards with all its segments; a window whose matches weigh two or more is repeated.  A task cuts its
anchors into shards of about ``SHARD`` segments, so that no index grows with the input; the windows of anchors with
more than ``HOT`` segments (a passage that very many texts share) are counted one by one by their hashes instead.

A document's row is known by its id and its text's hash, so rows of one id with different texts don't
mix.  Segments are equal by two 64-bit hashes, windows by the 64-bit hashes of their words one by one.

Defined results: null and empty texts have no words; texts of fewer words than a window keep all;
repeated rows are copies of each other, so their windows go; rows with a null id are judged like
others; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .common import ROW, dropped, matched, rows, table, written
from .fmindex import FMIndex

LENGTH, ANCHOR = 35, 12
#: Segments of an index, and of an anchor that still goes into one.
SHARD, HOT = 20_000, 50_000


def segments(words: K.Words) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of each segment: row, first window (word index), number of windows, anchor hash."""
    at, row = K.starts(words, LENGTH)
    if not len(at):
        return (np.zeros(0, np.int64),) * 3 + (np.zeros(0, np.uint64),)
    grams, span = K.windows(words.hash, ANCHOR), LENGTH - ANCHOR + 1
    low, width = grams, 1
    while 2 * width <= span:
        low = np.minimum(low[: len(low) - width], low[width:])
        width *= 2
    low = np.minimum(low[: len(grams) - span + 1], low[span - width : len(grams) - width + 1])[at]
    new = np.ones(len(at), bool)
    new[1:] = (row[1:] != row[:-1]) | (low[1:] != low[:-1])
    head = np.flatnonzero(new)
    return row[head], at[head], np.diff(np.append(head, len(at))), low[head]


def anchored(words: K.Words, first: np.ndarray, n: np.ndarray, anchor: np.ndarray) -> np.ndarray:
    """How often each segment's anchor occurs in it: more than once in periodic text."""
    if not len(first):
        return np.zeros(0, np.int64)
    size = n + LENGTH - ANCHOR
    heads = np.cumsum(size) - size
    at = np.arange(int(size.sum())) - np.repeat(heads - first, size)
    return np.add.reduceat((K.windows(words.hash, ANCHOR)[at] == np.repeat(anchor, size)).astype(np.int64), heads)


def _located(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in K.slices(batches):
        words = K.Words(*K.flat(batch.column(1)))
        row, first, n, anchor = segments(words)
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(K.mix(words.hash + np.uint64(7)))])
        edge = K.windows(words.hash, LENGTH)
        same = K.mix((edge[first] if len(first) else edge[:0]) + K.mix((edge[first + n - 1] if len(first) else edge[:0]) + n.astype(np.uint64))) + sums[first + n + LENGTH - 1] - sums[first]
        ids, hashes = (batch.column(i).to_numpy(zero_copy_only=False) for i in (2, 3))
        yield pa.RecordBatch.from_arrays([pa.array(anchor.view(np.int64)), pa.array(same.view(np.int64)), pa.array(ids[row].astype(np.int64)), pa.array(hashes[row].astype(np.int64)), pa.array(first - words.first[row], pa.int64()), pa.array(n, pa.int64()), pa.array(anchored(words, first, n, anchor), pa.int64())], names=["h", "s", "key", "hash", "at", "n", "m"])


def _payload(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in K.slices(batches):
        words = K.Words(*K.flat(batch.column(1)))
        h, s, c, w = [], [], [], []
        for r, own in enumerate(batch.column(4).to_pylist()):
            for x in own:
                a = int(words.first[r]) + x["at"]
                h.append(x["h"])
                s.append(x["s"])
                c.append(x["c"])
                w.append(words.hash[a : a + x["n"] + LENGTH - 1].tobytes())
        yield pa.RecordBatch.from_arrays([pa.array(h, pa.int64()), pa.array(s, pa.int64()), pa.array(c, pa.int64()), pa.array(w, pa.binary())], names=["h", "s", "c", "w"])


def _windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Every window of the segments asked for: segment, place in it, hash, and the segment's multiplicity."""
    for batch in K.slices(batches):
        words = K.Words(*K.flat(batch.column(1)))
        hashes, cols = K.windows(words.hash, LENGTH), [[] for _ in range(5)]
        for r, own in enumerate(batch.column(4).to_pylist()):
            for x in own:
                a, n = int(words.first[r]) + x["at"], x["n"]
                for col, v in zip(cols, (np.full(n, x["h"]), np.full(n, x["s"]), np.arange(n), hashes[a : a + n].view(np.int64), np.full(n, x["c"])), strict=True):
                    col.append(v)
        if cols[0]:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c), pa.int64()) for c in cols], names=["h", "s", "place", "v", "c"])


def _shards(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """The rows of a task, sorted by anchor, in tables of whole anchors with about SHARD rows each."""
    kept, size = [], 0
    for batch in batches:
        kept.append(batch)
        size += batch.num_rows
        if size >= SHARD:
            t = pa.Table.from_batches(kept)
            h = t["h"].to_numpy()
            cut = int(np.searchsorted(h, h[-1]))  # where the last anchor begins
            if cut:
                yield t.slice(0, cut)
            kept, size = t.slice(cut).to_batches(), len(t) - cut
    if size:
        yield pa.Table.from_batches(kept)


def _searched(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for t in _shards(b for b in batches if b.num_rows):
        yield from _indexed(t)


def _indexed(t: pa.Table) -> Iterator[pa.RecordBatch]:
    """One shard: builds its index and streams its segments."""
    data, off = K.flat(t["w"])
    words = np.frombuffer(data.tobytes(), np.uint64)
    size = np.diff(off) // 8
    _, code = np.unique(words, return_inverse=True)
    ends = np.cumsum(size + 1) - 1
    text = np.zeros(len(words) + len(size), np.int64)
    inside = np.ones(len(text), bool)
    inside[ends] = False
    text[inside] = code + 1
    c = t["c"].to_numpy()
    index = FMIndex(text, np.repeat(c, size + 1), LENGTH)
    n = size - LENGTH + 1
    found = index.window_weights(text, ends - 1, n, LENGTH)
    seg, place = [], []
    for k, weight in enumerate(found):
        hit = np.flatnonzero((n > k) & (weight >= 2))
        seg.append(hit)
        place.append(n[hit] - 1 - k)
    seg, place = np.concatenate(seg), np.concatenate(place)
    order = np.lexsort((place, seg))
    seg, place = seg[order], place[order]
    heads = np.searchsorted(seg, np.arange(len(size) + 1))
    lists = pa.ListArray.from_arrays(pa.array(heads, pa.int32()), pa.array(place, pa.int64()))
    yield pa.RecordBatch.from_arrays([t["h"].combine_chunks(), t["s"].combine_chunks(), lists], names=["h", "s", "hits"])


def _asked(alive: DataFrame) -> DataFrame:
    """Of each row that stands for different segments, what is asked of it."""
    entry = alive.groupBy("h", "s").agg(F.count("*").alias("c"), F.min(F.struct(*ROW, "at", "n")).alias("r"))
    return entry.groupBy("r.key", "r.hash").agg(F.collect_list(F.struct("h", "s", "c", F.col("r.at").alias("at"), F.col("r.n").alias("n"))).alias("own"))


def repeated(docs: DataFrame) -> DataFrame:
    """(key, hash, hits): the word indexes at which a repeated window of the row starts."""
    text = rows(docs)
    found = written(text.mapInArrow(_located, "h long, s long, key long, hash long, at long, n long, m long"), "segments")
    twice = found.groupBy("h").agg(F.sum("m").alias("k"), F.count("*").alias("rows")).where("k > 1").selectExpr("h", f"rows > {HOT} AS hot")
    alive = written(found.join(twice, "h"), "alive")
    dropped(found)
    asked = _asked(alive.where("NOT hot"))
    payload = text.join(asked, ROW).select("doc_id", "text", *ROW, "own").mapInArrow(_payload, "h long, s long, c long, w binary").dropDuplicates(["h", "s"])
    shards = max(1, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    hits = payload.repartition(shards, "h").sortWithinPartitions("h").mapInArrow(_searched, "h long, s long, hits array<long>").where("size(hits) > 0")
    if alive.where("hot").limit(1).count():
        windows = text.join(_asked(alive.where("hot")), ROW).select("doc_id", "text", *ROW, "own").mapInArrow(_windows, "h long, s long, place long, v long, c long").dropDuplicates(["h", "s", "place"])
        often = windows.groupBy("v").agg(F.sum("c").alias("c")).where("c > 1").select("v")
        hits = hits.unionByName(windows.join(often, "v", "left_semi").groupBy("h", "s").agg(F.collect_set("place").alias("hits")))
    places = alive.join(hits, ["h", "s"]).select(*ROW, F.expr("transform(hits, x -> x + at)").alias("p"))
    return places.groupBy(*ROW).agg(F.array_sort(F.flatten(F.collect_set("p"))).alias("hits"))


def removed(docs: DataFrame, kept_text: bool = False) -> DataFrame:
    """Per document: words, removed words, digest of the kept words, and (optionally) the kept text."""
    both = rows(docs).join(repeated(docs), ROW, "left").select("doc_id", "text", *ROW, "hits")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in K.slices(batches):
            words = K.Words(*K.flat(batch.column(1)))
            raw = words.raw.tobytes()
            n, gone, sha, kept = words.counts, np.zeros(batch.num_rows, np.int64), [], []
            for r, hits in enumerate(batch.column(4).to_pylist()):
                a, b = int(words.first[r]), int(words.last[r])
                keep = ~K.cover(b - a, np.array(hits, np.int64), LENGTH) if hits else np.ones(b - a, bool)
                gone[r] = (~keep).sum()
                own = b" ".join(raw[s:e] for s, e in zip(words.start[a:b][keep].tolist(), words.end[a:b][keep].tolist(), strict=True))
                sha.append(hashlib.sha256(own).hexdigest())
                kept.append(own.decode("utf-8", "replace") if kept_text and hits else None)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(gone), pa.array(sha), pa.array(kept, pa.string()), batch.column(2), batch.column(3)], names=["doc_id", "n_words", "n_removed", "kept_sha256", "kept_text", "key", "hash"])

    return both.mapInArrow(cut, "doc_id long, n_words long, n_removed long, kept_sha256 string, kept_text string, key long, hash long")


def op1_substring_dedup(spark, sf_dir: str) -> DataFrame:
    return removed(table(spark, sf_dir, "documents")).drop("kept_text", *ROW)


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated passages go; a document of which nothing is left goes too, others keep their row."""
    cut = removed(docs, kept_text=True).where("n_removed > 0").dropDuplicates(ROW).selectExpr(*ROW, "n_words AS n_words_", "n_removed AS n_removed_", "kept_text AS kept_text_")
    out = matched(docs, cut, "left").where("n_removed_ IS NULL OR n_removed_ < n_words_").withColumn("text", F.coalesce("kept_text_", "text")).withColumn("n_chars", F.length("text").cast("long"))
    return out.select(*docs.columns)


ORACLE = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
g AS (SELECT doc_id, i, md5(array_to_string(w[i:i + 34], ' ')) AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 33)) AS i FROM d WHERE len(w) >= 35)),
hit AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY g) AS c FROM g) WHERE c > 1),
p AS (SELECT doc_id, list(DISTINCT p) AS ps FROM (SELECT doc_id, unnest(range(i, i + 35)) AS p FROM hit) GROUP BY doc_id),
k AS (SELECT d.doc_id, w, coalesce(ps, []) AS ps FROM d LEFT JOIN p USING (doc_id)),
x AS (SELECT doc_id, string_agg(w, ' ' ORDER BY i) AS t FROM (SELECT doc_id, ps, unnest(w) AS w, unnest(range(1, len(w) + 1)) AS i FROM k) q ANTI JOIN (SELECT doc_id, unnest(ps) AS i FROM k) z USING (doc_id, i) GROUP BY doc_id)
SELECT k.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(ps) AS BIGINT) AS n_removed, sha256(coalesce(x.t, '')) AS kept_sha256 FROM k LEFT JOIN x USING (doc_id)
"""
