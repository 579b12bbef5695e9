"""Toxicity by gradient-boosted trees over dense features, with isotonic calibration.

The lexicon (words and word stems that mark the label) is learned from the training rows; the
features are lexicon densities, second-person proximity, capitals, punctuation and obfuscation
rates.  Trees are fitted on a bounded sample of labelled rows (``FIT_ROWS``, by hash of the id),
calibrated on rows that the trees haven't seen, and every document is scored on its whole text.

Defined results: null and empty texts have the features of no words and the score these give;
without labels of both kinds the score is 0 everywhere; repeated rows score alike, and rows with a null id like
others; an empty table gives no rows; of several labels of a document the least counts; null labels don't.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .common import ROW, keyed, matched, rows, table

FIT_ROWS, LEXICON, TREES, DEPTH, RATE, BINS = 20_000, 4000, 60, 3, 0.2, 32
#: Second-person words of four languages.
SECOND = frozenset("you your yours u ur du dich dir dein deine tu te toi ton ta tes vous votre vos usted tú ti tus".split())
_WORD = re.compile(r"[^\W_]+(?:[@$*!0-9]+[^\W_]+)*")
_ODD = re.compile(r"[^\W\d_][@$*!0-9]+[^\W\d_]")
STEMS = (4, 5, 6)


def terms(text: str) -> list[str]:
    return _WORD.findall(text.lower())


def close(hits: list[int], others: list[int], reach: int = 5) -> int:
    """How many of the sorted positions ``hits`` have one of the sorted positions ``others`` within reach."""
    if not others:
        return 0
    at, to = np.array(hits), np.array(others)
    after = np.searchsorted(to, at)
    left, right = to[np.maximum(after - 1, 0)], to[np.minimum(after, len(to) - 1)]
    return int(np.sum(np.minimum(abs(at - left), abs(at - right)) <= reach))


def features(text: str, lexicon: dict[str, float]) -> list[float]:
    words = terms(text)
    n, hits, weight, top = max(1, len(words)), [], 0.0, 0.0
    get = lexicon.get
    for i, w in enumerate(words):
        v = get(w) or get(w[:4] + "*") or get(w[:5] + "*") or get(w[:6] + "*")
        if v:
            hits.append(i)
            weight += v
            top = max(top, v)
    near = close(hits, [i for i, w in enumerate(words) if w in SECOND]) if hits else 0
    size = max(1, len(text))
    upper = sum(map(str.isupper, text)) / size
    return [len(hits), len(hits) / n, weight, weight / n, top, near, near / n, len(set(words[i] for i in hits)), upper, text.count("!") / size, text.count("?") / size, sum(map(text.count, "#*$%&@")) / size, len(_ODD.findall(text)) / n, np.log1p(len(words))]


class Trees:
    """Boosted trees of fixed depth on binned features, logistic loss."""

    def fit(self, x: np.ndarray, y: np.ndarray) -> Trees:
        self.cuts = [np.unique(np.quantile(c, np.linspace(0, 1, BINS + 1)[1:-1])) for c in x.T]
        b = self._bins(x)
        p = y.mean()
        self.base, self.trees = float(np.log(p / (1 - p))), []
        f = np.full(len(y), self.base)
        for _ in range(TREES):
            q = 1 / (1 + np.exp(-f))
            g, h = y - q, q * (1 - q)
            node, tree = np.zeros(len(y), np.int64), []
            for level in range(DEPTH):
                k = 1 << level
                feat, cut, best = np.zeros(k, np.int64), np.full(k, BINS), np.full(k, 1e-9)
                for j in range(x.shape[1]):
                    at = node * (BINS + 1) + b[:, j]
                    gs = np.cumsum(np.bincount(at, g, k * (BINS + 1)).reshape(k, -1), 1)
                    hs = np.cumsum(np.bincount(at, h, k * (BINS + 1)).reshape(k, -1), 1)
                    gain = gs**2 / (hs + 1) + (gs[:, -1:] - gs) ** 2 / (hs[:, -1:] - hs + 1) - gs[:, -1:] ** 2 / (hs[:, -1:] + 1)
                    c = gain.argmax(1)
                    better = gain[np.arange(k), c] > best
                    feat[better], cut[better], best[better] = j, c[better], gain[np.arange(k), c][better]
                node = 2 * node + (b[np.arange(len(y)), feat[node]] > cut[node])
                tree.append((feat, cut))
            leaf = RATE * np.bincount(node, g, 1 << DEPTH) / (np.bincount(node, h, 1 << DEPTH) + 1)
            self.trees.append((tree, leaf))
            f += leaf[node]
        return self

    def _bins(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(c, x[:, j], "left") for j, c in enumerate(self.cuts)], 1)

    def margin(self, x: np.ndarray) -> np.ndarray:
        b, f = self._bins(x), np.full(len(x), self.base)
        for tree, leaf in self.trees:
            node = np.zeros(len(x), np.int64)
            for feat, cut in tree:
                node = 2 * node + (b[np.arange(len(x)), feat[node]] > cut[node])
            f += leaf[node]
        return f


def isotonic(margin: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators: knots (margin, probability), with one of each label counted beforehand."""
    order = np.argsort(margin, kind="stable")
    pools: list[list[float]] = []
    for m, v in zip(margin[order].tolist(), y[order].tolist(), strict=True):
        pools.append([v, 1.0, m])
        while len(pools) > 1 and pools[-2][0] * pools[-1][1] >= pools[-1][0] * pools[-2][1]:
            v2, n2, m2 = pools.pop()
            pools[-1] = [pools[-1][0] + v2, pools[-1][1] + n2, m2]
    return np.array([p[2] for p in pools]), np.array([(p[0] + 0.01) / (p[1] + 0.02) for p in pools])


def fold(col: str = "doc_id"):
    return F.expr(f"crc32(CAST(CAST({col} AS STRING) AS BINARY)) % 5")


def fitted(docs: DataFrame, labels: DataFrame, rows: int = FIT_ROWS):
    """(lexicon, trees, knots), or None without labels of both kinds.  At most ``rows`` labelled rows are read for it."""
    y = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("y")).where("doc_id IS NOT NULL AND y IN (0, 1)").groupBy("doc_id").agg(F.min("y").alias("y"))
    chosen = y.where(fold() != 0).orderBy(F.expr("crc32(CAST(concat(doc_id, ' fit') AS BINARY))"), "doc_id").limit(rows)
    sample = keyed(docs).join(F.broadcast(chosen), "doc_id").selectExpr("doc_id", "text", "y", f"IF(crc32(CAST(CAST(doc_id AS STRING) AS BINARY)) % 5 = 1, 1, 0) AS held")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = (Counter(), Counter())
        for batch in batches:
            for text, v, held in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                if not held:
                    own = set(terms(text or ""))
                    seen[v].update(own)
                    seen[v].update({w[:k] + "*" for w in own for k in STEMS if len(w) >= k})
        every = list(seen[0] | seen[1])  # a part's counts say nothing of the sums: no term is left out here
        for i in range(0, len(every), 50_000):
            some = every[i : i + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(some, pa.string()), pa.array([seen[0][t] for t in some], pa.int64()), pa.array([seen[1][t] for t in some], pa.int64())], names=["term", "neg", "pos"])

    found = sample.repartition(8).mapInArrow(count, "term string, neg long, pos long").groupBy("term").agg(F.sum("neg").alias("neg"), F.sum("pos").alias("pos"))
    best = found.where("pos >= 5 AND pos > 3 * neg").withColumn("w", F.expr("ln((pos + 0.5) / (neg + 0.5))")).orderBy(F.desc(F.expr("w * pos")), "term").limit(LEXICON).collect()
    lexicon = {r.term: float(r.w) for r in best}

    def dense(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows_ = [features(t or "", lexicon) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), batch.column(3), pa.array(rows_, pa.list_(pa.float64()))], names=["doc_id", "y", "held", "x"])

    got = sample.mapInArrow(dense, "doc_id long, y int, held int, x array<double>").orderBy("doc_id").collect()
    if not got:
        return None
    x, v, held = np.array([r.x for r in got]), np.array([r.y for r in got], float), np.array([r.held for r in got], bool)
    if len(set(v[~held])) < 2:
        return None
    trees = Trees().fit(x[~held], v[~held])
    use = held if len(set(v[held])) == 2 else ~held
    return lexicon, trees, isotonic(trees.margin(x[use]), v[use])


def _scored(docs: DataFrame, labels: DataFrame, rows_: int) -> DataFrame:
    sent = docs.sparkSession.sparkContext.broadcast(fitted(docs, labels, rows_))

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = sent.value
        for batch in K.slices(batches):
            out = np.zeros(batch.num_rows)
            if model:
                lexicon, trees, (at, p) = model
                out = np.interp(trees.margin(np.array([features(t or "", lexicon) for t in batch.column(1).to_pylist()])), at, p)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out), batch.column(2), batch.column(3)], names=["doc_id", "score", "key", "hash"])

    return rows(docs).mapInArrow(score, "doc_id long, score double, key long, hash long")


def scored(docs: DataFrame, labels: DataFrame, rows: int = FIT_ROWS) -> DataFrame:
    """(doc_id, score)."""
    return _scored(docs, labels, rows).select("doc_id", "score")


def op8_toxicity(spark, sf_dir: str) -> DataFrame:
    out = scored(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return out.select("doc_id", (fold() == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a score of 0.5 or more go."""
    bad = _scored(docs, table(spark, sf_dir, "labels"), FIT_ROWS).where("score >= 0.5").select(*ROW).distinct()
    return matched(docs, bad, "left_anti").select(*docs.columns)
