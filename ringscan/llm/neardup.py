"""Near duplicates by min-max hashing.

Under each of ``PERMUTATIONS`` permutations both the smallest and the largest shingle hash are
kept, so half as many evaluations give a signature of twice as many values.  Bands take the
minima (or the maxima) of four permutations: 32 bands of four values find a pair of similarity
0.75 with probability 1 - (1 - 0.75**4)**32, which is over 0.99999.  Equal shingle sets are one
class from the start.  In each band's bucket the members are verified against pivots, the
likeliest centres of their groups, one partner a member and round; the classes of buckets that
still hold several components (texts with a common passage, mostly) are then verified where
they share one of their rarest shingles, early enough in both orders for a link.  Links are confirmed on full shingle sets.

Defined results: null texts and texts without words have an empty set and no link; fewer than
five words are one shingle; repeated rows are in one class; rows of one id with different texts are linked with each
other, as they are one document by its id; a component of rows with null ids only has a null id; an empty table
gives no rows.  Ids lie below ``SPARE``, from where on sets without an id of their own are numbered.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ringscan.components import star

from . import kernels as K
from .common import ROW, matched, rows, table, written

SHINGLE, PERMUTATIONS, ROWS = 5, 64, 4
SPARE = 1 << 62
#: Rounds in which one pivot of each bucket meets the bucket, before what is left is met by its rarest shingles.
ROUNDS = 2
#: Sizes of one class differ by less than this factor.
SIZE_STEP = 1.05
_MULT = (K.mix(np.arange(1, PERMUTATIONS + 1, dtype=np.uint64)) | np.uint64(1)).tolist()


def shingles(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """The distinct shingle hashes of each row, one after the other, and the rows' offsets."""
    words = K.Words(*K.flat(batch.column(1)), K.SPACE, lower=True)
    at, row = K.starts(words, SHINGLE)
    hashes = K.windows(words.hash, SHINGLE)[at] if len(at) else np.zeros(0, np.uint64)
    for n in range(1, SHINGLE):
        few = np.flatnonzero(words.counts == n)
        if len(few):
            hashes, row = np.concatenate([hashes, K.windows(words.hash, n)[words.first[few]] + np.uint64(n)]), np.concatenate([row, few])
    order = np.lexsort((hashes, row))
    hashes, row = hashes[order], row[order]
    new = np.ones(len(row), bool)
    new[1:] = (hashes[1:] != hashes[:-1]) | (row[1:] != row[:-1])
    hashes, row = hashes[new], row[new]
    return hashes, np.searchsorted(row, np.arange(batch.num_rows + 1))


def _signed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in K.slices(batches):
        hashes, off = shingles(batch)
        n = np.diff(off)
        full = np.flatnonzero(n)
        bands = np.zeros((len(full), 2 * PERMUTATIONS // ROWS), np.int64)
        ident = np.zeros((batch.num_rows, 2), np.int64)
        if len(full):
            heads = off[:-1][full]
            ident[full, 0] = np.add.reduceat(K.mix(hashes ^ np.uint64(0x5BD1E995)), heads).view(np.int64)
            ident[full, 1] = np.add.reduceat(K.mix(hashes + np.uint64(0x27D4EB2F)), heads).view(np.int64)
            for b in range(PERMUTATIONS // ROWS):
                low, high = np.full(len(full), 2 * b, np.uint64), np.full(len(full), 2 * b + 1, np.uint64)
                for m in _MULT[b * ROWS : (b + 1) * ROWS]:
                    h = (hashes ^ (hashes >> np.uint64(29))) * np.uint64(m)
                    h ^= h >> np.uint64(32)
                    low, high = K.mix(low * np.uint64(3) + np.minimum.reduceat(h, heads)), K.mix(high * np.uint64(3) + np.maximum.reduceat(h, heads))
                bands[:, 2 * b], bands[:, 2 * b + 1] = low.view(np.int64), high.view(np.int64)
        lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum((n > 0) * bands.shape[1])]), pa.int32()), pa.array(bands.ravel(), pa.int64()))
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(ident[:, 0]), pa.array(ident[:, 1]), lists, batch.column(2), batch.column(3)], names=["doc_id", "n_shingles", "s1", "s2", "bands", "key", "hash"])


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in K.slices(batches):
        hashes, off = shingles(batch)
        yield pa.RecordBatch.from_arrays([batch.column(2), pa.ListArray.from_arrays(pa.array(off, pa.int32()), pa.array(hashes.view(np.int64)))], names=["cls", "s"])


def _links(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Pairs (u1, u2) of classes with 100 * intersection >= 75 * union."""
    a, b = sets.selectExpr("cls AS u1", "s AS sa"), sets.selectExpr("cls AS u2", "s AS sb")
    common = F.expr("size(array_intersect(sa, sb))")
    return pairs.join(a, "u1").join(b, "u2").withColumn("i", common).where("100 * i >= 75 * (size(sa) + size(sb) - i)").select("u1", "u2")


def _labelled(rows: DataFrame, links: DataFrame) -> DataFrame:
    own = star.run(links)
    return rows.join(own, rows.cls == own.user, "left").select("band", "key", "cls", "n", "central", F.coalesce("comp", "cls").alias("comp"))


def _mixed(here: DataFrame, *key: str) -> DataFrame:
    """The rows of buckets that hold several components, with the bucket's commonest one as ``main`` and its smallest set's size ``low``."""
    sizes = here.groupBy(*key, "comp").agg(F.count("*").alias("c"), F.min("n").alias("low"))
    main = sizes.groupBy(*key).agg(F.max_by("comp", F.struct("c", -F.col("comp"))).alias("main"), F.count("*").alias("k"), F.min("low").alias("low")).where("k > 1").drop("k")
    return here.join(main, [*key])


def _prefix_pairs(rest: DataFrame, sets: DataFrame) -> DataFrame:
    """Pairs of classes of different components whose first shared shingle, rarest first, leaves room for a link.

    A link of sets of n and m shingles shares 3 / 7 * (n + m) of them at least, so the first that both share is
    followed by that many less one in either order: no link is lost.  A passage common to many texts is never
    among the rarest, and a text that differs from its group's centre in a seventh of its shingles has only
    those before its bound, so that strays of a large group don't meet the group.
    """
    every = sets.join(rest.select("cls"), "cls", "left_semi").select("cls", F.explode("s").alias("sh"))
    often = every.groupBy("sh").agg(F.count("*").alias("c")).where("c > 1")
    own = every.join(often, "sh").groupBy("cls").agg(F.sort_array(F.collect_list(F.struct("c", "sh"))).alias("l"))
    # shingles of no other class come first in the order, and need no row
    room = "greatest(0, CAST(n - (3 * n + 3) div 4 + 1 - (n - size(l)) AS INT))"
    rare = rest.join(own, "cls").selectExpr("cls", "n", "comp", "n - size(l) AS only", f"posexplode(slice(l, 1, {room})) AS (at, e)")
    # what leaves no room even for the smallest set under its shingle meets none of them
    mixed = _mixed(written(rare.selectExpr("e.sh AS sh", "cls", "n", "comp", "n - only - at AS after"), "prefix"), "sh").where("7 * after >= 3 * (n + low)")
    # a pair shares 3 / 7 of both sizes' sum after its first shingle: that bounds the partner's size, and strays ask only classes of such sizes
    size_class = lambda n, margin: f"CAST(floor(ln({n}) / ln({SIZE_STEP}D) {margin}) AS INT)"
    classes = f"sequence({size_class('0.75D * n', '- 1E-9')}, {size_class('greatest(0.75D * n, 7D * after / 3D - n)', '+ 1E-9')})"
    stray = mixed.where("comp <> main AND 7 * after >= 3 * n + 2.25D * n").selectExpr("sh", "cls AS x", "n AS nx", "comp AS cx", "after AS ax", f"explode({classes}) AS k")
    own = mixed.selectExpr("sh", "cls", "n", "comp", "after", f"{size_class('n', '')} AS k")
    return stray.join(own, ["sh", "k"]).where("cx <> comp AND 7 * least(after, ax) >= 3 * (n + nx)").selectExpr("least(x, cls) AS u1", "greatest(x, cls) AS u2").distinct()


def _classes(signed: DataFrame) -> DataFrame:
    """(s1, s2, n_shingles, doc_id, key, hash, cls): every different set with the row that stands for it (of the smallest id) and its number,
    which is that id; where another set of the id has it already, and for rows without an id, a number of its own."""
    sets = signed.where("n_shingles > 0").groupBy("s1", "s2", "n_shingles").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "key", "hash")).alias("r"))
    sets = sets.selectExpr("s1", "s2", "n_shingles", "r.doc_id AS doc_id", "r.key AS key", "r.hash AS hash")
    first = sets.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.min(F.struct("n_shingles", "s1", "s2")).alias("f"))
    own = sets.join(first, "doc_id", "left").withColumn("owner", F.expr("coalesce(f = struct(n_shingles, s1, s2), false)")).drop("f")
    return written(own.withColumn("cls", F.expr(f"IF(owner, doc_id, {SPARE}L + monotonically_increasing_id())")), "classes")


def _joined(docs: DataFrame) -> DataFrame:
    """(doc_id, key, hash, n_shingles, comp): every row with its set's size and its component's number, which is null without shingles."""
    text = rows(docs)
    signed = written(text.mapInArrow(_signed, "doc_id long, n_shingles long, s1 long, s2 long, bands array<long>, key long, hash long"), "signed")
    classes = _classes(signed)
    rep = signed.select("key", "hash", "n_shingles", "bands").join(classes.select(*ROW, "cls"), ROW).dropDuplicates(["cls"])
    banded = rep.selectExpr("cls", "n_shingles AS n", "posexplode(bands) AS (band, bucket)").withColumnRenamed("bucket", "key")
    shared = banded.groupBy("band", "key").agg(F.count("*").alias("c")).where("c > 1")
    buckets = written(banded.join(shared, ["band", "key"]), "buckets")
    # the class with the largest buckets is the likeliest centre of its group, and every bucket's first pivot
    central = buckets.groupBy("cls").agg(F.sum("c").alias("central"))
    asked = classes.select(*ROW, "cls").join(central.select("cls"), "cls", "left_semi")
    sets = written(text.join(asked, ROW).dropDuplicates(ROW).select("doc_id", "text", "cls").mapInArrow(_sets, "cls long, s array<long>"), "sets")
    buckets = written(buckets.drop("c").join(central, "cls"), "ranked")
    rank = F.struct("central", -F.col("cls"))
    pivots = buckets.groupBy("band", "key").agg(F.max_by("cls", rank).alias("pivot"))
    tally = buckets.join(pivots, ["band", "key"]).where("cls <> pivot").groupBy("cls", "pivot").agg(F.count("*").alias("c"), F.max("central").alias("central"))
    first = tally.groupBy("cls").agg(F.max_by("pivot", F.struct("c", -F.col("pivot"))).alias("pivot")).selectExpr("pivot AS u1", "cls AS u2")
    same_id = classes.where("doc_id IS NOT NULL AND NOT owner").selectExpr("doc_id AS u1", "cls AS u2")
    links = written(_links(first, sets).union(same_id), "links")
    for _ in range(ROUNDS):
        # one pivot of the rarer components meets its whole bucket, and is settled there
        buckets = written(_mixed(_labelled(buckets, links), "band", "key").drop("low"), "mixed")
        pivots = buckets.groupBy("band", "key").agg(F.max_by(F.struct("cls", "n", "comp"), F.struct(F.col("comp") != F.col("main"), "central", -F.col("cls"))).alias("p"))
        met = buckets.join(pivots, ["band", "key"])
        pairs = met.where("comp <> p.comp AND 100 * least(n, p.n) >= 75 * greatest(n, p.n)").selectExpr("least(p.cls, cls) AS u1", "greatest(p.cls, cls) AS u2").distinct()
        buckets = met.where("cls <> p.cls").select("band", "key", "cls", "n", "central")
        links = written(links.union(_links(pairs, sets)), "links")
    rest = written(_mixed(_labelled(buckets, links), "band", "key").select("cls", "n", "comp").distinct(), "rest")
    links = written(links.union(_links(_prefix_pairs(rest, sets), sets)), "links")
    last = star.run(links)
    comp = classes.join(last, classes.cls == last.user, "left").select("s1", "s2", "n_shingles", F.coalesce("comp", "cls").alias("comp"))
    return signed.select("doc_id", "key", "hash", "s1", "s2", "n_shingles").join(comp, ["s1", "s2", "n_shingles"], "left").select("doc_id", "key", "hash", "n_shingles", "comp")


def components(docs: DataFrame) -> DataFrame:
    """One row per document: its set's size and the smallest document reachable over links."""
    return _joined(docs).selectExpr("doc_id", "n_shingles", f"CASE WHEN comp IS NULL THEN doc_id WHEN comp < {SPARE}L THEN comp END AS component_id")


def op6_minmax_neardup(spark, sf_dir: str) -> DataFrame:
    return components(table(spark, sf_dir, "documents")).withColumn("kept", F.col("doc_id") == F.col("component_id"))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component stays: the one with the smallest id (of repeated rows, one; of one id's texts, that with
    the smallest hash).  Texts without words have no component and stay, each once for an id."""
    found = _joined(docs)
    least = found.where("comp IS NOT NULL").groupBy("comp").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "key", "hash")).alias("r")).select("r.key", "r.hash")
    kept = least.union(found.where("comp IS NULL").select(*ROW).distinct())
    return matched(docs, kept, "left_semi").dropDuplicates(["row_key_", "row_hash_"]).select(*docs.columns)


ORACLE = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
g AS (SELECT DISTINCT doc_id, array_to_string(w[i:i + least(len(w), 5) - 1], ' ') AS g
      FROM (SELECT doc_id, w, unnest(range(1, len(w) - least(len(w), 5) + 2)) AS i FROM d WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
r AS (SELECT doc_id, g, row_number() OVER (PARTITION BY doc_id ORDER BY c, g) AS k FROM (SELECT doc_id, g, count(*) OVER (PARTITION BY g) AS c FROM g)),
pre AS (SELECT r.doc_id, r.g, n.n FROM r JOIN n USING (doc_id) WHERE r.k <= n.n - ceil(0.75 * n.n) + 1),
cand AS (SELECT DISTINCT a.doc_id AS a, b.doc_id AS b, a.n AS na, b.n AS nb FROM pre a JOIN pre b ON a.g = b.g AND a.doc_id < b.doc_id AND 4 * least(a.n, b.n) >= 3 * greatest(a.n, b.n)),
e AS (SELECT a, b FROM (SELECT a, b, na, nb, count(*) AS i FROM cand JOIN g x ON x.doc_id = a JOIN g y ON y.doc_id = b AND y.g = x.g GROUP BY ALL) WHERE 100 * i >= 75 * (na + nb - i)),
s AS (SELECT a, b FROM e UNION SELECT b, a FROM e),
t AS (WITH RECURSIVE t(doc_id, c) AS (SELECT DISTINCT a, a FROM s UNION SELECT s.b, t.c FROM t JOIN s ON s.a = t.doc_id) SELECT doc_id, min(c) AS c FROM t GROUP BY doc_id)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, coalesce(t.c, d.doc_id) AS component_id, d.doc_id = coalesce(t.c, d.doc_id) AS kept
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN t USING (doc_id)
"""
