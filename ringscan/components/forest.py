"""A maximum spanning forest of the weighted graph, and the components of every threshold from it.

An edge that is not in the forest of some of the edges is not in the forest of all, so every task
keeps its own forest only, and forests merge a few at a time.  The forest (at most one edge a user) has
at each threshold the same components as the whole graph.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import local, star

WEIGHTED = "u1 long, u2 long, w long"


def max_spanning(edges: DataFrame, fan_in: int = 8) -> DataFrame:
    """The edges (u1, u2, w) of a maximum spanning forest; of equal weights the smaller (u1, u2) is taken."""
    own = edges.selectExpr("CAST(least(u1, u2) AS BIGINT) AS u1", "CAST(greatest(u1, u2) AS BIGINT) AS u2", "CAST(w AS BIGINT) AS w").where("u1 <> u2 AND w IS NOT NULL")
    own = star.checkpointed(own.mapInArrow(local.strongest, WEIGHTED))
    parts = max(1, -(-own.count() // star.SMALL))
    while True:
        own = star.checkpointed(own.coalesce(parts).mapInArrow(local.strongest, WEIGHTED))
        if parts == 1:
            return own
        parts = 1 if own.count() <= star.SMALL else -(-parts // fan_in)


def _peeled(t_start: int):
    def peel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b, w = local.gathered(batches, lambda *e: e, 3)
        for t in range(t_start, int(w.max()) + 1) if len(w) else ():
            user, comp = local.labels(a[w >= t], b[w >= t])
            for i in range(0, len(user), 1 << 20):
                some = slice(i, i + (1 << 20))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(user[some]), t, np.int32)), pa.array(user[some]), pa.array(comp[some])], names=["level", "user", "comp"])

    return peel


def levels(forest: DataFrame, t_start: int = 2) -> DataFrame | None:
    """(level, user, comp) of all thresholds from t_start on by one task, or None where the forest is too large for it."""
    if forest.count() > star.SMALL:
        return None
    return star.checkpointed(forest.where(f"w >= {t_start}").coalesce(1).mapInArrow(_peeled(t_start), "level int, user long, comp long"))


def dendrogram(forest: DataFrame) -> DataFrame:
    """(user, top): the highest threshold at which a user is still linked to anybody."""
    return forest.selectExpr("explode(array(u1, u2)) AS user", "w").groupBy("user").agg({"w": "max"}).withColumnRenamed("max(w)", "top")
