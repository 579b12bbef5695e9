"""Connected components by star contraction, with every task's edges contracted first.

A task replaces its edges by the stars of its own components, which leaves at most one edge a vertex
and task.  Where no more than ``SMALL`` edges stay in all (counted, not guessed), one task finishes
them.  Otherwise large-star and small-star rounds alternate: a vertex hands its smallest neighbour
to its larger neighbours, then to its smaller ones, until the edges are stars around the smallest
vertex of each component.  Rounds are cut off from their lineage by reliable checkpoints in the
shared folder; the driver sees two numbers a round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import local

#: Edges that one task finishes alone (two columns of 8 bytes each).
SMALL = 4_000_000
EDGE, LABEL = "u1 long, u2 long", "user long, comp long"


def checkpointed(df: DataFrame) -> DataFrame:
    """df cut off from its lineage in the folder that driver and executors share (spark.checkpoint.dir).

    Where none is set, a folder of our own serves a local session; on a cluster that is an error."""
    sc = df.sparkSession.sparkContext
    if not sc.getCheckpointDir():
        at = sc.getConf().get("spark.checkpoint.dir")
        if not at and not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(at or f"/tmp/ringscan-{sc.applicationId}")
    return df.checkpoint()


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.expr("sum(CAST(xxhash64(u1, u2) AS DECIMAL(38, 0)))")).first())


def stars(edges: DataFrame) -> DataFrame:
    """Edges (u1, u2) with u1 < u2 to the edges (smallest vertex, vertex) of each component."""
    now = checkpointed(edges.distinct())
    was = _state(now)
    while True:
        # large star: larger neighbours of a vertex go to the smallest of its neighbours and itself
        low = now.groupBy(F.col("u2").alias("v")).agg(F.min("u1").alias("m"))
        large = now.join(low, now.u1 == low.v, "left").selectExpr("coalesce(m, u1) AS u1", "u2").distinct()
        # small star: smaller neighbours, and the vertex, go to the smallest of them
        least = large.groupBy(F.col("u2").alias("v")).agg(F.min("u1").alias("m"))
        small = large.join(least, large.u2 == least.v).selectExpr("explode(array(struct(m AS u1, u1 AS u2), struct(m AS u1, u2 AS u2))) AS e").select("e.u1", "e.u2").where("u1 <> u2").distinct()
        now = checkpointed(small)
        is_ = _state(now)
        if is_ == was:
            return now
        was = is_


def run(edges: DataFrame, small: int = SMALL, include: DataFrame | None = None) -> DataFrame:
    """(user, comp) for the ends of the edges (u1, u2), and for the users of ``include`` that have no edge.

    Null ends and loops count for nothing; repeated edges count once; no edges give no rows."""
    pairs = edges.selectExpr("CAST(least(u1, u2) AS BIGINT) AS u1", "CAST(greatest(u1, u2) AS BIGINT) AS u2").where("u1 IS NOT NULL AND u2 IS NOT NULL AND u1 <> u2")
    pairs = checkpointed(pairs.mapInArrow(local.contract, EDGE))
    if pairs.count() <= small:
        out = checkpointed(pairs.coalesce(1).mapInArrow(local.label, LABEL))
    else:
        ends = stars(pairs)
        out = ends.selectExpr("u2 AS user", "u1 AS comp").union(ends.selectExpr("u1 AS user", "u1 AS comp").distinct())
    if include is not None:
        alone = include.selectExpr("CAST(user AS BIGINT) AS user").where("user IS NOT NULL").distinct().join(out.select("user"), "user", "left_anti")
        out = out.union(alone.selectExpr("user", "user AS comp"))
    return out
