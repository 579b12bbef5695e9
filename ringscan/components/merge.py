"""Components by divide and merge: parts find their own components, and partial results merge a few at a time.

``single`` hands all edges to one task, as a single machine would.  ``run`` deals them to parts and
merges ``fan_in`` partial results in each round (two at a time; all at once with ``fan_in >= parts``).
A partial result is a forest of at most one edge a vertex, and the last task holds one of the
whole graph: these are the baselines, ``star.run`` is the engine's own way.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import local
from .star import EDGE, LABEL, checkpointed


def _oriented(edges: DataFrame) -> DataFrame:
    return edges.selectExpr("least(u1, u2) AS u1", "greatest(u1, u2) AS u2").where("u1 <> u2")


def single(edges: DataFrame) -> DataFrame:
    """(user, comp) by one task."""
    return _oriented(edges).repartition(1).mapInArrow(local.label, LABEL)


def run(edges: DataFrame, parts: int = 8, fan_in: int = 2) -> DataFrame:
    """(user, comp) by rounds of merging; fan_in partial results meet in a task."""
    if parts < 1 or fan_in < 2:
        raise ValueError("at least one part, and two partial results a merge")
    own = _oriented(edges).withColumn("pid", F.expr(f"pmod(xxhash64(u1, u2), {parts})"))
    while True:
        if parts == 1:
            return own.select("u1", "u2").coalesce(1).mapInArrow(local.label, LABEL)
        own = checkpointed(own.groupBy("pid").applyInArrow(_contracted, f"pid long, {EDGE}")).selectExpr(f"pid div {fan_in} AS pid", "u1", "u2")
        parts = -(-parts // fan_in)


def _contracted(key, table):
    import pyarrow as pa

    a, b = (table[c].to_numpy() for c in ("u1", "u2"))
    a, b = local.star_edges(a, b)
    return pa.table({"pid": pa.array([key[0].as_py()] * len(a), pa.int64()), "u1": a, "u2": b})
