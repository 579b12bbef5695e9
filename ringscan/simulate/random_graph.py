"""Random graphs: every pair of n vertices is an edge with probability p."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def gnp(spark: SparkSession, n: int, p: float, seed: int = 1, vertices: DataFrame | None = None) -> DataFrame:
    """(u1, u2): each vertex draws the gaps to its larger neighbours (geometric), so that no pair without an edge is made.

    Vertices are the numbers below n, or the places (one column) of a table's rows."""

    def skip(batches) -> Iterator:
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            a, b = [], []
            for u in batch.column(0).to_pylist():
                rng, at = np.random.default_rng([seed, u]), u
                while p > 0:
                    gaps = rng.geometric(p, max(16, int(1.2 * p * (n - at)) + 8))
                    to = at + np.cumsum(gaps)
                    b.append(to[to < n])
                    a.append(np.full(len(b[-1]), u))
                    at = int(to[-1])
                    if at >= n:
                        break
            if a:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(a), pa.int64()), pa.array(np.concatenate(b), pa.int64())], names=["u1", "u2"])

    return (spark.range(n) if vertices is None else vertices).mapInArrow(skip, "u1 long, u2 long")


def regime(edges: DataFrame, n: int) -> DataFrame:
    """One row: edges, mean degree, and whether it lies above the critical one (a giant component is to be expected)."""
    return edges.agg(F.count("*").alias("n_edges")).selectExpr("n_edges", f"round(2.0D * n_edges / {n}, 6) AS mean_degree", f"2 * n_edges > {n} AS above_critical")
