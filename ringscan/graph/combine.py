"""Edges of several features as one graph."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def combined(edge_sets: list[DataFrame], how: str = "sum", w_min: int = 2) -> DataFrame:
    """Edges whose weight is the sum (or the max) over the features' weights; hand in edges of weight one on for the sum."""
    every = reduce(DataFrame.unionByName, [e.select("u1", "u2", "w") for e in edge_sets])
    return every.groupBy("u1", "u2").agg({"sum": F.sum, "max": F.max}[how]("w").alias("w")).where(f"w >= {w_min}")
