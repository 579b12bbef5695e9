"""Every pair of users compared by their lists of address-days: the yardstick of the builders, for small logs only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import units

#: More users than this are refused.
USERS = 5000


def build(logins: DataFrame, w_min: int = 2, weight: str = "as") -> DataFrame:
    """Edges (u1, u2, w), from lists of all users against each other."""
    own = units(logins, weight).groupBy("user").agg(F.collect_set(F.struct("ip", "day", "unit")).alias("l"))
    if own.count() > USERS:
        raise ValueError(f"all pairs of more than {USERS} users: take another builder")
    a, b = own.selectExpr("user AS u1", "l AS la"), own.selectExpr("user AS u2", "l AS lb")
    met = a.join(b, F.expr("u1 < u2")).selectExpr("u1", "u2", "CAST(size(array_distinct(transform(array_intersect(la, lb), x -> x.unit))) AS BIGINT) AS w")
    return met.where(f"w >= {w_min} AND w > 0")
