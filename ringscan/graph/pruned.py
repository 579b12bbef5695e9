"""Pruned flow: address-days of one user and users left with too few of them go before pairs are made.

Each round is written once (checkpoint), so that no round reads the log again, and one that drops nothing is the last.
What survives is shipped and counted as lists, with hot address-days in blocks.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored, units
from .rowwise import BLOCK, counted


def survivors(logins: DataFrame, w_min: int = 2, weight: str = "as", rounds: int = 2) -> DataFrame:
    """The records (user, ip, day, unit, c) that can still make an edge; c counts the users of the address-day."""
    x = stored(units(logins, weight))
    n = x.count() if w_min > 1 else 0
    while True:
        shared = x.groupBy("ip", "day").agg(F.count("*").alias("c")).where("c > 1")
        kept = x.join(shared, ["ip", "day"])
        if not n or not rounds:
            return kept
        wide = kept.groupBy("user").agg(F.countDistinct("unit").alias("n")).where(f"n >= {w_min}").select("user")
        x = stored(kept.drop("c").join(wide, "user", "left_semi").select(*x.columns))
        left = x.count()
        n, rounds = (left if left < n else 0), rounds - 1


def build(logins: DataFrame, w_min: int = 2, weight: str = "as", rounds: int = 2, block: int = BLOCK, tell: str = "edges") -> DataFrame:
    """Edges (u1, u2, w), or what is told of them (``blocks.TOLD``)."""
    return counted(survivors(logins, w_min, weight, rounds), w_min, block, tell)
