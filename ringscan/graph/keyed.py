"""Keyed flow: records meet on the address-day, all pairs move to the pair's place and are counted there."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import blocks, moving
from .common import stored, units, weighed


def pairs(logins: DataFrame, weight: str = "as") -> DataFrame:
    x = units(logins, weight)
    a, b = x.selectExpr("user AS u1", "ip", "day", "unit"), x.selectExpr("user AS u2", "ip", "day")
    return a.join(b, ["ip", "day"]).where("u1 < u2").select("u1", "u2", "unit")


def build(logins: DataFrame, w_min: int = 2, weight: str = "as", local_dedup: bool = True) -> DataFrame:
    """Edges (u1, u2, w).  A unit that two address-days share counts once, so the count is over distinct units.

    With ``local_dedup`` a task drops its own repeated pairs of one unit before they move (a partial aggregate by pair
    and unit, counted after a second move); without, every pair moves, once, and users that are numbers move packed."""
    if local_dedup:
        return pairs(logins, weight).distinct().groupBy("u1", "u2").agg(F.count("*").alias("w")).where(f"w >= {w_min}")
    if dict(logins.dtypes)["user"] in ("tinyint", "smallint", "int", "bigint"):
        x = stored(units(logins, weight))  # read twice
        n = blocks.totals(x.join(x.groupBy("ip", "day").agg(F.count("*").alias("c")).where("c > 1"), ["ip", "day"]))
        if n["n"]:
            return moving.build(x, w_min, n)
    return weighed(pairs(logins, weight), w_min)


def dedup_gain(logins: DataFrame, weight: str = "as") -> DataFrame:
    """One row: pairs made, pairs left when repeated pairs of one unit are dropped, and the share saved."""
    n = pairs(logins, weight).groupBy("u1", "u2", "unit").agg(F.count("*").alias("c")).agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n_made"), F.count("*").alias("n_distinct"))
    return n.selectExpr("n_made", "n_distinct", "round(1 - n_distinct / n_made, 6) AS saved")
