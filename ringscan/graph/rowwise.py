"""Row-wise lists: an address-day ships to each of its users the list of the later ones, and pairs are counted at the user.

Users of an address-day of more than ``block`` are cut into blocks by a hash; each block is a list of its own, and meets
the other blocks' lists, so no row and no task holds a hot address-day.  A log that makes many pairs a record
ships its lists to ranges of users instead of to users (``blocks``): lists by user would grow with the square of the address-days.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import blocks
from .common import stored, units

#: Users of one list.
BLOCK = 2000
#: Pairs a record from which lists go to ranges of users.
HOT = 4


def counted(records: DataFrame, w_min: int, block: int = BLOCK, tell: str = "edges") -> DataFrame:
    """Edges of records (user, ip, day, unit, c), c being the users of the address-day, or what is told of them (``blocks.TOLD``)."""
    if dict(records.dtypes)["user"] in ("tinyint", "smallint", "int", "bigint"):
        n = blocks.totals(records)
        if n["n"] and n["pairs"] > HOT * n["n"]:
            return blocks.build(records, w_min, n, tell=tell)
    cut = records.withColumn("b", F.expr(f"CAST(ceil(c / {block}) AS INT)")).withColumn("i", F.expr("CAST(pmod(hash(user), b) AS INT)"))
    lists = cut.groupBy("ip", "day", "b", "i").agg(F.sort_array(F.collect_list(F.struct("user", "unit"))).alias("l"))
    near = lists.where("size(l) > 1").selectExpr("posexplode(l) AS (at, e)", "l").selectExpr("e.user AS u1", "e.unit AS unit", "transform(slice(l, at + 2, size(l)), x -> x.user) AS later")
    # blocks of one address-day: each user gets the later ones of every other block
    hot = lists.where("b > 1")
    met = hot.join(hot.selectExpr("ip", "day", "i AS j", "transform(l, x -> x.user) AS others"), ["ip", "day"]).where("i <> j")
    far = met.selectExpr("inline(l)", "others").selectExpr("user AS u1", "unit", "filter(others, x -> x > user) AS later")
    lists = near.unionByName(far).where("size(later) > 0")
    here = lists.repartition("u1").selectExpr("u1", "explode(later) AS u2", "unit").where("u1 < u2")
    return blocks.told(here.distinct().groupBy("u1", "u2").agg(F.count("*").alias("w")).where(f"w >= {w_min}"), tell)


def build(logins: DataFrame, w_min: int = 2, weight: str = "as", block: int = BLOCK, tell: str = "edges") -> DataFrame:
    """Edges (u1, u2, w), or what is told of them.  Lists move once, to the smaller user; pairs are made and counted where they arrive."""
    x = stored(units(logins, weight))
    shared = x.groupBy("ip", "day").agg(F.count("*").alias("c")).where("c > 1")
    # merged: Spark takes an exploded log for as small as the table it was made from, and would broadcast it
    return counted(x.join(shared.hint("merge"), ["ip", "day"]), w_min, block, tell)
