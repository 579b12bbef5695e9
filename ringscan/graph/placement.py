"""Where users are placed: by hash, or with a known ring kept together in a few places, and the skew that follows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import units


def _place(col: str = "user") -> str:
    return f"CAST(conv(substr(md5(CAST({col} AS STRING)), 1, 8), 16, 10) AS BIGINT)"


def hashed(logins: DataFrame, parts: int) -> DataFrame:
    return logins.withColumn("pid", F.expr(f"{_place()} % {parts}"))


def strategic(logins: DataFrame, ring: DataFrame, parts: int, ring_parts: int = 5) -> DataFrame:
    """Members of the ring go to the first ring_parts places, all others to the rest: even in rows if its share is ring_parts / parts."""
    flag = ring.select("user").distinct().withColumn("in_ring", F.lit(True))
    own = logins.join(flag, "user", "left")
    return own.withColumn("pid", F.expr(f"IF(in_ring, {_place()} % {ring_parts}, {ring_parts} + {_place()} % {parts - ring_parts})")).drop("in_ring")


def work(placed: DataFrame) -> DataFrame:
    """(pid, n_rows, n_pairs): records of a place, and pairs that it computes (its own, and those with users of other places)."""
    x = units(placed, "as").join(placed.select("user", "pid").distinct(), "user").select("user", "ip", "day", "pid").distinct()
    here = x.groupBy("ip", "day", "pid").agg(F.count("*").alias("h"))
    every = x.groupBy("ip", "day").agg(F.count("*").alias("c"))
    return here.join(every, ["ip", "day"]).groupBy("pid").agg(F.sum("h").alias("n_rows"), F.sum(F.expr("h * (h - 1) div 2 + h * (c - h)")).alias("n_pairs"))


def skew(placed: DataFrame) -> DataFrame:
    """One row: the least and most rows and pairs of a place, and the ratio of the pairs."""
    w = work(placed).agg(F.min("n_rows").alias("min_rows"), F.max("n_rows").alias("max_rows"), F.min("n_pairs").alias("min_pairs"), F.max("n_pairs").alias("max_pairs"))
    return w.withColumn("spread", F.round(F.col("max_pairs") / F.col("min_pairs"), 6))
