"""Communication in rows: summary keys and shipped records as the number of places grows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

PARTS = (10, 20, 40, 80, 160, 240)


def _each(logins: DataFrame, parts: tuple[int, ...]) -> DataFrame:
    """The records once for each number of places, with their place: one job for the whole sweep."""
    x = logins.where("user IS NOT NULL AND ip IS NOT NULL").select("user", "ip", "day").distinct()
    return x.withColumn("parts", F.explode(F.array(*[F.lit(p).cast("long") for p in parts]))).withColumn("pid", F.expr("pmod(user, parts)"))


def summary_keys(logins: DataFrame, parts: tuple[int, ...] = PARTS) -> DataFrame:
    """(parts, n_keys): distinct address-days of all places together."""
    return _each(logins, parts).select("parts", "pid", "ip", "day").distinct().groupBy("parts").agg(F.count("*").alias("n_keys"))


def selected_records(logins: DataFrame, parts: tuple[int, ...] = PARTS, w_min: int = 2) -> DataFrame:
    """(parts, n_records): records shipped when each place gets the whole lists of users that share w_min keys with it."""
    x = _each(logins, parts)
    s = x.select("parts", "ip", "day", F.col("pid").alias("dest")).distinct()
    match = x.join(s, ["parts", "ip", "day"]).where("pid <> dest").groupBy("parts", "user", "dest").agg(F.count("*").alias("c")).where(f"c >= {w_min}")
    size = logins.where("user IS NOT NULL AND ip IS NOT NULL").select("user", "ip", "day").distinct().groupBy("user").agg(F.count("*").alias("k"))
    return match.join(size, "user").groupBy("parts").agg(F.sum("k").alias("n_records"))
