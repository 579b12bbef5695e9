"""Throttled signups, block lists and actions on addresses."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def throttle(signups: DataFrame, forecasts: DataFrame, found: DataFrame, factor: float = 1.0) -> DataFrame:
    """(user, ip, day, admitted): from an address in one of its windows only as many signups a day go through as were
    forecast (one at least), the smallest ids first; all others go through."""
    cap = forecasts.selectExpr("ip", "day", f"greatest(1L, CAST(floor({factor} * s) AS BIGINT)) AS cap")
    held = found.join(cap, "ip").where("day >= start AND day < until").select("ip", "day", "cap").distinct()
    at = F.row_number().over(Window.partitionBy("ip", "day").orderBy("user"))
    limited = signups.join(held, ["ip", "day"]).withColumn("at", at).selectExpr("user", "ip", "day", "at <= cap AS admitted")
    free = signups.join(held, ["ip", "day"], "left_anti").selectExpr("user", "ip", "day", "true AS admitted")
    return limited.unionByName(free)


def blocklist(*found: DataFrame) -> DataFrame:
    """(user): accounts to block or to ask for an extra check at login."""
    from functools import reduce

    return reduce(DataFrame.union, [f.select("user") for f in found]).distinct()


def ip_actions(ips: DataFrame, dynamic: DataFrame) -> DataFrame:
    """(ip, action): detected addresses are listed, those assigned dynamically only have their logins limited."""
    d = dynamic.select("ip", F.lit(True).alias("d")).distinct()
    return ips.select("ip").distinct().join(d, "ip", "left").selectExpr("ip", "IF(d, 'limit', 'block') AS action")
