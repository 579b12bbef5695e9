"""Tables for people."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def login_report(logins: DataFrame) -> DataFrame:
    """(day, asn, grouping, n_logins, n_users) by day and network, by day, and in all."""
    return logins.rollup("day", "asn").agg(F.grouping_id().cast("long").alias("grouping"), F.count("*").alias("n_logins"), F.countDistinct("user").alias("n_users"))


def top_ips(found: DataFrame, logins: DataFrame, k: int = 5) -> DataFrame:
    """(ring, rank, ip, n_users): each ring's k addresses of most members."""
    n = found.join(logins.select("user", "ip").distinct(), "user").groupBy("ring", "ip").agg(F.count("*").alias("n_users"))
    return n.withColumn("rank", F.row_number().over(Window.partitionBy("ring").orderBy(F.desc("n_users"), "ip")).cast("long")).where(f"rank <= {k}")
