"""Two planted rings of accounts among the customers, with their logins, emails, names and known members."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ringscan.sources import read

DAYS = 10


def _draw(spark: SparkSession, folder: str) -> DataFrame:
    c = read(spark, folder, "customer").select(F.col("c_custkey").alias("user"))
    n = c.agg(F.count("*").alias("n")).withColumn("bots", F.expr("CASE WHEN n <= 150 THEN 8 WHEN n <= 1500 THEN 18 ELSE 40 END"))
    d = c.withColumn("d", F.explode(F.sequence(F.lit(1), F.lit(DAYS)))).withColumn("r", F.expr("CAST(conv(substr(md5(concat(user, '|', d)), 1, 8), 16, 10) AS BIGINT)"))
    return d.withColumn("g", F.col("user") % 5).crossJoin(F.broadcast(n))  # one row


def logins(spark: SparkSession, folder: str, roamers: bool = False, one_as: bool = False) -> DataFrame:
    """(user, ip, day, asn) with day a number from 1.

    With roamers the accounts of the third group share addresses as a ring does, but send few mails.  With one_as
    every ring stays inside one network, and its addresses lie in different prefixes."""
    x = _draw(spark, folder)
    if roamers:
        return _shared(x, 3, one_as)
    return _shared(x, 2, one_as)


def _shared(x: DataFrame, groups: int, one_as: bool) -> DataFrame:
    if one_as:
        return x.selectExpr("user", f"CASE WHEN g < {groups} THEN (g * 1000 + r % bots) * 256 ELSE (100000 + r % n) * 256 END AS ip", "CAST(d AS BIGINT) AS day", f"CASE WHEN g < {groups} THEN g ELSE 5000 + (r % n) % 50 END AS asn").distinct()
    own = x.selectExpr("user", f"CASE WHEN g < {groups} THEN g * 1000 + r % bots ELSE 100000 + r % n END AS ip", "CAST(d AS BIGINT) AS day", f"CASE WHEN g < {groups} THEN g * 1000 + r % bots ELSE 5000 + (r % n) % 50 END AS asn")
    bridge = x.where("g = 0 AND user % 25 = 0 AND d <= 2").selectExpr("user", "1000 + (r div 64) % bots AS ip", "CAST(d AS BIGINT) AS day", "1000 + (r div 64) % bots AS asn")
    return own.union(bridge).distinct()


def prefiltered(spark: SparkSession, folder: str) -> DataFrame:
    """The planted log, but a fifth of the accounts log in from one address of one network only."""
    return logins(spark, folder).selectExpr("user", "IF(user % 5 = 4, 200000 + user, ip) AS ip", "day", "IF(user % 5 = 4, 5000 + user % 50, asn) AS asn").distinct()


def emails(spark: SparkSession, folder: str, most: int | None = None) -> DataFrame:
    """(user, day, n, size): how many mails of one size a user sends on a day of thirty (``most`` at most: rings that evade the mail rule)."""
    c = read(spark, folder, "customer").selectExpr("c_custkey AS user", "c_custkey % 5 AS g", "explode(sequence(1, 30)) AS day")
    r = "CAST(conv(substr(md5(concat(user, '|', day)), 1, 8), 16, 10) AS BIGINT)"
    return c.selectExpr("user", "CAST(day AS BIGINT) AS day", f"least({most or 1000}, CASE WHEN g < 2 THEN 4 + user % 3 ELSE 1 + user % 2 END) AS n", f"CASE WHEN g < 2 THEN 3000 + 10 * (user % 7) ELSE 500 + {r} % 60000 END AS size")


def names(spark: SparkSession, folder: str) -> DataFrame:
    c = read(spark, folder, "customer").selectExpr("c_custkey AS user", "c_custkey % 5 AS g", "c_name")
    return c.selectExpr("user", "CASE WHEN g = 0 THEN concat('w', substr(md5(CAST(user AS STRING)), 1, 16)) WHEN g = 1 THEN concat('x', substr(md5(CAST(user AS STRING)), 1, 15)) ELSE c_name END AS name")


def known(spark: SparkSession, folder: str) -> DataFrame:
    x = _draw(spark, folder).where("d = 1")
    return x.where("(g < 2 AND r % 10 < 8) OR (g >= 2 AND user % 97 = 3)").select("user")


def truth(spark: SparkSession, folder: str) -> DataFrame:
    return read(spark, folder, "customer").selectExpr("c_custkey AS user", "c_custkey % 5 AS ring").where("ring < 2")
