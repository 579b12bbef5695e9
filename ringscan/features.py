"""Addresses as numbers, their prefixes, and networks that change over time."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def ip_to_long(text: str) -> Column:
    """The number of a dotted IPv4 address; null for anything else."""
    ok = f"{text} RLIKE '^((25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])([.](?!$)|$)){{4}}$'"
    return F.expr(f"CASE WHEN {ok} THEN aggregate(split({text}, '[.]'), 0L, (t, x) -> t * 256 + CAST(x AS BIGINT)) END")


def prefix(ip: str, bits: int = 24) -> Column:
    """The leading bits of a numeric IPv4 address."""
    return F.expr(f"shiftright({ip}, {32 - bits})")


def asn_asof(logins: DataFrame, networks: DataFrame) -> DataFrame:
    """Logins (user, ip, day) with the network their address had on the day, from (ip, since, asn); null before an
    address's first entry.  Entries become spans of days (few an address), and logins, of which one address
    may have very many, only join them."""
    by = Window.partitionBy("ip").orderBy("since")
    spans = networks.groupBy("ip", "since").agg(F.max("asn").cast("long").alias("asn")).withColumn("until", F.lead("since").over(by))
    l, s = logins.select("user", "ip", "day").alias("l"), spans.alias("s")
    return l.join(s, F.expr("l.ip = s.ip AND l.day >= s.since AND (s.until IS NULL OR l.day < s.until)"), "left").selectExpr("l.user", "l.ip", "l.day", "s.asn")
