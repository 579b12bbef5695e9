"""Baselines that judge accounts without the graph of logins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ringscan.components import star

from .rings import mail_means


def per_account(emails: DataFrame, per_day: float = 3) -> DataFrame:
    """Users whose own mean of mails a day is above the bound."""
    return mail_means(emails).where(f"m > {per_day}").select("user")


def aggressive_senders(emails: DataFrame, q: float = 0.99) -> DataFrame:
    """Users whose mails in the whole period are above that quantile of all users'."""
    n = emails.groupBy("user").agg(F.sum("n").alias("total"))
    return n.crossJoin(F.broadcast(n.agg(F.expr(f"percentile(total, {q})").alias("bound")))).where("total > bound").select("user", "total")


def minhash_clusters(logins: DataFrame, hashes: int = 16, rows: int = 2, similarity: float = 0.2) -> DataFrame:
    """(user, comp): users clustered by their sets of addresses, by min-hash bands; candidates of a band meet its smallest
    user only, and are confirmed on the sets."""
    own = logins.where("user IS NOT NULL AND ip IS NOT NULL").groupBy("user").agg(F.collect_set("ip").alias("ips"))
    low = [f"array_min(transform(ips, x -> xxhash64(x, {i})))" for i in range(hashes)]
    bands = [f"struct({b} AS band, xxhash64({', '.join(low[b * rows : (b + 1) * rows])}) AS key)" for b in range(hashes // rows)]
    banded = own.selectExpr("user", f"inline(array({', '.join(bands)}))")
    first = banded.groupBy("band", "key").agg(F.min("user").alias("u1"), F.count("*").alias("c")).where("c > 1")
    met = banded.join(first, ["band", "key"]).where("user <> u1").selectExpr("u1", "user AS u2").distinct()
    a, b = own.selectExpr("user AS u1", "ips AS a"), own.selectExpr("user AS u2", "ips AS b")
    same = met.join(a, "u1").join(b, "u2").where(f"size(array_intersect(a, b)) >= {similarity} * size(array_union(a, b))")
    return star.run(same.select("u1", "u2"))
