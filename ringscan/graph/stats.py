"""Figures of an edge table and of building it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def weight_distribution(edges: DataFrame) -> DataFrame:
    return edges.groupBy("w").agg(F.count("*").alias("n_edges"))


def kept(edges: DataFrame, w_min: int = 2) -> DataFrame:
    """One row: edges in all, edges of that weight and more, and their share."""
    n = edges.agg(F.count("*").alias("n_edges"), F.count(F.expr(f"IF(w >= {w_min}, 1, NULL)")).alias("n_kept"))
    return n.selectExpr("*", "round(n_kept / n_edges, 6) AS share")


def degrees(edges: DataFrame) -> DataFrame:
    return edges.selectExpr("explode(array(u1, u2)) AS user").groupBy("user").agg(F.count("*").alias("degree"))


def pairs_generated(logins: DataFrame) -> DataFrame:
    """Users, records, address-days and the pairs that a flow by address-day makes."""
    x = logins.where("user IS NOT NULL AND ip IS NOT NULL").select("user", "ip", "day").distinct()
    return x.groupBy("ip", "day").agg(F.count("*").alias("c")).agg(F.count("*").alias("n_keys"), F.sum("c").alias("n_records"), F.max("c").alias("hottest"), F.sum(F.expr("c * (c - 1) div 2")).cast("long").alias("n_pairs"))
