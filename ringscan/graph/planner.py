"""Choice of a builder from one pass of counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bucketed, keyed, pruned, rowwise, selective

#: Users of the hottest address-day from which the keyed flow, which doesn't split it, is not taken.
HOT = 10_000


def estimate(logins: DataFrame, w_min: int = 2) -> DataFrame:
    """One row: records, pairs that they make, users with too few networks and records on address-days of one user, and the method.

    Pruning pays where a third of the records can make no edge; lists where there are several pairs a record, or a hot
    address-day; otherwise the keyed flow has least to do."""
    x = logins.where("user IS NOT NULL AND ip IS NOT NULL").select("user", "ip", "day", "asn").distinct()
    keys = x.groupBy("ip", "day").agg(F.count("*").alias("c")).agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n_records"), F.coalesce(F.max("c"), F.lit(0)).alias("hottest"), F.coalesce(F.sum(F.expr("c * (c - 1) div 2")), F.lit(0)).cast("long").alias("n_pairs"), F.count(F.expr("IF(c = 1, 1, NULL)")).alias("n_single"))
    users = x.groupBy("user").agg(F.countDistinct("asn").alias("a"), F.count("*").alias("r")).agg(F.count("*").alias("n_users"), F.coalesce(F.sum(F.expr(f"IF(a < {w_min}, r, 0)")), F.lit(0)).alias("n_weak"))
    method = f"CASE WHEN 3 * (n_single + n_weak) > n_records THEN 'pruned' WHEN hottest > {HOT} OR n_pairs > 2 * n_records THEN 'rowwise' ELSE 'keyed' END"
    return keys.crossJoin(users).selectExpr("*", f"{method} AS method")  # one row each


def tasks(estimate: DataFrame, pairs_a_task: int = 20_000_000, records_a_task: int = 2_000_000) -> DataFrame:
    """One row n_tasks: partitions so that neither the pairs nor the records of one outgrow a task's memory."""
    return estimate.selectExpr(f"CAST(greatest(1, ceil(n_pairs / {pairs_a_task}), ceil(n_records / {records_a_task})) AS BIGINT) AS n_tasks")


def build(logins: DataFrame, w_min: int = 2, weight: str = "as", method: str = "auto") -> DataFrame:
    """Edges (u1, u2, w) by the method named, or by the one that the estimate chooses."""
    if method == "auto":
        method = estimate(logins, w_min).first()["method"]
    return {"keyed": keyed, "selective": selective, "pruned": pruned, "bucketed": bucketed, "rowwise": rowwise}[method].build(logins, w_min, weight)
