"""Merging the places' summaries of address-days: on one node, in rounds, or by the key."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ringscan.components.star import checkpointed


def merge(summaries: DataFrame, mode: str = "shuffle", fan_in: int = 4) -> DataFrame:
    """(ip, day, pids): the places that hold each address-day, from (pid, ip, day).

    ``shuffle`` deals keys to all tasks (the engine's way), ``tree`` merges fan_in places' summaries at a time,
    ``single`` brings all to one task (the bottleneck to compare with).  All give the same rows."""
    lists = F.array_sort(F.collect_set("pid")).alias("pids")
    if mode == "shuffle":
        return summaries.groupBy("ip", "day").agg(lists)
    if mode == "single":
        one = summaries.coalesce(1).sortWithinPartitions("ip", "day")
        return one.groupBy("ip", "day").agg(lists)
    now = summaries.selectExpr("pid AS node", "ip", "day", "array(pid) AS pids")
    merged = F.array_sort(F.array_distinct(F.flatten(F.collect_list("pids")))).alias("pids")
    n = summaries.agg(F.max("pid")).first()[0]
    n = 1 if n is None else n + 1
    while n > 1:
        n = -(-n // fan_in)
        now = checkpointed(now.withColumn("node", F.expr(f"node div {fan_in}")).repartition(int(n), "node").groupBy("node", "ip", "day").agg(merged))
    return now.select("ip", "day", "pids")
