"""Logins (user, ip, ts) as a stream: repeats dropped, counts by day and by sliding window, spells online, and late rows set aside.

All work on streams and on tables alike; state is bounded by the watermark."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _marked(logins: DataFrame, watermark: str) -> DataFrame:
    return logins.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)


def deduplicated(logins: DataFrame, watermark: str = "1 day") -> DataFrame:
    """Each login once: a repeat within the watermark is dropped."""
    marked = _marked(logins, watermark)
    return marked.dropDuplicatesWithinWatermark(["user", "ip", "ts"]) if logins.isStreaming else marked.dropDuplicates(["user", "ip", "ts"])


def counts(logins: DataFrame, length: str = "1 day", step: str | None = None, watermark: str = "1 day") -> DataFrame:
    """(ip, start, until, n_logins, n_users) by tumbling windows, or by windows that slide by ``step``; users are counted approximately."""
    at = F.window("ts", length, step) if step else F.window("ts", length)
    return _marked(logins, watermark).groupBy("ip", at.alias("w")).agg(F.count("*").alias("n_logins"), F.approx_count_distinct("user").alias("n_users")).selectExpr("ip", "w.start AS start", "w.end AS until", "n_logins", "n_users")


def spells(logins: DataFrame, gap: str = "30 minutes", watermark: str = "1 day") -> DataFrame:
    """(user, ip, start, until, n_logins): logins of a user at an address with no longer gap between them."""
    return _marked(logins, watermark).groupBy("user", "ip", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n_logins")).selectExpr("user", "ip", "w.start AS start", "w.end AS until", "n_logins")


def split_late(batch: DataFrame, judged_until) -> tuple[DataFrame, DataFrame]:
    """(rows of days still open, rows of days judged already) of a micro-batch, for a side table of late rows."""
    return batch.where(F.col("ts") >= F.lit(judged_until)), batch.where(F.col("ts") < F.lit(judged_until))
