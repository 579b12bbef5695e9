"""Users on fewer than two networks cannot end an edge of weight two (for the network weight only)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def multi_as(logins: DataFrame, min_as: int = 2) -> DataFrame:
    wide = logins.groupBy("user").agg(F.countDistinct("asn").alias("n")).where(f"n >= {min_as}").select("user")
    return logins.join(wide, "user", "left_semi")
