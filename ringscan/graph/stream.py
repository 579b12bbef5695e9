"""Edges that grow with a stream of logins: only pairs of new records are made, and weights are counted from all pairs.

Below ``folder``: ``logins/batch=<n>`` and ``pairs/batch=<n>``.  A batch that runs again overwrites its own
parts and reads only those before it, so the result doesn't depend on retries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import units, weighed

RECORD = "user long, ip long, day date, unit long"
PAIR = "u1 long, u2 long, unit long"


def _before(spark: SparkSession, at: str, schema: str, batch: int) -> DataFrame | None:
    path = spark._jvm.org.apache.hadoop.fs.Path(at)
    if not path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path):
        return None
    return spark.read.schema(f"{schema}, batch long").parquet(at).where(F.col("batch") < batch)


def take(batch: DataFrame, number: int, folder: str, weight: str = "as") -> None:
    """Adds one batch of logins (the function of foreachBatch)."""
    spark = batch.sparkSession
    new = units(batch, weight).selectExpr("user", "ip", "CAST(day AS DATE) AS day", "CAST(unit AS BIGINT) AS unit")
    old = _before(spark, f"{folder}/logins", RECORD, number)
    if old is not None:
        days = [r.day for r in new.select("day").distinct().collect()]  # a batch holds few days; old days are not read
        old = old.where(F.col("day").isin(days)).drop("batch")
        new = new.join(old, ["user", "ip", "day", "unit"], "left_anti")
    new.write.mode("overwrite").parquet(f"{folder}/logins/batch={number}")
    new = spark.read.schema(RECORD).parquet(f"{folder}/logins/batch={number}")
    near = new.selectExpr("user AS a", "ip", "day", "unit").join(new.selectExpr("user AS b", "ip", "day"), ["ip", "day"]).where("a < b")
    if old is not None:
        near = near.unionByName(new.selectExpr("user AS a", "ip", "day", "unit").join(old.selectExpr("user AS b", "ip", "day"), ["ip", "day"]).where("a <> b"))
    made = near.selectExpr("least(a, b) AS u1", "greatest(a, b) AS u2", "unit").distinct()
    made.write.mode("overwrite").parquet(f"{folder}/pairs/batch={number}")


def follow(stream: DataFrame, folder: str, checkpoint: str, weight: str = "as"):
    """A streaming query that adds every micro-batch of logins (user, ip, day, asn)."""
    return stream.writeStream.option("checkpointLocation", checkpoint).foreachBatch(lambda df, n: take(df, n, folder, weight))


def edges(spark: SparkSession, folder: str, w_min: int = 2) -> DataFrame:
    """The edges of all that was taken."""
    return weighed(spark.read.schema(PAIR).parquet(f"{folder}/pairs").select("u1", "u2", "unit"), w_min)
