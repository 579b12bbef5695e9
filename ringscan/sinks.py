"""Where results go: edges by weight, memberships, and tables kept up to date by key."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def edges(df: DataFrame, path: str, top: int = 8) -> None:
    """Edges as Parquet, one folder a weight (``top`` for that and more), so that a threshold prunes folders."""
    df.withColumn("w_class", F.least("w", F.lit(top)).cast("int")).write.mode("overwrite").partitionBy("w_class").parquet(path)


def read_edges(spark: SparkSession, path: str, t: int, top: int = 8) -> DataFrame:
    return spark.read.schema("u1 long, u2 long, w long, w_class int").parquet(path).where(f"w_class >= {min(t, top)} AND w >= {t}").drop("w_class")


def bucketed(df: DataFrame, table: str, by: str = "user", buckets: int = 256) -> None:
    """A table bucketed and sorted by a key, which later joins on that key read without a shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).saveAsTable(table)


def upserted(old: DataFrame, new: DataFrame, *key: str) -> DataFrame:
    """The rows of new, and those of old whose key new doesn't have."""
    return old.join(new.select(*key).distinct(), [*key], "left_anti").unionByName(new)
