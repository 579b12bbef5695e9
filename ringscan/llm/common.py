"""What the corpus operators share: tables, scratch folders and small checks."""

from __future__ import annotations

import os
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Columns of the documents table, which pipeline stages keep.
DOCUMENT = ("doc_id", "text", "lang", "source", "n_chars")


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or one of our own where it is unset (local sessions)."""
    sc = spark.sparkContext
    at = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not at:
        if not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(f"/tmp/ringscan-{os.getuid()}-{sc.applicationId}")
        at = sc.getCheckpointDir()
    return at.rstrip("/")


def scratch(spark: SparkSession, name: str) -> str:
    """A new path below the shared folder."""
    return f"{shared_dir(spark)}/ringscan/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """df cut off from its lineage: written to the shared folder as Parquet, and read again."""
    spark, at = df.sparkSession, scratch(df.sparkSession, name)
    df.write.parquet(at)
    return spark.read.schema(df.schema).parquet(at)


def dropped(df: DataFrame) -> None:
    """Deletes the files of a table made by written(), once nothing reads it any more."""
    jvm = df.sparkSession.sparkContext._jvm
    for at in {os.path.dirname(p) for p in df.inputFiles() if "/ringscan/" in p}:
        path = jvm.org.apache.hadoop.fs.Path(at)
        path.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def keyed(df: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, text) only: other columns, whatever their names, don't reach an operator."""
    return df.select(F.col(key).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))


#: What a row is known by: its id, with a number for null, and the hash of its text.
ROW = ["key", "hash"]
_NO_ID = "-9223372036854775807L"


def rows(df: DataFrame) -> DataFrame:
    """(doc_id, text, key, hash).  Neither part of a row's key is ever null, and rows of one id with different texts have different ones."""
    return keyed(df).select("doc_id", "text", F.expr(f"coalesce(doc_id, {_NO_ID})").alias("key"), F.xxhash64("text").alias("hash"))


def matched(docs: DataFrame, found: DataFrame, how: str) -> DataFrame:
    """docs joined with found (key, hash, ...) by the row; docs' columns keep their names, found's must not clash with them."""
    own = docs.withColumns({"row_key_": F.expr(f"coalesce(CAST(doc_id AS BIGINT), {_NO_ID})"), "row_hash_": F.expr("xxhash64(CAST(text AS STRING))")})
    found = found.withColumnsRenamed({"key": "row_key_", "hash": "row_hash_"})
    return own.join(found, ["row_key_", "row_hash_"], how)
