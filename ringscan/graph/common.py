"""Weights of an edge (u1 < u2): distinct networks, addresses or address-days that two users share."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ringscan.components.star import checkpointed

UNIT = {"as": "asn", "ip": "ip", "ipday": "struct(ip, day)", "prefix": "shiftright(ip, 8)"}


def weighed(pairs: DataFrame, w_min: int) -> DataFrame:
    """Pairs (u1, u2, unit), repeated or not, to edges of at least that many units: the pairs move once, to their pair's place."""
    return pairs.repartition("u1", "u2").distinct().groupBy("u1", "u2").agg(F.count("*").alias("w")).where(f"w >= {w_min}")


def units(logins: DataFrame, weight: str) -> DataFrame:
    return logins.selectExpr("user", "ip", "day", f"{UNIT[weight]} AS unit").where("user IS NOT NULL AND ip IS NOT NULL").distinct()


def _packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        sink = pa.BufferOutputStream()
        with pa.ipc.new_stream(sink, b.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as w:
            w.write_batch(b)
        yield pa.RecordBatch.from_arrays([pa.array([sink.getvalue().to_pybytes()], pa.binary())], names=["rows"])


def _unpacked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for rows in b.column(0):
            yield from pa.ipc.open_stream(rows.as_buffer())


def stored(df: DataFrame) -> DataFrame:
    """df cut off from its lineage as by ``checkpointed``, but in compressed batches: records take a few bytes on disk, not some fifty."""
    return checkpointed(df.mapInArrow(_packed, "rows binary")).mapInArrow(_unpacked, df.schema)
