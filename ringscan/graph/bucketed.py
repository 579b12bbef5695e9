"""Bucket-count filter: pairs are counted into hashed buckets first, and only pairs of full buckets are shuffled.

A bucket's count is at least the weight of any pair in it, so no edge is lost.  The first pass moves
counters only (partial counts of at most ``buckets`` rows a task).  There should be several buckets a pair, or all
are full and nothing is saved: without a number given, it follows from the counted pairs up to ``MOST``, and a list of
full buckets is sent to every task, or joined by shuffle where it is longer than ``SENT``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import keyed
from .common import weighed
from .stats import pairs_generated

MOST, SENT = 1 << 26, 1 << 22


def build(logins: DataFrame, w_min: int = 2, weight: str = "as", buckets: int | None = None) -> DataFrame:
    """Edges (u1, u2, w) of at least that weight.  More pairs than MOST buckets bear fall back to plain counting."""
    if buckets is None:
        n = pairs_generated(logins).first()["n_pairs"] or 0
        if n > MOST:
            return keyed.build(logins, w_min, weight)  # all buckets would be full
        buckets = max(1 << 10, 1 << (4 * n).bit_length())
    rows = keyed.pairs(logins, weight).withColumn("bucket", F.expr(f"CAST(pmod(xxhash64(u1, u2), {buckets}) AS INT)"))
    full = rows.groupBy("bucket").agg(F.count("*").alias("c")).where(f"c >= {w_min}").select("bucket")
    full = F.broadcast(full) if buckets <= SENT else full
    return weighed(rows.join(full, "bucket", "left_semi").select("u1", "u2", "unit"), w_min)
