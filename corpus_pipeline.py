"""A corpus pipeline over documents: each stage reads all that its predecessor kept.

Rows are known by their id and text.  Null and empty texts and null ids pass every filter as rows without words do
(of repeated rows near-dedup keeps one), and end as pieces that hold the end id alone; an empty table gives no pieces; other
columns of the table don't take part.  No SQL expresses the toxicity scores and the token ids: ``tests/llm/test_pipeline.py``
compares the stages with plain Python versions instead.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ringscan.llm import common, decontaminate, neardup, packing, substrings, toxicity

STAGES = [
    ("toxicity", toxicity.stage),
    ("near_dedup", neardup.stage),
    ("substring_dedup", substrings.stage),
    ("decontaminate", decontaminate.stage),
    ("packing", packing.stage),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies the stages to documents; each result but the last is written to the shared folder and read again."""
    docs = common.table(spark, sf_dir, "documents").select(*common.DOCUMENT)
    for i, (name, step) in enumerate(STAGES):
        docs = step(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = common.written(docs, name)
    return docs
