"""Time and bytes of a materialised step, from the session's own status store."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def _stages(spark: SparkSession) -> dict[tuple[int, int], tuple[int, int, int]]:
    sc = spark.sparkContext
    store, empty = sc._jsc.sc().statusStore(), sc._jvm.java.util.ArrayList()
    made = sc._gateway.new_array(sc._jvm.double, 0)
    out = {}
    stages = store.stageList(empty, False, False, made, empty)
    for i in range(stages.size()):
        s = stages.apply(i)
        out[(s.stageId(), s.attemptId())] = (s.shuffleWriteBytes(), s.shuffleWriteRecords(), s.diskBytesSpilled())
    return out


def timed(spark: SparkSession, step: Callable[[], DataFrame]) -> dict[str, float]:
    """Seconds, shuffled megabytes and rows, and spilled megabytes of running a step's result to its end."""
    before, began = _stages(spark), time.time()
    step().write.format("noop").mode("overwrite").save()
    took = time.time() - began
    new = [v for k, v in _stages(spark).items() if k not in before]
    return {"sec": round(took, 3), "shuffle_mb": round(sum(x[0] for x in new) / 1e6, 3), "shuffle_rows": sum(x[1] for x in new), "spill_mb": round(sum(x[2] for x in new) / 1e6, 3)}


def task_seconds(spark: SparkSession, step: Callable[[], DataFrame]) -> dict[str, float]:
    """Of the longest stage of running a step: tasks, and the least, mean and most seconds of one."""
    before = _stages(spark)
    step().write.format("noop").mode("overwrite").save()
    store, best = spark.sparkContext._jsc.sc().statusStore(), {"tasks": 0, "least": 0.0, "mean": 0.0, "most": 0.0}
    for stage, attempt in _stages(spark).keys() - before.keys():
        tasks = store.taskList(stage, attempt, 1 << 20)
        took = [t.duration().get() / 1000 for t in (tasks.apply(i) for i in range(tasks.size())) if t.duration().isDefined()]
        if sum(took) > best["tasks"] * best["mean"]:
            best = {"tasks": len(took), "least": min(took), "mean": round(sum(took) / len(took), 3), "most": max(took)}
    return best


#: Settings of a session builder that compress what moves (fixed at start: they can't be changed in a running session).
COMPRESSION = {"off": {"spark.shuffle.compress": "false", "spark.shuffle.spill.compress": "false"}, "lz4": {"spark.io.compression.codec": "lz4"}, "zstd": {"spark.io.compression.codec": "zstd"}}


def profile(compress: str = "zstd") -> dict[str, str]:
    """Settings to hand to a session builder."""
    return {"spark.sql.adaptive.enabled": "true", "spark.sql.adaptive.skewJoin.enabled": "true", **COMPRESSION[compress]}
