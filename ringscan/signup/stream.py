"""The detector on a stream of signups: one small state an address, and a day is judged once the watermark has passed it."""

from __future__ import annotations

import datetime
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

OUT = "ip long, day date, y long, s double, alarm boolean, open_since date"
#: Forecast, last count, last judged day, level and start of the open window, and the days not judged yet with their counts.
STATE = "s double, p double, day date, base double, since date, days array<date>, counts array<long>"


def daily(stream: DataFrame, watermark: str = "1 day") -> DataFrame:
    """(ip, day, y) of closed days: a day is given out once the watermark has passed it; later rows are dropped."""
    at = stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)
    return at.groupBy("ip", F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("y")).selectExpr("ip", "CAST(w.start AS DATE) AS day", "y")


def stepped(state: tuple | None, day, y: int, alpha: float, eps: float, delta_e: float, delta_r: float) -> tuple[tuple, tuple]:
    """One day of one address: (new state, (forecast, alarm, open since)).  Days without signups since the last one count as 0."""
    if state is None:
        return (float(y), float(y), day, None, None), (None, False, None)
    s, p, last, base, since = state
    gap = (day - last).days
    for i in range(1, gap + 1):
        v = float(y) if i == gap else 0.0
        told = s  # the forecast of this day is of the days before it
        if since is not None and v <= base:
            since = base = None
        alarm = v - told > delta_e and v / max(told, eps) > delta_r
        if since is None and alarm:
            since, base = day, p
        s, p = alpha * v + (1 - alpha) * told, v
    return (s, p, day, base, since), (told, alarm, since)


def alarms(stream: DataFrame, delta_e: float, watermark: str = "1 day", alpha: float = 0.5, eps: float = 1.0, delta_r: float = 4.0) -> DataFrame:
    """(ip, day, y, s, alarm, open_since) of each day with signups (ip, ts), in append mode; rows of judged days are dropped."""

    def follow(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        *own, days, counts = state.get if state.exists else (None,) * 7
        now = tuple(own) if own[2] is not None else None
        waiting = dict(zip(days or (), counts or (), strict=True))
        for part in parts:
            for day, n in part["ts"].dt.date.value_counts().items():
                if now is None or day > now[2]:
                    waiting[day] = waiting.get(day, 0) + int(n)
        passed = datetime.datetime.fromtimestamp(max(0, state.getCurrentWatermarkMs()) / 1000, datetime.UTC).date()
        rows = []
        for day in sorted(d for d in waiting if d < passed):
            y = waiting.pop(day)
            now, (s, alarm, since) = stepped(now, day, y, alpha, eps, delta_e, delta_r)
            rows.append((key[0], day, y, s, alarm, since))
        left = sorted(waiting)
        state.update((*(now or (None,) * 5), left, [waiting[d] for d in left]))
        if left:
            end = datetime.datetime.combine(left[0], datetime.time(), datetime.UTC) + datetime.timedelta(days=1)
            state.setTimeoutTimestamp(max(int(end.timestamp() * 1000), state.getCurrentWatermarkMs() + 1))
        if rows:
            yield pd.DataFrame(rows, columns=["ip", "day", "y", "s", "alarm", "open_since"])

    at = stream.select("ip", F.col("ts").cast("timestamp").alias("ts")).withWatermark("ts", watermark)
    return at.groupBy("ip").applyInPandasWithState(follow, OUT, STATE, "append", GroupStateTimeout.EventTimeTimeout)
