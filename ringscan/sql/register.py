"""Table functions over one key's rows: SELECT * FROM ring_pairs(TABLE(logins) PARTITION BY (ip, day))."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udtf, udtf

from ringscan.components.star import checkpointed
from ringscan.graph import blocks
from ringscan.graph.common import units


@udtf(returnType="u1: bigint, u2: bigint, unit: bigint")
class RingPairs:
    """The pairs of users of one address-day (columns user and asn), each with the network."""

    def __init__(self):
        self.users = {}

    def eval(self, row):
        if row["user"] is not None:
            self.users[row["user"]] = row["asn"]

    def terminate(self):
        from itertools import combinations

        for a, b in combinations(sorted(self.users), 2):
            yield a, b, self.users[a]


@arrow_udtf(returnType="u1: bigint, u2: bigint, w: bigint")
class RingEdges:
    """The edges of one place from its lists (``blocks.sent``) that have w_min units and more; users are told from ``least`` on."""

    def __init__(self):
        self.lists, self.how = [], None

    def eval(self, lists, w_min, least):
        self.lists.append(lists)
        self.how = self.how or (w_min[0].as_py(), least[0].as_py())

    def terminate(self):
        import pyarrow as pa

        if self.lists:
            for batch in blocks.places(*self.how)(iter(self.lists)):
                yield pa.Table.from_batches([batch])


@udtf(returnType="ip: bigint, start: date, until: date")
class AnomalyWindows:
    """The anomaly windows of one address (columns ip, day, y of its whole series) at a given absolute bound."""

    def __init__(self):
        self.rows, self.bound, self.ip = [], None, None

    def eval(self, row, delta_e: float):
        self.ip, self.bound = row["ip"], float(delta_e)
        self.rows.append((row["day"], row["y"]))

    def terminate(self):
        import datetime

        state = None
        s = p = base = start = None
        for day, y in sorted(self.rows):
            if state is not None:
                alarm = y - s > self.bound and y / max(s, 1.0) > 4
                if start is not None and y <= base:
                    yield self.ip, start, day
                    start = None
                if start is None and alarm:
                    base, start = p, day
                s = 0.5 * y + 0.5 * s
            else:
                state, s = True, float(y)
            p, last = y, day
        if start is not None:
            yield self.ip, start, last + datetime.timedelta(days=1)


def register(spark: SparkSession) -> None:
    spark.udtf.register("ring_pairs", RingPairs)
    spark.udtf.register("ring_edges", RingEdges)
    spark.udtf.register("anomaly_windows", AnomalyWindows)


def edges(logins: DataFrame, w_min: int = 2, weight: str = "as") -> DataFrame:
    """Edges (u1, u2, w) by ``ring_edges``: a call counts a place's pairs, where ``ring_pairs`` makes all pairs of a key as rows."""
    register(spark := logins.sparkSession)
    x = checkpointed(units(logins, weight))
    shared = x.groupBy("ip", "day").agg(F.count("*").alias("c")).where("c > 1")
    n = blocks.totals(records := x.join(shared, ["ip", "day"]))
    if not n["n"]:
        return x.selectExpr("user AS u1", "user AS u2", "1L AS w").limit(0)
    lists, _ = blocks.sent(records, n)
    return spark.sql(f"SELECT u1, u2, w FROM ring_edges(TABLE({{l}}) PARTITION BY (place), {w_min}L, {n['least']}L)", l=lists)
