"""Simulated logins of accounts that a botmaster deals to bots, several runs side by side.

Bots keep their address.  Accounts and addresses of run r are shifted by r * SHIFT, so that all runs are
one log and one job; the run of a user is its quotient.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ringscan.components import forest, star
from ringscan.graph import rowwise

SHIFT = 10_000_000


def draw(*parts: str) -> str:
    """SQL for a 32-bit number drawn by hash from the parts."""
    return f"CAST(conv(substr(md5(concat_ws('|', {', '.join(parts)})), 1, 8), 16, 10) AS BIGINT)"


def placed(accounts: DataFrame) -> DataFrame:
    """Accounts (a) with their place from 0 on in ascending order, found range by range; no task holds them all."""
    own = star.checkpointed(accounts.select("a").repartitionByRange("a").withColumn("part", F.spark_partition_id()))
    before = own.groupBy("part").agg(F.count("*").alias("n")).selectExpr("part", "sum(n) OVER (ORDER BY part) - n AS before")  # over ranges, not accounts
    place = F.expr("before + row_number() OVER (PARTITION BY part ORDER BY a) - 1")
    return own.join(F.broadcast(before), "part").select("a", place.alias("place"))


def _run(accounts: DataFrame, runs: int) -> DataFrame:
    return accounts.selectExpr("*", f"explode(sequence(0L, {runs - 1}L)) AS run")


def random_assignment(spark: SparkSession, accounts: int | DataFrame = 10_000, bots: int = 500, days: int = 10, runs: int = 1) -> DataFrame:
    """Every account (that many, or the rows a) logs in once a day from a bot drawn at random."""
    own = spark.range(accounts).toDF("a") if isinstance(accounts, int) else accounts
    who = _run(own, runs).selectExpr("run", "a", f"explode(sequence(1, {days})) AS day")
    return who.selectExpr(f"run * {SHIFT} + a AS user", f"run * {SHIFT} + {draw('a', 'day', 'run')} % {bots} AS ip", "CAST(day AS BIGINT) AS day").withColumn("asn", F.col("ip"))


def queue_batch(spark: SparkSession, accounts: int | DataFrame = 10_000, bots: int = 500, days: int = 10, k: int = 20, runs: int = 1) -> DataFrame:
    """Accounts (that many, or the rows a) wait in a fixed order; each day the bots come in a random order, and each takes the next k once."""
    order = spark.range(runs * bots).selectExpr(f"id div {bots} AS run", f"id % {bots} AS bot").selectExpr("run", "bot", f"explode(sequence(1, {days})) AS day")
    place = F.expr(f"row_number() OVER (PARTITION BY run, day ORDER BY {draw('bot', 'day', 'run')}, bot) - 1")
    own = spark.range(accounts).selectExpr("id AS a", "id AS place") if isinstance(accounts, int) else placed(accounts)
    taken = order.withColumn("turn", place.cast("long")).join(own.selectExpr("a", f"place div {k} AS turn"), "turn")
    return taken.selectExpr(f"run * {SHIFT} + a AS user", f"run * {SHIFT} + bot AS ip", "CAST(day AS BIGINT) AS day").withColumn("asn", F.col("ip"))


def queue_single(spark: SparkSession, accounts: int | DataFrame = 10_000, bots: int = 500, days: int = 10, online: float = 60.0, service: float = 3.0, seed: int = 7, runs: int = 1) -> DataFrame:
    """One account (of that many, or of the rows a) a request: used accounts go to the queue's end, bots come as a Poisson stream (each once a day
    on average) and stay for an exponential time (minutes).  A run is one sequence of events, so runs are the groups."""

    def play(key, pdf):
        import numpy as np
        import pandas as pd

        run, queue = int(key[0]), np.sort(pdf["a"].to_numpy())
        rng = np.random.default_rng([seed, run])
        came = np.cumsum(rng.exponential(1440.0 / bots, int(bots * days * 1.3) + 50))
        came = came[came < 1440.0 * days]
        stay = rng.exponential(online, len(came))
        bot = rng.integers(0, bots, len(came))
        asks = np.maximum(1, np.ceil(stay / service)).astype(np.int64)  # at once, and after each service while online
        nth = np.arange(asks.sum()) - np.repeat(np.cumsum(asks) - asks, asks)
        at = np.repeat(came, asks) + service * nth
        order = np.argsort(at, kind="stable")
        user = queue[np.arange(len(at)) % len(queue)]  # whoever asks gets the head of the queue
        rows = {"user": run * SHIFT + user, "ip": run * SHIFT + np.repeat(bot, asks)[order], "day": at[order].astype(np.int64) // 1440 + 1}
        return pd.DataFrame(rows).drop_duplicates()

    own = spark.range(accounts).toDF("a") if isinstance(accounts, int) else accounts
    return _run(own.select("a"), runs).groupBy("run").applyInPandas(play, "user long, ip long, day long").withColumn("asn", F.col("ip"))


def edges(logins: DataFrame, w_min: int = 2, tell: str = "edges") -> DataFrame:
    """Edges by distinct addresses shared at any time, or what is told of them."""
    return rowwise.build(logins.withColumn("day", F.lit(0).cast("long")).distinct(), w_min, "ip", tell=tell)


def mean_degrees(logins: DataFrame, accounts: int = 10_000, top: int = 4) -> DataFrame:
    """Mean degree of the graph of edges of weight t and more, by t.

    Above a mean degree of one a random graph has a giant component, below it has none.
    """
    by = edges(logins, 1, "weights").withColumnRenamed("n_edges", "n")
    at = by.selectExpr(f"explode(sequence(1, {top})) AS t", "w", "n").groupBy("t").agg(F.sum(F.expr("IF(w >= t, n, 0)")).alias("n_edges"))
    return at.selectExpr("CAST(t AS BIGINT) AS t", "n_edges", f"round(2.0D * n_edges / {accounts}, 4) AS mean_degree", f"2 * n_edges > {accounts} AS above_critical")


def curve(weighted: DataFrame, top: int, runs: int = 1, t_start: int = 2) -> DataFrame:
    """(t, largest): size of the largest component at each threshold, the mean over runs; 0 where nothing is linked."""
    spark = weighted.sparkSession
    at = forest.levels(forest.max_spanning(weighted.where(f"w >= {t_start}")), t_start)
    grid = spark.range(t_start, top + 1).withColumnRenamed("id", "t")
    if at is None:  # a forest too large for one task is searched level by level
        from functools import reduce

        at = reduce(DataFrame.unionByName, [star.run(weighted.where(f"w >= {t}")).withColumn("level", F.lit(t)) for t in range(t_start, top + 1)])
    sizes = at.groupBy("level", "comp").agg(F.count("*").alias("n")).groupBy("level", F.expr(f"comp div {SHIFT}" if runs > 1 else "0").alias("run")).agg(F.max("n").alias("n"))
    mean = sizes.groupBy(F.col("level").cast("long").alias("t")).agg(F.sum("n").alias("n"))
    return grid.join(F.broadcast(mean), "t", "left").selectExpr("t", f"round(coalesce(n, 0) / {runs}, 4) AS largest")


def transition(sizes: DataFrame, accounts: int, giant: float = 0.5) -> DataFrame:
    """One row t: the highest threshold at which the largest component holds that share of the accounts."""
    return sizes.where(f"largest >= {giant * accounts}").agg(F.max("t").alias("t"))
