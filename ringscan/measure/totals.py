"""What was detected, in numbers."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def totals(signup_users: DataFrame, graph_users: DataFrame, signup_ips: DataFrame, graph_ips: DataFrame) -> DataFrame:
    """One row: users and addresses that either component found, and those that both did."""

    def joint(a: DataFrame, b: DataFrame, col: str, name: str) -> DataFrame:
        both = a.select(col, F.lit(1).alias("a")).distinct().join(b.select(col, F.lit(1).alias("b")).distinct(), col, "full")
        return both.agg(F.count("*").alias(f"n_{name}"), F.count(F.expr("IF(a = 1 AND b = 1, 1, NULL)")).alias(f"n_{name}_both"))

    return joint(signup_users, graph_users, "user", "users").crossJoin(joint(signup_ips, graph_ips, "ip", "ips"))  # one row each


def ring_totals(members: DataFrame, ips: DataFrame) -> DataFrame:
    """One row: rings, their accounts, and their addresses."""
    a = members.agg(F.countDistinct("ring").alias("n_rings"), F.countDistinct("user").alias("n_accounts"))
    return a.crossJoin(ips.agg(F.countDistinct("ip").alias("n_ips")))


def group_sizes(members: DataFrame) -> DataFrame:
    """(rank, ring, size): rings from the largest on."""
    n = members.groupBy("ring").agg(F.count("*").alias("size"))
    return n.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("size"), "ring")).cast("long"))  # over rings, not users


def peakness_over(s2: DataFrame, level: float = 0.6) -> DataFrame:
    """One row: rings, those with a peakness above the level, and their share."""
    return s2.agg(F.count("*").alias("n_rings"), F.count(F.expr(f"IF(s2 > {level}, 1, NULL)")).alias("n_peaked")).selectExpr("*", "round(try_divide(n_peaked, n_rings), 6) AS share")


def base_rate(emails: DataFrame, per_day: float = 3) -> DataFrame:
    """One row: users with mails, those with more than that many a day on the mean, and their share."""
    from ringscan.detect.rings import mail_means

    n = mail_means(emails).agg(F.count("*").alias("n_users"), F.count(F.expr(f"IF(m > {per_day}, 1, NULL)")).alias("n_many"))
    return n.selectExpr("*", "round(try_divide(n_many, n_users), 6) AS share")


def accounts_per_bot(logins: DataFrame, accounts: DataFrame) -> DataFrame:
    """(day, n_accounts, n_ips, ratio): the accounts' users and addresses of each day."""
    a_day = logins.join(accounts.select("user").distinct(), "user", "left_semi").groupBy("day").agg(F.countDistinct("user").alias("n_accounts"), F.countDistinct("ip").alias("n_ips"))
    return a_day.selectExpr("*", "round(n_accounts / n_ips, 6) AS ratio")


def prefilter_gain(before: DataFrame, after: DataFrame) -> DataFrame:
    """One row: users and records before and after a filter."""
    n = lambda df, at: df.agg(F.countDistinct("user").alias(f"users_{at}"), F.count("*").alias(f"rows_{at}"))
    return n(before, "before").crossJoin(n(after, "after"))
