import pytest
from pyspark.sql import functions as F

from ringscan.detect import rings
from ringscan.simulate import planted, strategies


def _broadcasts(df) -> bool:
    df.collect()  # the plan as it ran
    return "BroadcastExchange" in df._jdf.queryExecution().executedPlan().toString()


@pytest.fixture
def folder(spark, tmp_path):
    spark.range(400).toDF("c_custkey").write.parquet(f"{tmp_path}/customer.parquet")
    return str(tmp_path)


@pytest.mark.parametrize("grain", ["size", "user_day", "user_mean"])
def test_mails_of_rings_are_not_broadcast(spark, folder, grain):
    found = spark.range(400).where("id % 5 < 2").selectExpr("id % 5 AS ring", "id AS user")
    mails = planted.emails(spark, folder)
    h = rings.histogram(found, mails) if grain == "size" else rings.emails_per_day(found, mails, grain)
    assert not _broadcasts(h)
    assert {r.ring: round(r.m, 3) for r in h.groupBy("ring").agg(F.sum("mass").alias("m")).collect()} == {0: 1.0, 1: 1.0}


def test_mail_means_are_not_broadcast(spark, folder):
    tree = spark.range(400).selectExpr("2 AS level", "id % 5 AS comp", "CAST(NULL AS BIGINT) AS parent", "80L AS size", "id AS user")
    nodes = rings.scores(tree, planted.emails(spark, folder))
    assert not _broadcasts(nodes)
    assert {r.comp: r.s1 for r in nodes.collect()} == {0: 1.0, 1: 1.0, 2: 0.0, 3: 0.0, 4: 0.0}


def test_simulated_logs_are_not_broadcast(spark, folder):
    own = spark.read.parquet(f"{folder}/customer.parquet").selectExpr("c_custkey AS a")
    for log in (strategies.random_assignment(spark, own, 20), strategies.queue_single(spark, own, 20, runs=2)):
        found = strategies.edges(log)
        assert not _broadcasts(found)
        seen = {}
        for r in log.select("user", "ip").distinct().collect():
            seen.setdefault(r.user, set()).add(r.ip)
        some = found.limit(50).collect()
        assert some and all(r.w == len(seen[r.u1] & seen[r.u2]) for r in some)


def test_degrees_from_counts_by_weight(spark, folder):
    own = spark.read.parquet(f"{folder}/customer.parquet").selectExpr("c_custkey AS a")
    log = strategies.random_assignment(spark, own, 20)
    w = [r.w for r in strategies.edges(log, 1).collect()]
    assert {r.t: r.n_edges for r in strategies.mean_degrees(log, 400).collect()} == {t: sum(x >= t for x in w) for t in range(1, 5)}
