from pyspark.sql import functions as F

from ringscan.catalog import QUERIES
from ringscan.simulate import strategies


def test_simulated_accounts_are_the_customers(spark, tmp_path):
    own = [7 + 3 * i for i in range(95)]  # keys with gaps, in no order
    spark.createDataFrame([(k,) for k in own[::-1]], "c_custkey long").repartition(3).write.parquet(f"{tmp_path}/customer.parquet")
    d = str(tmp_path)
    for name in ("random", "queue"):
        log = QUERIES[f"strategy_{name}_logins"](spark, d)
        assert {(r.user, r.n) for r in log.groupBy("user").agg(F.count("*").alias("n")).collect()} == {(k, 10) for k in own}
        assert log.where("ip < 0 OR ip >= 5").count() == 0
    a_day = QUERIES["strategy_queue_logins"](spark, d).groupBy("day", "ip").agg(F.collect_list("user").alias("l")).collect()
    assert {tuple(sorted(r.l)) for r in a_day} == {tuple(own[i : i + 20]) for i in range(0, 95, 20)}
    assert {r.user for r in QUERIES["strategy_single_logins"](spark, d).collect()} <= set(own)
    n = QUERIES["strategy_random_degrees"](spark, d).where("t = 1").first()
    assert n.mean_degree == round(2 * n.n_edges / 95, 4)
    assert QUERIES["random_graph_regime"](spark, d).first().n_edges < 95 * 94 / 2
    for name in ("random", "queue", "single"):
        assert QUERIES[f"transition_curve_{name}"](spark, d).count() == 5 and QUERIES[f"transition_point_{name}"](spark, d).count() == 1


def test_places_of_accounts(spark):
    own = [5, 900, 17, 3, 44, 10**9]
    assert {tuple(r) for r in strategies.placed(spark.createDataFrame([(k,) for k in own], "a long")).collect()} == {(k, i) for i, k in enumerate(sorted(own))}
