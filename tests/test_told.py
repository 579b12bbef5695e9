import pytest
from test_blocks import hot_log

from ringscan.graph import blocks, keyed, pruned, rowwise, stats


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("pairs", [10**8, 20_000])  # one range of users, and several
@pytest.mark.parametrize("builder", [pruned.build, rowwise.build])
def test_places_tell_degrees(spark, monkeypatch, pairs, builder):
    monkeypatch.setattr(blocks, "PAIRS", pairs)
    log = hot_log(spark).where("asn < 9")
    for w_min in (2, 4):
        want = keyed.build(log, w_min)
        got = builder(log, w_min, tell="degrees")
        assert rows(got) == rows(stats.degrees(want)) and got.columns == ["user", "degree"]
        assert "explode(array(u1" not in got._jdf.queryExecution().toString()


def test_a_log_of_few_pairs_tells_the_same(spark):
    log = hot_log(spark).where("ip >= 100")
    assert rows(rowwise.build(log, 1, tell="degrees")) == rows(stats.degrees(keyed.build(log, 1)))


def test_months_send_no_edges(spark, monkeypatch):
    from ringscan.catalog import QUERIES

    monkeypatch.setattr(rowwise, "HOT", 0)
    got = QUERIES["month_overlap"](spark, "/root/testdata/sf0.001")
    assert "MapInArrow" in (plan := got._jdf.queryExecution().toString()) and "explode(array(u1" not in plan
    monkeypatch.setattr(rowwise, "HOT", 10**9)
    assert rows(got) == rows(QUERIES["month_overlap"](spark, "/root/testdata/sf0.001"))


@pytest.mark.parametrize("most", [10**8, 20_000])
def test_a_table_function_counts_places(spark, monkeypatch, most):
    from ringscan.sql import register

    monkeypatch.setattr(blocks, "PAIRS", most)
    log = hot_log(spark).where("asn < 9")
    for w_min in (1, 3):
        got = register.edges(log, w_min)
        assert rows(got) == rows(keyed.build(log, w_min))
        assert "ring_edges" in got._jdf.queryExecution().toString().lower() or "RingEdges" in got._jdf.queryExecution().toString()
    assert rows(register.edges(log.where("user IS NULL"))) == []


@pytest.mark.parametrize("most", [10**8, 20_000])
def test_places_tell_weights(spark, monkeypatch, most):
    monkeypatch.setattr(blocks, "PAIRS", most)
    log = hot_log(spark).where("asn < 9")
    named = log.selectExpr("user", "concat('a', ip) AS ip", "day", "concat('n', asn) AS asn")
    want = rows(stats.weight_distribution(keyed.build(log, 1)))
    for x in (log, named):
        got = rowwise.build(x, 1, tell="weights")
        assert rows(got) == want and "u1" not in got._jdf.queryExecution().toString()


@pytest.mark.parametrize(("most", "gather", "levels"), [(10**8, 10**6, 24), (20_000, 500, 24), (20_000, 500, 1)])
def test_places_tell_forests(spark, monkeypatch, most, gather, levels):
    """A place drops what its own heavier edges join already; the forest of all is the same."""
    from ringscan.components import forest, local

    monkeypatch.setattr(blocks, "PAIRS", most)
    log = hot_log(spark).where("asn < 9")
    every = pruned.build(log)
    want = rows(forest.max_spanning(every))
    monkeypatch.setattr(local, "GATHER", gather)
    monkeypatch.setattr(blocks, "LEVELS", levels)
    few = pruned.build(log, tell="forest")
    assert rows(forest.max_spanning(few)) == want
    assert set(rows(few)) <= set(rows(every)) and few.count() < every.count()
