import random

import pytest
from pyspark.sql import functions as F

from ringscan.graph import blocks, common, keyed, moving, pruned, rowwise, selective

LOGIN = "user long, ip long, day long, asn long"


def hot_log(spark, users=300):
    pick = random.Random(5)
    rows = [(10**12 + u * u, pick.randrange(6), d, None) for u in range(users) for d in range(6)]
    rows = [(u, ip, d, ip % 4) for u, ip, d, _ in rows]
    rows += [(10**12 + u * u, 1, 0, 9) for u in range(0, users, 7)]  # a second network on one address-day
    rows += [(10**12 + u * u, 100 + u // 2, 3, u // 2 % 5) for u in range(users)]  # few users
    return spark.createDataFrame([*rows, *rows[:50], (None, 1, 1, 1), (3, None, 1, 1), (4, 1, None, 1), (5, 1, 1, None)], LOGIN)


@pytest.mark.parametrize(("weight", "w_min"), [("as", 2), ("ip", 1), ("ipday", 3)])
def test_a_hot_log_is_counted_by_ranges(spark, weight, w_min, monkeypatch):
    log = hot_log(spark)
    want = sorted(map(tuple, keyed.build(log, w_min, weight).collect()))
    sound = log.where("asn < 9")  # pruning goes by one network an address-day
    fewer = sorted(map(tuple, keyed.build(sound, w_min, weight).collect()))
    for most in (10**8, 20_000):  # one range of users, and several
        monkeypatch.setattr(blocks, "PAIRS", most)
        assert sorted(map(tuple, rowwise.build(log, w_min, weight).collect())) == want
        assert sorted(map(tuple, pruned.build(sound, w_min, weight).collect())) == fewer
    assert want


def test_small_tables_and_chunks_count_the_same(spark, monkeypatch):
    import numpy as np

    pick = np.random.default_rng(3)
    row, unit = pick.integers(0, 60, 500), pick.integers(0, 300, 500)
    cols = np.concatenate([np.sort(pick.choice(90, 12, replace=False)) for _ in range(40)])
    start = 12 * pick.integers(0, 40, 500)
    length = pick.integers(0, 13, 500)
    pairs = {(int(r), int(c), int(u)) for r, u, s, n in zip(row, unit, start, length, strict=True) for c in cols[s : s + n]}
    for w_min in (1, 2, 4):
        want = {}
        for r, c, _ in pairs:
            want[r, c] = want.get((r, c), 0) + 1
        want = {(*k, w) for k, w in want.items() if w >= w_min}
        for chunk, cells in ((1 << 19, 1 << 24), (50, 100), (1, 1)):
            monkeypatch.setattr(blocks, "CHUNK", chunk)
            monkeypatch.setattr(blocks, "CELLS", cells)
            for n_cols in (90, 90_000):  # a table of counts, and sorted pairs
                got = [x for part in blocks.counted(row, unit, start, length, cols, n_cols, w_min) for x in zip(*(a.tolist() for a in part), strict=True)]
                assert len(got) == len(set(got)) and set(got) == want


def test_a_hot_log_moves_no_list_for_each_user(spark):
    """An address-day of n users made n lists of up to n users; now a place gets one list of each range."""
    log = hot_log(spark)
    plan = rowwise.build(log)._jdf.queryExecution().toString()
    assert "MapInArrow" in plan and "explode(later" not in plan


@pytest.mark.parametrize("how", [{}, {"side": "both", "records": "whole"}, {"side": "both", "ship": 3}, {"side": "upper"}, {"ship": 1}, {"prune": "as"}, {"buckets": 64}, {"weight": "ipday"}])
def test_places_count_their_edges_and_no_pair_moves(spark, how, monkeypatch):
    log = hot_log(spark, 60).where("asn < 9")
    w_min = max(2, how.get("ship", 2))
    want = sorted(map(tuple, keyed.build(log, w_min, how.get("weight", "as")).collect()))
    monkeypatch.setattr(blocks, "RECORDS", 150)  # several tasks a place
    got = selective.build(log, w_min, parts=4, **how)
    assert sorted(map(tuple, got.collect())) == want and want
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert plan.index("MapInArrow") < plan.index("Aggregate") if how.get("side") != "both" else "MapInArrow" in plan


@pytest.mark.parametrize("sent", [200_000, 0])  # summaries to every task, or joined by their address-day
@pytest.mark.parametrize("how", [{"prune": "as"}, {"side": "both", "records": "whole"}, {"side": "upper"}, {"buckets": 64, "ship": 1}])
def test_selection_deals_records_in_parts_and_explodes_none(spark, how, sent, monkeypatch):
    log = hot_log(spark, 40).where("asn < 9").union(spark.createDataFrame([(u, 900 + i, 1, a) for u in (1, 2) for i, a in enumerate((None, 3))], LOGIN))
    want = sorted(map(tuple, keyed.build(log).collect()))
    monkeypatch.setattr(selective, "SENT", sent)
    monkeypatch.setattr(selective, "DEALT", 30)
    monkeypatch.setattr(blocks, "RECORDS", 150)
    got = selective.build(log, parts=4, **how)
    assert sorted(map(tuple, got.collect())) == want and (1, 2, 2) in want  # a network that is not known is one, too
    assert "explode" not in got._jdf.queryExecution().optimizedPlan().toString()


def test_a_user_of_many_records_is_dealt_at_once(spark, monkeypatch):
    import pyarrow as pa

    monkeypatch.setattr(selective, "DEALT", 4)
    users = [1, 2, 2] + [3] * 11 + [4, 5, 5, 6]
    got = [t["user"].to_pylist() for t in selective._by_users(pa.table({"user": users}).to_batches(max_chunksize=2))]
    assert sum(got, []) == users and len(got) > 1
    assert not any(set(a) & set(b) for i, a in enumerate(got) for b in got[:i])


@pytest.mark.parametrize(("weight", "w_min"), [("as", 2), ("ip", 1), ("ipday", 3)])
def test_the_keyed_flow_moves_every_pair_packed(spark, weight, w_min, monkeypatch):
    log = hot_log(spark, 80).union(spark.createDataFrame([(u, 900 + i, 1, a) for u in (1, 2) for i, a in enumerate((None, 3))], LOGIN))
    want = sorted(map(tuple, keyed.build(log, w_min, weight).collect()))
    for moved, paired, packed in ((10**8, 1 << 19, 1 << 22), (2_000, 100, 50)):  # one place and message a task, and many
        monkeypatch.setattr(moving, "MOVED", moved)
        monkeypatch.setattr(moving, "PAIRED", paired)
        monkeypatch.setattr(moving, "PACKED", packed)
        got = keyed.build(log, w_min, weight, local_dedup=False)
        assert sorted(map(tuple, got.collect())) == want and want
        assert "MapInArrow" in got._jdf.queryExecution().optimizedPlan().toString()  # before, each pair was a row of a shuffle


def test_messages_hold_every_pair_in_less_than_a_byte(spark):
    import pyarrow as pa

    log = spark.createDataFrame([(7 * u, ip, d, ip % 5) for u in range(400) for ip in range(2) for d in range(3)] + [(7, 1, 1, 8)], LOGIN)
    x = common.units(log, "as")
    n = blocks.totals(x.withColumn("c", x["user"] * 0 + 400))
    made, _, kind = moving.messages(x, n)
    rows = made.toArrow()
    got, size = [], 0
    for p in set(rows["place"].to_pylist()):
        own = rows.filter(pa.array([q == p for q in rows["place"].to_pylist()]))
        user, _, m, later = moving.opened(own, kind)
        got += zip(user.repeat(m).tolist(), later.tolist(), strict=True)
        size += sum(len(b) for b in own["pairs"].to_pylist())
    assert sorted(got) == sorted(map(tuple, keyed.pairs(log).select("u1", "u2").collect()))
    assert size < len(got)


def test_a_round_that_drops_nothing_is_the_last(spark, monkeypatch):
    rounds = []
    monkeypatch.setattr(pruned, "stored", lambda df: rounds.append(1) or common.stored(df))
    log = hot_log(spark, 60).where("asn < 9")
    want = pruned.survivors(log, 2, rounds=2)
    del rounds[:]
    got = pruned.survivors(log, 2, rounds=6)
    assert len(rounds) <= 4 and sorted(map(str, got.collect())) == sorted(map(str, want.collect()))


@pytest.mark.parametrize("build", [rowwise.build, pruned.build, selective.build, lambda x: keyed.build(x, local_dedup=False)])
def test_records_are_kept_in_few_bytes(spark, build):
    from pathlib import Path

    log = spark.range(40_000).selectExpr("id % 20000 AS user", "id % 7 + 50 * (id div 20000) AS ip", "DATE'2024-01-05' AS day", "id % 7 AS asn").where("user % 10 < 3")
    common.stored(log.limit(1))  # sets the folder
    top = Path(spark.sparkContext.getCheckpointDir().removeprefix("file:"))
    size = lambda: sum(p.stat().st_size for p in top.rglob("part-*"))
    before = size()
    build(log)
    assert size() - before < 40 * 12_000  # one copy of the records took 56 bytes each as rows


def test_stored_rows_come_back(spark):
    rows = spark.sql("SELECT id AS user, IF(id = 3, NULL, CONCAT('a', id)) AS ip, DATE'2024-01-05' AS day, STRUCT(id AS ip, IF(id = 2, NULL, DATE'2024-01-06') AS day) AS unit FROM range(9)")
    assert sorted(map(str, common.stored(rows).collect())) == sorted(map(str, rows.collect()))
    assert common.stored(rows.where("user < 0")).count() == 0


def test_lists_go_only_where_their_address_day_has_users_to_meet(spark):
    log = spark.createDataFrame([(u, u // 2, 1, 1) for u in range(400)] + [(5, 2, 1, 2), (9, 900, 1, 1)], LOGIN)  # two users an address-day, one with two networks, and one alone
    x = common.units(log, "as").withColumn("c", F.lit(2))
    lists, _ = blocks.sent(x, blocks.totals(x), ranges=8)
    assert lists.count() <= 2 * 200 + 1  # every list went to eight places before
    far = spark.createDataFrame([(u % 400, 7 + u % 3, u % 5, u % 4) for u in range(0, 4000, 7)], LOGIN).union(log)
    x = common.units(far, "as").withColumn("c", F.lit(2))
    got = blocks.build(x, 1, blocks.totals(x), ranges=8)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, keyed.build(far, 1).collect()))
