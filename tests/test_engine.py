from itertools import combinations

import pytest

from ringscan.components import star
from ringscan.detect import rings
from ringscan.graph import keyed, pruned, selective
from ringscan.signup import ewma


def brute(rows, w_min):
    keys = {}
    for u, ip, day, asn in rows:
        keys.setdefault(u, {})[(ip, day)] = asn
    out = set()
    for a, b in combinations(sorted(keys), 2):
        w = len({keys[a][k] for k in keys[a] if k in keys[b]})
        if w >= w_min:
            out.add((a, b, w))
    return out


ROWS = [(u, (u * u + d * 3) % 7, d, ((u * u + d * 3) % 7) % 4) for u in range(25) for d in range(6)]


@pytest.mark.parametrize("build", [keyed.build, pruned.build, selective.build, lambda x: selective.build(x, side="both", records="whole"), lambda x: selective.build(x, parts=3, side="upper")])
def test_builders_equal_brute_force(spark, build):
    log = spark.createDataFrame(ROWS + ROWS[:5], "user long, ip long, day long, asn long")
    assert {tuple(r) for r in build(log).collect()} == brute(ROWS, 2)


def test_components(spark):
    e = spark.createDataFrame([(1, 2), (2, 3), (9, 8), (8, 7)], "u1 long, u2 long")
    assert {tuple(r) for r in star.run(e).collect()} == {(1, 1), (2, 1), (3, 1), (7, 7), (8, 7), (9, 7)}


def test_worked_tree_gives_a_d_e(spark):
    nodes = [(2, 0, None, 1000), (3, 1, 0, 500), (3, 2, 0, 490), (4, 3, 1, 450), (4, 4, 2, 240), (4, 5, 2, 230)]
    tree = spark.createDataFrame(nodes, "level int, comp long, parent long, size long")
    assert {tuple(r) for r in rings.grouped(tree).collect()} == {(3, 1), (4, 4), (4, 5)}


def test_forecast_by_hand(spark):
    s = spark.sql("SELECT 1L AS ip, date_add(DATE'2024-01-01', CAST(id AS INT)) AS day, element_at(array(2L, 4L, 0L, 20L), CAST(id AS INT) + 1) AS y FROM range(4)")
    assert [(r.y, r.s, r.r) for r in ewma.forecast(s).orderBy("day").collect()] == [(4, 2.0, 2.0), (0, 3.0, 0.0), (20, 1.5, 20 / 1.5)]


def test_bucket_filter_loses_no_edge(spark):
    from ringscan.graph import bucketed, keyed

    rows = [(u, ip, d, ip % 5) for u in range(12) for ip in range(8) for d in range(2) if (u * ip + d) % 3 != 1]
    logins = spark.createDataFrame([*rows, *rows[:9], (None, 1, 1, 1)], "user long, ip long, day long, asn long")
    for weight in ("as", "ip", "ipday"):
        want = sorted(map(tuple, keyed.build(logins, 2, weight).collect()))
        # few buckets let more pairs through, never fewer edges
        assert all(sorted(map(tuple, bucketed.build(logins, 2, weight, b).collect())) == want for b in (1, 16, 1 << 20))
        assert want
    assert bucketed.build(logins.limit(0)).count() == 0
