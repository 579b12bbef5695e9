import datetime
import random
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from ringscan import cleaning, features, sinks
from ringscan.components import forest, merge, star
from ringscan.detect import baselines, rings
from ringscan.graph import brute, bucketed, combine, keyed, planner, prefilter, pruned, rowwise, selective, stream, summary
from ringscan.measure import cost
from ringscan.respond import actions
from ringscan.signup import ewma
from ringscan.simulate import random_graph, strategies
from ringscan.validate import checks

EDGE = "u1 long, u2 long, w long"
LOGIN = "user long, ip long, day long, asn long"


def pairs(seed, n, m, top=6):
    pick = random.Random(seed)
    got = {tuple(sorted(pick.sample(range(n), 2))) for _ in range(m)}
    return [(a, b, pick.randrange(1, top)) for a, b in sorted(got)]


def components(edges):
    root = {}

    def find(x):
        root.setdefault(x, x)
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for a, b, *_ in edges:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    return {x: find(x) for x in root}


@pytest.mark.parametrize("run", [star.run, lambda e: star.run(e, small=0), merge.single, merge.run, lambda e: merge.run(e, parts=5, fan_in=5), lambda e: merge.run(e, parts=3)])
def test_components_equal_union_find(spark, run):
    e = pairs(1, 400, 300)
    df = spark.createDataFrame([*e, *((b, a, w) for a, b, w in e[:50]), (7, 7, 1)], EDGE).repartition(7)
    assert {r.user: r.comp for r in run(df).collect()} == components(e)
    assert run(df.limit(0)).count() == 0


def test_shuffled_chain_by_star_rounds_alone(spark):
    ids = list(range(1, 1501))
    random.Random(3).shuffle(ids)
    e = spark.createDataFrame(list(zip(ids, ids[1:], strict=False)), "u1 long, u2 long")
    assert {r.comp for r in star.stars(e.selectExpr("least(u1, u2) AS u1", "greatest(u1, u2) AS u2")).selectExpr("u1 AS comp").collect()} == {1}


def test_isolated_users_are_components_of_their_own(spark):
    e = spark.createDataFrame([(1, 2, 1)], EDGE)
    users = spark.createDataFrame([(1,), (5,), (5,), (None,)], "user long")
    assert {tuple(r) for r in star.run(e, include=users).collect()} == {(1, 1), (2, 1), (5, 5)}


def test_forest_has_the_components_of_every_threshold(spark):
    e = pairs(2, 300, 900)
    own = [tuple(r) for r in forest.max_spanning(spark.createDataFrame(e, EDGE).repartition(6)).collect()]
    assert len(own) == len(components(e)) - len(set(components(e).values()))
    for t in range(1, 6):
        assert components([x for x in own if x[2] >= t]) == components([x for x in e if x[2] >= t])


@pytest.mark.parametrize("engine", ["forest", "levels"])
def test_tree_engines_agree(spark, engine):
    e = pairs(4, 200, 700)
    got = {(r.level, r.user): (r.comp, r.size, r.parent) for r in rings.hierarchy(spark.createDataFrame(e, EDGE), 5, engine=engine).collect()}
    want, before = {}, {}
    for t in range(2, 6):
        now = components([x for x in e if x[2] >= t])
        sizes = {c: sum(v == c for v in now.values()) for c in set(now.values())}
        want |= {(t, u): (c, sizes[c], before.get(u)) for u, c in now.items() if sizes[c] > 5}
        before = now
    assert got == want


def test_empty_edges_have_no_tree(spark):
    none = spark.createDataFrame([], EDGE)
    assert rings.hierarchy(none).count() == 0 and rings.grouped(rings.scores(rings.hierarchy(none), spark.createDataFrame([], "user long, day long, n long, size long"))).count() == 0


def nodes(spark, rows):
    return spark.createDataFrame(rows, "level int, comp long, parent long, size long")


def test_a_pruned_parent_makes_its_child_a_root_and_chains_end_at_the_top_or_the_leaf(spark):
    tree = nodes(spark, [(3, 1, 0, 500), (4, 2, 1, 400), (5, 3, 2, 300), (3, 9, 0, 100)])
    assert {tuple(r) for r in rings.grouped(tree).collect()} == {(3, 1), (3, 9)}
    assert {tuple(r) for r in rings.grouped(tree, chain="leaf").collect()} == {(5, 3), (3, 9)}
    small = nodes(spark, [(2, 0, None, 1000), (3, 1, 0, 900), (3, 2, 0, 30)])
    assert {tuple(r) for r in rings.grouped(small).collect()} == {(2, 0)}


ROWS = [(u, (u * u + d * 3) % 7, d, ((u * u + d * 3) % 7) % 4) for u in range(25) for d in range(6)]


@pytest.mark.parametrize("build", [brute.build, bucketed.build, rowwise.build, planner.build, lambda x: pruned.build(x, block=3), lambda x: rowwise.build(x, block=2), lambda x: rowwise.build(x, weight="as", block=1), lambda x: keyed.build(x, local_dedup=False), lambda x: selective.build(x, ship=1), lambda x: selective.build(x, prune="as", parts=5), lambda x: selective.build(x, buckets=3, parts=5), lambda x: selective.build(x, buckets=3, side="both", records="whole")])
def test_more_builders_equal_all_pairs(spark, build):
    keys = {}
    for u, ip, day, asn in ROWS:
        keys.setdefault(u, {})[ip, day] = asn
    want = {(a, b, w) for a, b in combinations(sorted(keys), 2) if (w := len({keys[a][k] for k in keys[a] if k in keys[b]})) >= 2}
    log = spark.createDataFrame([*ROWS, *ROWS[:5], (None, 1, 1, 1), (3, None, 1, 1)], LOGIN)
    assert {tuple(r) for r in build(log).collect()} == want
    assert build(log.limit(0)).count() == 0


def test_more_users_than_brute_force_takes_are_refused(spark):
    with pytest.raises(ValueError):
        brute.build(spark.range(6000).selectExpr("id AS user", "1L AS ip", "1L AS day", "1L AS asn"))


def test_prefilter_and_combination(spark):
    log = spark.createDataFrame([(1, 1, 1, 1), (1, 2, 1, 2), (2, 1, 1, 1), (2, 3, 1, 1)], LOGIN)
    assert {r.user for r in prefilter.multi_as(log).collect()} == {1}
    a, b = spark.createDataFrame([(1, 2, 1), (1, 3, 2)], EDGE), spark.createDataFrame([(1, 2, 1), (2, 3, 1)], EDGE)
    assert {tuple(r) for r in combine.combined([a, b]).collect()} == {(1, 2, 2), (1, 3, 2)}
    assert {tuple(r) for r in combine.combined([a, b], "max", 1).collect()} == {(1, 2, 1), (1, 3, 2), (2, 3, 1)}


def test_merge_modes_agree(spark):
    s = spark.createDataFrame([(p, ip, 1) for p in range(10) for ip in range(p + 1)], "pid long, ip long, day long")
    got = [sorted((r.ip, tuple(r.pids)) for r in summary.merge(s, m).collect()) for m in ("shuffle", "tree", "single")]
    assert got[0] == got[1] == got[2] and got[0][9] == (9, (9,))


def test_edges_grow_with_the_stream_and_retries_change_nothing(spark, tmp_path):
    log = spark.createDataFrame([(u, ip, datetime.date(2024, 1, 1 + d), asn) for u, ip, d, asn in ROWS], "user long, ip long, day date, asn long")
    parts = [log.where(f"pmod(user * 7 + day(day), 3) = {i}") for i in range(3)]
    folder = str(tmp_path / "edges")
    for i, part in enumerate(parts):
        stream.take(part, i, folder)
    stream.take(parts[1], 1, folder)
    assert sorted(map(tuple, stream.edges(spark, folder).collect())) == sorted(map(tuple, keyed.build(log).collect()))


def test_streaming_query_adds_files(spark, tmp_path):
    log = spark.createDataFrame([(u, ip, datetime.date(2024, 1, 1 + d), asn) for u, ip, d, asn in ROWS], "user long, ip long, day date, asn long")
    log.repartition(3).write.parquet(str(tmp_path / "in"))
    source = spark.readStream.schema(log.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    query = stream.follow(source, str(tmp_path / "out"), str(tmp_path / "state")).trigger(availableNow=True).start()
    query.awaitTermination()
    assert sorted(map(tuple, stream.edges(spark, str(tmp_path / "out")).collect())) == sorted(map(tuple, keyed.build(log).collect()))


def series(spark, *counts):
    rows = [(ip, datetime.date(2024, 1, 1) + datetime.timedelta(i), y) for ip, ys in enumerate(counts) for i, y in enumerate(ys)]
    return spark.createDataFrame(rows, "ip long, day date, y long")


def flat_history(spark):
    """A log whose bound is 2."""
    return spark.createDataFrame([(i, i, datetime.date(2023, 1, 1)) for i in range(10)], "user long, ip long, day date")


def days(spark, *counts, **how):
    w = ewma.windows(series(spark, *counts), flat_history(spark), **how)
    return sorted((r.ip, r.start.day, r.until.day, r.days) for r in w.collect())


def test_windows_close_at_the_old_level_and_at_the_end_of_the_log(spark):
    assert days(spark, [1, 1, 30, 30, 1, 1], [1, 1, 1, 1, 1, 40], [1, 1, 1, 1, 1, 1]) == [(0, 3, 5, 2), (1, 6, 7, 1)]
    # a level that never comes back: open until the log's end; an alarm inside a window opens no second one
    assert days(spark, [1, 30, 5, 200, 200, 200]) == [(0, 2, 7, 5)]
    assert days(spark, [2, 2, 40, 1, 1, 50, 1]) == [(0, 3, 4, 1), (0, 6, 7, 1)]
    assert days(spark, [5]) == []


def test_frozen_forecasts_and_other_levels(spark):
    ramp = [0, 0, 20, 3, 3, 0]
    assert days(spark, ramp) == [(0, 3, 6, 3)] and days(spark, ramp, freeze=True) == [(0, 3, 6, 3)]
    assert days(spark, [4, 0, 20, 2, 0], level="forecast") == [(0, 3, 4, 1)] and days(spark, [4, 0, 20, 2, 0]) == [(0, 3, 5, 2)]


def test_forecast_engines_agree_and_a_slow_build_up_never_alarms(spark):
    pick = random.Random(1)
    s = series(spark, [pick.randrange(50) for _ in range(200)], [3] * 20, [round(5 * 1.2**i) for i in range(30)])
    got = [sorted((r.ip, r.day, r.y, round(r.s, 9)) for r in ewma.forecast(s, engine=e).collect()) for e in ("fold", "window", "pandas")]
    assert got[0] == got[1] == got[2]
    assert not [r for r in ewma.alarms(s, flat_history(spark)).collect() if r.ip == 2]


def test_a_day_of_the_stream_is_judged_like_a_day_of_the_log(spark):
    from ringscan.signup.stream import stepped

    start = datetime.date(2024, 1, 1)
    for counts in ([1, 1, 30, 30, 1, 1, 0, 0, 9, 90], [0, 5, 0, 0, 60, 60, 1]):
        batch = {r.day: (r.s, r.e > 2 and r.r > 4) for r in ewma.forecast(series(spark, counts)).collect()}
        state = None
        for i, y in enumerate(counts):
            if y or state is None:
                state, (s, alarm, _) = stepped(state, start + datetime.timedelta(i), y, 0.5, 1.0, 2.0, 4.0)
                if i:
                    assert (s, alarm) == batch[start + datetime.timedelta(i)]


def test_streamed_signups_raise_the_alarm(spark, tmp_path):
    from ringscan.signup import stream as signups

    for part in (((1, 1), (2, 1), (3, 30), (4, 1)), ((9, 1),), ((20, 1),), ((21, 1),)):
        rows = [(f"2024-01-{d:02d} 0{i % 10}:00:00", 7) for d, n in part for i in range(n)]
        spark.createDataFrame(rows, "ts string, ip long").selectExpr("CAST(ts AS timestamp) AS ts", "ip").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    source = spark.readStream.schema("ts timestamp, ip long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    for name, df in (("alarm_rows", signups.alarms(source, 2.0)), ("daily_rows", signups.daily(source))):
        df.writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    got = {(r.day.day, r.y, r.alarm, r.open_since and r.open_since.day) for r in spark.table("alarm_rows").collect()}
    assert {(1, 1, False, None), (2, 1, False, None), (3, 30, True, 3), (4, 1, False, None), (9, 1, False, None)} <= got
    assert {(1, 1), (2, 1), (3, 30), (4, 1), (9, 1)} <= {(r.day.day, r.y) for r in spark.table("daily_rows").collect()}


def test_strategies_have_the_published_transitions(spark):
    for log, at in ((strategies.random_assignment, 3), (strategies.queue_batch, 2), (strategies.queue_single, 3)):
        curve = strategies.curve(strategies.edges(log(spark)), 6)
        assert strategies.transition(curve, 10_000).first()["t"] == at, log.__name__


def test_runs_are_averaged(spark):
    small = strategies.queue_batch(spark, accounts=400, bots=20, days=5, runs=3)
    sizes = [{r.t: r.largest for r in strategies.curve(strategies.edges(small.where(f"user div {strategies.SHIFT} = {i}")), 5).collect()} for i in range(3)]
    mean = {r.t: r.largest for r in strategies.curve(strategies.edges(small), 5, runs=3).collect()}
    assert mean == {t: round(sum(s[t] for s in sizes) / 3, 4) for t in mean}


def test_random_graphs_on_both_sides_of_the_critical_degree(spark):
    for degree in (0.5, 2.0):
        e = random_graph.gnp(spark, 3000, degree / 3000)
        row = random_graph.regime(e, 3000).first()
        assert abs(row.mean_degree - degree) < 0.15 and row.above_critical == (degree > 1)
        assert e.where("u1 >= u2 OR u2 >= 3000").count() == 0 and e.distinct().count() == e.count()
        largest = star.run(e).groupBy("comp").count().agg(F.max("count")).first()[0]
        assert (largest > 1500) == (degree > 1)
    assert random_graph.gnp(spark, 10, 0.0).count() == 0


def test_names_of_one_shape_are_one_template(spark):
    m = spark.createDataFrame([(1, i) for i in range(4)], "ring long, user long")
    n = spark.createDataFrame([(0, "xqzt1"), (1, "xmnp2"), (2, "xklo3"), (3, "somebody.else")], "user long, name string")
    assert checks.naming(m, n).first().score == 0.75 and checks.naming_fp(m, n).first().n_off == 1
    assert checks.naming_fp(m, n, k=2).first().n_off == 0
    assert checks.naming(m, n, "prefix").first().score == 0.25 and checks.naming(m, n, "runs").first().score == 0.75


def test_validation_by_hand(spark):
    users = lambda *u: spark.createDataFrame([(x,) for x in u], "user long")
    assert tuple(checks.overlap(users(1, 2, 3, 3), users(3, 4)).first()) == (3, 2, 1, 0.333333, 0.666667, 0.5)
    assert tuple(checks.overlap(users(1).limit(0), users(3)).first()) == (0, 1, 0, None, None, 0.0)
    dates = spark.createDataFrame([(i, datetime.date(2006 if i < 4 else 2008, 1, 1)) for i in range(8)], "user long, day date")
    assert tuple(checks.signup_dates(users(3, 4, 5, 6), dates, "2007-01-01").first()) == (0.25, 0.5, 0.5)
    found = spark.createDataFrame([(1, 10), (1, 11), (1, 12), (2, 20)], "ring long, user long")
    truth = spark.createDataFrame([(7, 10), (7, 11), (8, 20), (8, 21)], "ring long, user long")
    assert tuple(checks.against_truth(found, truth).first()) == (4, 4, 3, 3, 0.75, 0.75, 0.75, 1.0)


def test_throttle_lets_the_forecast_through(spark):
    day = datetime.date(2024, 1, 5)
    s = spark.createDataFrame([(i, 1, day) for i in range(5)] + [(9, 2, day)], "user long, ip long, day date")
    f = spark.createDataFrame([(1, day, 2.7)], "ip long, day date, s double")
    w = spark.createDataFrame([(1, day, day + datetime.timedelta(1))], "ip long, start date, until date")
    assert {r.user for r in actions.throttle(s, f, w).collect() if r.admitted} == {0, 1, 9}


def test_addresses(spark):
    t = spark.createDataFrame([("1.2.3.4",), ("255.255.255.255",), ("256.1.1.1",), ("1.2.3",), ("1.2.3.4.",), ("x",), (None,)], "ip string")
    got = [r[0] for r in t.select(features.ip_to_long("ip")).collect()]
    assert got == [0x01020304, 0xFFFFFFFF, None, None, None, None, None]
    assert t.limit(1).withColumn("n", features.ip_to_long("ip")).select(features.prefix("n", 16)).first()[0] == 0x0102


def test_sinks_and_cleaning(spark, tmp_path):
    e = spark.createDataFrame([(1, 2, 2), (1, 3, 9), (2, 3, 30)], EDGE)
    sinks.edges(e, str(tmp_path / "e"))
    assert sorted(map(tuple, sinks.read_edges(spark, str(tmp_path / "e"), 9).collect())) == [(1, 3, 9), (2, 3, 30)]
    new = spark.createDataFrame([(1, 2, 5), (4, 5, 2)], EDGE)
    assert sorted(map(tuple, sinks.upserted(e, new, "u1", "u2").collect())) == [(1, 2, 5), (1, 3, 9), (2, 3, 30), (4, 5, 2)]
    good, bad = cleaning.split(spark.createDataFrame([(1, 1, 1, 1), (1, 1, 1, 1), (None, 1, 1, 1)], LOGIN))
    assert (good.count(), bad.count()) == (1, 1)
    with pytest.raises(ValueError):
        cleaning.required(good, "user", "ts")


def test_similar_users_cluster_by_their_addresses(spark):
    log = spark.createDataFrame([(u, 100 * (u // 10) + k, 1, 1) for u in range(30) for k in range(8)], LOGIN)
    got = {r.user: r.comp for r in baselines.minhash_clusters(log).collect()}
    assert got == {u: u // 10 * 10 for u in range(30)}


def test_cost_of_a_step(spark):
    got = cost.timed(spark, lambda: spark.range(10_000).repartition(4, "id"))
    assert got["shuffle_rows"] == 10_000 and got["shuffle_mb"] > 0 and got["sec"] > 0


def test_tasks_of_a_step_and_their_number(spark):
    got = cost.task_seconds(spark, lambda: spark.range(1000).repartition(3, "id").selectExpr("id * 2 AS x"))
    assert got["tasks"] >= 1 and got["least"] <= got["mean"] <= got["most"]
    row = planner.tasks(planner.estimate(spark.createDataFrame(ROWS, LOGIN)), pairs_a_task=100).first()
    assert row.n_tasks == -(-planner.estimate(spark.createDataFrame(ROWS, LOGIN)).first().n_pairs // 100)


def test_simulated_logins_as_a_source(spark):
    from ringscan.simulate import source

    source.register(spark)
    for strategy in ("random", "queue"):
        log = spark.read.format("ringsim").option("strategy", strategy).option("accounts", "100").option("bots", "5").option("days", "3").load()
        assert log.count() == 300 and log.where("ip >= 5").count() == 0
        assert sorted(map(tuple, log.collect())) == sorted(map(tuple, log.collect()))


def test_windows_over_logins(spark, tmp_path):
    from ringscan.streaming import windows

    rows = [(1, 7, "2024-01-01 00:00:00"), (1, 7, "2024-01-01 00:00:00"), (1, 7, "2024-01-01 00:20:00"), (1, 7, "2024-01-01 02:00:00"), (2, 7, "2024-01-02 00:00:00"), (3, 7, "2024-01-09 00:00:00")]
    log = spark.createDataFrame(rows, "user long, ip long, ts string").withColumn("ts", F.col("ts").cast("timestamp"))
    assert windows.deduplicated(log).count() == 5
    assert sorted((r.user, r.n_logins) for r in windows.spells(log).collect()) == [(1, 1), (1, 3), (2, 1), (3, 1)]
    assert sorted(r.n_logins for r in windows.counts(log).collect()) == [1, 1, 4]
    assert sum(r.n_logins for r in windows.counts(log, "1 day", "12 hours").collect()) == 12
    late, early = windows.split_late(log, datetime.datetime(2024, 1, 2))[::-1]
    assert (late.count(), early.count()) == (4, 2)
    log.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream_ = spark.readStream.schema(log.schema).parquet(str(tmp_path / "in"))
    for name, df in (("once", windows.deduplicated(stream_)), ("spell", windows.spells(stream_))):
        df.writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    assert spark.table("once").count() == 5 and spark.table("spell").count() >= 3


def test_login_files_by_the_declared_schema(spark, tmp_path):
    from ringscan import sources

    log = spark.sql("SELECT 1L AS user, 2L AS ip, TIMESTAMP'2024-01-01 10:00:00' AS ts")
    for form in ("parquet", "csv", "json"):
        log.write.format(form).save(str(tmp_path / form))
        got = sources.with_networks(sources.login_files(spark, str(tmp_path / form), form), spark.sql("SELECT 2L AS ip, 9L AS asn"))
        assert tuple(got.first()) == (1, 2, datetime.date(2024, 1, 1), 9)
    assert sources.login_stream(spark, str(tmp_path / "parquet")).isStreaming
