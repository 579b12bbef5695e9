"""Queries of the engine's own methods; ``oracles`` holds the SQL that gives the same rows."""

from __future__ import annotations

from pyspark.sql import functions as F

from ringscan import features, reports
from ringscan import sources as src
from ringscan.components import forest, merge, star
from ringscan.detect import baselines, rings
from ringscan.graph import brute, bucketed, combine, keyed, placement, planner, prefilter, pruned, rowwise, selective, stats, summary
from ringscan.measure import comm, totals
from ringscan.oracles import ORACLES, M
from ringscan.respond import actions
from ringscan.signup import ewma
from ringscan.simulate import planted, random_graph, strategies
from ringscan.validate import checks

LOGS = {
    "events": src.events_log,
    "lineitem": src.lineitem_log,
    "parts": src.parts_log,
    "documents": src.documents_log,
    "planted": planted.logins,
    "roamers": lambda s, d: planted.logins(s, d, roamers=True),
    "one_as": lambda s, d: planted.logins(s, d, one_as=True),
    "prefiltered": planted.prefiltered,
}
BUILDERS = {"keyed": keyed.build, "selective": selective.build, "pruned": pruned.build, "bucketed": bucketed.build, "rowwise": rowwise.build, "auto": planner.build}


def _edges(log: str, builder: str = "pruned", **how):
    return lambda spark, d: BUILDERS[builder](LOGS[log](spark, d), **how)


def _strong(log: str, t: int):
    return lambda spark, d: _edges(log)(spark, d).where(f"w >= {t}")


def _named(query, **names: str):
    """The query's rows with other column names; names that are also words of SQL stay out of the SQL's way."""

    def shown(spark, d):
        return query(spark, d).withColumnsRenamed(names)

    return shown


def _texts(query, *days: str):
    """Days as text, so that every engine compares them alike."""

    def shown(spark, d):
        df = query(spark, d)
        return df.withColumns({c: df[c].cast("string") for c in days})

    return shown


# ------------------------------------------------------------------ rings
def _tree(log: str = "planted", engine: str = "forest"):
    return lambda spark, d: rings.hierarchy(_edges(log)(spark, d), M, engine=engine).drop("parent").withColumn("t", F.col("level").cast("long")).select("t", "comp", "user", "size")


def _nodes(log: str = "planted", most: int | None = None):
    def query(spark, d):
        n = rings.scores(star.checkpointed(rings.hierarchy(_edges(log, tell="forest")(spark, d), M)), planted.emails(spark, d, most))
        return n.withColumn("t", F.col("level").cast("long")).select("t", "comp", "parent", "size", "s1")

    return query


def _rings(log: str = "planted"):
    return lambda spark, d: rings.rings(_edges(log, tell="forest")(spark, d), planted.emails(spark, d), M)


def _of_rings(what, log: str = "planted"):
    """what(members, spark, folder) of the rings, which are found once."""
    return lambda spark, d: what(star.checkpointed(_rings(log)(spark, d)), spark, d)


def _curve(log: str, top: int):
    return lambda spark, d: strategies.curve(_edges(log)(spark, d), top).withColumn("largest", F.col("largest").cast("long"))


def _accounts(spark, d):
    """The customers as accounts, their number, and a bot for every twenty of them."""
    own = src.read(spark, d, "customer").selectExpr("c_custkey AS a")
    n = own.count()
    return own, n, -(-n // 20)


def _dealt(log):
    def query(spark, d, runs: int = 1):
        own, _, bots = _accounts(spark, d)
        return log(spark, own, bots, runs=runs)

    return query


def _mean_degrees(spark, d):
    own, n, bots = _accounts(spark, d)
    return strategies.mean_degrees(strategies.random_assignment(spark, own, bots), n)


def _random_graph(spark, d):
    own, n, _ = _accounts(spark, d)
    return random_graph.regime(random_graph.gnp(spark, n, 1.5 / n, vertices=strategies.placed(own).select("place")), n)


def _sizes(log, runs: int, top: int = 6):
    return lambda spark, d: strategies.curve(strategies.edges(_dealt(log)(spark, d, runs)), top, runs)


def _point(log):
    return lambda spark, d: strategies.transition(_sizes(log, 1)(spark, d), _accounts(spark, d)[1])


# ------------------------------------------------------------------ signups
def _burst(spark, d):
    return src.signup_log(spark, d, burst=True)


def _series(spark, d):
    return ewma.daily_counts(_burst(spark, d))


def _alarms(rule: str = "both", log=_burst):
    return _texts(lambda s, d: ewma.alarms(ewma.daily_counts(log(s, d)), src.signup_log(s, d), rule=rule), "day")


def _windows(spark, d, **how):
    return ewma.windows(_series(spark, d), src.signup_log(spark, d), **how)


def _suspects(spark, d):
    return ewma.suspects(_burst(spark, d), _windows(spark, d))


def _windows_by_function(spark, d):
    from ringscan.sql import register

    register.register(spark)
    bound = ewma.threshold(src.signup_log(spark, d)).first()["delta_e"]
    return spark.sql(f"SELECT * FROM anomaly_windows(TABLE({{s}}) PARTITION BY (ip), {bound}D)", s=_series(spark, d))


def _edges_by_function(spark, d):
    from ringscan.sql import register

    return register.edges(planted.logins(spark, d))


# ------------------------------------------------------------------ validation
def _dates(spark, d):
    return src.read(spark, d, "orders").groupBy("o_custkey").agg(F.min("o_orderdate").alias("t")).selectExpr("o_custkey AS user", "to_date(t) AS day")


def _fp_naming(m, spark, d):
    return checks.naming_fp(m, planted.names(spark, d))


def _fp_dates(m, spark, d):
    return checks.signup_dates(m, _dates(spark, d), "1995-03-01")


def _known_graph(m, spark, d):
    return checks.overlap(m, checks.known_multi_as(planted.known(spark, d), planted.logins(spark, d)))


def _known_signups(spark, d):
    known = _burst(spark, d).where("user % 3 = 0").select("user").distinct()
    return checks.overlap(_suspects(spark, d), checks.known_signed_up(known, _burst(spark, d), "2024-01-01", "2024-01-16"))


def _known_documents(spark, d):
    bad = src.read(spark, d, "labels").where("toxic = 1 OR quality = 0").selectExpr("doc_id AS user")
    return checks.overlap(rings.fixed(_edges("documents", tell="forest")(spark, d), 2, 2), bad)


def _months(spark, d):
    def users(where: str):
        return pruned.build(src.events_log(spark, d).where(where), 4, tell="degrees").select("user")

    return checks.month_overlap(users("day <= DATE'2024-01-15'"), users("day > DATE'2024-01-15'"))


def _pages_names(spark, d):
    p = src.read(spark, d, "pages")
    return checks.naming(p.selectExpr("CAST(length(html) div 1000 AS BIGINT) AS ring", "page_id AS user"), p.selectExpr("page_id AS user", "url AS name"), "runs")


def _totals(spark, d):
    truth = planted.truth(spark, d)
    return totals.totals(_suspects(spark, d), truth, _windows(spark, d), src.read(spark, d, "supplier").selectExpr("s_suppkey AS ip"))


def _throttled(spark, d):
    return actions.throttle(_burst(spark, d), ewma.forecast(_series(spark, d)), _windows(spark, d))


def _merged(mode: str):
    def query(spark, d):
        s = src.events_log(spark, d).selectExpr("user % 10 AS pid", "ip", "day").distinct()
        return summary.merge(s, mode).selectExpr("ip", "CAST(day AS STRING) AS day", "array_join(transform(pids, x -> CAST(x AS STRING)), ',') AS pids")

    return query


def _skew(spark, d):
    l, ring = planted.logins(spark, d), planted.truth(spark, d).where("ring = 0")
    show = lambda placed, name: placement.skew(placed).select(F.lit(name).alias("placement"), "*")
    return show(placement.hashed(l, 40), "hashed").unionByName(show(placement.strategic(l, ring, 40, 8), "strategic"))


def _asof(spark, d):
    l = src.events_log(spark, d).select("user", "ip", "day")
    n = spark.range(300).selectExpr("id div 3 AS ip", "date_add(DATE'2024-01-05', CAST(7 * (id % 3) AS INT)) AS since", "id div 3 + 100 * (id % 3) AS asn")
    return features.asn_asof(l, n)


def _both(how: str):
    def query(spark, d):
        l = src.events_log(spark, d)
        return combine.combined([keyed.build(l, 1), keyed.build(l, 1, "ipday")], how)

    return query


QUERIES = {
    # graph
    **{f"edges_{b}_{log}": _edges(log, b) for b in BUILDERS for log in ("events", "lineitem", "planted")},
    "edges_brute_events": lambda s, d: brute.build(src.events_log(s, d)),
    "edges_keyed_moving_all": _edges("events", "keyed", local_dedup=False),
    "edges_selective_literal": _edges("events", "selective", side="both", records="whole"),
    "edges_selective_upper": _edges("events", "selective", side="upper"),
    "edges_selective_any_key": _edges("events", "selective", ship=1),
    "edges_selective_by_as": _edges("events", "selective", prune="as"),
    "edges_selective_bitmap": _edges("events", "selective", buckets=4096),
    "edges_parts": _edges("parts"),
    "edges_documents": _edges("documents"),
    "edges_prefiltered": lambda s, d: pruned.build(prefilter.multi_as(planted.prefiltered(s, d))),
    "edges_prefix_weight": _edges("one_as", "pruned", weight="prefix"),
    "edges_one_as": _edges("one_as"),
    "edges_ip_weight": _edges("events", "pruned", weight="ip"),
    "edges_ipday_weight": _edges("events", "keyed", weight="ipday"),
    "edges_combined_sum": _both("sum"),
    "edges_combined_max": _both("max"),
    "edges_table_function": _edges_by_function,
    **{f"weight_distribution_{log}": (lambda f: lambda s, d: rowwise.build(f(s, d), 1, tell="weights"))(LOGS[log]) for log in ("events", "lineitem", "planted", "parts", "documents")},
    **{f"pairs_generated_{log}": (lambda f: lambda s, d: stats.pairs_generated(f(s, d)))(LOGS[log]) for log in ("events", "lineitem", "planted", "parts", "documents")},
    **{f"plan_{log}": (lambda f: lambda s, d: planner.estimate(f(s, d)))(LOGS[log]) for log in ("events", "lineitem", "planted", "prefiltered", "parts")},
    "edges_kept": lambda s, d: stats.kept(keyed.build(src.lineitem_log(s, d), 1)),
    "dedup_gain": lambda s, d: keyed.dedup_gain(planted.logins(s, d)),
    "degrees_events": lambda s, d: _edges("events", tell="degrees")(s, d),
    "prefilter_multi_as": lambda s, d: prefilter.multi_as(planted.prefiltered(s, d)),
    "prefilter_gain": lambda s, d: totals.prefilter_gain(planted.prefiltered(s, d), prefilter.multi_as(planted.prefiltered(s, d))),
    "comm_summary_keys": lambda s, d: comm.summary_keys(src.lineitem_log(s, d)),
    "comm_selected_records": lambda s, d: comm.selected_records(src.lineitem_log(s, d)),
    **{f"summary_merge_{m}": _merged(m) for m in ("shuffle", "tree", "single")},
    "skew_hashed_vs_strategic": _skew,
    # components
    **{
        f"components_{name}_{log}": (lambda f, log, t: lambda s, d: f(_strong(log, t)(s, d)))(f, log, t)
        for log, t in (("planted", 3), ("events", 5))
        for name, f in {"star": lambda e: star.run(e, small=0), "contraction": star.run, "single": merge.single, "merge": merge.run, "all_to_one": lambda e: merge.run(e, fan_in=8)}.items()
        if (name, log) != ("all_to_one", "events")
    },
    "components_isolated": lambda s, d: star.run(_strong("planted", 3)(s, d), include=src.read(s, d, "customer").selectExpr("c_custkey AS user")),
    "forest_sizes": lambda s, d: forest.max_spanning(_edges("planted")(s, d)).selectExpr("explode(sequence(2L, w)) AS t").groupBy("t").agg(F.count("*").alias("n_edges")),
    "dendrogram": lambda s, d: forest.dendrogram(forest.max_spanning(_edges("planted")(s, d))),
    # detection
    "transition_curve_events": _curve("events", 7),
    "transition_curve_lineitem": _curve("lineitem", 7),
    "ring_tree": _tree(),
    "ring_tree_levels": _tree(engine="levels"),
    "ring_fixed_threshold": lambda s, d: rings.fixed(_edges("planted")(s, d), 3, M).select("user", "comp", "size"),
    "ring_nodes": _nodes("roamers"),
    "ring_members": _rings(),
    "ring_members_from_logins": lambda s, d: rings.detect(planted.logins(s, d), planted.emails(s, d), M)["rings"],
    "ring_members_roamers": _rings("roamers"),
    "ring_totals": _of_rings(lambda m, s, d: totals.ring_totals(m, rings.ring_ips(m, planted.logins(s, d)))),
    "ring_ips": _of_rings(lambda m, s, d: rings.ring_ips(m, planted.logins(s, d))),
    "ring_top_ips": _of_rings(lambda m, s, d: reports.top_ips(m, planted.logins(s, d))),
    "group_sizes": _of_rings(lambda m, s, d: totals.group_sizes(m)),
    "confidence_profile": lambda s, d: rings.confidence_profile(_nodes("roamers")(s, d)),
    "evaders_by_mail": lambda s, d: _nodes(most=3)(s, d).drop("parent"),
    "hist_emails_per_day": _of_rings(lambda m, s, d: rings.emails_per_day(m, planted.emails(s, d))),
    "hist_emails_per_user": _of_rings(lambda m, s, d: rings.emails_per_day(m, planted.emails(s, d), "user_mean")),
    "hist_email_size": _of_rings(lambda m, s, d: rings.histogram(m, planted.emails(s, d))),
    "peakness": _of_rings(lambda m, s, d: rings.peakness(rings.histogram(m, planted.emails(s, d)))),
    "peakness_peaks": _of_rings(lambda m, s, d: rings.peakness(rings.histogram(m, planted.emails(s, d)), mode="peaks")),
    "peakness_share": _of_rings(lambda m, s, d: totals.peakness_over(rings.peakness(rings.histogram(m, planted.emails(s, d))))),
    "base_rate_events": lambda s, d: totals.base_rate(src.event_mails(s, d)),
    "baseline_per_account": lambda s, d: baselines.per_account(src.event_mails(s, d)),
    "baseline_aggressive": lambda s, d: baselines.aggressive_senders(src.event_mails(s, d)),
    "baseline_minhash": lambda s, d: baselines.minhash_clusters(planted.logins(s, d)),
    "accounts_per_bot": lambda s, d: totals.accounts_per_bot(planted.logins(s, d), planted.truth(s, d)),
    # validation
    "naming_score_planted": _of_rings(lambda m, s, d: checks.naming(m, planted.names(s, d))),
    "naming_score_pages": _pages_names,
    "fp_naming": _of_rings(_fp_naming),
    "fp_signup_dates": _of_rings(_fp_dates),
    "fp_estimate": _of_rings(lambda m, s, d: checks.fp_estimate(_fp_naming(m, s, d), _fp_dates(m, s, d))),
    "overlap_graph": _of_rings(_known_graph),
    "overlap_signup": _known_signups,
    "overlap_documents": _known_documents,
    "month_overlap": _months,
    "truth_planted": _of_rings(lambda m, s, d: checks.against_truth(m, planted.truth(s, d))),
    "detection_totals": _totals,
    # signups
    "signup_series": _texts(_series, "day"),
    "signup_series_monthly": _texts(lambda s, d: ewma.daily_counts(src.first_orders(s, d), "month"), "day"),
    "ewma_forecast": _texts(lambda s, d: ewma.forecast(_series(s, d)), "day"),
    "ewma_forecast_window": _texts(lambda s, d: ewma.forecast(_series(s, d), engine="window"), "day"),
    "ewma_forecast_pandas": _texts(lambda s, d: ewma.forecast(_series(s, d), engine="pandas"), "day"),
    "signup_alarms": _alarms(),
    "signup_alarms_abs": _alarms("abs"),
    "signup_alarms_rel": _alarms("rel"),
    "signup_alarms_natural": _alarms(log=src.signup_log),
    "signup_alarms_slow_build": _alarms(log=src.ramp_log),
    "anomaly_windows": _texts(_windows, "start", "until"),
    "anomaly_windows_frozen": _texts(lambda s, d: _windows(s, d, freeze=True), "start", "until"),
    "anomaly_windows_forecast": _texts(lambda s, d: _windows(s, d, level="forecast"), "start", "until"),
    "anomaly_windows_table_function": _texts(_windows_by_function, "start", "until"),
    "signup_suspects": _suspects,
    "signup_summary": lambda s, d: ewma.summary(_windows(s, d), _suspects(s, d)),
    "cdf_window_days": lambda s, d: ewma.cdf(_windows(s, d), "days"),
    "cdf_accounts_per_ip": lambda s, d: ewma.cdf(ewma.accounts_per_ip(_suspects(s, d)), "n_accounts"),
    "signup_throttled": _texts(_throttled, "day"),
    "blocklist": lambda s, d: actions.blocklist(_suspects(s, d), planted.truth(s, d)),
    "ip_actions": lambda s, d: actions.ip_actions(_windows(s, d), _windows(s, d).where("ip % 2 = 0")),
    # simulations
    "strategy_random_logins": _dealt(strategies.random_assignment),
    "strategy_queue_logins": _dealt(strategies.queue_batch),
    "strategy_single_logins": _dealt(strategies.queue_single),
    "strategy_random_degrees": _mean_degrees,
    "transition_curve_random": _sizes(strategies.random_assignment, 1),
    "transition_curve_queue": _sizes(strategies.queue_batch, 1),
    "transition_curve_single": _sizes(strategies.queue_single, 2),
    "transition_point_random": _point(strategies.random_assignment),
    "transition_point_queue": _point(strategies.queue_batch),
    "transition_point_single": _point(strategies.queue_single),
    "random_graph_regime": _random_graph,
    # tables around the methods
    "login_report": _texts(lambda s, d: reports.login_report(src.events_log(s, d)), "day"),
    "network_asof": _texts(_asof, "day"),
}

__all__ = ["LOGS", "M", "ORACLES", "QUERIES"]
