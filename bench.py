"""Times the headline queries and the cost experiments; prints one JSON line.

Every query runs once to warm up and twice after it; the median counts.  Shuffled megabytes are those of the
last run.  ``experiments`` holds what the published cost tables hold: flows with and without compression
on a fifth of the users, the time of the flows as the number of places grows, merge modes, components by one
task, by merging and by contraction, and the spread of work over places.
"""

import json
import os
import statistics

from pyspark.sql import DataFrame, SparkSession

QUERIES = (
    "edges_keyed_lineitem", "edges_selective_lineitem", "edges_pruned_lineitem", "edges_bucketed_lineitem", "edges_rowwise_lineitem", "edges_auto_lineitem",
    "weight_distribution_events", "prefilter_multi_as", "comm_summary_keys", "comm_selected_records",
    "components_single_planted", "components_merge_planted", "components_star_planted", "components_contraction_planted",
    "ring_tree", "ring_tree_levels", "ring_members", "truth_planted", "ewma_forecast", "anomaly_windows", "signup_suspects",
)
REPEATS = 2


def session(cpus: str, **conf: str) -> SparkSession:
    build = SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "12g").config("spark.sql.shuffle.partitions", cpus).config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false")
    for k, v in conf.items():
        build = build.config(k, v)
    spark = build.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def measured(spark: SparkSession, step, repeats: int = REPEATS) -> dict[str, float]:
    from ringscan.measure import cost

    runs = [cost.timed(spark, step) for _ in range(repeats + 1)][1:]
    return runs[-1] | {"sec": round(statistics.median(r["sec"] for r in runs), 3)}


def fifth(log: DataFrame) -> DataFrame:
    return log.where("pmod(xxhash64(user), 5) = 0")


def experiments(cpus: str, folder: str) -> dict:
    """The cost tables, each as a dictionary; sessions are started anew for other compression."""
    from ringscan import sources
    from ringscan.components import merge, star
    from ringscan.graph import bucketed, keyed, placement, pruned, rowwise, selective, summary
    from ringscan.measure import cost
    from ringscan.simulate import planted

    out: dict = {"flows_on_a_fifth": {}}
    for name in ("off", "lz4"):
        SparkSession.getActiveSession().stop()
        spark = session(cpus, **cost.profile(name))
        log = star.checkpointed(fifth(sources.parts_log(spark, folder)))
        for flow, build in (("keyed", keyed.build), ("selective", selective.build), ("rowwise", rowwise.build)):
            out["flows_on_a_fifth"][f"{flow}_{name}"] = measured(spark, lambda b=build, x=log: b(x), 1)
    log = star.checkpointed(sources.parts_log(spark, folder))
    out["flows"] = {n: measured(spark, lambda b=b: b(log), 1) for n, b in {"keyed": keyed.build, "selective": selective.build, "pruned": pruned.build, "bucketed": bucketed.build, "rowwise": rowwise.build}.items()}
    out["selective_by_places"] = {p: measured(spark, lambda p=p: selective.build(log, parts=p), 1) for p in (10, 40, 160)}
    keys = star.checkpointed(log.selectExpr("pmod(user, 40) AS pid", "ip", "day").distinct())
    out["merge_modes"] = {m: measured(spark, lambda m=m: summary.merge(keys, m), 1)["sec"] for m in ("single", "tree", "shuffle")}
    edges = star.checkpointed(keyed.build(log))
    out["components"] = {n: measured(spark, lambda f=f: f(edges), 1)["sec"] for n, f in {"single": merge.single, "merge": merge.run, "star_rounds": lambda e: star.run(e, small=0), "contraction": star.run}.items()}
    planted_log, ring = planted.logins(spark, folder), planted.truth(spark, folder).where("ring = 0")
    out["spread_of_work"] = {n: placement.skew(x).first()["spread"] for n, x in {"hashed": placement.hashed(planted_log, 40), "strategic": placement.strategic(planted_log, ring, 40, 8)}.items()}
    return out


def main() -> None:
    folder, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = session(cpus)
    from ringscan import catalog

    took, moved = {}, {}
    for name in QUERIES:
        got = measured(spark, lambda name=name: catalog.QUERIES[name](spark, folder))
        took[name], moved[name] = got["sec"], got["shuffle_mb"]
    more = experiments(cpus, folder) if os.environ.get("BENCH_EXPERIMENTS", "1") == "1" else {}
    print(json.dumps({"metric": "total_sec", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": folder.rsplit("sf", 1)[-1], "shuffle_mb": moved, "experiments": more}))


if __name__ == "__main__":
    main()
