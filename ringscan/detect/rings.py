"""Component tree over rising thresholds, pruning by mail statistics, and grouping by the random-graph rule.

The tree is two tables: members (level, comp, user, size, parent) and nodes (level, comp, parent, size,
s1).  A node's parent is the component of the level below that holds it.
"""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ringscan.components import forest, star

#: Normal users form no component above this size.
M = 100
#: The share of members with many mails from which a component counts as a ring's, and the population's own share.
S, S_POPULATION = 0.8, 0.1
MEMBER = "user long, comp long, size long, level int, parent long"


def fixed(edges: DataFrame, t: int, m: int = M) -> DataFrame:
    """(user, comp, size) of components over m users at one threshold."""
    c = star.run(edges.where(f"w >= {t}"))
    return c.join(c.groupBy("comp").agg(F.count("*").alias("size")).where(f"size > {m}"), "comp").select("user", "comp", "size")


def _levels(edges: DataFrame, m: int, t_start: int) -> DataFrame:
    """Members level by level, each level inside the components of the one before, until no component is left."""
    spark, out = edges.sparkSession, None
    live, parents = edges.where(f"w >= {t_start}"), None
    for t in itertools.count(t_start):
        now = fixed(live, t, m).withColumn("level", F.lit(t))
        now = star.checkpointed(now.join(parents, "user") if parents is not None else now.withColumn("parent", F.lit(None).cast("long")))
        if not now.limit(1).count():
            break
        out = now if out is None else out.unionByName(now)
        parents = now.selectExpr("user", "comp AS parent")
        live = star.checkpointed(live.where(f"w > {t}").join(now.selectExpr("user AS u1"), "u1", "left_semi").select("u1", "u2", "w"))
    return out if out is not None else spark.createDataFrame([], MEMBER)


def hierarchy(edges: DataFrame, m: int = M, t_start: int = 2, engine: str = "forest") -> DataFrame:
    """Members of all tree nodes: (user, comp, size, level, parent), until no component over m users is left.

    ``forest`` reads the edges once for a maximum spanning forest, whose components are those of the edges at
    every threshold; ``levels`` searches the components of each level among all edges.  Both agree."""
    if engine == "levels":
        return _levels(edges, m, t_start)
    own = forest.max_spanning(edges)
    at = forest.levels(own, t_start)
    if at is None:
        return _levels(own, m, t_start)
    sizes = at.groupBy("level", "comp").agg(F.count("*").alias("size")).where(f"size > {m}")
    kept = at.join(sizes, ["level", "comp"])
    above = at.selectExpr("level + 1 AS level", "user", "comp AS parent")
    return kept.join(above, ["level", "user"], "left").selectExpr("user", "comp", "size", "level", "parent")


def mail_means(emails: DataFrame) -> DataFrame:
    """(user, m): mails a day on the days on which a user sends any."""
    return emails.groupBy("user", "day").agg(F.sum("n").alias("n")).groupBy("user").agg(F.avg("n").alias("m"))


def scores(tree: DataFrame, emails: DataFrame, per_day: float = 3) -> DataFrame:
    """(level, comp, parent, size, s1): s1 is the share of a node's users with a mean of more than that many mails a day."""
    return tree.join(mail_means(emails).hint("merge"), "user", "left").groupBy("level", "comp", "parent", "size").agg(F.round(F.avg(F.when(F.col("m") > per_day, 1.0).otherwise(0.0)), 6).alias("s1"))


def prune(nodes: DataFrame, s: float = S) -> DataFrame:
    return nodes.where(f"s1 >= {s}")


def is_giant(size: str, of: str, giant: float = 0.1, small: float = 4.0) -> str:
    """Condition that a child of that size is a giant component of its node: of the order of N, and above that of log N."""
    return f"{size} >= greatest({giant} * {of}, {small} * log2(greatest(2, {of})))"


def grouped(nodes: DataFrame, giant: float = 0.1, small: float = 4.0, chain: str = "top") -> DataFrame:
    """(level, comp) of the rings among kept nodes (level, comp, parent, size).

    A node is as many rings as its giant children are, and one where they are one or none.  Of a chain of
    nodes with one giant child each, the top stands for the ring (``leaf``: the last).  Children join
    their parents level by level; the tables hold tree nodes, of which there are at most users / m a level.
    """
    have = star.checkpointed(nodes.select("level", "comp", "parent", "size").distinct())
    depths = [r.level for r in have.select("level").distinct().orderBy("level").collect()]
    up = have.selectExpr("level + 1 AS level", "comp AS parent", "size AS up_size")
    # a node without a kept parent is a root; a small child belongs to its parent's ring
    linked = star.checkpointed(have.join(up, ["level", "parent"], "left").selectExpr("level", "comp", "parent", "up_size IS NULL AS root", f"coalesce({is_giant('size', 'up_size', giant, small)}, false) AS big"))
    count = None  # (level, comp, n, child): rings at or below each node
    for t in reversed(depths):
        here = linked.where(f"level = {t}")
        if count is None:
            own = here.withColumn("n", F.lit(1).cast("long"))
        else:
            below = count.where(f"level = {t + 1} AND big").groupBy(F.col("parent").alias("p")).agg(F.sum("n").alias("k"))
            own = here.join(below, here.comp == below.p, "left").withColumn("n", F.greatest(F.coalesce("k", F.lit(1).cast("long")), F.lit(1).cast("long"))).drop("p", "k")
        count = star.checkpointed(own if count is None else count.unionByName(own))
    if count is None:
        return have.select("level", "comp")
    live, out = None, None
    for t in depths:
        here = count.where(f"level = {t}")
        if live is None:
            now = here.where("root")
        else:
            above = live.where("n > 1").selectExpr("comp AS p")
            inner = here.join(above, here.parent == above.p, "left_semi").where("big")
            now = inner.unionByName(here.where("root"))
        live = star.checkpointed(now)
        out = live if out is None else out.unionByName(live)
    chosen = out.where("n = 1").select("level", "comp")
    return chosen if chain == "top" else _leaves(chosen, linked, depths)


def _leaves(chosen: DataFrame, linked: DataFrame, depths: list[int]) -> DataFrame:
    """Follows every chosen node over its giant child to the end of the chain."""
    now = chosen
    for t in depths[1:]:
        step = linked.where(f"level = {t} AND big").selectExpr(f"{t - 1} AS level", "parent AS comp", "comp AS child")
        now = star.checkpointed(now.join(step, ["level", "comp"], "left").selectExpr("IF(child IS NULL, level, level + 1) AS level", "coalesce(child, comp) AS comp"))
    return now


def members(tree: DataFrame, chosen: DataFrame) -> DataFrame:
    """(ring, user): a ring is named by its smallest member, and holds all of its node."""
    return tree.join(chosen, ["level", "comp"]).selectExpr("comp AS ring", "user")


def rings(edges: DataFrame, emails: DataFrame, m: int = M, s: float = S) -> DataFrame:
    """(ring, user): members of the detected rings."""
    tree = star.checkpointed(hierarchy(edges, m))
    return members(tree, grouped(prune(scores(tree, emails), s)))


def ring_ips(found: DataFrame, logins: DataFrame) -> DataFrame:
    """(ring, ip): the addresses that two members of a ring or more were seen on."""
    return found.join(logins.select("user", "ip").distinct(), "user").groupBy("ring", "ip").agg(F.count("*").alias("n_users")).where("n_users > 1").select("ring", "ip")


def detect(logins: DataFrame, emails: DataFrame, m: int = M, s: float = S, builder=None, w_min: int = 2) -> dict[str, DataFrame]:
    """From logins to rings: the tables edges, tree, nodes (with s1) and rings."""
    from ringscan.graph import pruned

    edges = star.checkpointed((builder or pruned.build)(logins, w_min))
    tree = star.checkpointed(hierarchy(edges, m, w_min))
    nodes = star.checkpointed(scores(tree, emails))
    return {"edges": edges, "tree": tree, "nodes": nodes, "rings": members(tree, grouped(prune(nodes, s)))}


def _mailed(members: DataFrame, emails: DataFrame) -> DataFrame:
    """The mails of members.  They are merged: Spark takes mails exploded from a table for as small as that table, and would broadcast them."""
    return members.join(emails.hint("merge"), "user")


def _masses(counts: DataFrame) -> DataFrame:
    return counts.selectExpr("ring", "bin", "round(n / sum(n) OVER (PARTITION BY ring), 6) AS mass")


def emails_per_day(members: DataFrame, emails: DataFrame, grain: str = "user_day") -> DataFrame:
    """h1: mass of each number of mails a day (of user-days with mails, or of users by the floor of their mean) of each ring."""
    a_day = _mailed(members, emails).groupBy("ring", "user", "day").agg(F.sum("n").alias("n"))
    if grain == "user_day":
        b = a_day.selectExpr("ring", "CAST(n AS BIGINT) AS bin")
    else:
        b = a_day.groupBy("ring", "user").agg(F.avg("n").alias("m")).selectExpr("ring", "CAST(floor(m) AS BIGINT) AS bin")
    return _masses(b.groupBy("ring", "bin").agg(F.count("*").alias("n")))


def histogram(members: DataFrame, emails: DataFrame, width: int = 500, scale: str = "linear") -> DataFrame:
    """h2: mass of each email-size bin of each ring; on the log scale a bin is a power of two."""
    bin_ = f"CAST(floor(size / {width}) AS BIGINT)" if scale == "linear" else "CAST(floor(log2(greatest(size, 1))) AS BIGINT)"
    return _masses(_mailed(members, emails).groupBy("ring", F.expr(bin_).alias("bin")).agg(F.sum("n").alias("n")))


def peakness(h2: DataFrame, band: int = 1, mode: str = "mode_band", min_lift: float = 3.0) -> DataFrame:
    """s2: the mass within band bins of the densest one, or (``peaks``) of all bins of min_lift times the mean mass of a bin or more."""
    if mode == "peaks":
        mean = h2.groupBy("ring").agg(F.expr("sum(mass) / (max(bin) - min(bin) + 1)").alias("mean"))
        return h2.join(mean, "ring").groupBy("ring").agg(F.round(F.sum(F.expr(f"IF(mass >= {min_lift}D * mean OR mean = mass, mass, 0D)")), 6).alias("s2"))
    top = h2.groupBy("ring").agg(F.max_by("bin", F.struct("mass", -F.col("bin"))).alias("top"))
    return h2.join(top, "ring").where(f"abs(bin - top) <= {band}").groupBy("ring").agg(F.round(F.sum("mass"), 6).alias("s2"))


def confidence_profile(nodes: DataFrame, thresholds: tuple[float, ...] = tuple(x / 10 for x in range(1, 10))) -> DataFrame:
    """(s, n_nodes, n_users): tree nodes, and their members, that each threshold keeps."""
    at = F.explode(F.array(*[F.lit(float(s)) for s in thresholds])).alias("s")
    return nodes.select("*", at).groupBy("s").agg(F.count(F.expr("IF(s1 >= s, 1, NULL)")).alias("n_nodes"), F.sum(F.expr("IF(s1 >= s, size, 0)")).cast("long").alias("n_users"))
