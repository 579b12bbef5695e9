"""Overlap with known sets, naming templates and signup dates: how far the detected users can be trusted."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def overlap(detected: DataFrame, known: DataFrame) -> DataFrame:
    """One row: detected, known and common users; the known share and the new share of the detected, and the recall of the known."""
    both = detected.select("user", F.lit(1).alias("d")).distinct().join(known.select("user", F.lit(1).alias("k")).distinct(), "user", "full")
    n = both.agg(F.count("d").alias("n_detected"), F.count("k").alias("n_known"), F.count(F.expr("CASE WHEN d = 1 AND k = 1 THEN 1 END")).alias("n_both"))
    return n.selectExpr("*", "round(try_divide(n_both, n_detected), 6) AS known_share", "round(1 - try_divide(n_both, n_detected), 6) AS new_share", "round(try_divide(n_both, n_known), 6) AS recall")


def known_multi_as(known: DataFrame, logins: DataFrame, min_as: int = 2) -> DataFrame:
    """Known users seen on that many networks or more: those that the graph can find."""
    wide = logins.groupBy("user").agg(F.countDistinct("asn").alias("n")).where(f"n >= {min_as}").select("user")
    return known.join(wide, "user", "left_semi")


def known_signed_up(known: DataFrame, signups: DataFrame, start: str, until: str) -> DataFrame:
    """Known users that signed up from day ``start`` on and before ``until``."""
    return known.join(signups.where(f"day >= DATE'{start}' AND day < DATE'{until}'").select("user"), "user", "left_semi")


def month_overlap(first: DataFrame, second: DataFrame) -> DataFrame:
    """One row: users detected in either period and in both."""
    a, b = first.select("user").distinct(), second.select("user").distinct()
    n = a.withColumn("a", F.lit(1)).join(b.withColumn("b", F.lit(1)), "user", "full")
    return n.agg(F.count("a").alias("n_first"), F.count("b").alias("n_second"), F.count(F.expr("CASE WHEN a = 1 AND b = 1 THEN 1 END")).alias("n_both")).selectExpr("*", "round(try_divide(n_both, least(n_first, n_second)), 6) AS share")


#: How a name becomes a template.  ``classes``: letters by l, digits by 0, others themselves, so names of one template have
#: one length.  ``mixed``: like it, but letters and digits alike x behind the first character.  ``runs``: runs of a class count once.  ``prefix``: the letters before the first digit.
GENERALISERS = {
    "classes": "regexp_replace(regexp_replace(lower(name), '[0-9]', '0'), '[a-z]', 'l')",
    "mixed": "concat(substr(lower(name), 1, 1), regexp_replace(substr(lower(name), 2), '[a-z0-9]', 'x'))",
    "runs": "regexp_replace(regexp_replace(lower(name), '[0-9]+', '0'), '[a-z]+', 'l')",
    "prefix": "regexp_extract(lower(name), '^[^0-9]*', 0)",
}


def templates(members: DataFrame, names: DataFrame, by: str = "mixed") -> DataFrame:
    """(ring, template, c): members of a ring under each template."""
    return members.join(names, "user").withColumn("template", F.expr(GENERALISERS[by])).groupBy("ring", "template").agg(F.count("*").alias("c"))


def naming(members: DataFrame, names: DataFrame, by: str = "mixed") -> DataFrame:
    """(ring, n, score): the largest share of a ring under one template."""
    return templates(members, names, by).groupBy("ring").agg(F.sum("c").alias("n"), F.round(F.max("c") / F.sum("c"), 6).alias("score"))


def naming_fp(members: DataFrame, names: DataFrame, by: str = "mixed", k: int = 1) -> DataFrame:
    """One row: members, those under none of their ring's k commonest templates, and their share."""
    at = F.row_number().over(Window.partitionBy("ring").orderBy(F.desc("c"), "template"))
    t = templates(members, names, by).withColumn("at", at)
    return t.agg(F.sum("c").alias("n"), F.coalesce(F.sum(F.expr(f"IF(at > {k}, c, 0)")), F.lit(0)).cast("long").alias("n_off")).selectExpr("n", "n_off", "round(try_divide(n_off, n), 6) AS fp_naming")


def signup_dates(members: DataFrame, dates: DataFrame, cutoff: str) -> DataFrame:
    """One row: shares of detected users and of the population older than the cutoff, and their quotient, the adjusted false-positive rate."""
    x = dates.join(members.select("user", F.lit(1).alias("d")).distinct(), "user", "left").withColumn("old", F.expr(f"CASE WHEN day < DATE'{cutoff}' THEN 1D ELSE 0D END"))
    x = x.agg(F.avg(F.expr("CASE WHEN d = 1 THEN old END")).alias("a"), F.avg("old").alias("b"))
    return x.selectExpr("round(a, 6) AS detected_old", "round(b, 6) AS population_old", "round(try_divide(a, b), 6) AS fp_signup")


def fp_estimate(by_name: DataFrame, by_date: DataFrame) -> DataFrame:
    """One row: both estimates of the false-positive rate and the larger one."""
    return by_name.select("fp_naming").crossJoin(by_date.select("fp_signup")).selectExpr("*", "greatest(fp_naming, fp_signup) AS fp")  # one row each


def against_truth(members: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: precision, recall and F1 of (ring, user) against planted rings, and purity (members of their ring's main planted ring)."""
    d, t = members.select("user", F.col("ring").alias("found")), truth.select("user", F.col("ring").alias("planted"))
    both = d.join(t, "user", "full")
    n = both.agg(F.count("found").alias("n_found"), F.count("planted").alias("n_planted"), F.count(F.expr("IF(found IS NOT NULL AND planted IS NOT NULL, 1, NULL)")).alias("n_right"))
    pure = both.where("found IS NOT NULL AND planted IS NOT NULL").groupBy("found", "planted").agg(F.count("*").alias("c")).groupBy("found").agg(F.max("c").alias("c")).agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n_pure"))
    return n.crossJoin(pure).selectExpr("*", "round(try_divide(n_right, n_found), 6) AS precision", "round(try_divide(n_right, n_planted), 6) AS recall", "round(try_divide(2 * n_right, n_found + n_planted), 6) AS f1", "round(try_divide(n_pure, n_right), 6) AS purity")
