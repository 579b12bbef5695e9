"""Moving-average change detection per address: forecast, errors, alarms and anomaly windows.

A series is one row an address and time unit, without gaps from the log's first unit to its last.  The
recursions run inside one row an address (a fold over its sorted series), so that an address is
never split and nothing but its own series is held.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

UNITS = {"day": "day", "week": "week", "month": "month"}
#: Terms of the closed form; those left out weigh less than a double can tell at the default factor.
TERMS = 60


def daily_counts(signups: DataFrame, unit: str = "day") -> DataFrame:
    """(ip, day, y): signups a unit of every address, with 0 between the log's first unit and its last.

    ``day`` is the unit's first day.  Rows without an address or a day don't count."""
    at = "day" if unit == "day" else f"CAST(date_trunc('{UNITS[unit]}', day) AS DATE) AS day"
    n = signups.where("ip IS NOT NULL AND day IS NOT NULL").selectExpr("ip", at).groupBy("ip", "day").agg(F.count("*").alias("y"))
    ends = n.agg(F.min("day").alias("a"), F.max("day").alias("b"))  # one row
    grid = n.select("ip").distinct().crossJoin(F.broadcast(ends)).selectExpr("ip", f"explode(sequence(a, b, INTERVAL 1 {UNITS[unit]})) AS day")
    return grid.join(n, ["ip", "day"], "left").selectExpr("ip", "day", "coalesce(y, 0L) AS y")


def _folded(series: DataFrame) -> DataFrame:
    return series.groupBy("ip").agg(F.sort_array(F.collect_list(F.struct("day", "y"))).alias("x"))


def forecast(series: DataFrame, alpha: float = 0.5, eps: float = 1.0, engine: str = "fold") -> DataFrame:
    """(ip, day, y, s, e, r): the first unit has no forecast; the second is forecast by the first.

    Engines with one result: ``fold`` (inside a row), ``window`` (closed form over the last TERMS units; for
    factors of 0.5 and more), ``pandas`` (one group an address, for very long series)."""
    if engine == "fold":
        fold = f"""aggregate(slice(x, 2, size(x)), named_struct('s', CAST(x[0].y AS DOUBLE), 'p', CAST(x[0].y AS DOUBLE), 'out', CAST(array() AS ARRAY<STRUCT<day: DATE, y: BIGINT, s: DOUBLE>>)),
        (t, v) -> named_struct('s', {alpha}D * t.p + (1D - {alpha}D) * t.s, 'p', CAST(v.y AS DOUBLE), 'out', array_append(t.out, named_struct('day', v.day, 'y', v.y, 's', {alpha}D * t.p + (1D - {alpha}D) * t.s))), t -> t.out)"""
        out = _folded(series).selectExpr("ip", f"inline({fold})")
    elif engine == "window":
        by = Window.partitionBy("ip").orderBy("day")
        past = series.withColumn("k", F.row_number().over(by)).withColumn("last", F.collect_list(F.col("y").cast("double")).over(by.rowsBetween(-TERMS, -1)))
        # oldest first: s becomes alpha * y + (1 - alpha) * s, from the first observation on
        out = past.where("k > 1").selectExpr("ip", "day", "y", f"aggregate(slice(last, 2, size(last)), last[0], (s, v) -> {alpha}D * v + (1D - {alpha}D) * s) AS s")
    else:

        def one(pdf):
            pdf = pdf.sort_values("day", ignore_index=True)
            s, told = None, []
            for y in pdf["y"]:
                told.append(s)
                s = float(y) if s is None else alpha * y + (1 - alpha) * s
            return pdf.assign(s=told).iloc[1:].astype({"s": "float64"})[["ip", "day", "y", "s"]]

        out = series.groupBy("ip").applyInPandas(one, "ip long, day date, y long, s double")
    return out.selectExpr("ip", "day", "y", "s", "y - s AS e", f"y / greatest(s, {eps}D) AS r")


def threshold(signups: DataFrame, q: float = 0.99, factor: float = 2.0, exact: bool = True) -> DataFrame:
    """One row delta_e: a multiple of the quantile of daily counts over observed days."""
    n = signups.where("ip IS NOT NULL AND day IS NOT NULL").groupBy("ip", "day").agg(F.count("*").alias("y"))
    return n.agg((F.expr(f"{'percentile' if exact else 'percentile_approx'}(y, {q})") * factor).alias("delta_e"))


def _rule(rule: str, delta_r: float, e: str = "e", r: str = "r", delta_e: str = "delta_e") -> str:
    return {"both": f"({e} > {delta_e} AND {r} > {delta_r}D)", "abs": f"({e} > {delta_e})", "rel": f"({r} > {delta_r}D)"}[rule]


def alarms(series: DataFrame, history: DataFrame, delta_r: float = 4.0, rule: str = "both") -> DataFrame:
    """The forecast rows at which an alarm is raised (``both`` errors, or the ``abs`` or ``rel`` one only)."""
    return forecast(series).crossJoin(F.broadcast(threshold(history))).where(_rule(rule, delta_r)).drop("delta_e")


def windows(series: DataFrame, history: DataFrame, delta_r: float = 4.0, rule: str = "both", level: str = "prev", freeze: bool = False, alpha: float = 0.5, eps: float = 1.0) -> DataFrame:
    """(ip, start, until, days): from an alarm to the first unit at or below the level from before it.

    The level is the count of the unit before (``prev``) or the forecast (``forecast``).  A window still open at the
    log's end lasts until the day after it.  With ``freeze`` the forecast stands still inside a window, so that a long
    change isn't taken for the new normal."""
    own = _folded(series).crossJoin(F.broadcast(threshold(history)))
    base = {"prev": "t.p", "forecast": "t.s"}[level]
    # state: s forecast, p last count, base and start of the open window, out closed windows
    alarm = _rule(rule, delta_r, "(v.y - t.s)", f"(v.y / greatest(t.s, {eps}D))", "delta_e")
    closes, opens = "t.start IS NOT NULL AND v.y <= t.base", f"(t.start IS NULL OR v.y <= t.base) AND {alarm}"
    now = f"CASE WHEN {opens} THEN v.day WHEN {closes} THEN NULL ELSE t.start END"
    told = f"{alpha}D * CAST(v.y AS DOUBLE) + (1D - {alpha}D) * t.s"
    told = f"IF({now} IS NULL, {told}, t.s)" if freeze else told
    fold = f"""aggregate(slice(x, 2, size(x)),
        named_struct('s', CAST(x[0].y AS DOUBLE), 'p', CAST(x[0].y AS DOUBLE), 'base', CAST(NULL AS DOUBLE), 'start', CAST(NULL AS DATE), 'out', CAST(array() AS ARRAY<STRUCT<start: DATE, until: DATE>>)),
        (t, v) -> named_struct('s', {told}, 'p', CAST(v.y AS DOUBLE), 'base', CASE WHEN {opens} THEN {base} ELSE t.base END, 'start', {now},
            'out', IF({closes}, array_append(t.out, named_struct('start', t.start, 'until', v.day)), t.out)),
        t -> IF(t.start IS NULL, t.out, array_append(t.out, named_struct('start', t.start, 'until', date_add(element_at(x, -1).day, 1)))))"""
    return own.selectExpr("ip", f"inline({fold})").selectExpr("ip", "start", "until", "CAST(datediff(until, start) AS BIGINT) AS days")


def suspects(signups: DataFrame, found: DataFrame) -> DataFrame:
    """(user, ip): all accounts signed up from an address in one of its windows."""
    return signups.join(found, "ip").where("day >= start AND day < until").select("user", "ip").distinct()


def summary(found: DataFrame, accounts: DataFrame) -> DataFrame:
    """One row: suspicious addresses, suspicious accounts, and the mean length of a window in days."""
    a = found.agg(F.countDistinct("ip").alias("n_ips"), F.round(F.avg("days"), 6).alias("mean_days"))
    return a.crossJoin(accounts.agg(F.countDistinct("user").alias("n_accounts")))  # one row each


def cdf(rows: DataFrame, col: str) -> DataFrame:
    """(x, n, share): rows of each value, and the share of rows at or below it.  Values are counted before they are sorted."""
    n = rows.where(f"{col} IS NOT NULL").groupBy(F.col(col).alias("x")).agg(F.count("*").alias("n"))
    up = Window.orderBy("x").rowsBetween(Window.unboundedPreceding, 0)  # over distinct values
    return n.crossJoin(F.broadcast(n.agg(F.sum("n").alias("all")))).withColumn("share", F.round(F.sum("n").over(up) / F.col("all"), 6)).select("x", "n", "share")


def accounts_per_ip(accounts: DataFrame) -> DataFrame:
    return accounts.groupBy("ip").agg(F.countDistinct("user").alias("n_accounts"))
