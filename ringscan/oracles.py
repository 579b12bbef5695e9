"""SQL that gives the same rows as the queries of the catalog, for an engine with recursive tables by key."""

from __future__ import annotations

#: The tree keeps components of more members than this (the full-size value is 100).
M = 50
PARTS = (10, 20, 40, 80, 160, 240)

_ROUND = "CAST(round({}, 6) AS DOUBLE)"
_DRAW = """draw AS (SELECT c_custkey AS u, c_custkey % 5 AS g, d, CAST('0x' || substr(md5(c_custkey || '|' || d), 1, 8) AS BIGINT) AS r, n, CASE WHEN n <= 150 THEN 8 WHEN n <= 1500 THEN 18 ELSE 40 END AS b
    FROM customer, (SELECT unnest(range(1, 11)) AS d), (SELECT count(*) AS n FROM customer))"""


def _planted(groups: int) -> str:
    return f"""SELECT u, CASE WHEN g < {groups} THEN g * 1000 + r % b ELSE 100000 + r % n END AS ip, d AS day, CASE WHEN g < {groups} THEN g * 1000 + r % b ELSE 5000 + (r % n) % 50 END AS asn FROM draw
        UNION SELECT u, 1000 + (r // 64) % b, d, 1000 + (r // 64) % b FROM draw WHERE g = 0 AND u % 25 = 0 AND d <= 2"""


LOGS = {
    "events": "SELECT DISTINCT user_id AS u, CAST(json_extract_string(props, '$.k') AS BIGINT) AS ip, CAST(ts AS DATE) AS day, CAST(json_extract_string(props, '$.k') AS BIGINT) % 25 AS asn FROM events",
    "lineitem": "SELECT DISTINCT o_custkey AS u, l_suppkey AS ip, CAST(date_trunc('week', l_shipdate) AS DATE) AS day, CAST(s_nationkey AS BIGINT) AS asn FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey",
    "parts": "SELECT DISTINCT o_custkey AS u, l_partkey AS ip, 0 AS day, CAST(regexp_extract(p_brand, '[0-9]+', 0) AS BIGINT) AS asn FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey",
    "documents": "SELECT DISTINCT doc_id AS u, md5(line) AS ip, 0 AS day, md5(line) AS asn FROM (SELECT doc_id, trim(unnest(string_split(text, chr(10))), ' ') AS line FROM documents) WHERE length(line) >= 20",
    "planted": _planted(2),
    "roamers": _planted(3),
    "one_as": "SELECT DISTINCT u, CASE WHEN g < 2 THEN (g * 1000 + r % b) * 256 ELSE (100000 + r % n) * 256 END AS ip, d AS day, CASE WHEN g < 2 THEN g ELSE 5000 + (r % n) % 50 END AS asn FROM draw",
    "prefiltered": f"SELECT DISTINCT u, CASE WHEN u % 5 = 4 THEN 200000 + u ELSE ip END AS ip, day, CASE WHEN u % 5 = 4 THEN 5000 + u % 50 ELSE asn END AS asn FROM ({_planted(2)})",
}
#: Edges are made of address-days by the networks, and read from ``l`` (u, ip, day, asn).
_EDGES = "e AS (SELECT a.u AS u1, b.u AS u2, count(DISTINCT a.{unit}) AS w FROM l a JOIN l b ON a.ip = b.ip AND a.day = b.day AND a.u < b.u GROUP BY 1, 2)"


def _log(log: str) -> str:
    return f"WITH RECURSIVE {_DRAW}, l AS ({LOGS[log]})"


def edges(log: str, unit: str = "asn") -> str:
    return f"{_log(log)}, {_EDGES.format(unit=unit)}"


#: cc (t, u, comp): the components of the edges at every threshold from two on.
CC = """tt AS (SELECT unnest(range(2, CAST(max(w) + 1 AS BIGINT))) AS t FROM e),
s AS (SELECT t, u1 AS a, u2 AS b FROM e JOIN tt ON w >= t UNION ALL SELECT t, u2, u1 FROM e JOIN tt ON w >= t),
cc(t, u, comp) USING KEY (t, u) AS (SELECT DISTINCT t, a, a FROM s UNION
    (SELECT x.t, x.u, min(v.comp) FROM recurring.cc AS x JOIN s ON s.t = x.t AND s.a = x.u JOIN cc AS v ON v.t = s.t AND v.u = s.b WHERE v.comp < x.comp GROUP BY x.t, x.u))"""
TREE = f"big AS (SELECT * FROM (SELECT t, comp, u, count(*) OVER (PARTITION BY t, comp) AS size FROM cc) WHERE size > {M})"


def mail(most: int = 1000) -> str:
    return f"mail AS (SELECT c_custkey AS u, d, least({most}, CASE WHEN c_custkey % 5 < 2 THEN 4 + c_custkey % 3 ELSE 1 + c_custkey % 2 END) AS n, CASE WHEN c_custkey % 5 < 2 THEN 3000 + 10 * (c_custkey % 7) ELSE 500 + CAST('0x' || substr(md5(c_custkey || '|' || d), 1, 8) AS BIGINT) % 60000 END AS size FROM customer, (SELECT unnest(range(1, 31)) AS d))"


MEAN = "mean AS (SELECT u, avg(n) AS m FROM (SELECT u, d, sum(n) AS n FROM mail GROUP BY ALL) GROUP BY u)"
NODES = f"""nodes AS (SELECT k.t, k.comp, any_value(p.comp) AS parent, any_value(k.size) AS size, {_ROUND.format('avg(CASE WHEN m > 3 THEN 1.0 ELSE 0.0 END)')} AS s1
    FROM big k LEFT JOIN big p ON p.t = k.t - 1 AND p.u = k.u LEFT JOIN mean ON mean.u = k.u GROUP BY k.t, k.comp)"""
#: Kept nodes, links to giant children, rings below each node, and the top nodes that are one ring.
GROUP = """have AS (SELECT * FROM nodes WHERE s1 >= 0.8),
link AS (SELECT c.t, c.comp, c.parent, p.comp IS NULL AS root, coalesce(c.size >= greatest(0.1 * p.size, 4.0 * log2(greatest(2, p.size))), false) AS giant FROM have c LEFT JOIN have p ON p.t = c.t - 1 AND p.comp = c.parent),
dn AS (SELECT t, comp, t AS lt, comp AS lc FROM have UNION ALL SELECT dn.t, dn.comp, k.t, k.comp FROM dn JOIN link k ON k.giant AND k.t = dn.lt + 1 AND k.parent = dn.lc),
leaf AS (SELECT t, comp FROM have EXCEPT SELECT t - 1, parent FROM link WHERE giant),
f AS (SELECT dn.t, dn.comp, count(*) AS n FROM dn JOIN leaf ON leaf.t = lt AND leaf.comp = lc GROUP BY 1, 2),
lv AS (SELECT t, comp FROM link WHERE root UNION ALL SELECT k.t, k.comp FROM lv JOIN f ON f.t = lv.t AND f.comp = lv.comp AND f.n > 1 JOIN link k ON k.giant AND k.t = lv.t + 1 AND k.parent = lv.comp),
ring AS (SELECT b.comp AS ring, b.u FROM big b JOIN (SELECT lv.t, lv.comp FROM lv JOIN f ON f.t = lv.t AND f.comp = lv.comp WHERE f.n = 1) c ON c.t = b.t AND c.comp = b.comp)"""


def tree(log: str, most: int = 1000) -> str:
    return f"{edges(log)}, {CC}, {TREE}, {mail(most)}, {MEAN}, {NODES}"


def ring(log: str = "planted") -> str:
    return f"{tree(log)}, {GROUP}"


_H2 = f"h AS (SELECT ring, bin, {_ROUND.format('n / sum(n) OVER (PARTITION BY ring)')} AS mass FROM (SELECT ring, CAST(floor(size / 500) AS BIGINT) AS bin, CAST(sum(n) AS DOUBLE) AS n FROM ring JOIN mail USING (u) GROUP BY 1, 2))"
_NAMES = "nm AS (SELECT c_custkey AS u, CASE WHEN c_custkey % 5 = 0 THEN 'w' || substr(md5(CAST(c_custkey AS VARCHAR)), 1, 16) WHEN c_custkey % 5 = 1 THEN 'x' || substr(md5(CAST(c_custkey AS VARCHAR)), 1, 15) ELSE c_name END AS name FROM customer)"
_TEMPLATE = "tm AS (SELECT ring, substr(lower(name), 1, 1) || regexp_replace(substr(lower(name), 2), '[a-z0-9]', 'x', 'g') AS template, count(*) AS c FROM ring JOIN nm USING (u) GROUP BY ALL)"
_FP_NAME = f"fn AS (SELECT CAST(sum(c) AS BIGINT) AS n, CAST(coalesce(sum(c) FILTER (WHERE place > 1), 0) AS BIGINT) AS n_off, {_ROUND.format('coalesce(sum(c) FILTER (WHERE place > 1), 0) / sum(c)')} AS fp_naming FROM (SELECT *, row_number() OVER (PARTITION BY ring ORDER BY c DESC, template) AS place FROM tm))"
_FP_DATE = f"""fd AS (SELECT {_ROUND.format('a')} AS detected_old, {_ROUND.format('b')} AS population_old, {_ROUND.format('a / nullif(b, 0)')} AS fp_signup FROM (SELECT avg(old) FILTER (WHERE u IN (SELECT u FROM ring)) AS a, avg(old) AS b
    FROM (SELECT o_custkey AS u, CASE WHEN CAST(min(o_orderdate) AS DATE) < DATE '1995-03-01' THEN 1.0 ELSE 0.0 END AS old FROM orders GROUP BY 1)))"""
_KNOWN = "k AS (SELECT u FROM draw WHERE d = 1 AND ((g < 2 AND r % 10 < 8) OR (g >= 2 AND u % 97 = 3)))"


def overlap(found: str, known: str) -> str:
    """SELECT of the overlap of two lists of users (columns u)."""
    return f"""SELECT *, {_ROUND.format('n_both / nullif(n_detected, 0)')} AS known_share, {_ROUND.format('1 - n_both / nullif(n_detected, 0)')} AS new_share, {_ROUND.format('n_both / nullif(n_known, 0)')} AS recall
FROM (SELECT (SELECT count(DISTINCT u) FROM {found}) AS n_detected, (SELECT count(DISTINCT u) FROM {known}) AS n_known, (SELECT count(DISTINCT u) FROM {found} WHERE u IN (SELECT u FROM {known})) AS n_both)"""


# ------------------------------------------------------------------ signups
_OWN = "l0 AS (SELECT event_id AS u, CAST(json_extract_string(props, '$.k') AS BIGINT) AS ip, CAST(ts AS DATE) AS day FROM events WHERE event_type = 'signup')"
_BURST = """x AS (SELECT 1000000000 + id AS u, (id // 80) % 5 AS ip, DATE '2024-01-12' + CAST(id // 400 AS INT) AS day FROM (SELECT unnest(range(800)) AS id)),
l AS (SELECT * FROM l0 UNION ALL SELECT * FROM x WHERE day = DATE '2024-01-12' OR ip >= 2 UNION ALL SELECT 1000000800 + id, 10 + id // 80, DATE '2024-01-30' FROM (SELECT unnest(range(160)) AS id))"""
_RAMP = """l AS (SELECT * FROM l0 UNION ALL SELECT 2000000000 + d * 100000 + i, 1000, DATE '2024-01-01' + CAST(d AS INT) FROM (SELECT d, unnest(range(1, CAST(round(5 * pow(1.2::DOUBLE, d)) AS BIGINT) + 1)) AS i FROM (SELECT unnest(range(30)) AS d)))"""
_SERIES = """n AS (SELECT ip, day, count(*) AS y FROM l GROUP BY ALL),
s AS (SELECT ip, day, coalesce(y, 0) AS y FROM (SELECT * FROM (SELECT DISTINCT ip FROM n) i, (SELECT CAST(unnest(generate_series(min(day), max(day), INTERVAL 1 DAY)) AS DATE) AS day FROM n) g) LEFT JOIN n USING (ip, day)),
o AS (SELECT *, row_number() OVER (PARTITION BY ip ORDER BY day) AS k FROM s),
f AS (SELECT ip, day, y, k, CAST(y AS DOUBLE) AS s, CAST(y AS DOUBLE) AS nx FROM o WHERE k = 1 UNION ALL SELECT o.ip, o.day, o.y, o.k, f.nx, 0.5 * o.y + 0.5 * f.nx FROM f JOIN o ON o.ip = f.ip AND o.k = f.k + 1),
fc AS (SELECT ip, day, y, s, y - s AS e, y / greatest(s, 1.0) AS r FROM f WHERE k > 1),
lim AS (SELECT 2 * quantile_cont(y, 0.99) AS de FROM (SELECT count(*) AS y FROM l0 GROUP BY ip, day))"""


def signups(log: str = _BURST) -> str:
    return f"WITH RECURSIVE {_OWN}, {log}, {_SERIES}"


def alarms(rule: str) -> str:
    test = {"both": "e > de AND r > 4", "abs": "e > de", "rel": "r > 4"}[rule]
    return f"SELECT fc.* REPLACE (CAST(fc.day AS VARCHAR) AS day) FROM fc, lim WHERE {test}"


def windows(level: str = "prev", freeze: bool = False) -> str:
    """w (ip, start, until, days): one state an address, carried from day to day."""
    alarm = "(o.y - t.s > de AND o.y / greatest(t.s, 1.0) > 4)"
    opens, closes = f"((t.st IS NULL OR o.y <= t.base) AND {alarm})", "(t.st IS NOT NULL AND o.y <= t.base)"
    now = f"CASE WHEN {opens} THEN o.day WHEN {closes} THEN NULL ELSE t.st END"
    told = "0.5 * o.y + 0.5 * t.s"
    told = f"CASE WHEN ({now}) IS NULL THEN {told} ELSE t.s END" if freeze else told
    base = {"prev": "t.p", "forecast": "t.s"}[level]
    return f"""st AS (SELECT ip, day, k, CAST(y AS DOUBLE) AS s, CAST(y AS DOUBLE) AS p, CAST(NULL AS DOUBLE) AS base, CAST(NULL AS DATE) AS st, CAST(NULL AS DATE) AS cs FROM o WHERE k = 1
    UNION ALL SELECT o.ip, o.day, o.k, {told}, CAST(o.y AS DOUBLE), CASE WHEN {opens} THEN {base} ELSE t.base END, {now}, CASE WHEN {closes} THEN t.st END FROM st t JOIN o ON o.ip = t.ip AND o.k = t.k + 1, lim),
w AS (SELECT ip, start, until, CAST(until - start AS BIGINT) AS days FROM (SELECT ip, cs AS start, day AS until FROM st WHERE cs IS NOT NULL
    UNION ALL SELECT ip, st, CAST(day + 1 AS DATE) FROM st WHERE st IS NOT NULL AND (ip, k) IN (SELECT ip, max(k) FROM o GROUP BY ip)))"""


_SUSPECTS = "sus AS (SELECT DISTINCT l.u, l.ip FROM l JOIN w ON l.ip = w.ip AND l.day >= w.start AND l.day < w.until)"
_W_TEXT = "SELECT * REPLACE (CAST(start AS VARCHAR) AS start, CAST(until AS VARCHAR) AS until) FROM w"


def cdf(rows: str) -> str:
    """Of SELECT ... AS x."""
    return f"SELECT x, n, {_ROUND.format('sum(n) OVER (ORDER BY x) / sum(n) OVER ()')} AS share FROM (SELECT x, count(*) AS n FROM ({rows}) GROUP BY x)"


# ------------------------------------------------------------------ simulations
_N = "(SELECT count(*) FROM customer)"
_BOTS = f"(({_N} + 19) // 20)"
_RANDOM = f"SELECT run * 10000000 + a AS u, run * 10000000 + CAST('0x' || substr(md5(concat_ws('|', a, day, run)), 1, 8) AS BIGINT) % {_BOTS} AS ip, day FROM (SELECT c_custkey AS a FROM customer), (SELECT unnest(range(1, 11)) AS day), (SELECT unnest(range(0, {{runs}})) AS run)"
_QUEUE = f"""SELECT run * 10000000 + a AS u, run * 10000000 + bot AS ip, day FROM (SELECT *, row_number() OVER (PARTITION BY run, day ORDER BY CAST('0x' || substr(md5(concat_ws('|', bot, day, run)), 1, 8) AS BIGINT), bot) - 1 AS place
    FROM (SELECT unnest(range(0, {_BOTS})) AS bot), (SELECT unnest(range(1, 11)) AS day), (SELECT unnest(range(0, {{runs}})) AS run)) JOIN (SELECT c_custkey AS a, (row_number() OVER (ORDER BY c_custkey) - 1) // 20 AS turn FROM customer) ON turn = place"""
_MET = "e AS (SELECT a.u AS u1, b.u AS u2, count(*) AS w FROM (SELECT DISTINCT u, ip FROM l) a JOIN (SELECT DISTINCT u, ip FROM l) b ON a.ip = b.ip AND a.u < b.u GROUP BY 1, 2)"


def curve(log: str, runs: int, top: int) -> str:
    strong = _MET.replace("GROUP BY 1, 2", "GROUP BY 1, 2 HAVING count(*) >= 2")
    return f"""WITH RECURSIVE l AS ({log.format(runs=runs)}), {strong}, {CC},
big AS (SELECT t, run, max(n) AS n FROM (SELECT t, comp // 10000000 AS run, comp, count(*) AS n FROM cc GROUP BY ALL) GROUP BY t, run),
cv AS (SELECT g.t, CAST(round(coalesce(sum(n), 0) / {runs}, 4) AS DOUBLE) AS largest FROM (SELECT unnest(range(2, {top + 1})) AS t) g LEFT JOIN big USING (t) GROUP BY g.t)"""


def user(sql: str) -> str:
    return sql.replace("$user", '"user"')


_PLACES = f"(SELECT CAST(unnest([{', '.join(map(str, PARTS))}]) AS BIGINT) AS parts)"
_D_CC = f"{edges('documents')}, {CC}, big AS (SELECT * FROM (SELECT t, comp, u, count(*) OVER (PARTITION BY t, comp) AS size FROM cc) WHERE t = 2 AND size > 2)"


def _half(last: bool) -> str:
    where = "day > DATE '2024-01-15'" if last else "day <= DATE '2024-01-15'"
    name = "2" if last else "1"
    return f"e{name} AS (SELECT a.u AS u1, b.u AS u2 FROM l a JOIN l b ON a.ip = b.ip AND a.day = b.day AND a.u < b.u WHERE a.{where} GROUP BY 1, 2 HAVING count(DISTINCT a.asn) >= 4), h{name} AS (SELECT u1 AS u FROM e{name} UNION SELECT u2 FROM e{name})"


_LINE = "CASE WHEN {0} THEN CAST('0x' || substr(md5(CAST(u AS VARCHAR)), 1, 8) AS BIGINT) % {1} ELSE {2} END"
_V = "CAST('0x' || substr(md5(CAST(u AS VARCHAR)), 1, 8) AS BIGINT)"


def skew(name: str, pid: str) -> str:
    return f"""SELECT '{name}' AS placement, min(n_rows) AS min_rows, max(n_rows) AS max_rows, min(n_pairs) AS min_pairs, max(n_pairs) AS max_pairs, {_ROUND.format('max(n_pairs) / min(n_pairs)')} AS spread FROM (
    SELECT pid, CAST(sum(h) AS BIGINT) AS n_rows, CAST(sum(h * (h - 1) // 2 + h * (c - h)) AS BIGINT) AS n_pairs FROM (SELECT ip, day, {pid} AS pid, count(*) AS h FROM (SELECT DISTINCT u, ip, day FROM l) GROUP BY ALL) JOIN (SELECT ip, day, count(*) AS c FROM (SELECT DISTINCT u, ip, day FROM l) GROUP BY ALL) USING (ip, day) GROUP BY pid)"""


def estimate(log: str) -> str:
    return f"""{_log(log)}, d AS (SELECT DISTINCT u, ip, day, asn FROM l), z AS (SELECT * FROM (SELECT CAST(coalesce(sum(c), 0) AS BIGINT) AS n_records, coalesce(max(c), 0) AS hottest, CAST(coalesce(sum(c * (c - 1) // 2), 0) AS BIGINT) AS n_pairs, count(*) FILTER (WHERE c = 1) AS n_single FROM (SELECT count(*) AS c FROM d GROUP BY ip, day)),
    (SELECT count(*) AS n_users, CAST(coalesce(sum(r) FILTER (WHERE a < 2), 0) AS BIGINT) AS n_weak FROM (SELECT count(DISTINCT asn) AS a, count(*) AS r FROM d GROUP BY u)))
SELECT *, CASE WHEN 3 * (n_single + n_weak) > n_records THEN 'pruned' WHEN hottest > 10000 OR n_pairs > 2 * n_records THEN 'rowwise' ELSE 'keyed' END AS method FROM z"""


_EDGE_OF = {log: f"{edges(log)} SELECT * FROM e WHERE w >= 2" for log in LOGS}
_COMP3 = user(f"{edges('planted')}, {CC} SELECT u AS $user, comp FROM cc WHERE t = 3")
_COMP5 = user(f"{edges('events')}, {CC} SELECT u AS $user, comp FROM cc WHERE t = 5")
_PAIRS = "SELECT count(*) AS n_keys, CAST(sum(c) AS BIGINT) AS n_records, max(c) AS hottest, CAST(sum(c * (c - 1) // 2) AS BIGINT) AS n_pairs FROM (SELECT count(DISTINCT u) AS c FROM l GROUP BY ip, day)"
_FORECAST = f"{signups()} SELECT * REPLACE (CAST(day AS VARCHAR) AS day) FROM fc"
_TREE_ROWS = user(f"{tree('planted')} SELECT t, comp, u AS $user, size FROM big")
_MASS = _ROUND.format("n / sum(n) OVER (PARTITION BY ring)")
_RING_IPS = "ri AS (SELECT ring, ip, count(*) AS n_users FROM (SELECT DISTINCT ring, u, ip FROM ring JOIN l USING (u)) GROUP BY ALL HAVING count(*) > 1)"
_MERGED = f"{_log('events')} SELECT ip, CAST(day AS VARCHAR) AS day, string_agg(CAST(p AS VARCHAR), ',' ORDER BY p) AS pids FROM (SELECT DISTINCT u % 10 AS p, ip, day FROM l) GROUP BY ip, day"

ORACLES: dict[str, str] = {
    # graph
    **{f"edges_{b}_{log}": _EDGE_OF[log] for b in ("keyed", "selective", "pruned", "bucketed", "rowwise", "auto") for log in ("events", "lineitem", "planted")},
    **{f"edges_{v}": _EDGE_OF["events"] for v in ("brute_events", "keyed_moving_all", "selective_literal", "selective_upper", "selective_any_key", "selective_by_as", "selective_bitmap")},
    "edges_parts": _EDGE_OF["parts"],
    "edges_documents": _EDGE_OF["documents"],
    "edges_prefiltered": _EDGE_OF["prefiltered"],
    "edges_prefix_weight": f"{_log('one_as')}, e AS (SELECT a.u AS u1, b.u AS u2, count(DISTINCT a.ip // 256) AS w FROM l a JOIN l b ON a.ip = b.ip AND a.day = b.day AND a.u < b.u GROUP BY 1, 2) SELECT * FROM e WHERE w >= 2",
    "edges_one_as": _EDGE_OF["one_as"],
    "edges_ip_weight": f"{edges('events', 'ip')} SELECT * FROM e WHERE w >= 2",
    "edges_ipday_weight": f"{_log('events')} SELECT a.u AS u1, b.u AS u2, count(*) AS w FROM l a JOIN l b ON a.ip = b.ip AND a.day = b.day AND a.u < b.u GROUP BY 1, 2 HAVING count(*) >= 2",
    "edges_combined_sum": f"{edges('events')} SELECT u1, u2, w + k AS w FROM e JOIN (SELECT a.u AS u1, b.u AS u2, count(*) AS k FROM l a JOIN l b ON a.ip = b.ip AND a.day = b.day AND a.u < b.u GROUP BY 1, 2) USING (u1, u2) WHERE w + k >= 2",
    "edges_combined_max": f"{edges('events')} SELECT u1, u2, greatest(w, k) AS w FROM e JOIN (SELECT a.u AS u1, b.u AS u2, count(*) AS k FROM l a JOIN l b ON a.ip = b.ip AND a.day = b.day AND a.u < b.u GROUP BY 1, 2) USING (u1, u2) WHERE greatest(w, k) >= 2",
    "edges_table_function": f"{edges('planted')} SELECT * FROM e WHERE w >= 2",
    **{f"weight_distribution_{log}": f"{edges(log)} SELECT w, count(*) AS n_edges FROM e GROUP BY w" for log in ("events", "lineitem", "planted", "parts", "documents")},
    **{f"pairs_generated_{log}": f"{_log(log)} {_PAIRS}" for log in ("events", "lineitem", "planted", "parts", "documents")},
    **{f"plan_{log}": estimate(log) for log in ("events", "lineitem", "planted", "prefiltered", "parts")},
    "edges_kept": f"{edges('lineitem')} SELECT count(*) AS n_edges, count(*) FILTER (WHERE w >= 2) AS n_kept, {_ROUND.format('count(*) FILTER (WHERE w >= 2) / count(*)')} AS share FROM e",
    "dedup_gain": f"{_log('planted')} SELECT CAST(sum(c) AS BIGINT) AS n_made, count(*) AS n_distinct, {_ROUND.format('1 - count(*) / sum(c)')} AS saved FROM (SELECT count(*) AS c FROM l a JOIN l b ON a.ip = b.ip AND a.day = b.day AND a.u < b.u GROUP BY a.u, b.u, a.asn)",
    "degrees_events": user(f"{edges('events')} SELECT $user, count(*) AS degree FROM (SELECT u1 AS $user FROM e WHERE w >= 2 UNION ALL SELECT u2 FROM e WHERE w >= 2) GROUP BY 1"),
    "prefilter_multi_as": user(f"{_log('prefiltered')} SELECT u AS $user, ip, day, asn FROM l WHERE u IN (SELECT u FROM l GROUP BY u HAVING count(DISTINCT asn) >= 2)"),
    "prefilter_gain": f"{_log('prefiltered')}, k AS (SELECT * FROM l WHERE u IN (SELECT u FROM l GROUP BY u HAVING count(DISTINCT asn) >= 2)) SELECT (SELECT count(DISTINCT u) FROM l) AS users_before, (SELECT count(*) FROM l) AS rows_before, (SELECT count(DISTINCT u) FROM k) AS users_after, (SELECT count(*) FROM k) AS rows_after",
    "comm_summary_keys": f"{_log('lineitem')} SELECT parts, count(*) AS n_keys FROM (SELECT DISTINCT parts, u % parts, ip, day FROM l, {_PLACES}) GROUP BY parts",
    "comm_selected_records": f"{_log('lineitem')}, p AS (SELECT u, ip, day, parts, u % parts AS pid FROM (SELECT DISTINCT u, ip, day FROM l), {_PLACES}) SELECT parts, CAST(sum(k) AS BIGINT) AS n_records FROM (SELECT a.parts, a.u, s.pid FROM p a JOIN (SELECT DISTINCT parts, pid, ip, day FROM p) s ON a.parts = s.parts AND a.ip = s.ip AND a.day = s.day AND s.pid <> a.pid GROUP BY ALL HAVING count(*) >= 2) JOIN (SELECT u, count(*) AS k FROM (SELECT DISTINCT u, ip, day FROM l) GROUP BY u) USING (u) GROUP BY parts",
    **{f"summary_merge_{m}": _MERGED for m in ("shuffle", "tree", "single")},
    "skew_hashed_vs_strategic": f"{_log('planted')} {skew('hashed', f'{_V} % 40')} UNION ALL {skew('strategic', f'CASE WHEN u % 5 = 0 THEN {_V} % 8 ELSE 8 + {_V} % 32 END')}",
    # components
    **{f"components_{c}_planted": _COMP3 for c in ("star", "contraction", "single", "merge", "all_to_one")},
    **{f"components_{c}_events": _COMP5 for c in ("star", "contraction", "single", "merge")},
    "components_isolated": user(f"{edges('planted')}, {CC} SELECT c_custkey AS $user, coalesce(comp, c_custkey) AS comp FROM customer LEFT JOIN (SELECT * FROM cc WHERE t = 3) ON u = c_custkey"),
    "forest_sizes": f"{edges('planted')}, {CC} SELECT t, count(*) - count(DISTINCT comp) AS n_edges FROM cc GROUP BY t",
    "dendrogram": user(f"{edges('planted')} SELECT u AS $user, max(w) AS top FROM (SELECT u1 AS u, w FROM e WHERE w >= 2 UNION ALL SELECT u2, w FROM e WHERE w >= 2) GROUP BY u"),
    # detection
    "transition_curve_events": f"{edges('events')}, {CC} SELECT g.t, coalesce(max(n), 0) AS largest FROM (SELECT unnest(range(2, 8)) AS t) g LEFT JOIN (SELECT t, count(*) AS n FROM cc GROUP BY t, comp) USING (t) GROUP BY g.t",
    "transition_curve_lineitem": f"{edges('lineitem')}, {CC} SELECT g.t, coalesce(max(n), 0) AS largest FROM (SELECT unnest(range(2, 8)) AS t) g LEFT JOIN (SELECT t, count(*) AS n FROM cc GROUP BY t, comp) USING (t) GROUP BY g.t",
    "ring_tree": _TREE_ROWS,
    "ring_tree_levels": _TREE_ROWS,
    "ring_fixed_threshold": user(f"{tree('planted')} SELECT u AS $user, comp, size FROM big WHERE t = 3"),
    "ring_nodes": f"{tree('roamers')} SELECT t, comp, parent, size, s1 FROM nodes",
    "ring_members": user(f"{ring()} SELECT ring, u AS $user FROM ring"),
    "ring_members_from_logins": user(f"{ring()} SELECT ring, u AS $user FROM ring"),
    "ring_members_roamers": user(f"{ring('roamers')} SELECT ring, u AS $user FROM ring"),
    "ring_totals": f"{ring()}, {_RING_IPS} SELECT (SELECT count(DISTINCT ring) FROM ring) AS n_rings, (SELECT count(DISTINCT u) FROM ring) AS n_accounts, (SELECT count(DISTINCT ip) FROM ri) AS n_ips",
    "ring_ips": f"{ring()}, {_RING_IPS} SELECT ring, ip FROM ri",
    "ring_top_ips": f"{ring()} SELECT ring, ip, n_users, rank FROM (SELECT *, row_number() OVER (PARTITION BY ring ORDER BY n_users DESC, ip) AS rank FROM (SELECT ring, ip, count(*) AS n_users FROM (SELECT DISTINCT ring, u, ip FROM ring JOIN l USING (u)) GROUP BY ALL)) WHERE rank <= 5",
    "group_sizes": f"{ring()} SELECT row_number() OVER (ORDER BY size DESC, ring) AS rank, ring, size FROM (SELECT ring, count(*) AS size FROM ring GROUP BY ring)",
    "confidence_profile": f"{tree('roamers')} SELECT s, count(*) FILTER (WHERE s1 >= s) AS n_nodes, CAST(coalesce(sum(size) FILTER (WHERE s1 >= s), 0) AS BIGINT) AS n_users FROM nodes, (SELECT CAST(unnest(range(1, 10)) AS DOUBLE) / 10 AS s) GROUP BY s",
    "evaders_by_mail": f"{tree('planted', 3)} SELECT t, comp, size, s1 FROM nodes",
    "hist_emails_per_day": f"{ring()} SELECT ring, bin, {_MASS} AS mass FROM (SELECT ring, bin, count(*) AS n FROM (SELECT ring, u, d, CAST(sum(n) AS BIGINT) AS bin FROM ring JOIN mail USING (u) GROUP BY 1, 2, 3) GROUP BY 1, 2)",
    "hist_emails_per_user": f"{ring()} SELECT ring, bin, {_MASS} AS mass FROM (SELECT ring, CAST(floor(m) AS BIGINT) AS bin, count(*) AS n FROM ring JOIN mean USING (u) GROUP BY 1, 2)",
    "hist_email_size": f"{ring()}, {_H2} SELECT ring, bin, mass FROM h",
    "peakness": f"{ring()}, {_H2}, t AS (SELECT ring, bin AS top FROM h QUALIFY row_number() OVER (PARTITION BY ring ORDER BY mass DESC, bin) = 1) SELECT ring, {_ROUND.format('sum(mass)')} AS s2 FROM h JOIN t USING (ring) WHERE abs(bin - top) <= 1 GROUP BY ring",
    "peakness_peaks": f"{ring()}, {_H2}, t AS (SELECT ring, sum(mass) / (max(bin) - min(bin) + 1) AS mean FROM h GROUP BY ring) SELECT ring, {_ROUND.format('sum(CASE WHEN mass >= 3 * mean OR mass = mean THEN mass ELSE 0 END)')} AS s2 FROM h JOIN t USING (ring) GROUP BY ring",
    "peakness_share": f"{ring()}, {_H2}, t AS (SELECT ring, bin AS top FROM h QUALIFY row_number() OVER (PARTITION BY ring ORDER BY mass DESC, bin) = 1), p AS (SELECT ring, sum(mass) AS s2 FROM h JOIN t USING (ring) WHERE abs(bin - top) <= 1 GROUP BY ring) SELECT count(*) AS n_rings, count(*) FILTER (WHERE s2 > 0.6) AS n_peaked, {_ROUND.format('count(*) FILTER (WHERE s2 > 0.6) / count(*)')} AS share FROM p",
    "base_rate_events": f"SELECT count(*) AS n_users, count(*) FILTER (WHERE m > 3) AS n_many, {_ROUND.format('count(*) FILTER (WHERE m > 3) / count(*)')} AS share FROM (SELECT u, avg(n) AS m FROM (SELECT user_id AS u, CAST(ts AS DATE) AS d, count(*) AS n FROM events GROUP BY ALL) GROUP BY u)",
    "baseline_per_account": user("SELECT u AS $user FROM (SELECT user_id AS u, CAST(ts AS DATE) AS d, count(*) AS n FROM events GROUP BY ALL) GROUP BY u HAVING avg(n) > 3"),
    "baseline_aggressive": user("WITH n AS (SELECT user_id AS u, count(*) AS total FROM events GROUP BY 1) SELECT u AS $user, total FROM n WHERE total > (SELECT quantile_cont(total, 0.99) FROM n)"),
    "accounts_per_bot": f"{_log('planted')} SELECT day, count(DISTINCT u) AS n_accounts, count(DISTINCT ip) AS n_ips, {_ROUND.format('count(DISTINCT u) / count(DISTINCT ip)')} AS ratio FROM l WHERE u % 5 < 2 GROUP BY day",
    # validation
    "naming_score_planted": f"{ring()}, {_NAMES}, {_TEMPLATE} SELECT ring, CAST(sum(c) AS BIGINT) AS n, {_ROUND.format('max(c) / sum(c)')} AS score FROM tm GROUP BY ring",
    "naming_score_pages": f"SELECT ring, CAST(sum(c) AS BIGINT) AS n, {_ROUND.format('max(c) / sum(c)')} AS score FROM (SELECT ring, template, count(*) AS c FROM (SELECT CAST(length(html) // 1000 AS BIGINT) AS ring, regexp_replace(regexp_replace(lower(url), '[0-9]+', '0', 'g'), '[a-z]+', 'l', 'g') AS template FROM pages) GROUP BY ALL) GROUP BY ring",
    "fp_naming": f"{ring()}, {_NAMES}, {_TEMPLATE}, {_FP_NAME} SELECT * FROM fn",
    "fp_signup_dates": f"{ring()}, {_FP_DATE} SELECT * FROM fd",
    "fp_estimate": f"{ring()}, {_NAMES}, {_TEMPLATE}, {_FP_NAME}, {_FP_DATE} SELECT fp_naming, fp_signup, greatest(fp_naming, fp_signup) AS fp FROM fn, fd",
    "overlap_graph": f"{ring()}, {_KNOWN}, kl AS (SELECT u FROM k WHERE u IN (SELECT u FROM l GROUP BY u HAVING count(DISTINCT asn) >= 2)) {overlap('ring', 'kl')}",
    "overlap_signup": f"{signups()}, {windows()}, {_SUSPECTS}, k AS (SELECT DISTINCT u FROM l WHERE u % 3 = 0 AND day >= DATE '2024-01-01' AND day < DATE '2024-01-16') {overlap('sus', 'k')}",
    "overlap_documents": f"{_D_CC}, k AS (SELECT doc_id AS u FROM labels WHERE toxic = 1 OR quality = 0) {overlap('big', 'k')}",
    "month_overlap": f"{_log('events')}, {_half(False)}, {_half(True)}, c AS (SELECT (SELECT count(*) FROM h1) AS n_first, (SELECT count(*) FROM h2) AS n_second, (SELECT count(*) FROM h1 JOIN h2 USING (u)) AS n_both) SELECT *, {_ROUND.format('n_both / nullif(least(n_first, n_second), 0)')} AS share FROM c",
    "truth_planted": f"""{ring()}, tr AS (SELECT c_custkey AS u, c_custkey % 5 AS planted FROM customer WHERE c_custkey % 5 < 2), b AS (SELECT ring, planted FROM ring FULL JOIN tr USING (u)),
c AS (SELECT count(ring) AS n_found, count(planted) AS n_planted, count(*) FILTER (WHERE ring IS NOT NULL AND planted IS NOT NULL) AS n_right, CAST((SELECT coalesce(sum(c), 0) FROM (SELECT max(c) AS c FROM (SELECT ring, planted, count(*) AS c FROM b WHERE ring IS NOT NULL AND planted IS NOT NULL GROUP BY ALL) GROUP BY ring)) AS BIGINT) AS n_pure FROM b)
SELECT *, {_ROUND.format('n_right / n_found')} AS precision, {_ROUND.format('n_right / n_planted')} AS recall, {_ROUND.format('2 * n_right / (n_found + n_planted)')} AS f1, {_ROUND.format('n_pure / n_right')} AS purity FROM c""",
    "detection_totals": f"{signups()}, {windows()}, {_SUSPECTS} SELECT * FROM (SELECT count(*) AS n_users, 0 AS n_users_both FROM (SELECT DISTINCT u FROM sus UNION SELECT c_custkey FROM customer WHERE c_custkey % 5 < 2)), (SELECT (SELECT count(*) FROM (SELECT ip FROM w UNION SELECT s_suppkey FROM supplier)) AS n_ips, (SELECT count(DISTINCT ip) FROM w WHERE ip IN (SELECT s_suppkey FROM supplier)) AS n_ips_both)".replace("0 AS n_users_both", "(SELECT count(DISTINCT u) FROM sus WHERE u IN (SELECT c_custkey FROM customer WHERE c_custkey % 5 < 2)) AS n_users_both"),
    # signups
    "signup_series": f"{signups()} SELECT * REPLACE (CAST(day AS VARCHAR) AS day) FROM s",
    "signup_series_monthly": """WITH l AS (SELECT c_nationkey AS ip, CAST(date_trunc('month', d) AS DATE) AS day FROM (SELECT o_custkey, CAST(min(o_orderdate) AS DATE) AS d FROM orders GROUP BY 1) JOIN customer ON c_custkey = o_custkey), n AS (SELECT ip, day, count(*) AS y FROM l GROUP BY ALL)
SELECT CAST(ip AS BIGINT) AS ip, CAST(day AS VARCHAR) AS day, coalesce(y, 0) AS y FROM (SELECT * FROM (SELECT DISTINCT ip FROM n) i, (SELECT CAST(unnest(generate_series(min(day), max(day), INTERVAL 1 MONTH)) AS DATE) AS day FROM n) g) LEFT JOIN n USING (ip, day)""",
    **{f"ewma_forecast{v}": _FORECAST for v in ("", "_window", "_pandas")},
    "signup_alarms": f"{signups()} {alarms('both')}",
    "signup_alarms_abs": f"{signups()} {alarms('abs')}",
    "signup_alarms_rel": f"{signups()} {alarms('rel')}",
    "signup_alarms_natural": f"{signups('l AS (SELECT * FROM l0)')} {alarms('both')}",
    "signup_alarms_slow_build": f"{signups(_RAMP)} {alarms('both')}",
    "anomaly_windows": f"{signups()}, {windows()} {_W_TEXT}",
    "anomaly_windows_frozen": f"{signups()}, {windows(freeze=True)} {_W_TEXT}",
    "anomaly_windows_forecast": f"{signups()}, {windows('forecast')} {_W_TEXT}",
    "anomaly_windows_table_function": f"{signups()}, {windows()} SELECT ip, CAST(start AS VARCHAR) AS start, CAST(until AS VARCHAR) AS until FROM w",
    "signup_suspects": user(f"{signups()}, {windows()}, {_SUSPECTS} SELECT u AS $user, ip FROM sus"),
    "signup_summary": f"{signups()}, {windows()}, {_SUSPECTS} SELECT count(DISTINCT ip) AS n_ips, {_ROUND.format('avg(days)')} AS mean_days, (SELECT count(DISTINCT u) FROM sus) AS n_accounts FROM w",
    "cdf_window_days": f"{signups()}, {windows()} {cdf('SELECT days AS x FROM w')}",
    "cdf_accounts_per_ip": f"{signups()}, {windows()}, {_SUSPECTS} {cdf('SELECT count(DISTINCT u) AS x FROM sus GROUP BY ip')}",
    "signup_throttled": user(f"""{signups()}, {windows()}, cap AS (SELECT DISTINCT w.ip, fc.day, greatest(1, CAST(floor(fc.s) AS BIGINT)) AS cap FROM w JOIN fc ON fc.ip = w.ip AND fc.day >= w.start AND fc.day < w.until)
SELECT u AS $user, ip, CAST(day AS VARCHAR) AS day, cap IS NULL OR place <= cap AS admitted FROM (SELECT l.*, cap, row_number() OVER (PARTITION BY l.ip, l.day ORDER BY u) AS place FROM l LEFT JOIN cap ON cap.ip = l.ip AND cap.day = l.day)"""),
    "blocklist": user(f"{signups()}, {windows()}, {_SUSPECTS} SELECT DISTINCT u AS $user FROM sus UNION SELECT DISTINCT c_custkey FROM customer WHERE c_custkey % 5 < 2"),
    "ip_actions": f"{signups()}, {windows()} SELECT DISTINCT ip, CASE WHEN ip % 2 = 0 THEN 'limit' ELSE 'block' END AS action FROM w",
    # simulations
    "strategy_random_logins": user(f"SELECT u AS $user, ip, day, ip AS asn FROM ({_RANDOM.format(runs=1)})"),
    "strategy_queue_logins": user(f"SELECT u AS $user, ip, day, ip AS asn FROM ({_QUEUE.format(runs=1)})"),
    "strategy_random_degrees": f"""WITH l AS ({_RANDOM.format(runs=1)}), {_MET}
SELECT t, count(*) FILTER (WHERE w >= t) AS n_edges, round(2.0 * count(*) FILTER (WHERE w >= t) / {_N}, 4) AS mean_degree, 2 * count(*) FILTER (WHERE w >= t) > {_N} AS above_critical FROM e, (SELECT unnest(range(1, 5)) AS t) GROUP BY t""",
    "transition_curve_random": f"{curve(_RANDOM, 1, 6)} SELECT * FROM cv",
    "transition_curve_queue": f"{curve(_QUEUE, 1, 6)} SELECT * FROM cv",
    "transition_point_random": f"{curve(_RANDOM, 1, 6)} SELECT max(t) AS t FROM cv WHERE largest >= 0.5 * {_N}",
    "transition_point_queue": f"{curve(_QUEUE, 1, 6)} SELECT max(t) AS t FROM cv WHERE largest >= 0.5 * {_N}",
    # tables around the methods
    "login_report": f"{_log('events')} SELECT CAST(day AS VARCHAR) AS day, asn, CAST(grouping(day, asn) AS BIGINT) AS grouping, count(*) AS n_logins, count(DISTINCT u) AS n_users FROM l GROUP BY ROLLUP (day, asn)",
    "network_asof": user("""WITH l AS (SELECT DISTINCT user_id AS u, CAST(json_extract_string(props, '$.k') AS BIGINT) AS ip, CAST(ts AS DATE) AS day FROM events), n AS (SELECT ip, DATE '2024-01-05' + CAST(7 * j AS INT) AS since, ip + 100 * j AS asn FROM (SELECT unnest(range(100)) AS ip), (SELECT unnest(range(3)) AS j))
SELECT l.u AS $user, l.ip, CAST(l.day AS VARCHAR) AS day, n.asn FROM l ASOF LEFT JOIN n ON l.ip = n.ip AND l.day >= n.since"""),
}
