"""SQL counterparts (DuckDB) of the registered queries, built from a few parts."""

from __future__ import annotations

_TRADE = "orders JOIN lineitem ON o_orderkey = l_orderkey"
_DAY = "CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) + 1 AS INTEGER)"
_month = lambda c: f"CAST((year({c}) - 1995) * 12 + month({c}) AS INTEGER)"
_NATIONS = f"{_TRADE} JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey"
_HANDOFFS = """(SELECT lag(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS p, user_id AS q, ts FROM events)"""


def _edges(u: str, v: str, t: str, source: str, where: str = "true") -> str:
    return f"SELECT DISTINCT least(x, y) AS u, greatest(x, y) AS v, t FROM (SELECT CAST({u} AS BIGINT) AS x, CAST({v} AS BIGINT) AS y, {t} AS t FROM {source} WHERE {where}) WHERE x <> y"


def _co(column: str) -> str:
    pair = f"(SELECT DISTINCT l_orderkey, {column} AS c FROM lineitem)"
    return f"SELECT DISTINCT a.c AS u, b.c AS v, {_DAY} AS t FROM {pair} a JOIN {pair} b ON a.l_orderkey = b.l_orderkey AND a.c < b.c JOIN orders ON o_orderkey = a.l_orderkey"


_HOUR = "CAST(floor(epoch(ts) / 3600) - 473352 + 1 AS INTEGER)"
EDGES = {
    "trade": _edges("o_custkey", "-1 - l_suppkey", _DAY, _TRADE),
    "copart": _co("l_partkey"),
    "cosupp": _co("l_suppkey"),
    "handoff": _edges("p", "q", _HOUR, _HANDOFFS, "p IS NOT NULL AND p <> q"),
    "handoff_raw": _edges("p", "q", "CAST(r AS INTEGER)", f"(SELECT p, q, dense_rank() OVER (ORDER BY ts) AS r FROM {_HANDOFFS} WHERE p IS NOT NULL AND p <> q)"),
    "coactive": "SELECT DISTINCT a.user_id AS u, b.user_id AS v, a.t FROM (SELECT DISTINCT user_id, event_type, " + _HOUR + " AS t FROM events) a JOIN (SELECT DISTINCT user_id, event_type, " + _HOUR + " AS t FROM events) b ON a.event_type = b.event_type AND a.t = b.t AND a.user_id < b.user_id",
    "nation": _edges("c_nationkey", "100 + s_nationkey", _month("o_orderdate"), _NATIONS),
    "regions": _edges("a.n_regionkey", "100 + b.n_regionkey", "CAST((year(o_orderdate) - 1995) * 4 + quarter(o_orderdate) AS INTEGER)", f"{_NATIONS} JOIN nation a ON a.n_nationkey = c_nationkey JOIN nation b ON b.n_nationkey = s_nationkey", "date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) BETWEEN 0 AND 7"),
}
INTERVALS = f"SELECT DISTINCT -1 - l_suppkey AS u, o_custkey AS v, least({_month('o_orderdate')}, {_month('l_shipdate')}) AS a, greatest({_month('o_orderdate')}, {_month('l_shipdate')}) AS b FROM {_TRADE}"


def uniform(n: int, t_max: int, more: str = "") -> str:
    return (
        f"SELECT qid, CAST(1 + (qid * 15485863 + 32452843) % ({t_max} - len) AS INTEGER) AS ts, CAST(1 + (qid * 15485863 + 32452843) % ({t_max} - len) + len AS INTEGER) AS te{more} "
        f"FROM (SELECT range AS qid, (range * 7919 + 104729) % {t_max} AS len FROM range(1, {n + 1}))"
    )


def fixed(n: int, t_max: int, percents=(20, 40, 60, 80)) -> str:
    return (
        f"SELECT qid, CAST(1 + (qid * 15485863 + 32452843) % ({t_max} - len) AS INTEGER) AS ts, CAST(1 + (qid * 15485863 + 32452843) % ({t_max} - len) + len AS INTEGER) AS te, pct "
        f"FROM (SELECT range + 1 AS qid, CAST(list_extract({list(percents)}, CAST(range // {n} + 1 AS INTEGER)) AS INTEGER) AS pct, pct * {t_max} // 100 AS len FROM range(0, {n * len(percents)}))"
    )


def mixed(n: int, t_max: int, share: int = 80, pct: int = 5) -> str:
    cap = max(1, t_max * pct // 100)
    return (
        f"SELECT qid, CAST(1 + (qid * 15485863 + 32452843) % ({t_max} - len) AS INTEGER) AS ts, CAST(1 + (qid * 15485863 + 32452843) % ({t_max} - len) + len AS INTEGER) AS te "
        f"FROM (SELECT range AS qid, (range * 7919 + 104729) % CASE WHEN range % 100 < {share} THEN {cap} ELSE {t_max} END AS len FROM range(1, {n + 1}))"
    )


def of_table(windows: str, n: int, ids: str = "SELECT c_custkey AS qid FROM customer") -> str:
    """The windows of ``uniform`` or ``mixed`` with the ids of a table in place of 1..n."""
    return windows.replace("SELECT range AS qid, (range *", "SELECT qid, (qid *").replace("range % 100", "qid % 100").replace(f"FROM range(1, {n + 1})", f"FROM ({ids})")


def fixed_of_table(t_max: int, percents=(20, 40, 60, 80), ids: str = "SELECT c_custkey AS qid FROM customer") -> str:
    """A window of each share for each id of a table."""
    p = list(percents)
    return (
        f"SELECT qid, CAST(1 + (qid * 15485863 + 32452843) % ({t_max} - len) AS INTEGER) AS ts, CAST(1 + (qid * 15485863 + 32452843) % ({t_max} - len) + len AS INTEGER) AS te, pct "
        f"FROM (SELECT c.qid * {len(p)} + i.range + 1 AS qid, CAST(list_extract({p}, CAST(i.range + 1 AS INTEGER)) AS INTEGER) AS pct, pct * {t_max} // 100 AS len FROM ({ids}) c, range(0, {len(p)}) i)"
    )


def every(t_max: int) -> str:
    return f"SELECT a.range * {t_max + 1} + b.range AS qid, CAST(a.range AS INTEGER) AS ts, CAST(b.range AS INTEGER) AS te FROM range(1, {t_max + 1}) a, range(1, {t_max + 1}) b WHERE a.range <= b.range"


def inside(edges: str, windows: str, more: str = "") -> str:
    return f"SELECT DISTINCT qid, u, v{more} FROM ({windows}) w JOIN ({edges}) e ON t BETWEEN ts AND te"


def components(pairs: str, tail: str = "SELECT qid, v, comp FROM cc") -> str:
    return f"""WITH RECURSIVE e AS MATERIALIZED ({pairs}),
s AS MATERIALIZED (SELECT qid, u AS a, v AS b FROM e UNION ALL SELECT qid, v, u FROM e),
cc(qid, v, comp) USING KEY (qid, v) AS (
  SELECT qid, a, min(least(a, b)) FROM s GROUP BY ALL
  UNION
  SELECT s.qid, s.b, min(c.comp) FROM cc c JOIN s ON s.qid = c.qid AND s.a = c.v JOIN recurring.cc r ON r.qid = s.qid AND r.v = s.b
  WHERE c.comp < r.comp GROUP BY s.qid, s.b)
{tail}"""


def cored(pairs: str, need: str, cap: int = 60, need_right: str | None = None) -> str:
    """CTEs up to ``core(qid, u, v)``: both directions of the edges left; ``pairs`` has qid, u, v and what ``need`` uses."""
    return f"""WITH RECURSIVE e AS MATERIALIZED ({pairs}),
peel AS (
  SELECT 0 AS it, * FROM (SELECT * FROM e UNION ALL SELECT * REPLACE (v AS u, u AS v) FROM e)
  UNION ALL
  SELECT it + 1, * EXCLUDE (it, du, dv) FROM (SELECT *, count(*) OVER (PARTITION BY qid, u) AS du, count(*) OVER (PARTITION BY qid, v) AS dv FROM peel)
  WHERE it < {cap} AND du >= CASE WHEN u < 0 THEN {need_right or need} ELSE {need} END AND dv >= CASE WHEN v < 0 THEN {need_right or need} ELSE {need} END),
core AS MATERIALIZED (SELECT * EXCLUDE (it) FROM peel WHERE it = {cap})"""


def core_set(pairs: str, need: str, **more) -> str:
    return cored(pairs, need, **more) + " SELECT qid, v, min(v) OVER (PARTITION BY qid) AS comp FROM (SELECT DISTINCT qid, u AS v FROM core)"


def core_components(pairs: str, need: str, tail: str = "SELECT qid, v, comp FROM cc", **more) -> str:
    return cored(pairs, need, **more) + f""",
cc(qid, v, comp) USING KEY (qid, v) AS (
  SELECT qid, u, min(least(u, v)) FROM core GROUP BY ALL
  UNION
  SELECT s.qid, s.v, min(c.comp) FROM cc c JOIN core s ON s.qid = c.qid AND s.u = c.v JOIN recurring.cc r ON r.qid = s.qid AND r.v = s.v
  WHERE c.comp < r.comp GROUP BY s.qid, s.v)
{tail}"""


def expiry(edges: str, t_max: int, tail: str) -> str:
    """CTEs up to ``forest(u, v, t1, t2, tau)``: tau from the least window end at which stronger links alone join the ends."""
    return f"""WITH RECURSIVE l AS MATERIALIZED (SELECT row_number() OVER (ORDER BY t, u DESC, v DESC) AS r, u, v, t FROM ({edges})),
s AS MATERIALIZED (SELECT r, u AS a, v AS b, t FROM l UNION ALL SELECT r, v, u, t FROM l),
reach(r, x, y) USING KEY (r, x) AS (
  SELECT r, u, t FROM l
  UNION
  SELECT p.r, s.b, min(greatest(p.y, s.t)) FROM reach p JOIN s ON s.a = p.x AND s.r > p.r LEFT JOIN recurring.reach q ON q.r = p.r AND q.x = s.b
  WHERE q.y IS NULL OR greatest(p.y, s.t) < q.y GROUP BY p.r, s.b),
f AS (SELECT l.*, coalesce(reach.y - 1, {t_max}) AS tau FROM l LEFT JOIN reach ON reach.r = l.r AND reach.x = l.v),
forest AS MATERIALIZED (SELECT u, v, t AS t1, t AS t2, CAST(least(tau, {t_max}) AS INTEGER) AS tau FROM f WHERE tau >= t)
{tail}"""


def bridgeless(edges: str, windows: str) -> str:
    """Two-edge-connected sets: components once every edge goes whose ends part without it."""
    kept = f"""WITH RECURSIVE e AS MATERIALIZED ({inside(edges, windows)}),
s AS MATERIALIZED (SELECT qid, u AS a, v AS b FROM e UNION ALL SELECT qid, v, u FROM e),
r AS (SELECT qid, u, v, u AS x FROM e
  UNION SELECT r.qid, r.u, r.v, s.b FROM r JOIN s ON s.qid = r.qid AND s.a = r.x AND NOT (least(s.a, s.b) = r.u AND greatest(s.a, s.b) = r.v))
SELECT qid, u, v FROM e WHERE EXISTS (SELECT 1 FROM r WHERE r.qid = e.qid AND r.u = e.u AND r.v = e.v AND r.x = e.v)"""
    return components(kept)


def core_numbers(edges: str, top: int = 160, cap: int = 40) -> str:
    """(x, core) of the static graph, by peeling for every k at once."""
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT DISTINCT u, v FROM ({edges})), ks AS (SELECT CAST(range AS INTEGER) AS qid FROM range(1, {top})),
peel AS (
  SELECT 0 AS it, qid, u, v FROM ks, (SELECT u, v FROM e UNION ALL SELECT v, u FROM e)
  UNION ALL
  SELECT it + 1, qid, u, v FROM (SELECT *, count(*) OVER (PARTITION BY qid, u) AS du, count(*) OVER (PARTITION BY qid, v) AS dv FROM peel) WHERE it < {cap} AND du >= qid AND dv >= qid)
SELECT u AS x, max(qid) AS core FROM peel WHERE it = {cap} GROUP BY u"""


def shares(edges: str, percents) -> str:
    """(pct, k): shares of the greatest k with a core."""
    return f"SELECT p.pct, CAST(greatest(2, m.k * p.pct // 100) AS INTEGER) AS k FROM (SELECT max(core) AS k FROM ({core_numbers(edges)})) m, (SELECT unnest({list(percents)}) AS pct) p"
