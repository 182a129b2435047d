"""Registered queries: every method, variant, baseline, measure and workload, with its SQL counterpart where SQL can express it."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.scalar import cosine
from ..operators import baselines, forest, graph, links, models, relational
from ..operators.index import FlatForestIndex, RangeTreeIndex, StabTreeIndex, local_search_tree, three_sided
from ..schema import LIVE
from ..session import ship, shared_dir, stored
from ..sources import tables
from ..sources.tables import table
from ..streaming import incremental
from . import engine, measure
from . import oracles as O

QUERIES: dict = {}
ORACLE: dict[str, str] = {}
#: Timelines whose length does not depend on the scale of the tables.
T_MAX = {"trade": 2405, "copart": 2405, "cosupp": 2405, "handoff": 720, "coactive": 720, "nation": 80, "regions": 27}
N = 20
CORE_KS = (3, 5, 8)


def _query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = lambda spark, d, f=f: f(ship(spark), d)
        if oracle:
            ORACLE[name] = oracle
        return f

    return add


def _edges(spark: SparkSession, d: str, g: str) -> DataFrame:
    return tables.graph(spark, d, g)


def _windows(spark, g: str, n: int = N) -> DataFrame:
    return graph.uniform_windows(spark, n, T_MAX[g])


def _nothing(*columns: str) -> str:
    return "SELECT " + ", ".join(f"CAST(NULL AS BIGINT) AS {c}" for c in columns) + " WHERE false"


# ---------------------------------------------------------------------------------------------- data model
_STATS = """WITH e AS ({e}), s AS (SELECT DISTINCT u, v FROM e), x AS (SELECT u AS x FROM s UNION ALL SELECT v FROM s), d AS (SELECT x, count(*) AS d FROM x GROUP BY x)
SELECT '{g}' AS graph, (SELECT count(*) FROM d) AS n, (SELECT count(*) FROM e) AS m, (SELECT CAST(max(t) AS BIGINT) FROM e) AS t_max, (SELECT count(*) FROM s) AS m_static, (SELECT max(d) FROM d) AS d_max"""
for _g in tables.GRAPHS:
    _query(f"graph_stats_{_g}", _STATS.format(e=O.EDGES[_g], g=_g) if _g in O.EDGES else None)(lambda spark, d, g=_g: graph.graph_stats(_edges(spark, d, g)))
for _g in ("trade", "handoff", "regions"):
    _query(f"edges_{_g}", f"SELECT '{_g}' AS graph, u, v, t FROM ({O.EDGES[_g]})")(lambda spark, d, g=_g: _edges(spark, d, g))
    _query(f"timeline_{_g}", f"SELECT '{_g}' AS graph, t, n AS edges, CAST(sum(n) OVER (ORDER BY t) AS BIGINT) AS running FROM (SELECT t, count(*) AS n FROM ({O.EDGES[_g]}) GROUP BY t)")(
        lambda spark, d, g=_g: graph.timeline(_edges(spark, d, g))
    )


_COS = "round(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 9)"


@_query("graph_similar", f"SELECT 'similar' AS graph, u, v, CAST(v + 1 AS INTEGER) AS t FROM (SELECT b.vec_id AS u, a.vec_id AS v, row_number() OVER (PARTITION BY a.vec_id ORDER BY {_COS} DESC, b.vec_id) AS r FROM embeddings a JOIN embeddings b ON b.vec_id < a.vec_id) WHERE r <= 5")
def graph_similar(spark, d):
    return tables.similar(spark, d)


@_query("snapshot_trade", f"SELECT DISTINCT u, v FROM ({O.EDGES['trade']}) WHERE t BETWEEN 100 AND 130")
def snapshot_trade(spark, d):
    return graph.snapshot(_edges(spark, d, "trade"), 100, 130)


@_query("snapshot_overlap", f"SELECT DISTINCT u, v FROM ({O.INTERVALS}) WHERE a <= 30 AND b >= 28")
def snapshot_overlap(spark, d):
    return graph.snapshot(tables.openorder(spark, d), 28, 30, "overlap")


@_query("induced_subgraph", f"WITH e AS ({O.EDGES['handoff']}), s AS (SELECT u AS x FROM e WHERE t <= 6 UNION SELECT v FROM e WHERE t <= 6) SELECT u, v, t FROM e WHERE u IN (FROM s) AND v IN (FROM s)")
def induced_subgraph(spark, d):
    """All edges among the vertices that were active in the first six hours."""
    e = _edges(spark, d, "handoff")
    s = e.filter("t <= 6").select(F.explode(F.array("u", "v")).alias("v"))
    return graph.induced(e.select("u", "v", "t"), s)


def _customers(spark, d) -> DataFrame:
    """Ids of questions: every customer asks."""
    return table(spark, d, "customer").select(F.col("c_custkey").alias("qid"))


_query("windows_uniform", O.of_table(O.uniform(1000, 2405), 1000))(lambda spark, d: graph.uniform_windows(spark, 1000, 2405, _customers(spark, d)))
_query("windows_fixed", O.fixed_of_table(720))(lambda spark, d: graph.fixed_windows(spark, 50, 720, ids=_customers(spark, d)))
_query("windows_mixed", O.of_table(O.mixed(200, 2405), 200))(lambda spark, d: graph.mixed_windows(spark, 200, 2405, ids=_customers(spark, d)))
_query("coarsened", f"SELECT DISTINCT 'trade' AS graph, u, v, CAST(ceil(t * 250 / 2405) AS INTEGER) AS t FROM ({O.EDGES['trade']})")(
    lambda spark, d: graph.coarsen(_edges(spark, d, "trade"), 2405, 250)
)

# ---------------------------------------------------------------------------------------------- models
_STATIC = f"SELECT DISTINCT u, v FROM ({O.EDGES['handoff']})"
_CORE_NUMBERS = f"""WITH RECURSIVE e AS MATERIALIZED ({_STATIC}), ks AS (SELECT CAST(range AS INTEGER) AS qid FROM range(1, 160)),
peel AS (
  SELECT 0 AS it, qid, u, v FROM ks, (SELECT u, v FROM e UNION ALL SELECT v, u FROM e)
  UNION ALL
  SELECT it + 1, qid, u, v FROM (SELECT *, count(*) OVER (PARTITION BY qid, u) AS du, count(*) OVER (PARTITION BY qid, v) AS dv FROM peel) WHERE it < 40 AND du >= qid AND dv >= qid)
SELECT u AS x, max(qid) AS core FROM peel WHERE it = 40 GROUP BY u"""


@_query("core_numbers", _CORE_NUMBERS)
def core_numbers(spark, d):
    return models.core_numbers(_edges(spark, d, "handoff"))


@_query("k_max", f"SELECT max(core) AS k_max FROM ({_CORE_NUMBERS})")
def k_max(spark, d):
    return models.core_numbers(_edges(spark, d, "handoff")).agg(F.max("core").alias("k_max"))


@_query("h_index_step", f"""WITH e AS ({_STATIC}), s AS (SELECT u AS x, v AS y FROM e UNION ALL SELECT v, u FROM e), d AS (SELECT x, count(*) AS d FROM s GROUP BY x),
r AS (SELECT s.x, d.d, row_number() OVER (PARTITION BY s.x ORDER BY d.d DESC) AS i FROM s JOIN d ON d.x = s.y)
SELECT x, CAST(max(CASE WHEN d >= i THEN i ELSE 0 END) AS INTEGER) AS h FROM r GROUP BY x""")  # fmt: skip
def h_index_step(spark, d):
    return models.h_index_of_neighbours(_edges(spark, d, "handoff"))


_CC = {g: O.components(O.inside(O.EDGES[g], O.uniform(N, T_MAX[g]))) for g in T_MAX}
_ALL5 = O.every(27)


@_query("bicore_online", O.core_set(O.inside(O.EDGES["trade"], O.uniform(N, 2405)), "3", need_right="4"))
def bicore_online(spark, d):
    return baselines.online_scan(_edges(spark, d, "trade"), models.BipartiteCore(3, 4), _windows(spark, "trade"), 128)


_KECC = O.bridgeless(O.EDGES["regions"], _ALL5)


@_query("kecc_online", _KECC)
def kecc_online(spark, d):
    return baselines.online_scan(_edges(spark, d, "regions"), models.KEdgeConnected(2), graph.all_windows(spark, 27), 8)


@_query("check_disjoint", f"SELECT qid, v, 1 AS sets FROM ({O.components(O.inside(O.EDGES['regions'], _ALL5))})")
def check_disjoint(spark, d):
    """In how many sets each vertex lies, window by window: in one, and the check finds no other."""
    m = stored(baselines.online_scan(_edges(spark, d, "regions"), models.ConnectedComponents(), graph.all_windows(spark, 27), 8), "members")
    return m.groupBy("qid", "v").agg(F.count_distinct("comp").alias("sets")).unionByName(models.check_disjoint(m))


_TRI = f"WITH e AS ({O.inside(O.EDGES['coactive'], O.uniform(3, 720))}), t AS (SELECT a.qid, a.u AS x, a.v AS y, b.v AS z FROM e a JOIN e b ON a.qid = b.qid AND a.v = b.u JOIN e c ON a.qid = c.qid AND c.u = a.u AND c.v = b.v), m AS (SELECT qid, x AS v FROM t UNION ALL SELECT qid, y FROM t UNION ALL SELECT qid, z FROM t) SELECT qid, v, count(*) AS sets FROM m GROUP BY ALL HAVING count(*) > 1"


@_query("refused_model", _TRI)
def refused_model(spark, d):
    """Triangles overlap: the check that refuses them names the vertices."""
    return models.check_disjoint(baselines.online_scan(_edges(spark, d, "coactive"), models.Triangles(), _windows(spark, "coactive", 3)))


_WIDER = f"SELECT qid, greatest(1, ts - 24) AS ts, te + 24 AS te FROM ({O.uniform(N, 720)})"
_DEGREES = "SELECT qid, v, min(v) OVER (PARTITION BY qid, d) AS comp FROM (SELECT qid, v, count(*) AS d FROM (SELECT qid, u AS v FROM {i} UNION ALL SELECT qid, v FROM {i}) GROUP BY ALL)"


@_query("check_monotone", f"""WITH a AS ({O.inside(O.EDGES['handoff'], O.uniform(N, 720))}), b AS ({O.inside(O.EDGES['handoff'], _WIDER)}), small AS ({_DEGREES.format(i='a')}), big AS ({_DEGREES.format(i='b')})
SELECT s.qid, s.comp, count(DISTINCT b.comp) AS sets, CAST(sum(CASE WHEN b.comp IS NULL THEN 1 ELSE 0 END) AS BIGINT) AS lost FROM small s LEFT JOIN big b ON b.qid = s.qid AND b.v = s.v GROUP BY ALL HAVING sets <> 1 OR lost > 0""")
def check_monotone(spark, d):
    """Sets of equal degree are no model of the framework: the check names those that a wider window parts. For connected cores it finds none."""
    e, w = stored(_edges(spark, d, "handoff"), "edges"), _windows(spark, "handoff")
    wider = w.select("qid", F.greatest(F.lit(1), F.col("ts") - 24).cast("int").alias("ts"), (F.col("te") + 24).alias("te"))
    scan = lambda m, q: stored(baselines.online_scan(e, m, q), "members")
    core = models.KCore(3, connected=True)
    return models.check_monotone(scan(models.SameDegree(), w), scan(models.SameDegree(), wider)).unionByName(models.check_monotone(scan(core, w), scan(core, wider)))


# ---------------------------------------------------------------------------------------------- links
_query("links_cc", f"SELECT CAST(0 AS INTEGER) AS k, u, v, t AS t1, t AS t2 FROM ({O.EDGES['handoff']})")(lambda spark, d: links.build_links_cc(_edges(spark, d, "handoff")))
_query("links_interval", f"SELECT CAST(0 AS INTEGER) AS k, u, v, b AS t1, a AS t2 FROM ({O.INTERVALS})")(lambda spark, d: links.build_links_interval(tables.openorder(spark, d)))
_TOGETHER = "SELECT w.ts, a.v AS u, b.v AS v, min(w.te) AS te FROM m a JOIN m b ON a.qid = b.qid AND a.comp = b.comp AND a.v < b.v JOIN w ON w.qid = a.qid GROUP BY ALL"
_MINIMAL = "SELECT CAST(0 AS INTEGER) AS k, u, v, ts AS t1, te AS t2 FROM (SELECT *, lead(te) OVER (PARTITION BY u, v ORDER BY ts) AS after FROM f) WHERE after IS NULL OR te < after"


@_query("links_generic", O.components(O.inside(O.EDGES["regions"], _ALL5), f", w AS ({_ALL5}), m AS (SELECT * FROM cc), f AS ({_TOGETHER}) {_MINIMAL}"))
def links_generic(spark, d):
    return links.build_links_generic(_edges(spark, d, "regions"), models.ConnectedComponents(), 27)


_CT = f", w AS ({_ALL5}), f AS (SELECT core.k, core.u AS v, w.ts, min(w.te) AS ct FROM core JOIN w ON w.qid = core.qid GROUP BY ALL), times AS (SELECT k, v, ct, min(ts) AS ts_from, max(ts) AS ts_to FROM f GROUP BY ALL) "
_KS5 = "(SELECT unnest([2, 3]) AS k)"
_CORE5 = O.cored(f"SELECT qid * 10 + k AS qid, u, v, k FROM ({O.inside(O.EDGES['regions'], _ALL5)}), {_KS5}", "k").replace("qid * 10 + k AS qid", "qid * 10 + CAST(k AS BIGINT) AS qid")
_CT = _CT.replace("w.qid = core.qid", "w.qid = core.qid // 10")


@_query("core_times", _CORE5 + _CT + "SELECT CAST(k AS INTEGER) AS k, v, ts_from, ts_to, ct FROM times")
def core_times(spark, d):
    return links.core_times(_edges(spark, d, "regions"), [2, 3], 27, 4)


@_query("links_core_hub", _CORE5 + _CT + f"SELECT CAST(k AS INTEGER) AS k, {links.HUB} AS u, v, ts_to AS t1, ct AS t2 FROM times")
def links_core_hub(spark, d):
    return links.build_links_core(_edges(spark, d, "regions"), [2, 3], 27, connected=False, blocks=4)[0]


_EDGE_TOGETHER = f", w AS ({_ALL5}), g AS (SELECT core.k, core.u, core.v, w.ts, min(w.te) AS te FROM core JOIN w ON w.qid = core.qid // 10 WHERE core.u < core.v GROUP BY ALL) SELECT CAST(k AS INTEGER) AS k, u, v, max(ts) AS t1, te AS t2 FROM g GROUP BY k, u, v, te"


@_query("links_core", _CORE5 + _EDGE_TOGETHER)
def links_core(spark, d):
    return links.build_links_core(_edges(spark, d, "regions"), [2, 3], 27, connected=True, blocks=4)[0].select("k", "u", "v", "t1", "t2")


_CON5 = O.core_components(O.inside(O.EDGES["regions"], _ALL5), "2", cap=20)


@_query("check_link_graph", f"SELECT qid, count(*) AS vertices, 0 AS differing FROM ({_CON5}) GROUP BY qid")
def check_link_graph(spark, d):
    """Per window the vertices that the contained links join, and those that the model puts elsewhere."""
    e, w = stored(_edges(spark, d, "regions"), "edges"), graph.all_windows(spark, 27)
    lk = stored(links.build_links_core(e, [2], 27)[0], "links")
    bad = links.check_link_graph(lk, e, models.KCore(2, connected=True), w).groupBy("qid").agg(F.count(F.lit(1)).alias("bad"))
    told = baselines.online_links(lk, w).groupBy("qid").agg(F.count(F.lit(1)).alias("vertices"))
    return told.join(bad, "qid", "full").select("qid", "vertices", F.coalesce("bad", F.lit(0)).alias("differing"))


@_query("links_from_cores", _CON5)
def links_from_cores(spark, d):
    """Links as stars of evaluated cores give the cores of every window."""
    e, w = _edges(spark, d, "regions"), graph.all_windows(spark, 27)
    m = stored(baselines.online_scan(e, models.KCore(2, connected=True), w, 8), "members")
    return baselines.online_links(links.core_links_from_members(m, w), w)


def _region_pairs(spark) -> DataFrame:
    """All pairs of the ten regions' vertices, which are ten at any scale."""
    ids = [*range(5), *range(100, 105)]
    return spark.createDataFrame([(a, b) for a in ids for b in ids if a < b], "u long, v long")


def _region_engine(spark, d) -> engine.HistoricalComponents:
    return engine.HistoricalComponents.build(_edges(spark, d, "regions"), 27)


_GENERIC5 = O.components(O.inside(O.EDGES["regions"], _ALL5), f", w AS ({_ALL5}), m AS (SELECT * FROM cc), f AS ({_TOGETHER}), g AS ({_MINIMAL}) ")
_query("minimal_windows", _GENERIC5 + "SELECT * FROM g")(lambda spark, d: _region_engine(spark, d).cowindows(_region_pairs(spark)))
_query("first_together", _GENERIC5 + "SELECT k, u, v, max(t1) AS t1, t2 FROM g WHERE t2 = (SELECT min(t2) FROM g h WHERE h.u = g.u AND h.v = g.v) GROUP BY k, u, v, t2")(
    lambda spark, d: _region_engine(spark, d).first_together(_region_pairs(spark))
)


# ---------------------------------------------------------------------------------------------- forests
_FOREST5 = O.expiry(O.EDGES["regions"], 27, "SELECT CAST(0 AS INTEGER) AS k, u, v, t1, t2, tau FROM forest")


def _forest5(spark, d, blocks=1) -> DataFrame:
    return forest.expire(links.build_links_cc(_edges(spark, d, "regions")), blocks)


_query("expiry_sweep", _FOREST5)(lambda spark, d: engine.visible(_forest5(spark, d), 27))
_query("expiry_blocks", _FOREST5)(lambda spark, d: engine.visible(_forest5(spark, d, 4), 27))
_query("expiry_declarative", _FOREST5)(lambda spark, d: engine.visible(forest.expire_declarative(links.build_links_cc(_edges(spark, d, "regions"))), 27))
_query("expiry_thinned", _FOREST5)(lambda spark, d: engine.visible(forest.expire(forest.reject_local(links.build_links_cc(_edges(spark, d, "regions")).repartition(4, "t2"))), 27))
_query("grid_forests", O.expiry(O.EDGES["regions"], 27, f", w AS ({_ALL5}) SELECT CAST(0 AS INTEGER) AS k, ts, te, u, v, t1, t2 FROM forest JOIN w ON t1 >= ts AND t2 <= te AND tau >= te"))(
    lambda spark, d: forest.grid_forests(links.build_links_cc(_edges(spark, d, "regions")), 27)
)
_query("forest_at", O.expiry(O.EDGES["regions"], 27, "SELECT u, v, t1, t2 FROM forest WHERE t1 >= 5 AND t2 <= 17 AND tau >= 17"))(
    lambda spark, d: forest.forest_at(stored(_forest5(spark, d), "forest"), 5, 17).select("u", "v", "t1", "t2")
)
_NEED5 = O.components(O.inside(O.EDGES["regions"], _ALL5), "SELECT qid, count(*) - count(DISTINCT comp) AS need FROM cc GROUP BY qid")
_HAVE5 = O.expiry(O.EDGES["regions"], 27, f", w AS ({_ALL5}) SELECT qid, count(*) AS have, count(DISTINCT (u, v)) AS pairs FROM forest JOIN w ON t1 >= ts AND t2 <= te AND tau >= te GROUP BY qid")
_query("check_forest", f"SELECT qid, need, have, pairs FROM ({_NEED5}) JOIN ({_HAVE5}) USING (qid)")(
    lambda spark, d: forest.forest_counts(stored(_forest5(spark, d), "forest"), links.build_links_cc(_edges(spark, d, "regions")), graph.all_windows(spark, 27))
)
_query("thin_cells", "WITH RECURSIVE n AS (" + O.components(f"SELECT DISTINCT CAST(t AS BIGINT) AS qid, u, v FROM ({O.EDGES['regions']})", "SELECT qid, count(*) - count(DISTINCT comp) AS kept FROM cc GROUP BY qid") + ") SELECT CAST(qid AS INTEGER) AS t1, kept FROM n")(
    lambda spark, d: links.thin_cells(links.build_links_cc(_edges(spark, d, "regions"))).groupBy("t1").agg(F.count(F.lit(1)).alias("kept"))
)


@_query("refine_ratio", O.expiry(O.EDGES["regions"], 27, "SELECT (SELECT count(*) FROM l) AS links, count(*) AS refined FROM forest"))
def refine_ratio(spark, d):
    lk = stored(links.build_links_cc(_edges(spark, d, "regions")), "links")
    return lk.agg(F.count(F.lit(1)).alias("links")).join(forest.refine(forest.expire(lk)).agg(F.count(F.lit(1)).alias("refined")))


@_query("block_merge", O.expiry(O.EDGES["regions"], 27, "SELECT CAST(0 AS INTEGER) AS k, u, v, t1, t2 FROM forest WHERE tau = 27"))
def block_merge(spark, d):
    """The forest of all links from the forests of three parts."""
    lk = stored(links.build_links_cc(_edges(spark, d, "regions")), "links")
    a, b, c = (lk.filter(F.pmod(F.col("u") + F.col("v"), F.lit(3)) == i) for i in range(3))
    return forest.merge_forests(forest.merge_forests(a, b), c)


@_query("maintain_equals_rebuild", _FOREST5)
def maintain_equals_rebuild(spark, d):
    e = stored(_edges(spark, d, "regions"), "edges")
    rows = forest.expire(links.build_links_cc(e.filter("t <= 21")))
    for t in (22, 23, 24):
        rows = stored(forest.append(rows, links.build_links_cc(e.filter(F.col("t") == t))), "forest")
    return engine.visible(forest.append(rows, links.build_links_cc(e.filter("t > 24"))), 27)


@_query("late_replay", _FOREST5)
def late_replay(spark, d):
    """Batches out of order: what is late is swept in again from the first tick that it touches."""
    e, state = stored(_edges(spark, d, "regions"), "edges"), incremental.ForestState(spark, replay=True)
    for i, part in enumerate(("t <= 9", "t BETWEEN 16 AND 20", "t BETWEEN 10 AND 15 OR t = 22", "t > 20 AND t <> 22")):
        state.advance(e.filter(part), i)
    return engine.visible(state.rows, 27)


_CC5 = O.components(O.inside(O.EDGES["regions"], _ALL5))
_MIRRORED = O.expiry(f"SELECT u, v, 28 - t AS t FROM ({O.EDGES['regions']})", 27, "SELECT CAST(0 AS INTEGER) AS k, u, v, 28 - t1 AS t1, 28 - t2 AS t2, 28 - tau AS born FROM forest")
_query("dual_expiry", _MIRRORED)(lambda spark, d: forest.expire_dual(links.build_links_cc(_edges(spark, d, "regions"))))
for _mode in ("dual", "naive"):
    _query(f"start_walk_{_mode}", _CC5)(lambda spark, d, m=_mode: baselines.StartWalkIndex.build(links.build_links_cc(_edges(spark, d, "regions")), 27, m).members(graph.all_windows(spark, 27)))


# ---------------------------------------------------------------------------------------------- indexes
_PROBE5 = O.expiry(O.EDGES["regions"], 27, f", w AS ({_ALL5}) SELECT qid, u, v FROM forest JOIN w ON t1 >= ts AND t2 <= te AND tau >= te")
_NODE = "CASE WHEN tau = 27 THEN 0 ELSE (tau >> b) << b END"


@_query("stab_nodes", O.expiry(O.EDGES["regions"], 27, f"SELECT CAST({_NODE} AS BIGINT) AS node, count(*) AS links FROM (SELECT *, CAST(floor(log2(xor(t2 - 1, tau) + 0.5)) AS INTEGER) AS b FROM forest) GROUP BY 1"))
def stab_nodes(spark, d):
    return StabTreeIndex.build(_forest5(spark, d), 27).rows.groupBy("node").agg(F.count(F.lit(1)).alias("links"))


for _name, _make in {
    "stab_probe_dyadic": lambda f: StabTreeIndex.build(f, 27),
    "stab_probe_median": lambda f: StabTreeIndex.build(f, 27, "median"),
    "range_probe": lambda f: RangeTreeIndex.build(f, 27),
    "flat_probe": lambda f: FlatForestIndex.build(f, 27),
}.items():
    _query(_name, _PROBE5)(lambda spark, d, make=_make: make(_forest5(spark, d)).probe(graph.all_windows(spark, 27)))
_query("stab_probe_one", O.expiry(O.EDGES["regions"], 27, "SELECT u, v FROM forest WHERE t1 >= 6 AND t2 <= 19 AND tau >= 19"))(lambda spark, d: StabTreeIndex.build(_forest5(spark, d), 27).one(6, 19))
_query("three_sided", O.expiry(O.EDGES["regions"], 27, "SELECT u, v, t1, tau FROM forest WHERE t1 BETWEEN 4 AND 15 AND tau >= 10"))(
    lambda spark, d: three_sided(engine.visible(_forest5(spark, d), 27), 4, 15, 10).select("u", "v", "t1", "tau")
)


@_query("range_box", O.expiry(O.EDGES["regions"], 27, "SELECT CAST(b AS BIGINT) AS qid, u, v, t1, t2 FROM forest, (SELECT range AS b FROM range(0, 10)) WHERE t1 BETWEEN b AND b + 9 AND t2 BETWEEN 2 * b AND 3 * b + 1 AND tau BETWEEN 10 AND 20"))
def range_box(spark, d):
    b = spark.range(10).selectExpr("id AS qid", "cast(id AS int) AS x1", "cast(id + 9 AS int) AS x2", "cast(2 * id AS int) AS y1", "cast(3 * id + 1 AS int) AS y2", "10 AS z1", "20 AS z2")
    return RangeTreeIndex.build(engine.visible(_forest5(spark, d), 27), 27).box(b).select("qid", "u", "v", "t1", "t2")


@_query("index_reload", _PROBE5)
def index_reload(spark, d):
    return StabTreeIndex.load(spark, _saved(StabTreeIndex.build(_forest5(spark, d), 27))).probe(graph.all_windows(spark, 27))


@_query("index_append", _PROBE5)
def index_append(spark, d):
    """The stab tree after three appends, each of which rewrites its live links alone."""
    e = stored(_edges(spark, d, "regions"), "edges")
    index = StabTreeIndex.build(forest.expire(links.build_links_cc(e.filter("t <= 12"))), 12)
    for lo, hi in ((12, 18), (18, 24), (24, 27)):
        index = index.append(links.build_links_cc(e.filter((F.col("t") > lo) & (F.col("t") <= hi))), hi)
    return index.probe(graph.all_windows(spark, 27))


def _saved(index) -> str:
    return index.save()


# ---------------------------------------------------------------------------------------------- historical components
for _g in ("trade", "copart", "cosupp", "handoff", "coactive", "nation"):
    _query(f"hcc_stab_{_g}", _CC[_g])(lambda spark, d, g=_g: engine.HistoricalComponents.build(_edges(spark, d, g), T_MAX[g]).query(_windows(spark, g)))
for _name, _how in {
    "hcc_range": dict(index="range"),
    "hcc_flat": dict(index="flat"),
    "hcc_median": dict(layout="median"),
    "hcc_blocks": dict(blocks=5),
    "hcc_thinned": dict(thin=True),
    "hcc_distributed": dict(execution="distributed"),
}.items():
    _query(_name, _CC["handoff"])(lambda spark, d, how=_how: engine.HistoricalComponents.build(_edges(spark, d, "handoff"), 720, **how).query(_windows(spark, "handoff")))
for _m in ("online", "online_links", "start_walk"):
    for _g in ("trade", "handoff"):
        _query(f"hcc_{_m}_{_g}", _CC[_g])(lambda spark, d, m=_m, g=_g: engine.historical_query(_edges(spark, d, g), _windows(spark, g), T_MAX[g], method=m))


def _scanned(spark, d, method: str, g: str) -> DataFrame:
    """A scan of coactive takes its cliques as stars: all of their links would be read again for every window."""
    return tables.coactive_thin(spark, d, 1) if (method, g) == ("online", "coactive") else _edges(spark, d, g)


for _m, _gs in {"online": ("copart", "cosupp", "coactive", "nation"), "start_walk": ("copart", "cosupp", "coactive", "nation"), "flat": ("trade", "copart", "cosupp", "coactive", "nation"), "range": ("trade", "copart", "cosupp", "coactive", "nation")}.items():
    for _g in _gs:
        _query(f"hcc_{_m}_{_g}", _CC[_g])(lambda spark, d, m=_m, g=_g: engine.historical_query(_scanned(spark, d, m, g), _windows(spark, g), T_MAX[g], method=m))
for _g in ("trade", "handoff"):
    _query(f"hcc_appended_{_g}", _CC[_g])(lambda spark, d, g=_g: _appended(spark, d, g).query(_windows(spark, g)))


def _appended(spark, d, g: str) -> engine.HistoricalComponents:
    """Built at four fifths of the timeline, the rest in two appends."""
    e, t_max = stored(_edges(spark, d, g), "edges"), T_MAX[g]
    cuts = [t_max * 8 // 10, t_max * 9 // 10, t_max]
    out = engine.HistoricalComponents.build(e.filter(F.col("t") <= cuts[0]), cuts[0])
    for lo, hi in zip(cuts, cuts[1:]):
        out = out.append(e.filter((F.col("t") > lo) & (F.col("t") <= hi)), hi)
    return out


for _g, _name in {"trade": "hcc_len", **{g: f"hcc_len_{g}" for g in ("handoff", "coactive", "nation", "copart", "cosupp")}}.items():
    _query(_name, O.components(O.inside(O.EDGES[_g], O.fixed(5, T_MAX[_g]))))(
        lambda spark, d, g=_g: engine.HistoricalComponents.build(_edges(spark, d, g), T_MAX[g]).query(graph.fixed_windows(spark, 5, T_MAX[g]).drop("pct"))
    )


_LADDER = tuple(range(240, 2401, 240))
_COARSE = " UNION ALL ".join(
    f"SELECT {t} * 1000 + qid AS qid, u, v FROM ({O.inside(f'SELECT DISTINCT u, v, CAST(ceil(t * {t} / 2405) AS INTEGER) AS t FROM ({O.EDGES["trade"]})', O.fixed(5, t, (40,)))})" for t in _LADDER
)


@_query("hcc_tmax", O.components(_COARSE))
def hcc_tmax(spark, d):
    """Windows of 40 % over the same graph with ever more ticks."""
    e, out = stored(_edges(spark, d, "trade"), "edges"), None
    for t in _LADDER:
        m = engine.HistoricalComponents.build(graph.coarsen(e, 2405, t), t).query(graph.fixed_windows(spark, 5, t, (40,)).drop("pct"))
        m = m.withColumn("qid", F.col("qid") + t * 1000)
        out = m if out is None else out.unionByName(m)
    return out


for _name, _share in (("hcc_skew_short", 80), ("hcc_skew_long", 20)):
    _query(_name, O.components(O.inside(O.EDGES["handoff"], O.mixed(N, 720, _share))))(
        lambda spark, d, s=_share: engine.HistoricalComponents.build(_edges(spark, d, "handoff"), 720).query(graph.mixed_windows(spark, N, 720, s))
    )


_RAW_MAX = f"(SELECT max(t) FROM ({O.EDGES['handoff_raw']}))"


@_query("hcc_stab_handoff_raw", O.components(O.inside(O.EDGES["handoff_raw"], O.uniform(N, _RAW_MAX))))
def hcc_stab_handoff_raw(spark, d):
    """A timeline with one edge per tick."""
    e = stored(_edges(spark, d, "handoff_raw"), "edges")
    t_max = int(e.agg(F.max("t")).first()[0])
    return engine.HistoricalComponents.build(e, t_max).query(graph.uniform_windows(spark, N, t_max))


@_query("hcc_len_handoff_raw", O.components(O.inside(O.EDGES["handoff_raw"], O.fixed(5, _RAW_MAX))))
def hcc_len_handoff_raw(spark, d):
    e, t_max = _raw(spark, d)
    return engine.HistoricalComponents.build(e, t_max).query(graph.fixed_windows(spark, 5, t_max).drop("pct"))


def _raw(spark, d):
    e = stored(_edges(spark, d, "handoff_raw"), "edges")
    return e, int(e.agg(F.max("t")).first()[0])


for _m in ("start_walk", "flat", "range", "online"):
    _query(f"hcc_{_m}_handoff_raw", O.components(O.inside(O.EDGES["handoff_raw"], O.uniform(N, _RAW_MAX))))(lambda spark, d, m=_m: _raw_by(spark, d, m))


def _raw_by(spark, d, method: str) -> DataFrame:
    e, t_max = _raw(spark, d)
    return engine.historical_query(e, graph.uniform_windows(spark, N, t_max), t_max, method=method)


_RAW_STEPS = (250, 1000)
_RAW_COARSE = " UNION ALL ".join(
    f"SELECT {t} * 1000 + qid AS qid, u, v FROM ({O.inside(f'SELECT DISTINCT u, v, CAST(ceil(t * {t} / {_RAW_MAX}) AS INTEGER) AS t FROM ({O.EDGES["handoff_raw"]})', O.fixed(5, t, (40,)))})" for t in _RAW_STEPS
)


@_query("hcc_tmax_handoff_raw", O.components(_RAW_COARSE))
def hcc_tmax_handoff_raw(spark, d):
    """The same for the timeline with one edge per tick."""
    e, out = stored(_edges(spark, d, "handoff_raw"), "edges"), None
    t_max = int(e.agg(F.max("t")).first()[0])
    for t in _RAW_STEPS:
        m = engine.HistoricalComponents.build(graph.coarsen(e, t_max, t), t).query(graph.fixed_windows(spark, 5, t, (40,)).drop("pct"))
        m = m.withColumn("qid", F.col("qid") + t * 1000)
        out = m if out is None else out.unionByName(m)
    return out


@_query("sliding_components", O.components(O.inside(O.EDGES["handoff"], "SELECT range AS qid, CAST(range * 12 + 1 AS INTEGER) AS ts, CAST(range * 12 + 24 AS INTEGER) AS te FROM range(0, 59)")))
def sliding_components(spark, d):
    return incremental.sliding_components(_edges(spark, d, "handoff"), 24, 12, 720)


@_query("interval_cc", O.components(f"SELECT DISTINCT qid, u, v FROM ({O.uniform(10, 83)}) w JOIN ({O.INTERVALS}) ON a <= te AND b >= ts"))
def interval_cc(spark, d):
    return engine.HistoricalComponents.build(tables.openorder(spark, d), 83, semantics="overlap").query(graph.uniform_windows(spark, 10, 83))


@_query("interval_appended", O.components(f"SELECT DISTINCT qid, u, v FROM ({O.uniform(10, 83)}) w JOIN ({O.INTERVALS}) ON a <= te AND b >= ts"))
def interval_appended(spark, d):
    """Built of the intervals that begin in the first three quarters of the timeline, the others in two appends."""
    e = stored(tables.openorder(spark, d), "edges")
    out = engine.HistoricalComponents.build(e.filter("a <= 60"), 83, semantics="overlap")
    for lo, hi in ((60, 70), (70, 83)):
        out = out.append(e.filter((F.col("a") > lo) & (F.col("a") <= hi)), 83)
    return out.query(graph.uniform_windows(spark, 10, 83))


_RAW = "SELECT range AS qid, TIMESTAMP '2024-01-02 00:00:00' + INTERVAL (range * 37) HOUR AS lo, TIMESTAMP '2024-01-02 00:00:00' + INTERVAL (range * 37 + 30) HOUR AS hi FROM range(1, 9)"


@_query("continuous_cc", O.components(f"SELECT DISTINCT qid, least(p, q) AS u, greatest(p, q) AS v FROM ({_RAW}) w JOIN {O._HANDOFFS} h ON h.ts BETWEEN lo AND hi WHERE p <> q"))
def continuous_cc(spark, d):
    """Raw time points as ticks, and windows over them by rank."""
    rows, line = graph.discretise(tables._handoffs(spark, d), "ts", F.to_date("ts"))
    e, line = stored(graph.canonical(rows, "raw"), "edges"), stored(line, "timeline")
    q = spark.range(1, 9).selectExpr("id AS qid", "timestamp_ntz'2024-01-02 00:00:00' + make_dt_interval(0, cast(id * 37 AS int)) AS lo", "timestamp_ntz'2024-01-02 00:00:00' + make_dt_interval(0, cast(id * 37 + 30 AS int)) AS hi")
    return engine.HistoricalComponents.build(e, e.agg(F.max("t")).first()[0]).query(stored(graph.map_windows(line, q, "ts"), "windows"))


# ---------------------------------------------------------------------------------------------- historical core
_KQ = f"SELECT *, CAST(list_extract({list(CORE_KS)}, CAST(qid % 3 + 1 AS INTEGER)) AS INTEGER) AS k FROM ({O.uniform(N, 720)})"
_KIN = O.inside(O.EDGES["handoff"], _KQ, ", k")
_HCORE, _HCON = O.core_set(_KIN, "k", cap=40), O.core_components(_KIN, "k", cap=40)


def _k_windows(spark, n: int = N) -> DataFrame:
    pick = F.element_at(F.array(*map(F.lit, CORE_KS)), (F.pmod(F.col("qid"), F.lit(3)) + 1).cast("int"))
    return _windows(spark, "handoff", n).withColumn("k", pick)


def _core(spark, d, connected: bool) -> engine.HistoricalCore:
    return engine.HistoricalCore.build(stored(_edges(spark, d, "handoff"), "edges"), list(CORE_KS), 720, connected)


_query("hcore_stab", _HCORE)(lambda spark, d: _core(spark, d, False).query(_k_windows(spark)))
_query("hcore_connected_stab", _HCON)(lambda spark, d: _core(spark, d, True).query(_k_windows(spark)))


def _times(spark, d) -> DataFrame:
    return stored(links.core_times(_edges(spark, d, "handoff"), list(CORE_KS), 720), "core-times")


_query("hcore_core_time", _HCORE)(lambda spark, d: baselines.CoreTimeIndex(_times(spark, d)).members(_k_windows(spark)))
_query("hcore_core_time_steps", _HCORE)(lambda spark, d: baselines.CoreTimeIndex(_times(spark, d)).members_by_steps(_k_windows(spark)))
_query("hcore_core_window", _HCORE)(lambda spark, d: baselines.CoreWindowIndex.build(_times(spark, d), list(CORE_KS)).members(_k_windows(spark)))
_query("hcore_online", _HCORE)(lambda spark, d: baselines.online_scan(_edges(spark, d, "handoff"), models.KCore(None), _k_windows(spark)))
_query("hcore_range", _HCORE)(lambda spark, d: engine.HistoricalCore.build(stored(_edges(spark, d, "handoff"), "edges"), list(CORE_KS), 720, False, index="range").query(_k_windows(spark)))
_query("hcore_flat", _HCORE)(lambda spark, d: engine.HistoricalCore.build(stored(_edges(spark, d, "handoff"), "edges"), list(CORE_KS), 720, False, index="flat").query(_k_windows(spark)))
_query("hcore_connected_core_time", _HCON)(lambda spark, d: baselines.connected_sets(baselines.CoreTimeIndex(_times(spark, d)).members(_k_windows(spark)), _edges(spark, d, "handoff"), _k_windows(spark)))
_query("hcore_connected_core_window", _HCON)(
    lambda spark, d: baselines.connected_sets(baselines.CoreWindowIndex.build(_times(spark, d), list(CORE_KS)).members(_k_windows(spark)), _edges(spark, d, "handoff"), _k_windows(spark))
)
_query("hcore_online_distributed_k", O.core_set(O.inside(O.EDGES["handoff"], _KQ.replace(O.uniform(N, 720), O.uniform(6, 720)), ", k"), "k", cap=40))(
    lambda spark, d: baselines.online_scan(_edges(spark, d, "handoff"), models.KCore(None, execution="distributed"), _k_windows(spark, 6))
)
_query("hcore_online_distributed", O.core_set(O.inside(O.EDGES["handoff"], O.uniform(5, 720)), "5", cap=40))(
    lambda spark, d: baselines.online_scan(_edges(spark, d, "handoff"), models.KCore(5, execution="distributed"), _windows(spark, "handoff", 5))
)


_PERCENTS = (10, 30, 50, 70, 90)
#: Graphs of the grid by the ticks that their timelines are coarsened to.
_GRID = {"handoff": 720, "coactive": 720, "cosupp": 80}


def _coarse(g: str, ticks: int) -> str:
    return O.EDGES[g] if ticks == T_MAX[g] else f"SELECT DISTINCT u, v, CAST(ceil(t * {ticks} / {T_MAX[g]}) AS INTEGER) AS t FROM ({O.EDGES[g]})"


def _grid_sql(g: str, ticks: int) -> str:
    e = _coarse(g, ticks)
    w = f"SELECT w.qid * 1000 + s.pct AS qid, w.ts, w.te, w.pct, s.pct AS share, s.k FROM ({O.fixed(2, ticks)}) w, ({O.shares(e, _PERCENTS)}) s"
    whole = O.core_set(O.inside(e, w, ", k, pct, share"), "k", cap=60).replace("SELECT qid, v, min(v) OVER (PARTITION BY qid) AS comp FROM (SELECT DISTINCT qid, u AS v FROM core)", "SELECT DISTINCT qid, pct, share, k, u AS v FROM core")
    return f"SELECT pct, share, k, count(*) AS vertices FROM ({whole}) GROUP BY ALL"


for _g, _ticks in _GRID.items():
    _query("hcore_grid" + ("" if _g == "handoff" else f"_{_g}"), _grid_sql(_g, _ticks))(lambda spark, d, g=_g, t=_ticks: _core_grid(spark, d, g, t))


def _coarse_edges(spark, d, g: str, ticks: int) -> DataFrame:
    e = _edges(spark, d, g)
    return stored(e if ticks == T_MAX[g] else graph.coarsen(e, T_MAX[g], ticks), "edges")


def _coactive_cliques(spark, d, g: str) -> DataFrame | None:
    """The cliques of ``coactive``, where a matrix of its vertices fits a task: its links, the square of a clique each, are then never listed."""
    if g != "coactive":
        return None
    cliques = stored(tables.coactive_cliques(spark, d), "cliques")
    return cliques if links.fits_dense(cliques) else None


def _share_windows(w: DataFrame, ks: dict[int, int]) -> DataFrame:
    """Windows times shares of the greatest k."""
    s = w.sparkSession.createDataFrame([(p, k) for p, k in ks.items()], "share int, k int")
    return w.join(F.broadcast(s)).withColumn("qid", F.col("qid") * 1000 + F.col("share"))


def _core_grid(spark, d, g: str, ticks: int) -> DataFrame:
    """Core sizes over window lengths and shares of the greatest k of the graph at hand."""
    if (cliques := _coactive_cliques(spark, d, g)) is not None:
        top = links.k_max_of_cliques(cliques)
        ks = {p: engine.share_of(top, p) for p in _PERCENTS}
        core = engine.HistoricalCore.of_times(links.core_times_of_cliques(cliques, sorted(set(ks.values())), ticks), sorted(set(ks.values())), ticks)
    else:
        e = _coarse_edges(spark, d, g, ticks)
        ks = engine.share_ks(e, _PERCENTS)
        core = engine.HistoricalCore.build(e, sorted(set(ks.values())), ticks, False)
    w = _share_windows(graph.fixed_windows(spark, 2, ticks), ks)
    m = core.query(w.drop("pct", "share"))
    return m.join(w.select("qid", "pct", "share", "k"), "qid").groupBy("pct", "share", "k").agg(F.count(F.lit(1)).alias("vertices"))


def _share_sql(g: str, ticks: int) -> str:
    e = _coarse(g, ticks)
    return O.core_set(O.inside(e, f"SELECT w.qid, w.ts, w.te, s.k FROM ({O.uniform(10, ticks)}) w, ({O.shares(e, (30,))}) s", ", k"), "k", cap=60)


for _g, _ticks in _GRID.items():
    for _m in ("stab", "core_time", "core_window", "online"):
        _query(f"hcore_share_{_m}_{_g}", _share_sql(_g, _ticks))(lambda spark, d, m=_m, g=_g, t=_ticks: _share_core(spark, d, m, g, t))
# On the largest graph by months, with a k of its own: finding the greatest k of it is beyond the SQL side.
for _m in ("stab", "online"):
    _query(f"hcore_{_m}_copart", O.core_set(O.inside(_coarse("copart", 80), f"SELECT *, CAST(12 AS INTEGER) AS k FROM ({O.uniform(4, 80)})", ", k"), "k", cap=40))(lambda spark, d, m=_m: _copart_core(spark, d, m))


def _copart_core(spark, d, method: str) -> DataFrame:
    e, w = _coarse_edges(spark, d, "copart", 80), graph.uniform_windows(spark, 4, 80).withColumn("k", F.lit(12))
    return baselines.online_scan(e, models.KCore(None), w, 16) if method == "online" else engine.HistoricalCore.build(e, [12], 80, False).query(w)


def _share_core(spark, d, method: str, g: str, ticks: int) -> DataFrame:
    """Random windows with k of 30 % of the greatest."""
    if method in ("core_time", "core_window") and (cliques := _coactive_cliques(spark, d, g)) is not None:
        k = engine.share_of(links.k_max_of_cliques(cliques), 30)
        return _by_core_times(links.core_times_of_cliques(cliques, [k], ticks), graph.uniform_windows(spark, 10, ticks).withColumn("k", F.lit(k)), method, k)
    e = _coarse_edges(spark, d, g, ticks)
    w = graph.uniform_windows(spark, 10, ticks)
    if method == "stab":
        core = engine.HistoricalCore.build(e, ["30%"], ticks, False)
        return core.query(w.withColumn("k", F.lit(core.ks[0])))
    k = engine.share_ks(e, (30,))[30]
    w = w.withColumn("k", F.lit(k))
    if method == "online":
        return baselines.online_scan(e, models.KCore(None), w)
    return _by_core_times(links.core_times(e, [k], ticks), w, method, k)


def _by_core_times(times: DataFrame, w: DataFrame, method: str, k: int) -> DataFrame:
    times = stored(times, "core-times")
    return baselines.CoreTimeIndex(times).members(w) if method == "core_time" else baselines.CoreWindowIndex.build(times, [k]).members(w)


_ALL_KS = f"SELECT w.qid * 1000 + s.k AS qid, w.ts, w.te, CAST(s.k AS INTEGER) AS k FROM ({O.uniform(5, 720)}) w, (SELECT range AS k FROM range(2, (SELECT max(core) + 1 FROM ({O.core_numbers(O.EDGES['handoff'])})))) s"
_HALL = O.core_set(O.inside(O.EDGES["handoff"], _ALL_KS, ", k"), "k", cap=60)


@_query("hcore_all_k", _HALL)
def hcore_all_k(spark, d):
    """One build for every k, and every k asked."""
    core = engine.HistoricalCore.build(stored(_edges(spark, d, "handoff"), "edges"), "all", 720, False)
    return core.query(_all_k_windows(spark, core.ks))


@_query("hcore_all_k_core_window", _HALL)
def hcore_all_k_core_window(spark, d):
    """The same through the index that merges runs of k."""
    e = stored(_edges(spark, d, "handoff"), "edges")
    ks = list(range(2, models.k_max(e) + 1))
    return baselines.CoreWindowIndex.build(stored(links.core_times(e, ks, 720), "core-times"), ks).members(_all_k_windows(spark, ks))


def _all_k_windows(spark, ks: list[int]) -> DataFrame:
    w = _windows(spark, "handoff", 5).withColumn("k", F.explode(F.array(*map(F.lit, ks))))
    return w.withColumn("qid", F.col("qid") * 1000 + F.col("k"))


_MONTHS, _TK = 80, 14
_TRADE_MONTHS = f"SELECT DISTINCT u, v, CAST(ceil(t * {_MONTHS} / 2405) AS INTEGER) AS t FROM ({O.EDGES['trade']})"
_HTRADE = O.core_set(O.inside(_TRADE_MONTHS, f"SELECT *, CAST({_TK} AS INTEGER) AS k FROM ({O.fixed(2, _MONTHS)})", ", k"), "k", cap=80)


def _trade_core(spark, d, method: str) -> DataFrame:
    """k of 30 % of the greatest, on the trade graph by months."""
    e = stored(graph.coarsen(_edges(spark, d, "trade"), 2405, _MONTHS), "edges")
    w = graph.fixed_windows(spark, 2, _MONTHS).drop("pct").withColumn("k", F.lit(_TK))
    if method == "online":
        return baselines.online_scan(e, models.KCore(None), w, 16)
    if method == "stab":
        return engine.HistoricalCore.build(e, [_TK], _MONTHS, False).query(w)
    times = stored(links.core_times(e, [_TK], _MONTHS), "core-times")
    return baselines.CoreTimeIndex(times).members(w) if method == "core_time" else baselines.CoreWindowIndex.build(times, [_TK]).members(w)


for _m in ("stab", "core_time", "core_window", "online"):
    _query(f"hcore_{_m}_trade", _HTRADE)(lambda spark, d, m=_m: _trade_core(spark, d, m))


_KIN_CO = O.inside(O.EDGES["coactive"], f"SELECT *, CAST(4 AS INTEGER) AS k FROM ({O.uniform(10, 720)})", ", k")
_query("hcore_stab_coactive", O.core_set(_KIN_CO, "k", cap=40))(
    lambda spark, d: engine.HistoricalCore.build(stored(_edges(spark, d, "coactive"), "edges"), [4], 720, False).query(_windows(spark, "coactive", 10).withColumn("k", F.lit(4)))
)
_query("core2_grid", O.core_components(O.inside(O.EDGES["regions"], _ALL5), "2", cap=20))(
    lambda spark, d: engine.HistoricalCore.build(stored(_edges(spark, d, "regions"), "edges"), [2], 27, True, blocks=2).query(graph.all_windows(spark, 27).withColumn("k", F.lit(2)))
)
_query("hany_generic", O.core_set(O.inside(O.EDGES["regions"], _ALL5), "2", cap=20))(
    lambda spark, d: engine.HistoricalQuery(models.KCore(2), _edges(spark, d, "regions"), 27).query(graph.all_windows(spark, 27))
)
_query("hany_kecc", _KECC)(lambda spark, d: engine.HistoricalQuery(models.KEdgeConnected(2), _edges(spark, d, "regions"), 27, "range").query(graph.all_windows(spark, 27)))
_SIGNED = f"SELECT -v AS u, u AS v, t FROM ({O.EDGES['regions']})"


@_query("hany_bicore", O.core_set(O.inside(_SIGNED, _ALL5), "2", need_right="3", cap=20))
def hany_bicore(spark, d):
    """The bipartite core through generic links and the stab tree."""
    e = graph.canonical(_edges(spark, d, "regions").select("u", (-F.col("v")).alias("v"), "t"), "regions")
    return engine.HistoricalQuery(models.BipartiteCore(2, 3), stored(e, "edges"), 27).query(graph.all_windows(spark, 27))


# ---------------------------------------------------------------------------------------------- measures
_query("cost_counts")(lambda spark, d: measure.cost_counts(_edges(spark, d, "handoff"), 720, _windows(spark, "handoff")))
_REACHED = "(SELECT {c} FROM forest WHERE {on})"
_DIGITS = "CAST(list_sum(list_transform(range(0, 4), lambda l: ({x} >> CAST(2 * l AS INTEGER)) & 3)) AS BIGINT)"
_COSTS5 = O.expiry(O.EDGES["regions"], 27, f""", w AS ({_ALL5}), n AS (SELECT *, CAST({_NODE} AS BIGINT) AS node FROM (SELECT *, CAST(floor(log2(xor(t2 - 1, tau) + 0.5)) AS INTEGER) AS b FROM forest)),
p AS (SELECT qid, CAST(0 AS BIGINT) AS node FROM w UNION ALL SELECT qid, CAST(((te >> (b + 1)) << (b + 1)) + (1 << b) AS BIGINT) FROM (SELECT w.*, CAST(unnest([0, 1, 2, 3, 4]) AS INTEGER) AS b FROM w) WHERE (1 << b) >= (te & (-te))),
told AS (SELECT qid, count(*) AS n FROM forest JOIN w ON t1 >= ts AND t2 <= te AND tau >= te GROUP BY qid),
walk AS ({_MIRRORED}),
x AS (SELECT 'stab-dyadic' AS method, qid, (SELECT count(*) FROM p WHERE p.qid = w.qid) AS nodes_visited, (SELECT count(*) FROM n JOIN p USING (node) WHERE p.qid = w.qid) AS points_examined, 0 AS ticks_walked FROM w
UNION ALL SELECT 'flat', qid, 1, (SELECT count(*) FROM forest), 0 FROM w
UNION ALL SELECT 'range', qid, {_DIGITS.format(x='(64 - ts)')} * {_DIGITS.format(x='(te + 1)')}, (SELECT count(*) FROM forest WHERE t1 >= w.ts AND t2 <= w.te), 0 FROM w
UNION ALL SELECT 'start-walk', qid, 0, (SELECT count(*) FROM walk WHERE born <= w.ts), ts FROM w)
SELECT x.method, x.qid, CAST(nodes_visited AS BIGINT) AS nodes_visited, CAST(points_examined AS BIGINT) AS points_examined, CASE WHEN x.method = 'start-walk' THEN s.n ELSE coalesce(told.n, 0) END AS points_reported, CAST(ticks_walked AS BIGINT) AS ticks_walked, CAST(0 AS BIGINT) AS vertices_probed
FROM x LEFT JOIN told USING (qid) LEFT JOIN (SELECT qid, count(walk.u) AS n FROM w LEFT JOIN walk ON born <= ts AND t1 >= ts AND t2 <= te GROUP BY qid) s USING (qid)""")
_query("cost_counts_regions", _COSTS5)(lambda spark, d: measure.cost_counts(_edges(spark, d, "regions"), 27, graph.all_windows(spark, 27)).filter("method <> 'stab-median'"))
_CORE_WHOLE = O.core_set(O.inside(O.EDGES["handoff"], f"SELECT CAST(k AS BIGINT) AS qid, 1 AS ts, 720 AS te, CAST(k AS INTEGER) AS k FROM (SELECT unnest({list(CORE_KS)}) AS k)", ", k"), "k", cap=40)
_CORE_COSTS = f"""SELECT 'core-time' AS method, w.qid, coalesce(p.n, 0) AS vertices_probed, coalesce(r.n, 0) AS points_reported FROM ({_KQ}) w
LEFT JOIN (SELECT qid AS k, count(*) AS n FROM ({_CORE_WHOLE}) GROUP BY qid) p ON p.k = w.k LEFT JOIN (SELECT qid, count(*) AS n FROM ({_HCORE}) GROUP BY qid) r ON r.qid = w.qid"""
_query("core_costs", _CORE_COSTS)(lambda spark, d: baselines.CoreTimeIndex(_times(spark, d)).costs(_k_windows(spark)))
_query("index_stats")(lambda spark, d: measure.index_stats(_edges(spark, d, "handoff"), 720))
for _g in ("coactive", "nation"):
    _query(f"index_stats_{_g}")(lambda spark, d, g=_g: measure.index_stats(_edges(spark, d, g), T_MAX[g]))
_query("core_index_stats_handoff")(lambda spark, d: measure.core_index_stats(_edges(spark, d, "handoff"), list(CORE_KS), 720))
_query("core_index_stats")(lambda spark, d: measure.core_index_stats(_edges(spark, d, "regions"), [2, 3, 4], 27))
_CS5 = _CORE5 + _CT + f""", st AS (SELECT DISTINCT u, v FROM ({O.EDGES['regions']})), dg AS (SELECT max(n) AS d_max FROM (SELECT x, count(*) AS n FROM (SELECT u AS x FROM st UNION ALL SELECT v FROM st) GROUP BY x)),
runs AS (SELECT v, ts_to, ct, min(k) AS k, count(*) AS c FROM times GROUP BY ALL)
SELECT 'regions' AS graph, (SELECT count(*) FROM st) AS m_static, (SELECT d_max FROM dg) AS d_max, CAST(k AS INTEGER) AS k, count(*) AS links, count(*) / count(DISTINCT v) AS steps_mean, (SELECT count(*) / count(DISTINCT v) FROM runs) AS windows_mean FROM times GROUP BY k"""
_query("core_statistics_regions", _CS5)(lambda spark, d: measure.core_statistics(_edges(spark, d, "regions"), stored(links.core_times(_edges(spark, d, "regions"), [2, 3], 27, 4), "core-times")))
_query("core_cost_counts")(lambda spark, d: measure.core_cost_counts(_times(spark, d), list(CORE_KS), 720, _k_windows(spark)))
_query("core_statistics")(lambda spark, d: measure.core_statistics(_edges(spark, d, "handoff"), _times(spark, d)))


@_query("method_diff", f"SELECT qid, v, comp, 4 AS methods FROM ({_CC['coactive']})")
def method_diff(spark, d):
    """Every answer of four methods, with the number of methods that give it."""
    e, w, out = stored(_edges(spark, d, "coactive"), "edges"), _windows(spark, "coactive"), None
    for m in ("stab", "flat", "start_walk", "online"):
        got = engine.historical_query(e, w, 720, method=m)
        out = got if out is None else out.unionByName(got)
    return out.groupBy("qid", "v", "comp").agg(F.count(F.lit(1)).alias("methods"))


@_query("output_sizes", f"SELECT qid, count(DISTINCT comp) AS sets, count(*) AS vertices FROM ({_CC['handoff']}) GROUP BY qid")
def output_sizes(spark, d):
    return engine.HistoricalComponents.build(_edges(spark, d, "handoff"), 720).count_sets(_windows(spark, "handoff"))


@_query("measure_length")
def measure_length(spark, d):
    """Query times and bytes by window length on every graph, with the gain over the start walk."""
    out = None
    for g in ("handoff", "coactive", "nation", "trade"):
        w = {p: graph.fixed_windows(spark, 5, T_MAX[g], (p,)).drop("pct") for p in (20, 40, 60, 80)}
        part = measure.component_times(_edges(spark, d, g), g, T_MAX[g], "length", w)
        out = part if out is None else out.unionByName(part)
    return measure.speed_up(out, "start-walk")


@_query("measure_tmax")
def measure_tmax(spark, d):
    """The same by the number of ticks, ten steps, windows of 40 %."""
    e, out = stored(_edges(spark, d, "trade"), "edges"), None
    for t in _LADDER:
        part = measure.component_times(graph.coarsen(e, 2405, t), "trade", t, "t_max", {None: graph.fixed_windows(spark, 5, t, (40,)).drop("pct")}, ("stab", "start-walk"), t)
        out = part if out is None else out.unionByName(part)
    return measure.speed_up(out, "start-walk")


@_query("measure_build")
def measure_build(spark, d):
    """Building the start walk by a forest per start, against one sweep and the stab tree; on the longer timeline the former is refused."""
    out = None
    for g in ("regions", "nation", "handoff"):
        part = measure.component_times(_edges(spark, d, g), g, T_MAX[g], "build", {0: _windows(spark, g, 10)}, ("stab", "start-walk", "start-walk-naive"))
        out = part if out is None else out.unionByName(part)
    return measure.speed_up(out, "start-walk-naive")


@_query("measure_k")
def measure_k(spark, d):
    """Core query times by k, shares of the greatest k, one build for all; and by length at 30 %."""
    e = _coarse_edges(spark, d, "handoff", 720)
    ks = engine.share_ks(e, _PERCENTS)
    by_k = {p: graph.fixed_windows(spark, 10, 720, (40,)).drop("pct").withColumn("k", F.lit(k)) for p, k in ks.items()}
    by_length = {p: graph.fixed_windows(spark, 10, 720, (p,)).drop("pct").withColumn("k", F.lit(ks[30])) for p in (20, 40, 60, 80)}
    out = measure.core_times_by(e, "handoff", 720, by_k, sorted(set(ks.values())), "k").unionByName(measure.core_times_by(e, "handoff", 720, by_length, [ks[30]], "length"))
    return measure.speed_up(out, "core-time")


# ---------------------------------------------------------------------------------------------- verbs and applications
_query("answer_bounds", f"SELECT qid, count(DISTINCT comp) AS sets, (SELECT count(*) FROM (SELECT u FROM ({O.EDGES['nation']}) UNION SELECT v FROM ({O.EDGES['nation']}))) AS n, true AS within FROM ({_CC['nation']}) GROUP BY qid")(
    lambda spark, d: _bounds(spark, d)
)


def _bounds(spark, d) -> DataFrame:
    """No window has more sets than the graph has vertices."""
    e = stored(_edges(spark, d, "nation"), "edges")
    n = e.select(F.explode(F.array("u", "v")).alias("x")).agg(F.count_distinct("x").alias("n"))
    got = engine.historical_query(e, _windows(spark, "nation"), 80, output="counts").select("qid", "sets")
    return got.join(F.broadcast(n)).withColumn("within", F.col("sets") <= F.col("n"))


for _by in ("declarative", "grid"):
    _query(f"hcc_forest_{_by}", _CC5)(lambda spark, d, b=_by: engine.HistoricalComponents.build(_edges(spark, d, "regions"), 27, forest_by=b).query(graph.all_windows(spark, 27)))
_query("hcc_generic_links", _CC5)(lambda spark, d: engine.HistoricalComponents.build(_edges(spark, d, "regions"), 27, link_source="generic").query(graph.all_windows(spark, 27)))
_query("model_by_name", O.core_set(O.inside(O.EDGES["regions"], _ALL5), "2", cap=20).replace("SELECT qid, v, min(v) OVER (PARTITION BY qid) AS comp FROM (SELECT DISTINCT qid, u AS v FROM core)", "SELECT qid, min(u) AS comp, count(DISTINCT u) AS size FROM core GROUP BY qid"))(
    lambda spark, d: engine.historical_query(_edges(spark, d, "regions"), graph.all_windows(spark, 27), 27, "core", output="sets", k=2).select("qid", "comp", "size")
)
_query("explain_cost", _COSTS5.replace("SELECT x.method, x.qid", "SELECT * FROM (SELECT x.method, x.qid") + ") WHERE method = 'stab-dyadic'")(
    lambda spark, d: _region_engine(spark, d).explain_cost(graph.all_windows(spark, 27)).withColumns({"ticks_walked": F.lit(0).cast("long"), "vertices_probed": F.lit(0).cast("long")})
)
_query("sample_edges", f"SELECT u, v, t FROM ({O.EDGES['handoff']}) WHERE ((u % 1048576) * 7919 + (v % 1048576) * 104729) % 100 < 30")(
    lambda spark, d: graph.sample_edges(_edges(spark, d, "handoff"), 30).select("u", "v", "t")
)
for _hint in ("merge", "shuffle_hash"):
    _query(f"range_join_{_hint}", f"SELECT qid, count(*) AS edges FROM ({O.uniform(N, 720)}) w JOIN ({O.EDGES['handoff']}) ON t BETWEEN ts AND te GROUP BY qid")(
        lambda spark, d, h=_hint: relational.range_join(_edges(spark, d, "handoff"), _windows(spark, "handoff"), "t", "ts", "te", hint=h).groupBy("qid").agg(F.count(F.lit(1)).alias("edges"))
    )


@_query("life_spans", O.expiry(O.EDGES["regions"], 27, "SELECT u, count(*) AS links, median(tau - t2) AS span FROM forest GROUP BY u"))
def life_spans(spark, d):
    """Median life of the forest links by their first end, by a grouped aggregate over Arrow batches."""

    @F.pandas_udf("double")
    def median(x: pd.Series) -> float:
        return float(x.median())

    rows = engine.visible(_forest5(spark, d), 27)
    return rows.groupBy("u").agg(median(F.col("tau") - F.col("t2")).alias("span")).join(rows.groupBy("u").agg(F.count(F.lit(1)).alias("links")), "u")


@_query("local_three_sided", O.expiry(O.EDGES["regions"], 27, "SELECT u, v, t1, tau FROM forest WHERE t1 BETWEEN 4 AND 15 AND tau >= 10"))
def local_three_sided(spark, d):
    """The same report from the tree in memory, over a bounded number of points."""
    rows = stored(engine.visible(_forest5(spark, d), 27).select("u", "v", "t1", "tau"), "points").coalesce(1)
    held = [tuple(r) for r in rows.collect()]  # a graph of ten vertices at any scale
    tree = local_search_tree(rows)
    return spark.createDataFrame([held[i] for i in tree.query(4, 15, 10)], "u long, v long, t1 int, tau int")


@_query("set_of", f"WITH m AS ({_CC['handoff']}) SELECT b.qid, b.v FROM m a JOIN m b ON b.qid = a.qid AND b.comp = a.comp WHERE a.v = 7")
def set_of(spark, d):
    return engine.HistoricalComponents.build(_edges(spark, d, "handoff"), 720).set_of(_windows(spark, "handoff"), 7)


_LATER = f"SELECT qid, ts, te + 1 AS te FROM ({_ALL5})"


@_query("difference", f"WITH a AS ({_CC5}), b AS ({O.components(O.inside(O.EDGES['regions'], _LATER))}) SELECT coalesce(a.qid, b.qid) AS qid, coalesce(a.v, b.v) AS v, coalesce(a.comp, -1) AS comp_a, coalesce(b.comp, -1) AS comp_b FROM a FULL JOIN b ON b.qid = a.qid AND b.v = a.v WHERE a.comp IS DISTINCT FROM b.comp")
def difference(spark, d):
    """What a quarter more at the end of a window changes (-1: in no set)."""
    w = graph.all_windows(spark, 27)
    return _region_engine(spark, d).difference(w, w.withColumn("te", F.col("te") + 1)).fillna(-1)


@_query("largest_by_k", f"SELECT qid, comp, size, 1 AS rank FROM (SELECT qid, comp, count(*) AS size, row_number() OVER (PARTITION BY qid ORDER BY count(*) DESC, comp) AS r FROM ({_HCON}) GROUP BY qid, comp) WHERE r = 1")
def largest_by_k(spark, d):
    return _core(spark, d, True).largest(_k_windows(spark), 1)


@_query("topk_sets", f"SELECT * FROM (SELECT *, CAST(row_number() OVER (PARTITION BY qid ORDER BY size DESC, comp) AS INTEGER) AS rank FROM (SELECT qid, comp, count(*) AS size FROM ({_CC['handoff']}) GROUP BY ALL)) WHERE rank <= 3")
def topk_sets(spark, d):
    return engine.HistoricalComponents.build(_edges(spark, d, "handoff"), 720).largest(_windows(spark, "handoff"), 3)


@_query("same_set", f"WITH m AS ({_CC['handoff']}) SELECT w.qid, p.u, p.v, coalesce(a.comp = b.comp, false) AS together FROM ({O.uniform(N, 720)}) w, (SELECT range AS u, range * 3 + 1 AS v FROM range(1, 9)) p LEFT JOIN m a ON a.qid = w.qid AND a.v = p.u LEFT JOIN m b ON b.qid = w.qid AND b.v = p.v")
def same_set(spark, d):
    pairs = spark.range(1, 9).selectExpr("id AS u", "id * 3 + 1 AS v")
    return engine.HistoricalComponents.build(_edges(spark, d, "handoff"), 720).same_set(_windows(spark, "handoff"), pairs)


_SLIDE = "SELECT range AS qid, CAST(range AS INTEGER) AS ts, CAST(range + 2 AS INTEGER) AS te FROM range(1, 26)"


@_query("vertex_timeline", f"WITH m AS ({O.components(O.inside(O.EDGES['regions'], _SLIDE))}) SELECT w.ts, w.te, count(b.v) AS size FROM ({_SLIDE}) w LEFT JOIN m a ON a.qid = w.qid AND a.v = 1 LEFT JOIN m b ON b.qid = w.qid AND b.comp = a.comp GROUP BY ALL")
def vertex_timeline(spark, d):
    return engine.HistoricalComponents.build(_edges(spark, d, "regions"), 27).timeline(spark, 27, 3, 1)


@_query("core_churn", O.core_set(O.inside(O.EDGES["coactive"], "SELECT range AS qid, CAST(range * 72 + 1 AS INTEGER) AS ts, CAST(range * 72 + 144 AS INTEGER) AS te FROM range(0, 9)"), "4", cap=40).replace(" SELECT qid, v, min(v)", ", m AS (SELECT qid, v, min(v)") + ") SELECT coalesce(a.qid + 1, b.qid) AS qid, count(*) FILTER (b.v IS NULL) AS gone, count(*) FILTER (a.v IS NULL) AS came FROM m a FULL JOIN m b ON b.qid = a.qid + 1 AND b.v = a.v GROUP BY 1")
def core_churn(spark, d):
    """Abrupt changes: who leaves and joins the core from one sliding window to the next."""
    w = spark.range(0, 9).selectExpr("id AS qid", "cast(id * 72 + 1 AS int) AS ts", "cast(id * 72 + 144 AS int) AS te", "4 AS k")
    times = links.core_times_by_large_cliques(stored(tables.coactive_cliques(spark, d), "cliques"), 4, 720)
    m = stored(engine.HistoricalCore.of_times(times, [4], 720).query(w), "members")
    a = m.select((F.col("qid") + 1).alias("qid"), "v", F.lit(1).alias("was"))
    j = a.join(m.select("qid", "v", F.lit(1).alias("is")), ["qid", "v"], "full")
    return j.groupBy("qid").agg(F.count(F.when(F.col("is").isNull(), 1)).alias("gone"), F.count(F.when(F.col("was").isNull(), 1)).alias("came"))


@_query("cluster_timeline", f"SELECT qid, count(DISTINCT comp) AS sets, max(size) AS largest FROM (SELECT qid, comp, count(*) OVER (PARTITION BY qid, comp) AS size FROM ({O.components(O.inside(O.EDGES['trade'], 'SELECT range AS qid, CAST(range * 30 + 1 AS INTEGER) AS ts, CAST(range * 30 + 30 AS INTEGER) AS te FROM range(0, 80)'))})) GROUP BY qid")
def cluster_timeline(spark, d):
    w = spark.range(0, 80).selectExpr("id AS qid", "cast(id * 30 + 1 AS int) AS ts", "cast(id * 30 + 30 AS int) AS te")
    m = engine.HistoricalComponents.build(_edges(spark, d, "trade"), 2405).query(w)
    return m.groupBy("qid", "comp").agg(F.count(F.lit(1)).alias("size")).groupBy("qid").agg(F.count(F.lit(1)).alias("sets"), F.max("size").alias("largest"))


@_query("set_ops_churn", f"WITH m AS ({_CC['trade']}) SELECT v, 'left' AS change FROM m WHERE qid = 4 AND v NOT IN (SELECT v FROM m WHERE qid = 9) UNION ALL SELECT v, 'joined' FROM m WHERE qid = 9 AND v NOT IN (SELECT v FROM m WHERE qid = 4)")
def set_ops_churn(spark, d):
    m = stored(engine.HistoricalComponents.build(_edges(spark, d, "trade"), 2405).query(_windows(spark, "trade")), "members")
    return relational.churn(m, 4, 9)


# ---------------------------------------------------------------------------------------------- operators around the methods
@_query("range_join", f"SELECT qid, count(*) AS edges FROM ({O.uniform(N, 720)}) w JOIN ({O.EDGES['handoff']}) ON t BETWEEN ts AND te GROUP BY qid")
def range_join(spark, d):
    return relational.range_join(_edges(spark, d, "handoff"), _windows(spark, "handoff"), "t", "ts", "te").groupBy("qid").agg(F.count(F.lit(1)).alias("edges"))


@_query("asof_tick", "SELECT o_orderkey, o_custkey, o_orderdate, max(CASE WHEN o_orderstatus = 'F' THEN o_orderdate END) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS last_filled FROM orders")
def asof_tick(spark, d):
    o = table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderstatus")
    right = o.filter("o_orderstatus = 'F'").withColumn("last_filled", F.col("o_orderdate")).select("o_custkey", "o_orderdate", "last_filled")
    return relational.asof_join(o.drop("o_orderstatus"), right, ["o_custkey"], "o_orderdate", "last_filled")


@_query("rolling_edges", f"SELECT 'handoff' AS graph, t, CAST(sum(n) OVER (ORDER BY t RANGE BETWEEN 23 PRECEDING AND CURRENT ROW) AS BIGINT) AS active FROM (SELECT t, count(*) AS n FROM ({O.EDGES['handoff']}) GROUP BY t)")
def rolling_edges(spark, d):
    return relational.rolling_edges(_edges(spark, d, "handoff"), 24)


_REPORT = "SELECT qid % 3 AS lane, CASE WHEN te - ts > 300 THEN 'long' ELSE 'short' END AS kind, CAST(te - ts AS BIGINT) AS len FROM (" + O.of_table(O.uniform(200, 720), 200) + ")"


def _report(spark, d) -> DataFrame:
    return graph.uniform_windows(spark, 200, 720, _customers(spark, d)).select(F.pmod("qid", F.lit(3)).alias("lane"), F.when(F.col("te") - F.col("ts") > 300, "long").otherwise("short").alias("kind"), (F.col("te") - F.col("ts")).cast("long").alias("len"))


for _kind in ("rollup", "cube"):
    _query(f"report_{_kind}", f"SELECT lane, kind, count(*) AS n, CAST(sum(len) AS BIGINT) AS total FROM ({_REPORT}) GROUP BY {_kind.upper()}(lane, kind)")(
        lambda spark, d, kind=_kind: getattr(relational, f"report_{kind}")(_report(spark, d), ["lane", "kind"], "len")
    )
_query("report_pivot", f"SELECT lane, CAST(sum(len) FILTER (kind = 'short') AS BIGINT) AS short, CAST(sum(len) FILTER (kind = 'long') AS BIGINT) AS long FROM ({_REPORT}) GROUP BY lane")(
    lambda spark, d: relational.pivot_report(_report(spark, d), "lane", "kind", ["short", "long"], "len")
)


@_query("window_classes", f"SELECT class, count(*) AS n, min(len) AS shortest, max(len) AS longest FROM (SELECT CAST(ntile(4) OVER (PARTITION BY lane ORDER BY len, qid) AS INTEGER) AS class, len FROM (SELECT qid, qid % 5 AS lane, te - ts AS len FROM ({O.of_table(O.uniform(200, 720), 200)}))) GROUP BY class")
def window_classes(spark, d):
    """Quarters of the windows by length, within lanes."""
    w = graph.uniform_windows(spark, 200, 720, _customers(spark, d)).select("qid", F.pmod("qid", F.lit(5)).alias("lane"), (F.col("te") - F.col("ts")).alias("len"))
    c = F.ntile(4).over(Window.partitionBy("lane").orderBy("len", "qid"))
    return w.select(c.alias("class"), "len").groupBy("class").agg(F.count(F.lit(1)).alias("n"), F.min("len").alias("shortest"), F.max("len").alias("longest"))


@_query("scalar_json_map", """SELECT event_type, count(*) AS n, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS k_sum, max(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS k_max FROM events GROUP BY event_type""")
def scalar_json_map(spark, d):
    e = table(spark, d, "events").withColumn("k", F.from_json("props", "k long")["k"])
    counters = F.map_from_arrays(F.array(F.lit("sum"), F.lit("max")), F.array(F.sum("k"), F.max("k")))
    return e.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), counters.alias("c")).select("event_type", "n", F.col("c")["sum"].alias("k_sum"), F.col("c")["max"].alias("k_max"))


@_query("scalar_cosine", "SELECT a.vec_id AS a, b.vec_id AS b, CAST(floor(1000 * list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) + 0.5) AS BIGINT) AS c FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def scalar_cosine(spark, d):
    e = table(spark, d, "embeddings")
    j = e.alias("a").join(e.alias("b"), F.col("b.vec_id") == F.col("a.vec_id") + 1)
    return j.select(F.col("a.vec_id").alias("a"), F.col("b.vec_id").alias("b"), F.floor(1000 * cosine(F.col("a.embedding"), F.col("b.embedding")) + 0.5).alias("c"))


@_query("scalar_dates", "SELECT CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS q, count(*) AS n, CAST(sum(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE))) AS BIGINT) AS days FROM orders GROUP BY ALL")
def scalar_dates(spark, d):
    o = table(spark, d, "orders")
    return o.groupBy(F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01"))).alias("days"))


@_query("source_round_trip", f"SELECT 'regions' AS graph, u, v, t FROM ({O.EDGES['regions']})")
def source_round_trip(spark, d):
    """Through a text edge list, CSV, JSON and ORC and back."""
    from ..sources import edge_list

    e, base = _edges(spark, d, "regions"), shared_dir(spark, "round-trip")
    edge_list.write_edge_list(e, f"{base}/text")
    e = edge_list.read_edge_list(spark, f"{base}/text", "regions")
    for kind in ("csv", "json", "orc", "parquet"):
        edge_list.write(e, f"{base}/{kind}", kind)
        e = edge_list.read(spark, f"{base}/{kind}", kind)
    return e


@_query("source_index_reader", O.expiry(O.EDGES["regions"], 27, "SELECT u, v, t1, t2, tau FROM forest WHERE t1 >= 6 AND t2 <= 19 AND tau >= 19"))
def source_index_reader(spark, d):
    from ..sources import datasource

    path = shared_dir(spark, "forest")
    engine.visible(_forest5(spark, d), 27).write.parquet(path)
    datasource.register(spark)
    return spark.read.format("cohist_forest").option("path", path).option("ts", 6).option("te", 19).load()


@_query("sql_table_function", O.components(O.inside(O.EDGES["regions"], "SELECT CAST(1 AS BIGINT) AS qid, 6 AS ts, 19 AS te"), "SELECT v, comp FROM cc"))
def sql_table_function(spark, d):
    from ..sources import datasource

    path = shared_dir(spark, "forest")
    _forest5(spark, d).write.parquet(path)
    datasource.register(spark)
    return spark.sql(f"SELECT v, comp FROM historical_components('{path}', 6, 19)")


@_query("retention", O.components(O.inside(O.EDGES["handoff"], f"SELECT * FROM ({O.uniform(60, 720)}) WHERE ts >= 300")))
def retention(spark, d):
    """After dropping all links before a tick, windows from there on are answered as before."""
    rows = stored(forest.drop_before(forest.expire(links.build_links_cc(_edges(spark, d, "handoff"))), 300), "forest")
    return models.components(StabTreeIndex.build(rows, 720).probe(_windows(spark, "handoff", 60).filter("ts >= 300")))


# ---------------------------------------------------------------------------------------------- streaming
_query("stream_incremental", _CC["handoff"])(lambda spark, d: incremental.replayed_components(spark, d, 720).query(_windows(spark, "handoff")))
_query("stream_windows", "SELECT * FROM (SELECT event_type, CAST(floor(epoch(ts) / 86400) AS BIGINT) AS day, count(*) AS events, count(DISTINCT user_id) AS users FROM events GROUP BY ALL) WHERE (day + 1) * 86400 <= (SELECT epoch(max(ts)) - 3600 FROM events)")(incremental.daily_counts)
_query("stream_dedup", "SELECT event_type, count(*) AS n FROM (SELECT DISTINCT event_type, user_id FROM events) GROUP BY event_type")(incremental.first_seen)
_GAPS = "SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events"
_SESSIONS = f"SELECT user_id, event_type, min(ts) AS lo, max(ts) + INTERVAL 30 MINUTE AS hi, count(*) AS events FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id) AS n FROM ({_GAPS})) GROUP BY user_id, event_type, n"
_query("stream_sessions", f"SELECT user_id, event_type, {O._HOUR.replace('(ts)', '(lo)')} AS a, {O._HOUR.replace('(ts)', '(hi)')} AS b, events FROM ({_SESSIONS}) WHERE hi <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")(incremental.sessions)
for _mode in ("complete", "update"):
    _query(f"stream_{_mode}", "SELECT event_type, count(*) AS events, max(event_id) AS last_id FROM events GROUP BY event_type")(lambda spark, d, m=_mode: incremental.running_counts(spark, d, m))
_query("stream_static_join", "SELECT c_nationkey AS nation, count(*) AS events FROM events JOIN customer ON c_custkey = user_id GROUP BY 1")(incremental.joined_counts)
_query("stream_stateful")(incremental.stateful_forest)


def flagship(spark: SparkSession, d: str) -> DataFrame:
    return QUERIES["hcc_stab_trade"](spark, d)


assert LIVE > max(T_MAX.values())
