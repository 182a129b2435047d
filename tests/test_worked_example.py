"""The worked example of the fixtures: six vertices, eleven edges, six ticks; expected values by brute force."""

import pytest
from pyspark.sql import functions as F

from cohist.operators import baselines, forest, graph, links, models
from cohist.operators.index import FlatForestIndex, RangeTreeIndex, StabTreeIndex
from cohist.plans import engine
from cohist.schema import GraphError
from cohist.session import stored

EDGES = [(1, 2, 1), (1, 3, 1), (2, 3, 1), (4, 5, 2), (5, 6, 2), (4, 6, 3), (3, 4, 4), (1, 2, 4), (2, 4, 5), (2, 3, 5), (1, 3, 6)]
FOREST = {(1, 2, 1, 1, 3), (1, 2, 4, 4, 5), (1, 3, 1, 1, 4), (1, 3, 6, 6, 6), (2, 3, 5, 5, 6), (2, 4, 5, 5, 6), (3, 4, 4, 4, 4), (4, 5, 2, 2, 6), (4, 6, 3, 3, 6), (5, 6, 2, 2, 2)}
CORE_LINKS = {(1, 2, 1, 1), (1, 2, 4, 6), (1, 3, 1, 1), (1, 3, 4, 6), (2, 3, 1, 1), (2, 3, 4, 5), (2, 4, 4, 5), (3, 4, 1, 4), (3, 4, 4, 5), (4, 5, 2, 3), (4, 6, 2, 3), (5, 6, 2, 3)}
CORE_FOREST = {(1, 2, 1, 1, 5), (1, 2, 4, 6, 6), (1, 3, 1, 1, 4), (2, 3, 4, 5, 6), (2, 4, 4, 5, 6), (3, 4, 1, 4, 4), (4, 5, 2, 3, 6), (4, 6, 2, 3, 6)}
CORES = {
    (1, 1): [{1, 2, 3}], (1, 2): [{1, 2, 3}], (1, 3): [{1, 2, 3}, {4, 5, 6}], (1, 4): [{1, 2, 3, 4, 5, 6}], (1, 5): [{1, 2, 3, 4, 5, 6}], (1, 6): [{1, 2, 3, 4, 5, 6}],
    (2, 6): [{1, 2, 3, 4, 5, 6}], (2, 3): [{4, 5, 6}], (2, 4): [{4, 5, 6}], (2, 5): [{2, 3, 4, 5, 6}], (3, 5): [{2, 3, 4}], (4, 5): [{2, 3, 4}], (3, 6): [{1, 2, 3, 4}], (4, 6): [{1, 2, 3, 4}],
}
TIMES = {1: [1, 6, 6, 6, 7, 7], 2: [1, 5, 5, 5, 7, 7], 3: [1, 5, 5, 5, 7, 7], 4: [3, 3, 5, 5, 7, 7], 5: [3, 3, 7, 7, 7, 7], 6: [3, 3, 7, 7, 7, 7]}


@pytest.fixture(scope="module")
def edges(spark):
    return stored(graph.canonical(spark.createDataFrame(EDGES, "u long, v long, t int"), "x"), "edges")


def as_sets(members):
    out = {}
    for r in members.collect():
        out.setdefault((r.qid // 7, r.qid % 7), {}).setdefault(r.comp, set()).add(r.v)
    return {w: sorted(s.values(), key=min) for w, s in out.items()}


def test_component_forest(edges):
    lk = links.build_links_cc(edges)
    for f in (forest.expire(lk), forest.expire(lk, 3), forest.expire_declarative(lk)):
        assert {tuple(r)[1:] for r in engine.visible(f, 6).collect()} == FOREST


def test_core_times(edges):
    got = {}
    for r in links.core_times(edges, [2], 6, 2).collect():
        for ts in range(r.ts_from, r.ts_to + 1):
            got[r.v, ts] = r.ct
    assert got == {(v, i + 1): c for v, cs in TIMES.items() for i, c in enumerate(cs) if c < 7}


def test_core_links_and_forest(edges):
    lk, _ = links.build_links_core(edges, [2], 6)
    assert {(r.u, r.v, r.t1, r.t2) for r in lk.collect()} == CORE_LINKS
    assert {(r.u, r.v, r.t1, r.t2, r.tau) for r in engine.visible(forest.expire(lk), 6).collect()} == CORE_FOREST


def test_cores_of_all_windows(spark, edges):
    w = graph.all_windows(spark, 6).withColumn("k", F.lit(2))
    core = engine.HistoricalCore.build(edges, [2], 6)
    assert as_sets(core.query(w)) == CORES
    assert as_sets(baselines.online_scan(edges, models.KCore(2, connected=True), w)) == CORES


def test_generic_links(edges):
    lk = stored(links.build_links_generic(edges, models.KCore(2, connected=True), 6), "links")
    assert lk.count() == 27 and forest.expire(lk).count() == 8
    assert [tuple(r) for r in engine.minimal_windows(lk, 5, 4).collect()] == [(2, 3)]
    assert engine.is_cowindow(edges, models.KCore(2, connected=True), 4, 6, 2, 3) and not engine.is_cowindow(edges, models.KCore(2), 4, 6, 3, 3)


@pytest.mark.parametrize("method", ["stab", "range", "flat", "start_walk", "online", "online_links"])
def test_all_methods_agree(spark, edges, method):
    w = graph.all_windows(spark, 6)
    want = as_sets(engine.historical_query(edges, w, 6, method="online"))
    assert want[1, 1] == [{1, 2, 3}] and want[2, 4] == [{1, 2}, {3, 4, 5, 6}] and want[1, 6] == [{1, 2, 3, 4, 5, 6}]
    assert as_sets(engine.historical_query(edges, w, 6, method=method)) == want


def test_windows_past_the_end(spark, edges):
    far = spark.createDataFrame([(1, 1, 100), (2, 7, 9), (3, 6, 6)], "qid long, ts int, te int")
    f = stored(forest.expire(links.build_links_cc(edges)), "forest")
    want = {(r.qid, r.v, r.comp) for r in models.components(FlatForestIndex.build(f, 6).probe(far)).collect()}
    assert {q for q, _, _ in want} == {1, 3}
    for index in (StabTreeIndex.build(f, 6), StabTreeIndex.build(f, 6, "median"), RangeTreeIndex.build(f, 6)):
        assert {(r.qid, r.v, r.comp) for r in models.components(index.probe(far)).collect()} == want


def test_plan_of_the_probe_prunes(spark, edges):
    spark.conf.set("spark.sql.maxMetadataStringLength", "5000")
    index = StabTreeIndex.build(forest.expire(links.build_links_cc(edges)), 6)
    plan = index.one(2, 4)._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(node,4)" in plan and "GreaterThanOrEqual(t1,2)" in plan and "CartesianProduct" not in plan
    batch = index.probe(graph.all_windows(spark, 6))._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in batch and "NestedLoop" not in batch and "GreaterThanOrEqual(node," in batch


def test_batch_beyond_the_broadcast_bound(spark, edges, monkeypatch):
    """More windows than are broadcast are joined by shuffle, with the same answers."""
    from cohist.operators import index as index_module
    from cohist import schema

    w = graph.all_windows(spark, 6)
    f = stored(forest.expire(links.build_links_cc(edges)), "forest")
    want = {(r.qid, r.u, r.v) for r in StabTreeIndex.build(f, 6).probe(w).collect()}
    monkeypatch.setattr(index_module, "MAX_BATCH", 3)
    monkeypatch.setattr(schema, "MAX_BATCH", 3)
    for index in (StabTreeIndex.build(f, 6), StabTreeIndex.build(f, 6, "median"), RangeTreeIndex.build(f, 6), FlatForestIndex.build(f, 6)):
        assert {(r.qid, r.u, r.v) for r in index.probe(w).collect()} == want


def test_intervals():
    from cohist.operators.index import intervals

    assert intervals([], 3) == [] and intervals([5], 3) == [(5, 5)]
    assert intervals([1, 2, 9, 10, 30, 31], 3) == [(1, 2), (9, 10), (30, 31)] and intervals([1, 2, 9, 10, 30], 2) == [(1, 10), (30, 30)]


def test_core_links_carry_k_through_every_index(spark, edges):
    w = graph.all_windows(spark, 6)
    w = w.withColumn("k", F.lit(2)).unionByName(w.withColumn("qid", F.col("qid") + 1000).withColumn("k", F.lit(3)))
    want = as_sets(baselines.online_scan(edges, models.KCore(None, connected=True), w, 2))
    for index in ("stab", "range", "flat"):
        assert as_sets(engine.HistoricalCore.build(edges, [2, 3], 6, index=index).query(w)) == want
    assert as_sets(baselines.online_scan(edges, models.KCore(None, connected=True, execution="distributed"), w, 2)) == want


def test_append_of_ticks_that_are_not_later(spark, edges):
    built = engine.HistoricalComponents.build(edges.filter("t <= 4"), 4)
    with pytest.raises(GraphError):
        built.append(edges.filter("t = 4"), 6)
    w = graph.all_windows(spark, 6)
    assert as_sets(built.append(edges.filter("t > 4"), 6).query(w)) == as_sets(engine.historical_query(edges, w, 6, method="online"))


def test_check_monotone_finds_a_violation(spark):
    """Exact cliques of a window need not lie in one of a wider window once a bystander is counted as a set of its own."""
    small = spark.createDataFrame([(1, 1, 1), (1, 2, 1), (1, 3, 1), (2, 5, 5), (2, 6, 5)], "qid long, v long, comp long")
    big = spark.createDataFrame([(1, 1, 1), (1, 2, 1), (1, 3, 3), (2, 5, 5)], "qid long, v long, comp long")
    assert {(r.qid, r.comp, r.sets, r.lost) for r in models.check_monotone(small, big).collect()} == {(1, 1, 2, 0), (2, 5, 1, 1)}


def test_verbs(spark, edges):
    h = engine.HistoricalComponents.build(edges.filter("t <= 4"), 4).append(edges.filter("t > 4"), 6)
    w = spark.createDataFrame([(1, 2, 4), (2, 1, 6)], "qid long, ts int, te int")
    assert {(r.qid, r.sets) for r in h.count_sets(w).collect()} == {(1, 2), (2, 1)}
    assert {r.v for r in h.set_of(w, 5).filter("qid = 1").collect()} == {3, 4, 5, 6}
    assert [r.size for r in h.timeline(spark, 6, 3, 5).orderBy("ts").collect()] == [3, 4, 0, 0]
    assert [tuple(r.vertices) for r in h.sets(w).filter("qid = 1").orderBy("comp").collect()] == [(1, 2), (3, 4, 5, 6)]
    pairs = spark.createDataFrame([(1, 5), (3, 6)], "u long, v long")
    assert {(r.qid, r.u): r.together for r in h.same_set(w, pairs).collect()} == {(1, 1): False, (1, 3): True, (2, 1): True, (2, 3): True}


def test_interval_edges(spark):
    iv = spark.createDataFrame([("i", 1, 2, 1, 3), ("i", 2, 3, 3, 3), ("i", 3, 4, 5, 6)], "graph string, u long, v long, a int, b int")
    w = graph.all_windows(spark, 6)
    h = engine.HistoricalComponents.build(iv, 6, semantics="overlap")
    got = as_sets(h.query(w))
    assert got[3, 3] == [{1, 2, 3}] and got[2, 2] == [{1, 2}] and got[3, 5] == [{1, 2, 3, 4}] and (4, 4) not in got


def test_all_k_and_shares(spark, edges):
    core = engine.HistoricalCore.build(edges, "all", 6, connected=False)
    assert {r.k for r in core.times.select("k").distinct().collect()} == {2}  # no 3-core in this graph
    again = engine.HistoricalCore.build(edges, ["30%", "90%"], 6, connected=False)
    w = graph.all_windows(spark, 6).withColumn("k", F.lit(2))
    assert links.diff(core.query(w), again.query(w)).count() == 0


def test_late_ticks_are_counted(spark, edges):
    from cohist.streaming.incremental import ForestState

    state = ForestState(spark)
    state.advance(edges.filter("t <= 4"), 0)
    state.advance(edges.filter("t <= 4"), 0)  # the same batch again
    state.advance(edges.filter("t >= 4"), 1)  # tick 4 is late
    assert state.late == 2 and {tuple(r)[1:] for r in engine.visible(state.rows, 6).collect()} == FOREST
