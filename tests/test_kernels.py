import os

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from cohist.operators import baselines, forest, links
from cohist.operators.index import RangeTreeIndex
from cohist.operators.kernels import MaxForest, PrioritySearchTree, component_labels, k_edge_sets, max_forest, steps_at, sweep, sweep_by_paths
from cohist.plans.queries import QUERIES


@pytest.mark.parametrize("seed", range(30))
def test_sweep_equals_path_walk(seed):
    r = np.random.default_rng(seed)
    n, m = int(r.integers(3, 30)), int(r.integers(5, 150))
    u = r.integers(0, n - 1, m)
    v = u + 1 + r.integers(0, n, m) % (n - u - 1).clip(1)
    s = r.permutation(m)
    assert np.array_equal(sweep(n, u, v, s), sweep_by_paths(n, u, v, s))


@pytest.mark.parametrize("seed", range(10))
def test_survivors_are_the_maximum_forest(seed):
    r = np.random.default_rng(seed)
    n, m = 20, 80
    u = r.integers(0, n - 1, m)
    v = u + 1
    s = r.permutation(m)
    assert set(np.flatnonzero(sweep(n, u, v, s) == -1)) == set(max_forest(n, u, v, s))


@pytest.mark.parametrize("seed", range(10))
def test_weakest_link_is_the_bottleneck(seed):
    r = np.random.default_rng(seed)
    n, m = 8, 25
    u = r.integers(0, n - 1, m)
    v = u + 1 + r.integers(0, n, m) % (n - u - 1).clip(1)
    s = r.permutation(m)
    grown = MaxForest(n, s.tolist())
    for i in range(m):
        grown.insert(int(u[i]), int(v[i]), i)
        order = np.argsort(-s[: i + 1])
        for a in range(n):
            for b in range(a + 1, n):
                want = next((int(order[j]) for j in range(i + 1) if len(set(component_labels(n, u[order[: j + 1]], v[order[: j + 1]])[[a, b]])) == 1), -1)
                assert grown.weakest(a, b) == want


def test_components():
    assert component_labels(6, np.array([1, 4, 2]), np.array([2, 5, 0])).tolist() == [0, 0, 0, 3, 4, 4]


@pytest.mark.parametrize("seed", range(10))
def test_priority_search_tree(seed):
    r = np.random.default_rng(seed)
    x, y = r.integers(0, 40, 200), r.integers(0, 40, 200)
    t = PrioritySearchTree(x, y)
    for lo, hi, least in r.integers(0, 40, (20, 3)):
        assert t.query(lo, hi, least) == np.flatnonzero((x >= lo) & (x <= hi) & (y >= least)).tolist()
    t.query(0, 40, 39)
    assert t.visited < 60  # few points lie that high


def test_k_edge_sets():
    # Two triangles joined by one edge: that edge is a cut of one.
    a, b = np.array([0, 1, 0, 3, 4, 3, 2]), np.array([1, 2, 2, 4, 5, 5, 3])
    assert k_edge_sets(a, b, 6, 1) == [[0, 1, 2, 3, 4, 5]]
    assert k_edge_sets(a, b, 6, 2) == [[0, 1, 2], [3, 4, 5]]
    assert k_edge_sets(a, b, 6, 3) == []


def test_steps():
    assert [steps_at([3, 7], [10, 20], t, None) for t in (2, 3, 6, 7, 9)] == [None, 10, 10, 20, 20]


def test_core_times_against_all_windows():
    """Core times of every start, of blocks anywhere on the timeline, are those of peeling every window."""
    from cohist.operators.links import _steps

    r = np.random.default_rng(5)
    for _ in range(25):
        n, m, top = int(r.integers(4, 13)), int(r.integers(5, 120)), int(r.integers(3, 12))
        lo = int(r.integers(1, top))
        hi = int(r.integers(lo, top + 1))
        edges = sorted({(min(a, b), max(a, b), t) for a, b, t in zip(r.integers(0, n, m).tolist(), r.integers(0, n, m).tolist(), r.integers(lo, top + 1, m).tolist()) if a != b})
        want = set()
        for k in (1, 2, 3, 4):
            for ts in range(lo, hi + 1):
                known = set()
                for te in range(ts, top + 1):
                    near = {}
                    for a, b, t in edges:
                        if ts <= t <= te:
                            near.setdefault(a, set()).add(b)
                            near.setdefault(b, set()).add(a)
                    while low := [x for x in near if len(near[x]) < k]:
                        for x in low:
                            for y in near.pop(x):
                                near.get(y, set()).discard(x)
                    want |= {(k, x, ts, te) for x in near if x not in known}
                    known |= set(near)
        got = _steps(*(np.array(c) for c in zip(*edges)), lo, hi, [1, 2, 3, 4]) if edges else None
        assert not edges or {(k, v, ts, ct) for k, v, a, b, ct in got.itertuples(index=False) for ts in range(a, b + 1)} == want


def test_core_times_look_at_what_moved_only():
    """A contact that goes is no reason to look at the whole graph again."""
    from cohist.operators.kernels import CoreTimes

    n = 3000
    ring = np.arange(n)
    a, b = np.concatenate([ring, ring]), np.concatenate([(ring + 1) % n, (ring + 2) % n])
    never = 2**31 - 1
    g, contact, looked = CoreTimes(n, a, b, never), np.full(2 * n, 5), []
    ct = g.by_falling_ends(contact, 2, np.ones(n, bool))
    assert (ct == 5).all()
    g.by_falling_ends = lambda *_: looked.append(1)
    contact[7] = 9
    ct = g.moved_on(ct, contact, np.array([7]), np.array([5]), 2)
    assert (ct == 5).all() and not looked


@pytest.mark.parametrize("k", [1, 2, 4])
def test_thin_cliques_have_the_same_cores(spark, tmp_path, k):
    """Cores of k and below, and components, of every window are those of all links; large cliques have k links a member at most."""
    from cohist.operators import baselines, graph, models
    from cohist.sources import tables

    r = np.random.default_rng(8)
    rows = [(i, f"2024-01-01 {h:02d}:00:00", int(u), str(e)) for i, (h, u, e) in enumerate(zip(r.integers(0, 6, 120), r.integers(0, 25, 120), r.integers(0, 5, 120)))]
    d = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string").selectExpr("event_id", "cast(ts AS timestamp_ntz) AS ts", "user_id", "event_type")
    d.write.parquet(f"{tmp_path}/events.parquet")
    whole, thin = tables.coactive(spark, str(tmp_path)), tables.coactive_thin(spark, str(tmp_path), k)
    assert thin.count() < whole.count() or k == 4
    w = graph.all_windows(spark, 6)
    for model in (models.ConnectedComponents(), models.KCore(k), models.KCore(k, connected=True)):
        a, b = (sorted(map(tuple, baselines.online_scan(e, model, w).collect())) for e in (whole, thin))
        assert a == b and (a or k > 2)


def test_contacts_are_dealt_once(spark):
    """Each block gets its own contacts and the first later one of each pair, and no other."""
    from cohist.operators.links import _dealt

    r = np.random.default_rng(2)
    rows = [(int(a), 10 + int(b), int(t)) for a, b, t in zip(r.integers(0, 3, 60), r.integers(0, 3, 60), r.integers(0, 24, 60))]
    bounds, want = [(1, 5), (6, 10), (11, 20)], set()
    for n, (lo, hi) in enumerate(bounds):
        for u, v in {x[:2] for x in rows}:
            own = sorted({t for a, b, t in rows if (a, b) == (u, v) and t >= lo})
            want |= {(n, u, v, t) for t in [t for t in own if t <= hi] + [t for t in own if t > hi][:1]}
    got = [tuple(x) for x in _dealt(spark.createDataFrame(rows, "u long, v long, t int"), bounds).collect()]
    assert len(got) == len(want) and set(got) == want


def test_a_scan_passes_on_a_link_a_vertex(spark, monkeypatch):
    """Windows that share nearly all links do not take them all along; components are those of the links."""
    from cohist.operators import baselines, graph, models

    r = np.random.default_rng(6)
    rows = [(0, int(a), 100 + int(b), int(t), int(t)) for a, b, t in zip(r.integers(0, 20, 3000), r.integers(0, 20, 3000), r.integers(1, 7, 3000))]
    lk, w = spark.createDataFrame(rows, "k int, u long, v long, t1 int, t2 int").distinct(), graph.all_windows(spark, 6)
    monkeypatch.setattr(baselines, "SCAN_LINKS", 700)
    assert baselines.contained_stars(lk, w).groupBy("qid").count().agg({"count": "max"}).first()[0] <= 4 * 39
    want = models.components(lk.join(w, (lk.t1 >= w.ts) & (lk.t2 <= w.te)).select("qid", "u", "v").distinct())
    assert sorted(map(tuple, baselines.online_links(lk, w).collect())) == sorted(map(tuple, want.collect()))


@pytest.mark.parametrize("chunk", [128, 2])
def test_core_times_by_the_matrix(monkeypatch, chunk):
    """Dense core times are those of the lists of contacts, for contacts and for cliques whose pairs are never listed."""
    from cohist.operators import kernels, links

    monkeypatch.setattr(kernels.DenseCoreTimes, "ROWS", chunk)
    r = np.random.default_rng(21)
    for _ in range(25):
        n, t_max = int(r.integers(4, 14)), int(r.integers(2, 40))
        cliques = [(t, kind, int(v)) for t in range(1, t_max + 1) for kind in "ab" for v in r.choice(n, int(r.integers(1, 5)), replace=False)]
        at = {}
        for t, kind, v in cliques:
            at.setdefault((t, kind), []).append(v)
        edges = {(u, v, t) for (t, _), m in at.items() for u in m for v in m if u < v}
        if not edges:
            continue
        lo = int(r.integers(1, t_max + 1))
        hi = int(r.integers(lo, t_max + 1))
        arrays = [np.array(c) for c in zip(*sorted((u, v, t) for u, v, t in edges if t >= lo))]
        if not arrays:
            continue
        monkeypatch.setattr(links, "DENSE_VERTICES", 0)
        want = links._steps(*arrays, lo, hi, [1, 2, 3, 4])
        monkeypatch.setattr(links, "DENSE_VERTICES", 100)
        key = lambda p: sorted(p.itertuples(index=False, name=None))
        assert key(links._steps(*arrays, lo, hi, [1, 2, 3, 4])) == key(want)
        ids, ticks, found = links._cliques(pd.DataFrame([c for c in cliques if c[0] >= lo], columns=["t", "clique", "v"]))
        held = {}
        for t, m in zip(ticks, found):
            held.setdefault(t, []).append(m)
        assert key(links._dense_steps(ids, held, lo, hi, [1, 2, 3, 4])) == key(want)


def test_greatest_k_of_cliques():
    from cohist.operators.kernels import clique_k_max

    r = np.random.default_rng(8)
    for _ in range(30):
        n = int(r.integers(3, 15))
        cliques = [r.choice(n, int(r.integers(1, 4)), replace=False) for _ in range(int(r.integers(1, 12)))]
        edges = {(u, v) for m in cliques for u in m for v in m if u != v}
        top = 0
        for k in range(1, n):
            left = set(range(n))
            while low := {v for v in left if sum((v, w) in edges for w in left) < k}:
                left -= low
            top = k if left else top
        assert clique_k_max(n, cliques) == top


def test_core_queries_on_cliques_list_no_pairs(spark, monkeypatch):
    """The grid and both core indexes on ``coactive`` are done without its edges, with the rows of the SQL side."""
    import duckdb

    import __spark_entry__ as entry
    from cohist.sources import tables

    data = "/root/testdata/sf0.001"
    if not os.path.isdir(data):
        pytest.skip("no test tables")
    monkeypatch.setattr(tables, "coactive", lambda *_: pytest.fail("pairs were listed"))
    c = duckdb.connect()
    c.execute(f"CREATE VIEW events AS SELECT * FROM '{data}/events.parquet'")
    for name in ("hcore_grid_coactive", "hcore_share_core_time_coactive", "hcore_share_core_window_coactive"):
        got = entry.queries()[name](spark, data).toPandas()
        want = c.execute(entry.oracle_sql()[name]).df()[list(got.columns)]
        assert sorted(map(tuple, got.to_numpy().tolist())) == sorted(map(tuple, want.to_numpy().tolist())) and len(got)


def test_a_star_is_swept_vertex_by_vertex(spark, monkeypatch):
    """Links to one hub, with equal ends, equal starts and links that never enter: the same rows as by the sweep, and no task holds a k."""
    rng = np.random.default_rng(5)
    rows = {(int(k), -9, int(v), int(a), int(a + d)) for k, v, a, d in zip(rng.integers(2, 4, 900), rng.integers(0, 20, 900), rng.integers(1, 25, 900), rng.integers(0, 12, 900))}
    lk = spark.createDataFrame(sorted(rows), "k int, u long, v long, t1 int, t2 int")
    want = sorted(map(tuple, forest.expire(lk, 1).collect()))
    monkeypatch.setattr(forest, "sweep", None)
    assert sorted(map(tuple, forest.expire(lk, star=True).collect())) == want and len(want) < len(rows)


def test_connected_core_links_keep_the_forest(spark):
    """Against all links of all edges: the forest is the same, from fewer links, whatever the blocks of starts."""
    rng = np.random.default_rng(8)
    rows = {(int(min(x, y)), int(max(x, y)), int(t)) for x, y, t in zip(rng.integers(0, 25, 700), rng.integers(0, 25, 700), rng.integers(1, 41, 700)) if x != y}
    e = spark.createDataFrame([("g", *r) for r in sorted(rows)], "graph string, u long, v long, t int")
    times = links.core_times(e, [2, 3, 5], 40, 3).cache()
    at = {(r.k, r.v, ts): r.ct for r in times.collect() for ts in range(r.ts_from, r.ts_to + 1)}
    every = {}
    for k in (2, 3, 5):
        for u, v, t in sorted(rows):
            for ts in range(1, t + 1):
                first = min(x for a, b, x in rows if (a, b) == (u, v) and x >= ts)
                if (k, u, ts) in at and (k, v, ts) in at:
                    key = (k, u, v, max(first, at[k, u, ts], at[k, v, ts]))
                    every[key] = max(every.get(key, 0), ts)
    lk = spark.createDataFrame([(k, u, v, t1, t2) for (k, u, v, t2), t1 in every.items()], "k int, u long, v long, t1 int, t2 int")
    want = sorted(map(tuple, forest.expire(lk, 1).collect()))
    for blocks in (1, 7):
        thin = links.core_links_connected(e, times, blocks, thin=True)
        assert {tuple(r) for r in links.core_links_connected(e, times, blocks).collect()} == {tuple(r) for r in lk.collect()}
        assert sorted(map(tuple, forest.expire(thin, 1).collect())) == want and thin.count() < len(every) / 2


def test_core_windows_meet_each_window_once(spark, monkeypatch):
    """Many k asked of the same window: it is joined with the core windows once, and the answers are those of the core times."""
    rng = np.random.default_rng(4)
    e = spark.createDataFrame(sorted({(int(min(x, y)), int(max(x, y)), int(t)) for x, y, t in zip(rng.integers(0, 25, 600), rng.integers(0, 25, 600), rng.integers(1, 31, 600)) if x != y}), "u long, v long, t int")
    ks = [2, 3, 4, 6]
    times = links.core_times(e, ks, 30, 3).cache()
    w = spark.createDataFrame([(100 * i + k, ts, te, k) for i, (ts, te) in enumerate(((1, 30), (4, 20), (9, 29), (12, 14))) for k in ks], "qid long, ts int, te int, k int")
    met, contained = [], baselines._contained
    monkeypatch.setattr(baselines, "_contained", lambda rows, q: met.append(q.count()) or contained(rows, q))
    got = baselines.CoreWindowIndex.build(times, ks).members(w)
    want = baselines.CoreTimeIndex(times).members(w)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) and want.count() and met[0] <= 4


@pytest.mark.parametrize("k", [1, 3, 4])
def test_large_cliques_need_no_links(spark, k):
    """Small and large cliques mixed: the times are those of all pairs; with large ones alone no link goes to a task."""
    rng = np.random.default_rng(k)
    m = {(int(t), int(c), int(v)) for t in range(1, 26) for c in range(3) for v in rng.integers(0, 30, rng.choice([1, 2, 3, 4, 7]))}
    pairs = sorted({(u, v, t) for t, c, u in m for t2, c2, v in m if t == t2 and c == c2 and u < v})
    want = links.core_times(spark.createDataFrame(pairs, "u long, v long, t int"), [k], 24, 3)
    got = links.core_times_by_large_cliques(spark.createDataFrame(sorted(m), "t int, clique int, v long"), k, 24)
    assert got.columns == want.columns and sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) and got.count()


def test_churn_gives_a_task_no_large_clique(spark, tmp_path, monkeypatch):
    rows = pd.DataFrame([(i, pd.Timestamp("2024-01-01") + pd.Timedelta(hours=h), u, "view") for i, (h, u) in enumerate((h, u) for h in (3, 90, 200) for u in range(40))], columns=["event_id", "ts", "user_id", "event_type"])
    rows.astype({"ts": "datetime64[us]"}).to_parquet(tmp_path / "events.parquet")
    seen, plain = [], links.core_times
    monkeypatch.setattr(links, "core_times", lambda e, *a: seen.append(e.count()) or plain(e, *a))
    assert QUERIES["core_churn"](spark, str(tmp_path)).count() and seen == [0]


def test_range_tree_copies_are_written_in_place(spark):
    """Each file has the copies of one pair of levels, and every point its copy in each."""
    rows = spark.createDataFrame([(0, i, i + 1, i % 30 + 1, i % 30 + 1 + i % 7, 40) for i in range(500)], "k int, u long, v long, t1 int, t2 int, tau int")
    index = RangeTreeIndex.build(rows, 40)
    per = index.rows.groupBy("xl", "yl").count().collect()
    assert len(per) == 16 and {r["count"] for r in per} == {500}
    assert index.rows.groupBy(F.input_file_name()).agg(F.count_distinct("xl", "yl").alias("n")).filter("n > 1").count() == 0
    assert index.rows.filter("xb <> floor(t1 / power(4, xl)) or yb <> floor(t2 / power(4, yl))").count() == 0
