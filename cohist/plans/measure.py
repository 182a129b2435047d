"""Cost measures: times, sizes, operation counts."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import baselines, forest, graph, links, models
from ..operators.index import FlatForestIndex, RangeTreeIndex, StabTreeIndex
from ..session import stored

_COUNTS = ("nodes_visited", "points_examined", "points_reported", "ticks_walked", "vertices_probed")


def timed(f):
    start = time.perf_counter()
    out = f()
    return out, time.perf_counter() - start


#: Seconds after which a query or build is reported as timed out.
BUDGET = 300.0
_TIMES = "graph string, setting string, value long, method string, stage string, seconds double, answers long, bytes long, status string"


def query_time(members, repeats: int = 1, budget: float = BUDGET) -> dict:
    """Seconds of a batch (best of ``repeats``) and rows of its answer; ``timeout`` where the budget does not do, ``refused`` where the method says that
    the input is beyond it."""
    best, spent, rows = float("inf"), 0.0, None
    for _ in range(repeats):
        try:
            rows, s = timed(lambda: members().count())
        except ValueError:
            return {"seconds": None, "answers": None, "status": "refused"}
        best, spent = min(best, s), spent + s
        if spent > budget:
            break
    return {"seconds": best, "answers": rows, "status": "timeout" if best > budget else "ok"}


def table_bytes(df: DataFrame) -> int:
    """Bytes of the files that a stored table is read from."""
    spark, total = df.sparkSession, 0
    for name in df.inputFiles():
        path = spark._jvm.org.apache.hadoop.fs.Path(name)
        total += path.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(path).getLen()
    return total


def _component_methods(edges: DataFrame, t_max: int, names) -> dict:
    """name -> (build, what it built is asked by); building is part of the measure."""
    lk = links.build_links_cc(edges)
    stab = lambda: StabTreeIndex.build(stored(forest.expire(lk), "forest"), t_max)
    all_ = {
        "stab": (stab, lambda i, w: models.components(i.probe(w)), lambda i: i.size_bytes()),
        "flat": (lambda: FlatForestIndex.build(stored(forest.expire(lk), "forest"), t_max), lambda i, w: models.components(i.probe(w)), lambda i: i.size_bytes()),
        "start-walk": (lambda: baselines.StartWalkIndex.build(lk, t_max), lambda i, w: i.members(w), lambda i: table_bytes(i.rows)),
        "start-walk-naive": (lambda: baselines.StartWalkIndex.build(lk, t_max, "naive"), lambda i, w: i.members(w), lambda i: table_bytes(i.rows)),
        "online": (lambda: edges, lambda e, w: baselines.online_scan(e, models.ConnectedComponents(), w), lambda e: 0),
    }
    return {n: all_[n] for n in names}


def _rows(g: str, setting: str, value: int, methods: dict, windows: dict) -> list[tuple]:
    """Build each method once and ask it the windows of each value; a method that refuses the input is reported as such."""
    out = []
    for name, (build, ask, size) in methods.items():
        try:
            index, s = timed(build)
        except ValueError:
            out.append((g, setting, value, name, "build", None, None, None, "refused"))
            continue
        out.append((g, setting, value, name, "build", s, None, size(index), "timeout" if s > BUDGET else "ok"))
        for at, w in windows.items():
            q = query_time(lambda: ask(index, w))
            out.append((g, setting, value if at is None else at, name, "query", q["seconds"], q["answers"], None, q["status"]))
    return out


def component_times(edges: DataFrame, g: str, t_max: int, setting: str, windows: dict, methods=("stab", "start-walk", "online"), value: int = 0) -> DataFrame:
    """Build and query times and bytes of methods for components; ``windows``: by the value of the setting that is varied (None: ``value``)."""
    edges = stored(edges, "edges")
    rows = _rows(g, setting, value, _component_methods(edges, t_max, methods), {at: stored(w, "windows") for at, w in windows.items()})
    return edges.sparkSession.createDataFrame(rows, _TIMES)


def core_times_by(edges: DataFrame, g: str, t_max: int, windows: dict, ks: list[int], setting: str, methods=("stab-core", "core-time", "core-window", "online")) -> DataFrame:
    """The same for cores: all ks in one build; ``windows`` carry k."""
    edges = stored(edges, "edges")
    times, s = timed(lambda: stored(links.core_times(edges, ks, t_max), "core-times"))
    rows = [(g, setting, 0, "all", "core-times", s, None, table_bytes(times), "ok")]

    def stab():
        fr = stored(forest.expire(links.core_links_hub(times), star=True), "forest")
        return StabTreeIndex.build(fr, t_max)

    all_ = {
        "stab-core": (stab, lambda i, w: models.single_set(i.probe(w).select("qid", "v").distinct()), lambda i: i.size_bytes()),
        "core-time": (lambda: baselines.CoreTimeIndex(times), lambda i, w: i.members(w), lambda i: table_bytes(i.rows)),
        "core-window": (lambda: baselines.CoreWindowIndex.build(times, ks), lambda i, w: i.members(w), lambda i: table_bytes(i.rows)),
        "online": (lambda: edges, lambda e, w: baselines.online_scan(e, models.KCore(None), w), lambda e: 0),
    }
    rows += _rows(g, setting, 0, {m: all_[m] for m in methods}, {at: stored(w, "windows") for at, w in windows.items()})
    return edges.sparkSession.createDataFrame(rows, _TIMES)


def cost_counts(edges: DataFrame, t_max: int, windows: DataFrame) -> DataFrame:
    """Machine-independent counts per method and window."""
    lk = stored(links.build_links_cc(edges), "links")
    rows = stored(forest.expire(lk), "forest")
    parts = [
        StabTreeIndex.build(rows, t_max).costs(windows),
        StabTreeIndex.build(rows, t_max, "median").costs(windows),
        FlatForestIndex.build(rows, t_max).costs(windows),
        RangeTreeIndex.build(rows, t_max).costs(windows),
        baselines.StartWalkIndex.build(lk, t_max).costs(windows),
    ]
    return _united(parts)


def core_cost_counts(times: DataFrame, ks: list[int], t_max: int, windows: DataFrame) -> DataFrame:
    """The same of the core indexes; windows carry k."""
    stab = StabTreeIndex.build(stored(forest.expire(links.core_links_hub(times), star=True), "forest"), t_max)
    return _united([stab.costs(windows), baselines.CoreTimeIndex(times).costs(windows), baselines.CoreWindowIndex.build(times, ks).costs(windows)])


def _united(parts: list[DataFrame]) -> DataFrame:
    out = None
    for p in parts:
        p = p.select("method", "qid", *[(F.col(c) if c in p.columns else F.lit(0)).cast("long").alias(c) for c in _COUNTS])
        out = p if out is None else out.unionByName(p)
    return out


def index_stats(edges: DataFrame, t_max: int) -> DataFrame:
    """(method, stage, seconds, rows, bytes) of building each index for components."""
    spark, rows = edges.sparkSession, []
    lk, s = timed(lambda: stored(links.build_links_cc(edges), "links"))
    rows.append(("all", "links", s, lk.count(), 0))
    fr, s = timed(lambda: stored(forest.expire(lk), "forest"))
    rows.append(("all", "forest", s, fr.count(), 0))
    for name, make in {
        "stab-dyadic": lambda: StabTreeIndex.build(fr, t_max),
        "stab-median": lambda: StabTreeIndex.build(fr, t_max, "median"),
        "range": lambda: RangeTreeIndex.build(fr, t_max),
        "flat": lambda: FlatForestIndex.build(fr, t_max),
    }.items():
        index, s = timed(make)
        rows.append((name, "tree", s, index.row_count(), index.size_bytes()))
    walk, s = timed(lambda: baselines.StartWalkIndex.build(lk, t_max))
    rows.append(("start-walk", "tree", s, walk.rows.count(), table_bytes(walk.rows)))
    try:
        naive, s = timed(lambda: baselines.StartWalkIndex.build(lk, t_max, "naive"))
        rows.append(("start-walk-naive", "tree", s, naive.rows.count(), table_bytes(naive.rows)))
    except ValueError:  # too long a timeline for a forest per start
        rows.append(("start-walk-naive", "refused", None, None, None))
    return spark.createDataFrame(rows, "method string, stage string, seconds double, rows long, bytes long")


def core_index_stats(edges: DataFrame, ks: list[int], t_max: int) -> DataFrame:
    """(method, stage, seconds, rows, bytes) of building the core indexes for all ks at once."""
    spark, rows, edges = edges.sparkSession, [], stored(edges, "edges")
    times, s = timed(lambda: stored(links.core_times(edges, ks, t_max), "core-times"))
    rows.append(("core-time", "times", s, times.count(), table_bytes(times)))
    for name, lk, star in (("stab-core", links.core_links_hub(times), True), ("stab-connected-core", links.core_links_connected(edges, times, thin=True), False)):
        fr, s = timed(lambda lk=lk, star=star: stored(forest.expire(lk, star=star), "forest"))
        rows.append((name, "forest", s, fr.count(), table_bytes(fr)))
        index, s = timed(lambda fr=fr: StabTreeIndex.build(fr, t_max))
        rows.append((name, "tree", s, index.row_count(), index.size_bytes()))
    index, s = timed(lambda: baselines.CoreWindowIndex.build(times, ks))
    rows.append(("core-window", "tree", s, index.rows.count(), table_bytes(index.rows)))
    return spark.createDataFrame(rows, "method string, stage string, seconds double, rows long, bytes long")


def core_statistics(edges: DataFrame, times: DataFrame) -> DataFrame:
    """(graph, m_static, d_max, k, links, steps_mean, windows_mean): per k the links and changes of core times per vertex; over all k the stored
    core windows (runs of k merged) per vertex."""
    st = graph.graph_stats(edges).select("graph", "m_static", "d_max")
    ks = [r["k"] for r in times.select("k").distinct().collect()]
    held = baselines.CoreWindowIndex.build(times, ks).rows.agg((F.count(F.lit(1)) / F.count_distinct("v")).alias("windows_mean"))
    per = times.groupBy("k").agg(F.count(F.lit(1)).alias("links"), (F.count(F.lit(1)) / F.count_distinct("v")).alias("steps_mean"))
    return st.join(F.broadcast(per)).join(F.broadcast(held)).select("graph", "m_static", "d_max", "k", "links", "steps_mean", "windows_mean")


def speed_up(rows: DataFrame, base: str) -> DataFrame:
    """``rows`` of times with ``ratio``: seconds of ``base`` over seconds of each method, at the same setting."""
    same = ["graph", "setting", "value", "stage"]
    b = rows.filter(F.col("method") == base).select(*same, F.col("seconds").alias("base"))
    return rows.join(b, same, "left").withColumn("ratio", F.col("base") / F.col("seconds")).drop("base")
