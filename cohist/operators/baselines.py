"""Methods to compare with: online scans, the start-walk index, the core-time index and the multi-k core-window index."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..schema import MAX_BATCH, batch
from ..session import stored
from .forest import expire_dual
from .kernels import component_labels, dense
from .models import CohesionModel, components, single_set
from .relational import range_join


def online_scan(edges: DataFrame, model: CohesionModel, windows: DataFrame, block: int = 64) -> DataFrame:
    """No index: the snapshot of each window, then the model. The range join goes through blocks of ticks."""
    cols = [c for c in ("k",) if c in windows.columns]
    return model.evaluate(range_join(edges.select("u", "v", "t"), windows, "t", "ts", "te", block).select("qid", "u", "v", *cols))


#: Links that a task of a scan holds.
SCAN_LINKS = 4_000_000


def contained_stars(links: DataFrame, windows: DataFrame) -> DataFrame:
    """(qid, u, v): links with the components of all links (u, v, t1, t2) contained in each window. A task has the links of a range of t2 and gives each window a star
    per component of those inside it, so at most a link a vertex and task goes on, whatever the windows share."""
    held = stored(links.select("u", "v", "t1", "t2"), "scanned")
    parts = max(1, -(-held.count() // SCAN_LINKS))
    asked = [(r["qid"], r["ts"], r["te"]) for r in windows.select("qid", "ts", "te").collect()]

    def run(frames):
        p = pd.concat(list(frames))
        if not len(p):
            return
        ids, (a, b) = dense(p.u.to_numpy(), p.v.to_numpy())
        t1, t2 = p.t1.to_numpy(), p.t2.to_numpy()
        for qid, ts, te in asked:
            inside = np.flatnonzero((t1 >= ts) & (t2 <= te))
            if len(inside):
                label = component_labels(len(ids), a[inside], b[inside])
                moved = np.flatnonzero(label != np.arange(len(ids)))
                yield pd.DataFrame({"qid": np.full(len(moved), qid, np.int64), "u": ids[label[moved]], "v": ids[moved]})

    return held.repartitionByRange(parts, "t2").mapInPandas(run, "qid long, u long, v long")


def online_links(links: DataFrame, windows: DataFrame, execution: str = "local") -> DataFrame:
    """Components of all links contained in each window."""
    if windows.limit(MAX_BATCH + 1).count() <= MAX_BATCH:
        return components(contained_stars(links, windows), execution)
    inside = links.join(windows, (F.col("t1") >= F.col("ts")) & (F.col("t2") <= F.col("te"))).select("qid", "u", "v")
    return components(inside.distinct(), execution)


def _contained(rows: DataFrame, windows: DataFrame, blocks: int = 16) -> DataFrame:
    """Rows with t1 and t2 inside a window (t1 <= t2), joined on blocks of t2 with the windows (broadcast where they are few)."""
    top = rows.agg(F.max("t2")).first()[0] or 1
    q = windows.filter("ts <= te").withColumn("until", F.least("te", F.lit(top))).withColumn("from", F.least("ts", "until"))
    return range_join(rows, batch(q), "t2", "from", "until", max(1, top // blocks)).drop("from", "until").filter((F.col("t1") >= F.col("ts")) & (F.col("t2") <= F.col("te")))


class StartWalkIndex:
    """Links in buckets by the first start that they serve; a window walks the buckets 1..ts.

    ``dual``: one sweep by falling start. ``naive``: a forest per start, with the cost that goes with it (tiny timelines).
    """

    def __init__(self, rows: DataFrame):
        self.rows = rows

    @classmethod
    def build(cls, links: DataFrame, t_max: int, mode: str = "dual", limit: int = 400) -> "StartWalkIndex":
        if mode == "dual":
            return cls(stored(expire_dual(links).repartitionByRange("born").sortWithinPartitions("born"), "start-walk"))
        if t_max > limit:
            raise ValueError(f"{t_max} ticks; a forest per start is for at most {limit}")
        from .kernels import max_forest

        starts = links.sparkSession.range(1, t_max + 1).select(F.col("id").cast("int").alias("ts"))
        dealt = links.join(F.broadcast(starts), F.col("t1") >= F.col("ts"))

        def run(p: pd.DataFrame) -> pd.DataFrame:
            _, (a, b) = dense(p.u.to_numpy(), p.v.to_numpy())
            order = np.lexsort((-p.v.to_numpy(), -p.u.to_numpy(), p.t1.to_numpy(), -p.t2.to_numpy()))
            strength = np.empty(len(p), np.int64)
            strength[order] = np.arange(len(p))
            return p.iloc[max_forest(int(max(a.max(), b.max())) + 1, a, b, strength)]

        per = dealt.select("k", "u", "v", "t1", "t2", "ts").groupBy("k", "ts").applyInPandas(run, "k int, u long, v long, t1 int, t2 int, ts int")
        return cls(stored(per.groupBy("k", "u", "v", "t1", "t2").agg(F.min("ts").alias("born")), "start-walk"))

    def probe(self, windows: DataFrame) -> DataFrame:
        return _contained(self.rows.drop("k"), windows).filter(F.col("born") <= F.col("ts")).select("qid", "u", "v")

    def members(self, windows: DataFrame, execution: str = "local") -> DataFrame:
        return components(self.probe(windows), execution)

    def costs(self, windows: DataFrame) -> DataFrame:
        """Ticks walked are ts; the points of all those buckets are examined."""
        seen = self.rows.join(batch(windows), F.col("born") <= F.col("ts")).groupBy("qid").agg(F.count(F.lit(1)).alias("points_examined"))
        told = self.probe(windows).groupBy("qid").agg(F.count(F.lit(1)).alias("points_reported"))
        out = windows.select("qid", "ts").join(seen, "qid", "left").join(told, "qid", "left")
        return out.select(F.lit("start-walk").alias("method"), "qid", F.col("ts").cast("long").alias("ticks_walked"), F.coalesce("points_examined", F.lit(0)).alias("points_examined"), F.coalesce("points_reported", F.lit(0)).alias("points_reported"))


class CoreTimeIndex:
    """Per k and vertex the steps of its core time; a query looks at every vertex."""

    def __init__(self, times: DataFrame):
        self.rows = times

    def members(self, windows: DataFrame) -> DataFrame:
        q = batch(windows.withColumnRenamed("k", "qk"))
        on = (F.col("k") == F.col("qk")) & (F.col("ts") >= F.col("ts_from")) & (F.col("ts") <= F.col("ts_to")) & (F.col("ct") <= F.col("te"))
        return single_set(self.rows.join(q, on).select("qid", "v"))

    def members_by_steps(self, windows: DataFrame) -> DataFrame:
        """The same from one array of steps per (k, vertex): the last step that starts at or before ts."""
        steps = self.rows.groupBy("k", "v").agg(F.array_sort(F.collect_list(F.struct("ts_from", "ts_to", "ct"))).alias("steps"))
        hit = steps.join(batch(windows.withColumnRenamed("k", "qk")), F.col("k") == F.col("qk"))
        at = F.element_at(F.filter("steps", lambda s: s["ts_from"] <= F.col("ts")), -1)
        hit = hit.filter(F.exists("steps", lambda s: s["ts_from"] <= F.col("ts"))).withColumn("at", at)
        return single_set(hit.filter((F.col("at.ts_to") >= F.col("ts")) & (F.col("at.ct") <= F.col("te"))).select("qid", "v"))

    def costs(self, windows: DataFrame) -> DataFrame:
        probed = self.rows.groupBy("k").agg(F.count_distinct("v").alias("vertices_probed"))
        told = self.members(windows).groupBy("qid").agg(F.count(F.lit(1)).alias("points_reported"))
        return windows.join(probed, "k", "left").join(told, "qid", "left").select(F.lit("core-time").alias("method"), "qid", F.coalesce("vertices_probed", F.lit(0)).alias("vertices_probed"), F.coalesce("points_reported", F.lit(0)).alias("points_reported"))


class CoreWindowIndex:
    """Per vertex its minimal core windows, with runs of neighbouring k merged; a guard table tells windows without a core."""

    def __init__(self, rows: DataFrame, guard: DataFrame):
        self.rows, self.guard = rows, guard

    @classmethod
    def build(cls, times: DataFrame, ks: list[int]) -> "CoreWindowIndex":
        place = F.broadcast(times.sparkSession.createDataFrame(list(zip(sorted(ks), range(len(ks)))), "k int, i int"))
        w = times.join(place, "k").select("v", F.col("ts_to").alias("t1"), F.col("ct").alias("t2"), "k", "i")
        run = F.col("i") - F.row_number().over(Window.partitionBy("v", "t1", "t2").orderBy("i"))
        rows = w.withColumn("run", run).groupBy("v", "t1", "t2", "run").agg(F.min("k").alias("k_lo"), F.max("k").alias("k_hi")).drop("run")
        rows = stored(rows, "merged")  # the ranges are drawn from what is there, not from a second run
        return cls(stored(rows.repartitionByRange("t1").sortWithinPartitions("t1", "t2"), "core-windows"), stored(earliest_windows(times), "guard"))

    def members(self, windows: DataFrame, guarded: bool = True) -> DataFrame:
        """Cores are nested, so a vertex answers all k up to the greatest of its windows inside: each (ts, te) is looked up once, whatever k are asked of it."""
        q = (may_exist(self.guard, windows) if guarded else windows).select("qid", "ts", "te", "k")
        top = _contained(self.rows, q.select("ts", "te").distinct()).groupBy(F.col("ts").alias("q_ts"), F.col("te").alias("q_te"), "v").agg(F.max("k_hi").alias("top"))
        hit = top.join(batch(q), (F.col("ts") == F.col("q_ts")) & (F.col("te") == F.col("q_te")) & (F.col("k") <= F.col("top")))
        return single_set(stored(hit.select("qid", "v"), "core-members"))

    def costs(self, windows: DataFrame) -> DataFrame:
        """Points examined: all windows of vertices that contain no start before the question's."""
        q = batch(windows.select("qid", F.col("ts").alias("q_ts")))
        seen = self.rows.join(q, F.col("t1") >= F.col("q_ts")).groupBy("qid").agg(F.count(F.lit(1)).alias("points_examined"))
        told = self.members(windows).groupBy("qid").agg(F.count(F.lit(1)).alias("points_reported"))
        out = windows.select("qid").join(seen, "qid", "left").join(told, "qid", "left")
        return out.select(F.lit("core-window").alias("method"), "qid", F.coalesce("points_examined", F.lit(0)).alias("points_examined"), F.coalesce("points_reported", F.lit(0)).alias("points_reported"))


def connected_sets(members: DataFrame, edges: DataFrame, windows: DataFrame, block: int = 64) -> DataFrame:
    """Components of core members (qid, v, comp) of either core index: the edges of each window among its members, then components."""
    m = members.select(F.col("qid").alias("m_qid"), F.col("v").alias("m_v"))
    e = range_join(edges.select("u", "v", "t"), windows.select("qid", "ts", "te"), "t", "ts", "te", block).select("qid", "u", "v").distinct()
    e = e.join(m, (F.col("qid") == F.col("m_qid")) & (F.col("u") == F.col("m_v")), "left_semi").join(m, (F.col("qid") == F.col("m_qid")) & (F.col("v") == F.col("m_v")), "left_semi")
    return components(e)


def earliest_windows(times: DataFrame) -> DataFrame:
    """(k, t1, t2): the minimal windows that have any k-core, a staircase per k."""
    first = times.groupBy("k", F.col("ts_to").alias("t1")).agg(F.min("ct").alias("t2"))
    later = F.min("t2").over(Window.partitionBy("k").orderBy(F.desc("t1")).rowsBetween(Window.unboundedPreceding, -1))
    return first.withColumn("later", later).filter("later is null or t2 < later").drop("later")


def may_exist(guard: DataFrame, windows: DataFrame) -> DataFrame:
    """The windows (qid, ts, te, k) that have a core at all."""
    g = guard.withColumnRenamed("k", "gk")
    return windows.join(g, (F.col("k") == F.col("gk")) & (F.col("t1") >= F.col("ts")) & (F.col("t2") <= F.col("te")), "left_semi")
