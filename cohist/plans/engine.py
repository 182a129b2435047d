"""Historical queries from end to end: pick the link builder and the index, build once, answer batches of windows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import baselines, forest, links, models, relational
from ..operators.index import FlatForestIndex, RangeTreeIndex, StabTreeIndex
from ..operators.models import LOCAL_EDGES, CohesionModel, ConnectedComponents, components, k_max, single_set
from ..schema import LIVE, GraphError, batch
from ..session import stored

INDEXES = {"stab": StabTreeIndex, "range": RangeTreeIndex, "flat": FlatForestIndex}


def _build_index(kind: str, rows: DataFrame, t_max: int, layout: str, ordered: bool = True):
    return StabTreeIndex.build(rows, t_max, layout, ordered=ordered) if kind == "stab" else INDEXES[kind].build(rows, t_max, ordered=ordered)


class _Verbs:
    """What can be asked of any built index."""

    execution, _decided = "auto", None

    def _components(self, hit: DataFrame) -> DataFrame:
        """Sets of the reported links. ``auto``: no window's forest has more links than the live one of its k (the rank of all links), so the size of
        that decides, once per index, whether a window fits a task."""
        if self.execution != "auto":
            return components(hit, self.execution)
        if self._decided is None:
            most = self.forest.filter(F.col("tau") == LIVE).groupBy("k").count().agg(F.max("count")).first()[0] or 0
            self._decided = "local" if most <= LOCAL_EDGES else "distributed"
        return components(hit, self._decided)

    def query(self, windows: DataFrame) -> DataFrame:
        raise NotImplementedError

    def members(self, windows: DataFrame) -> DataFrame:
        return self.query(windows)

    def sets(self, windows: DataFrame) -> DataFrame:
        return relational.sets(self.query(windows))

    def count_sets(self, windows: DataFrame) -> DataFrame:
        return self.query(windows).groupBy("qid").agg(F.count_distinct("comp").alias("sets"), F.count(F.lit(1)).alias("vertices"))

    def largest(self, windows: DataFrame, n: int = 1) -> DataFrame:
        return relational.top_sets(self.query(windows), n)

    def same_set(self, windows: DataFrame, pairs: DataFrame) -> DataFrame:
        """(qid, u, v, together) for pairs (u, v) in every window."""
        m = stored(self.query(windows), "members")
        a = m.select("qid", F.col("v").alias("u"), F.col("comp").alias("cu"))
        asked = windows.select("qid").join(batch(pairs))
        j = asked.join(a, ["qid", "u"], "left").join(m.select("qid", "v", F.col("comp").alias("cv")), ["qid", "v"], "left")
        return j.select("qid", "u", "v", F.coalesce(F.col("cu") == F.col("cv"), F.lit(False)).alias("together"))

    def set_of(self, windows: DataFrame, v: int) -> DataFrame:
        """(qid, v): who shares a set with one vertex."""
        m = stored(self.query(windows), "members")
        mine = m.filter(F.col("v") == v).select("qid", "comp")
        return m.join(mine, ["qid", "comp"], "left_semi").select("qid", "v")

    def timeline(self, spark, t_max: int, width: int, v: int) -> DataFrame:
        """(ts, te, size): size of one vertex's set in each sliding window."""
        w = spark.range(1, t_max - width + 2).select(F.col("id").alias("qid"), F.col("id").cast("int").alias("ts"), (F.col("id") + width - 1).cast("int").alias("te"))
        size = self.set_of(w, v).groupBy("qid").agg(F.count(F.lit(1)).alias("size"))
        return w.join(size, "qid", "left").select("ts", "te", F.coalesce("size", F.lit(0)).alias("size"))

    def cowindows(self, pairs: DataFrame) -> DataFrame:
        """(k, u, v, t1, t2): minimal windows in which the two of each pair (u, v[, k]) share a set."""
        return forest.minimal_windows(self.forest, pairs)

    def first_together(self, pairs: DataFrame) -> DataFrame:
        """(k, u, v, t1, t2): of those the one that ends first."""
        w = self.cowindows(pairs)
        first = F.min(F.struct("t2", (-F.col("t1")).alias("back"))).alias("x")
        return w.groupBy("k", "u", "v").agg(first).select("k", "u", "v", (-F.col("x.back")).alias("t1"), F.col("x.t2").alias("t2"))

    def explain_cost(self, windows: DataFrame) -> DataFrame:
        """Nodes visited and points examined and reported, per window."""
        return self.index.costs(windows)

    def difference(self, first: DataFrame, second: DataFrame) -> DataFrame:
        return links.diff(self.query(first), self.query(second))


def share_of(top: int, percent: int) -> int:
    """A share of the greatest k, 2 at least."""
    return max(2, top * percent // 100)


def share_ks(edges: DataFrame, percents) -> dict[int, int]:
    """k by share of the greatest k with a core."""
    top = k_max(edges)
    return {p: share_of(top, p) for p in percents}


class HistoricalComponents(_Verbs):
    """Connected components of any window (``semantics``: of edges inside it, or of interval edges that overlap it)."""

    def __init__(self, forest_rows: DataFrame, t_max: int, index, execution: str = "auto", semantics: str = "contain"):
        self.forest, self.t_max, self.index, self.execution, self.semantics = forest_rows, t_max, index, execution, semantics

    @staticmethod
    def _links(edges: DataFrame, semantics: str) -> DataFrame:
        return links.build_links_interval(edges) if semantics == "overlap" else links.build_links_cc(edges)

    @classmethod
    def build(
        cls, edges: DataFrame, t_max: int, index: str = "stab", layout: str = "dyadic", blocks="auto", thin: bool = False, semantics: str = "contain", execution: str = "auto",
        link_source: str = "edges", forest_by: str = "sweep",
    ):
        """``link_source``: ``edges``, or ``generic`` for the links of all minimal windows; ``forest_by``: ``sweep``, ``declarative`` or ``grid`` (tiny timelines)."""
        lk = links.build_links_generic(edges, ConnectedComponents(), t_max) if link_source == "generic" else cls._links(edges, semantics)
        if thin:
            lk = links.thin_cells(lk)
        make = {"sweep": lambda: forest.expire(lk, blocks), "declarative": lambda: forest.expire_declarative(lk), "grid": lambda: forest.expire_grid(lk, t_max)}
        rows = stored(make[forest_by](), "forest")
        return cls(rows, t_max, _build_index(index, rows, t_max, layout, semantics != "overlap"), execution, semantics)

    def query(self, windows: DataFrame) -> DataFrame:
        return self._components(self.index.probe(windows))

    def append(self, new_edges: DataFrame, t_max: int, late: bool = False) -> "HistoricalComponents":
        """A new version with edges of later ticks; ``late``: of any ticks, which sweeps again all links that had not ended before the first of them.

        The stab tree takes later ticks in place; other indexes and late edges write the index anew.
        """
        lk = stored(self._links(new_edges, self.semantics), "new-links")
        since = lk.agg(F.min("t2")).first()[0]
        if since is None:
            return self
        if not late:
            last = self.forest.agg(F.max("t2")).first()[0]
            if last is not None and since <= last:
                raise GraphError(f"edges from tick {since}, but the index has links up to {last}: append them with late=True")
            since = LIVE
        if not late and isinstance(self.index, StabTreeIndex) and self.index.meta["layout"] == "dyadic":
            index = self.index.append(lk, t_max)
            return HistoricalComponents(index.forest(), t_max, index, self.execution, self.semantics)
        rows = stored(forest.append(self.forest, lk, since), "forest")
        kind = next(name for name, c in INDEXES.items() if isinstance(self.index, c))
        index = _build_index(kind, rows, t_max, self.index.meta.get("layout", "dyadic"), self.semantics != "overlap")
        return HistoricalComponents(rows, t_max, index, self.execution, self.semantics)


class HistoricalCore(_Verbs):
    """k-core of any window, as one set or connected; one build for all ``ks``. Windows carry k."""

    def __init__(self, forest_rows: DataFrame, times: DataFrame, guard: DataFrame, t_max: int, index, connected: bool, ks: list[int]):
        self.forest, self.times, self.guard, self.t_max, self.index, self.connected, self.ks = forest_rows, times, guard, t_max, index, connected, ks

    @classmethod
    def build(cls, edges: DataFrame, ks, t_max: int, connected: bool = True, index: str = "stab", layout: str = "dyadic", blocks: int | None = None):
        """``blocks``: tasks of the core times (``links.core_times`` knows its own). ``ks``: a list of numbers, shares of the greatest k with a core such as ``"30%"``, or ``"all"``."""
        if ks == "all" or any(isinstance(k, str) for k in ks):
            top = k_max(edges)
            share = lambda k: share_of(top, int(k.rstrip("%"))) if isinstance(k, str) else k
            ks = list(range(2, top + 1)) if ks == "all" else sorted({share(k) for k in ks})
        lk, times = links.build_links_core(edges, ks, t_max, connected, blocks, thin=True)
        return cls._of_links(lk, times, t_max, index, layout, connected, list(ks))

    @classmethod
    def of_times(cls, times: DataFrame, ks: list[int], t_max: int, index: str = "stab", layout: str = "dyadic"):
        """The core as one set, from core times alone."""
        times = stored(times, "core-times")
        return cls._of_links(links.core_links_hub(times), times, t_max, index, layout, False, ks)

    @classmethod
    def _of_links(cls, lk: DataFrame, times: DataFrame, t_max: int, index: str, layout: str, connected: bool, ks: list[int]):
        rows = stored(forest.expire(lk, star=not connected), "forest")
        guard = stored(baselines.earliest_windows(times), "guard")
        return cls(rows, times, guard, t_max, _build_index(index, rows, t_max, layout), connected, ks)

    def query(self, windows: DataFrame) -> DataFrame:
        hit = self.index.probe(baselines.may_exist(self.guard, windows))
        if self.connected:
            return self._components(hit)
        return single_set(hit.select("qid", "v").distinct())


class HistoricalQuery(_Verbs):
    """Any disjoint, monotone model, through the generic links (tiny timelines)."""

    def __init__(self, model: CohesionModel, edges: DataFrame, t_max: int, index: str = "stab", layout: str = "dyadic"):
        lk = stored(links.build_links_generic(edges, model, t_max), "links")
        self.links, self.forest = lk, stored(forest.expire(lk, 1), "forest")
        self.index = _build_index(index, self.forest, t_max, layout)

    def query(self, windows: DataFrame) -> DataFrame:
        return self._components(self.index.probe(windows))


def historical_query(edges: DataFrame, windows: DataFrame, t_max: int, model: CohesionModel | str | None = None, method: str = "stab", output: str = "members", **options) -> DataFrame:
    """One call for a batch of windows: ``stab``, ``range``, ``flat``, ``start_walk``, ``online`` or ``online_links`` for components; other models
    go through generic links, or ``online``. A model may be given by name with its ``options``. ``output``: ``members`` (qid, v, comp), ``sets`` or ``counts``."""
    if isinstance(model, str):
        model = models.model(model, **options)
    if output != "members":
        m = historical_query(edges, windows, t_max, model, method)
        return relational.sets(m) if output == "sets" else m.groupBy("qid").agg(F.count_distinct("comp").alias("sets"), F.count(F.lit(1)).alias("vertices"))
    model = model or ConnectedComponents()
    if method == "online":
        return baselines.online_scan(edges, model, windows)
    if not isinstance(model, ConnectedComponents):
        return HistoricalQuery(model, edges, t_max, method).query(windows)
    if method == "online_links":
        return baselines.online_links(links.build_links_cc(edges), windows)
    if method == "start_walk":
        return baselines.StartWalkIndex.build(links.build_links_cc(edges), t_max).members(windows)
    return HistoricalComponents.build(edges, t_max, method).query(windows)


def is_cowindow(edges: DataFrame, model: CohesionModel, u: int, v: int, ts: int, te: int) -> bool:
    snap = edges.filter(F.col("t").between(ts, te)).select(F.lit(0).cast("long").alias("qid"), "u", "v").distinct()
    return model.evaluate(snap).filter(F.col("v").isin(u, v)).groupBy("comp").count().filter("count = 2").limit(1).count() > 0


def minimal_windows(links_rows: DataFrame, u: int, v: int) -> DataFrame:
    """Minimal windows (t1, t2) in which two vertices share a set, from generic links."""
    a, b = min(u, v), max(u, v)
    return links_rows.filter((F.col("u") == a) & (F.col("v") == b)).select("t1", "t2")


def visible(forest_rows: DataFrame, t_max: int) -> DataFrame:
    """The forest table with live links shown as expiring at t_max."""
    return forest_rows.withColumn("tau", F.when(F.col("tau") == LIVE, F.lit(t_max)).otherwise(F.col("tau")).cast("int"))
