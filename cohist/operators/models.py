"""Cohesion models: static graphs, many at once (one per key), to disjoint vertex sets.

``comp`` of a set is its smallest vertex. Sets have two vertices or more. Each model takes edges (qid, u, v).
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.scalar import h_index
from ..schema import MEMBER, GraphError
from ..session import stored
from .graph import symmetric
from .kernels import component_labels, dense, k_edge_sets

#: Edges of one key that a single task may hold.
LOCAL_EDGES = 4_000_000


def _local_components(p: pd.DataFrame) -> pd.DataFrame:
    ids, (a, b) = dense(p.u.to_numpy(), p.v.to_numpy())
    label = component_labels(len(ids), a, b)
    return pd.DataFrame({"qid": p.qid.iloc[0], "v": ids, "comp": ids[label]})


def distributed_components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """Components of any size by star contraction: neighbours above a vertex move to its smallest neighbour, then all that is below is joined.

    One aggregation with partial minima and one join per half round; tables in the shared folder between rounds.
    """
    e = stored(edges.select("qid", F.greatest("u", "v").alias("a"), F.least("u", "v").alias("b")).filter("a <> b").distinct(), "stars")
    seen = None
    for _ in range(rounds):
        both = e.unionByName(e.select("qid", F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("qid", "a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.filter("b > a").join(low, ["qid", "a"]).select("qid", F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy("qid", "a").agg(F.min("b").alias("m"))
        small = large.join(low, ["qid", "a"]).select("qid", F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b")
        e = stored(small.unionByName(low.select("qid", "a", F.col("m").alias("b"))).distinct(), "stars")
        state = e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("qid", "a", "b").cast("decimal(20,0)"))).first()
        if state == seen:
            roots = e.select("qid", F.col("b").alias("v")).distinct()
            return e.select("qid", F.col("a").alias("v"), F.col("b").alias("comp")).unionByName(roots.select("qid", "v", F.col("v").alias("comp")))
        seen = state
    raise GraphError(f"components did not settle in {rounds} rounds")


def components(edges: DataFrame, execution: str = "local") -> DataFrame:
    """(qid, v, comp). ``local``: a task per key, for forests and other small edge sets; ``distributed``: any size; ``auto``: by the largest key."""
    edges = edges.select("qid", "u", "v")
    if execution == "auto":
        most = edges.groupBy("qid").count().agg(F.max("count")).first()[0] or 0
        execution = "local" if most <= LOCAL_EDGES else "distributed"
    if execution == "distributed":
        return distributed_components(edges)
    return edges.groupBy("qid").applyInPandas(_local_components, MEMBER)


class CohesionModel:
    """A rule that picks disjoint vertex sets of a static graph, and never loses one when edges are added."""

    def evaluate(self, edges: DataFrame) -> DataFrame:
        raise NotImplementedError


class ConnectedComponents(CohesionModel):
    def __init__(self, execution: str = "local"):
        self.execution = execution

    def evaluate(self, edges: DataFrame) -> DataFrame:
        return components(edges.select("qid", "u", "v").distinct(), self.execution)


def _peel_local(need_of):
    """Repeated removal of vertices below their need, on arrays, for one key."""

    def run(p: pd.DataFrame) -> pd.DataFrame:
        ids, (a, b) = dense(p.u.to_numpy(), p.v.to_numpy())
        need = need_of(ids, p)
        alive = np.ones(len(ids), bool)
        while True:
            on = alive[a] & alive[b]
            degree = np.bincount(a[on], minlength=len(ids)) + np.bincount(b[on], minlength=len(ids))
            low = alive & (degree < need)
            if not low.any():
                break
            alive &= ~low
        on = alive[a] & alive[b]
        return pd.DataFrame({"qid": p.qid.iloc[0], "u": ids[a[on]], "v": ids[b[on]]})

    return run


def peel(edges: DataFrame, need: DataFrame | int, rounds: int = 200) -> DataFrame:
    """Edges of the k-core of each key by rounds of degree counts and semi-joins: for keys beyond a task. ``need``: a number, or (qid, k) by key."""
    e = stored(edges.select("qid", "u", "v").distinct(), "peel")
    n = e.count()
    for _ in range(rounds):
        degree = symmetric(e, "qid").groupBy("qid", "x").agg(F.count(F.lit(1)).alias("d"))
        degree = degree.filter(F.col("d") >= need) if isinstance(need, int) else degree.join(need, "qid").filter("d >= k")
        ok = degree.select(F.col("qid").alias("q"), "x")
        e = stored(e.join(ok, (F.col("qid") == ok.q) & (F.col("u") == ok.x), "left_semi").join(ok, (F.col("qid") == ok.q) & (F.col("v") == ok.x), "left_semi"), "peel")
        left = e.count()
        if left == n:
            return e
        n = left
    raise GraphError(f"the core did not settle in {rounds} rounds")


class KCore(CohesionModel):
    """The k-core as one set, or its components (``connected``)."""

    def __init__(self, k: int | None, connected: bool = False, execution: str = "local"):
        self.k, self.connected, self.execution = k, connected, execution

    def core_edges(self, edges: DataFrame) -> DataFrame:
        """``edges`` may carry its own ``k`` per key (then ``self.k`` is None)."""
        e = edges.select("qid", "u", "v", *([] if self.k else ["k"])).distinct()
        if self.execution == "distributed":
            return peel(e, self.k or stored(e.select("qid", "k").distinct(), "ks"))
        k = self.k
        return e.groupBy("qid").applyInPandas(_peel_local(lambda ids, p: k if k else int(p.k.iloc[0])), "qid long, u long, v long")

    def evaluate(self, edges: DataFrame) -> DataFrame:
        core = self.core_edges(edges)
        if self.connected:
            return components(core, self.execution)
        return single_set(symmetric(core, "qid").select("qid", F.col("x").alias("v")).distinct())


def single_set(members: DataFrame) -> DataFrame:
    """(qid, v) as one set per key: partial minima joined back, so a large set is no single task."""
    low = members.groupBy("qid").agg(F.min("v").alias("comp"))
    return members.join(low, "qid").select("qid", "v", "comp")


class BipartiteCore(CohesionModel):
    """(alpha, beta)-core: vertices of the right side (negative ids) need beta neighbours, the others alpha."""

    def __init__(self, alpha: int, beta: int):
        self.alpha, self.beta = alpha, beta

    def evaluate(self, edges: DataFrame) -> DataFrame:
        a, b = self.alpha, self.beta
        core = edges.select("qid", "u", "v").distinct().groupBy("qid").applyInPandas(_peel_local(lambda ids, p: np.where(ids < 0, b, a)), "qid long, u long, v long")
        return single_set(symmetric(core, "qid").select("qid", F.col("x").alias("v")).distinct())


class KEdgeConnected(CohesionModel):
    """Maximal sets that no k - 1 edges can part. A key's edges must fit a task (``limit``)."""

    def __init__(self, k: int, limit: int = 200_000):
        self.k, self.limit = k, limit

    def evaluate(self, edges: DataFrame) -> DataFrame:
        k, limit = self.k, self.limit

        def run(p: pd.DataFrame) -> pd.DataFrame:
            if len(p) > limit:
                raise GraphError(f"{len(p)} edges in one window; minimum cuts are for at most {limit}")
            ids, (a, b) = dense(p.u.to_numpy(), p.v.to_numpy())
            found = k_edge_sets(a, b, len(ids), k)
            rows = [(x, s[0]) for s in found for x in s]
            return pd.DataFrame({"qid": p.qid.iloc[0], "v": ids[[r[0] for r in rows]] if rows else [], "comp": ids[[r[1] for r in rows]] if rows else []}).astype({"qid": "int64", "v": "int64", "comp": "int64"})

        return edges.select("qid", "u", "v").distinct().groupBy("qid").applyInPandas(run, MEMBER)


class Triangles(CohesionModel):
    """Triangles as sets: they overlap, so this is no model of the framework. It is here to be refused by ``check_disjoint``."""

    def evaluate(self, edges: DataFrame) -> DataFrame:
        e = edges.select("qid", "u", "v").distinct()
        t = e.alias("a").join(e.alias("b"), (F.col("a.qid") == F.col("b.qid")) & (F.col("a.v") == F.col("b.u")))
        t = t.join(e.alias("c"), (F.col("a.qid") == F.col("c.qid")) & (F.col("a.u") == F.col("c.u")) & (F.col("b.v") == F.col("c.v")))
        name = F.xxhash64("a.u", "a.v", "b.v")
        return t.select(F.col("a.qid").alias("qid"), F.explode(F.array("a.u", "a.v", "b.v")).alias("v"), name.alias("comp"))


class SameDegree(CohesionModel):
    """Vertices of equal degree as sets: disjoint, but a wider window parts them, so this is no model of the framework either. It is here to be
    refused by ``check_monotone``."""

    def evaluate(self, edges: DataFrame) -> DataFrame:
        degree = symmetric(edges.select("qid", "u", "v").distinct(), "qid").groupBy("qid", F.col("x").alias("v")).agg(F.count(F.lit(1)).alias("degree"))
        low = degree.groupBy("qid", "degree").agg(F.min("v").alias("comp"))
        return degree.join(low, ["qid", "degree"]).select("qid", "v", "comp")


def core_numbers(edges: DataFrame, rounds: int = 200) -> DataFrame:
    """(x, core) of a static graph (u, v): each vertex takes the h-index of its neighbours' values until nothing changes."""
    sym = stored(symmetric(edges.select("u", "v").distinct()), "adjacency")
    value = sym.groupBy("x").agg(F.count(F.lit(1)).cast("int").alias("core"))
    total = None
    for _ in range(rounds):
        value = stored(value, "cores")
        now = value.agg(F.sum("core")).first()[0]
        if now == total:
            return value
        total = now
        seen = sym.join(value.select(F.col("x").alias("y"), "core"), "y").groupBy("x", "core").agg(F.count(F.lit(1)).alias("n"))
        # The h-index from counts per value: the largest h that as many neighbours reach.
        upto = F.sum("n").over(Window.partitionBy("x").orderBy(F.desc("core")))
        value = seen.withColumn("h", F.least(F.col("core"), upto)).groupBy("x").agg(F.max("h").cast("int").alias("core"))
    raise GraphError(f"core numbers did not settle in {rounds} rounds")


def h_index_of_neighbours(edges: DataFrame) -> DataFrame:
    """One step of the same by the array expression (small degrees)."""
    sym = symmetric(edges.select("u", "v").distinct())
    degree = sym.groupBy("x").agg(F.count(F.lit(1)).cast("int").alias("d"))
    seen = sym.join(degree.select(F.col("x").alias("y"), "d"), "y").groupBy("x").agg(F.collect_list("d").alias("ds"))
    return seen.select("x", h_index(F.col("ds")).alias("h"))


def k_max(edges: DataFrame) -> int:
    return int(core_numbers(edges).agg(F.max("core")).first()[0] or 0)


def check_disjoint(members: DataFrame, by: str = "qid") -> DataFrame:
    """Vertices that lie in several sets of one key: none for a model of the framework."""
    return members.groupBy(by, "v").agg(F.count_distinct("comp").alias("sets")).filter("sets > 1")


def check_monotone(small: DataFrame, big: DataFrame) -> DataFrame:
    """(qid, comp): sets of a window that do not lie in one set of a window around it; ``big`` has the same qid."""
    joined = small.join(big.select("qid", "v", F.col("comp").alias("around")), ["qid", "v"], "left")
    return joined.groupBy("qid", "comp").agg(F.count_distinct("around").alias("sets"), F.sum(F.col("around").isNull().cast("int")).alias("lost")).filter("sets <> 1 or lost > 0")


def model(name: str, **options) -> CohesionModel:
    """A model by name: ``components``, ``core`` (k), ``connected-core`` (k), ``bipartite-core`` (alpha, beta) or ``edge-connected`` (k)."""
    known = {
        "components": ConnectedComponents, "core": KCore, "connected-core": lambda **o: KCore(connected=True, **o), "bipartite-core": BipartiteCore, "edge-connected": KEdgeConnected,
    }
    if name not in known:
        raise GraphError(f"no model {name}; there are {sorted(known)}")
    return known[name](**options)
