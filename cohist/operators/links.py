"""Link graphs: links (k, u, v, t1, t2) say that u and v share a set in every window around [t1, t2]."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..schema import LINK, GraphError, batch
from ..session import stored
from .graph import all_windows
from .kernels import CoreTimes, DenseCoreTimes, clique_k_max, dense, min_forest, sweep
from .models import CohesionModel

#: Id of the hub vertex of the k-core links; real ids lie above it.
HUB = -(1 << 62)
NEVER = 2**31 - 1
#: Vertices up to which a task may hold a matrix of contacts (2 bytes a pair), and the part of all pairs from which on it does.
DENSE_VERTICES = 10_000
DENSE_PART = 1 / 32


def build_links_cc(edges: DataFrame) -> DataFrame:
    """Each edge is its own link."""
    return edges.select(F.lit(0).alias("k"), "u", "v", F.col("t").alias("t1"), F.col("t").alias("t2")).distinct()


def build_links_interval(intervals: DataFrame) -> DataFrame:
    """One inverted link (t1 = b, t2 = a) per interval edge: being contained is then overlapping the window."""
    return intervals.select(F.lit(0).alias("k"), "u", "v", F.col("b").alias("t1"), F.col("a").alias("t2")).distinct()


def build_links_generic(edges: DataFrame, model: CohesionModel, t_max: int, limit: int = 200) -> DataFrame:
    """Links of all minimal windows of all pairs, from the model alone: for tiny timelines (t_max^2 / 2 evaluations in one job).

    ``together(ts)`` is the first end at which a pair shares a set; a window is minimal where the next start needs a later end.
    """
    if t_max > limit:
        raise GraphError(f"{t_max} ticks; the generic construction is for at most {limit}")
    w = all_windows(edges.sparkSession, t_max)
    held = F.broadcast(w).join(edges, F.col("t").between(F.col("ts"), F.col("te"))).select("qid", "ts", "te", "u", "v")
    members = model.evaluate(held).join(F.broadcast(w), "qid")
    pairs = members.select("qid", "ts", "te", "comp", F.col("v").alias("u")).join(members.select("qid", "comp", "v"), ["qid", "comp"]).filter("u < v")
    first = pairs.groupBy("u", "v", "ts").agg(F.min("te").alias("te"))
    after = F.coalesce(F.lead("te").over(Window.partitionBy("u", "v").orderBy("ts")), F.lit(NEVER))
    return first.withColumn("after", after).filter("te < after").select(F.lit(0).alias("k"), "u", "v", F.col("ts").alias("t1"), F.col("te").alias("t2"))


def _dealt(edges: DataFrame, bounds: list[tuple[int, int]]) -> DataFrame:
    """(block, u, v, t): each contact to its block, and to the blocks before it from that of the pair's contact before on: there it is the first of the later ones."""
    before = F.lag("t").over(Window.partitionBy("u", "v").orderBy("t"))
    e = edges.select("u", "v", "t").filter("t >= 1").withColumn("before", before).filter("before is null or before < t")
    block = lambda c: F.size(F.filter(F.array(*[F.lit(hi) for _, hi in bounds]), lambda hi: hi < F.col(c)))
    e = e.withColumn("from", F.when(F.col("before").isNull(), F.lit(0)).otherwise(block("before"))).withColumn("upto", F.least(block("t"), F.lit(len(bounds) - 1))).filter(F.col("from") <= F.col("upto"))
    return e.select(F.explode(F.sequence("from", "upto")).alias("block"), "u", "v", "t")


def _as_dense(u: np.ndarray, v: np.ndarray, t: np.ndarray) -> tuple[np.ndarray, dict] | None:
    """(vertex ids, contacts by tick) for ``DenseCoreTimes``, if a matrix fits and a good part of it is filled; in narrow arrays, one at a time."""
    ids = np.union1d(np.unique(u), np.unique(v))
    n = len(ids)
    if not 0 < n <= DENSE_VERTICES or t.max() >= DenseCoreTimes.NEVER:
        return None
    a, b = (np.searchsorted(ids, x).astype(np.int32) for x in (u, v))
    cell = a.astype(np.int64) * n + b
    cell.sort()
    if np.count_nonzero(cell[1:] != cell[:-1]) + 1 < DENSE_PART / 2 * n * n:
        return None
    del cell
    by = np.argsort(t.astype(np.int16), kind="stable").astype(np.int32)
    at, cut = np.unique(t[by], return_index=True)
    return ids, dict(zip(at.tolist(), zip(np.split(a[by], cut[1:]), np.split(b[by], cut[1:]))))


def _steps(u: np.ndarray, v: np.ndarray, t: np.ndarray, lo: int, hi: int, ks: list[int]) -> pd.DataFrame:
    """The runs of equal core times over the starts lo..hi, for all ks."""
    if (found := _as_dense(u, v, t)) is not None:
        return _dense_steps(*found, lo, hi, ks)
    order = np.lexsort((t, v, u))
    u, v, t = u[order], v[order], t[order].astype(np.int64)
    ids, (a, b) = dense(u, v)
    begin = np.flatnonzero(np.append(True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])))  # first contact of each static edge
    edge_of = np.cumsum(np.bincount(begin, minlength=len(t))) - 1
    later = np.append(t[1:], NEVER)
    later[np.append(begin[1:], len(t)) - 1] = NEVER  # the contact after each, of the same edge
    by = np.argsort(t, kind="stable")
    bound = np.searchsorted(t[by], np.arange(lo, hi + 2))
    graph = CoreTimes(len(ids), a[begin], b[begin], NEVER)
    out, among = [], np.ones(len(ids), bool)
    for k in ks:
        contact = t[begin].copy()
        ct = graph.by_falling_ends(contact, k, among)
        among = ct < NEVER
        if not among.any():
            break  # no larger k has a core either
        since, was = np.full(len(ids), lo, np.int32), ct.copy()
        for ts in range(lo + 1, hi + 1):
            gone = by[bound[ts - 1 - lo] : bound[ts - lo]]  # contacts of the tick before
            if not len(gone):
                continue
            contact[edge_of[gone]] = later[gone]
            ct = graph.moved_on(ct, contact, edge_of[gone], t[gone], k)
            diff = np.flatnonzero(ct != was)
            told = diff[was[diff] < NEVER]
            out.append(_runs(k, ids[told], since[told], ts - 1, was[told]))
            since[diff], was[diff] = ts, ct[diff]
            if (ct == NEVER).all():
                break
        told = np.flatnonzero(was < NEVER)
        out.append(_runs(k, ids[told], since[told], hi, was[told]))
    return _frame(out)


def _runs(k: int, v: np.ndarray, since: np.ndarray, upto: int, ct: np.ndarray) -> tuple:
    return np.full(len(v), k, np.int32), v, since, np.full(len(v), upto, np.int32), ct.astype(np.int32)


def _frame(out: list) -> pd.DataFrame:
    columns = [np.concatenate(c) for c in zip(*out)] if out else [np.empty(0, np.int64)] * 5
    return pd.DataFrame(dict(zip(("k", "v", "ts_from", "ts_to", "ct"), columns))).astype({"k": "int32", "v": "int64", "ts_from": "int32", "ts_to": "int32", "ct": "int32"})


def _dense_steps(ids: np.ndarray, ticks: dict, lo: int, hi: int, ks: list[int]) -> pd.DataFrame:
    """The same by the matrix of contacts."""
    graph, out, among = DenseCoreTimes(len(ids), ticks, lo, hi), [], np.ones(len(ids), bool)
    for k in ks:
        ct = graph.by_falling_ends(k, among)
        among = ct < graph.NEVER
        if not among.any():
            break
        since, was, gone = np.full(len(ids), lo), ct.copy(), []
        for ts in range(lo + 1, hi + 1):
            if ts - 1 not in ticks:
                continue
            graph.forward(ts - 1)
            gone.append(ts - 1)
            ct = graph.moved_on(ct, ts - 1, k)
            diff = np.flatnonzero(ct != was)
            told = diff[was[diff] < graph.NEVER]
            out.append((np.full(len(told), k), ids[told], since[told], np.full(len(told), ts - 1), was[told]))
            since[diff], was[diff] = ts, ct[diff]
            if (ct == graph.NEVER).all():
                break
        told = np.flatnonzero(was < graph.NEVER)
        out.append((np.full(len(told), k), ids[told], since[told], np.full(len(told), hi), was[told]))
        for t in reversed(gone):
            graph.back(t)
    return _frame(out)


def core_times(edges: DataFrame, ks: list[int], t_max: int, blocks: int | None = None) -> DataFrame:
    """(k, v, ts_from, ts_to, ct): from which end on a vertex is in the k-core of windows that start in a range. Absent where it never is.

    Least fixpoint of: ct(v) is the k-th smallest over neighbours w of max(ct(w), first contact of v and w at or after ts). Starts go up inside
    a block, each from the values of the one before, which bound it from below, and only what the contacts that went can change is looked
    at (``kernels.CoreTimes``); a block's first start is done by falling ends, among the vertices that had a core for the k before. A task has
    one block of starts and all ks. Of contacts after its block only the first of each pair counts, so the task gets the block's contacts and at most
    one more for each pair, whatever follows. ``blocks``: 8 at least, two a core, and more for many ks, whose runs a task holds.
    """
    blocks = blocks or min(t_max, max(8, 2 * edges.sparkSession.sparkContext.defaultParallelism, len(ks) // 4))
    bounds = _bounds(t_max, blocks)
    dealt, ks = _dealt(edges, bounds), sorted(ks)

    def run(p: pd.DataFrame) -> pd.DataFrame:
        lo, hi = bounds[int(p.block.iloc[0])]
        return _steps(p.u.to_numpy(), p.v.to_numpy(), p.t.to_numpy(), lo, hi, ks)

    return _joined(dealt.groupBy("block").applyInPandas(run, "k int, v long, ts_from int, ts_to int, ct int"))


def _bounds(t_max: int, blocks: int) -> list[tuple[int, int]]:
    return [(t_max * b // blocks + 1, t_max * (b + 1) // blocks) for b in range(blocks) if t_max * b // blocks < t_max * (b + 1) // blocks]


def _joined(parts: DataFrame) -> DataFrame:
    # Runs that go on across a block's edge become one; equal values of a vertex are always neighbours, as core times never fall.
    return parts.groupBy("k", "v", "ct").agg(F.min("ts_from").alias("ts_from"), F.max("ts_to").alias("ts_to")).select("k", "v", "ts_from", "ts_to", "ct")


def _cliques(p: pd.DataFrame) -> tuple[np.ndarray, list[int], list[np.ndarray]]:
    """(vertex ids, ticks, members as indices) of the cliques of (t, clique, v)."""
    ids, at = np.unique(p.v.to_numpy(), return_inverse=True)
    kind = pd.factorize(p.clique, use_na_sentinel=False)[0]
    order = np.lexsort((kind, p.t.to_numpy()))
    t, kind = p.t.to_numpy()[order], kind[order]
    cut = np.flatnonzero((t[1:] != t[:-1]) | (kind[1:] != kind[:-1])) + 1
    members = [np.unique(m) for m in np.split(at[order], cut)]
    return ids, [int(t[i]) for i in np.append(0, cut)], members


def fits_dense(members: DataFrame) -> bool:
    return members.select("v").distinct().count() <= DENSE_VERTICES


def k_max_of_cliques(members: DataFrame) -> int:
    """The greatest k with a core in the graph of cliques (t, clique, v) over all time, in one task (``fits_dense``)."""

    def run(frames):
        p = pd.concat(list(frames))
        top = 0
        if len(p):
            ids, _, found = _cliques(p)
            top = clique_k_max(len(ids), found)
        yield pd.DataFrame({"k": [top]})

    return int(members.select("t", "clique", "v").coalesce(1).mapInPandas(run, "k long").agg(F.max("k")).first()[0] or 0)


def core_times_of_cliques(members: DataFrame, ks: list[int], t_max: int, blocks: int = 16) -> DataFrame:
    """``core_times`` of the graph in which all members of a clique (t, clique, v) meet at t, for as many vertices as ``fits_dense`` allows.

    A task gets the members of the cliques at or after its starts, never their pairs, and holds the next contacts as a matrix (``kernels.DenseCoreTimes``).
    """
    bounds, ks = _bounds(t_max, blocks), sorted(ks)
    last = F.size(F.filter(F.array(*[F.lit(hi) for _, hi in bounds]), lambda hi: hi < F.col("t")))
    dealt = members.filter("t >= 1").select(F.explode(F.sequence(F.lit(0), F.least(last, F.lit(len(bounds) - 1)))).alias("block"), "t", "clique", "v")

    def run(p: pd.DataFrame) -> pd.DataFrame:
        ids, at, found = _cliques(p)
        ticks: dict[int, list] = {}
        for t, m in zip(at, found):
            ticks.setdefault(t, []).append(m)
        return _dense_steps(ids, ticks, *bounds[int(p.block.iloc[0])], ks)

    return _joined(dealt.groupBy("block").applyInPandas(run, "k int, v long, ts_from int, ts_to int, ct int"))


def core_times_by_large_cliques(members: DataFrame, k: int, t_max: int) -> DataFrame:
    """``core_times`` for one k of the graph in which all members of a clique (t, clique, v) meet at t, whatever the size of cliques and graph.

    A clique of more than k vertices is in the core of every window with its tick, so its members need no links: a vertex's time is its next such tick, a column
    of its own ticks. Only vertices that are also in cliques of 2 to k may come in before that; they go to ``core_times`` with the links of
    these small cliques, and at the ticks of large ones with k of k + 1 extra vertices that are linked to each other at those ticks.
    """
    m = members.select("t", "clique", F.col("v").cast("long").alias("v")).filter("t >= 1").distinct()
    m = stored(m.join(m.groupBy("t", "clique").agg(F.count(F.lit(1)).alias("size")), ["t", "clique"]).filter("size > 1"), "sized")
    sure = m.filter(F.col("size") > k).select("v", "t").distinct()
    small = m.filter(F.col("size") <= k)
    loose = stored(small.select("v").distinct(), "loose")
    before = F.coalesce(F.lag("t").over(Window.partitionBy("v").orderBy("t")), F.lit(0))
    own = sure.join(loose, "v", "left_anti").select("v", (before + 1).alias("ts_from"), "t").filter(F.col("ts_from") <= t_max)
    own = own.select(F.lit(k).cast("int").alias("k"), "v", F.col("ts_from").cast("int").alias("ts_from"), F.least("t", F.lit(t_max)).cast("int").alias("ts_to"), F.col("t").cast("int").alias("ct"))
    pairs = small.select("t", "clique", F.col("v").alias("u")).join(small.select("t", "clique", "v"), ["t", "clique"]).filter("u < v").select("u", "v", "t")
    extra = lambda lo, hi: F.explode(F.transform(F.sequence(F.lit(lo), F.lit(hi)), lambda i: F.lit(HUB) - i))
    held = stored(sure.join(loose, "v", "left_semi"), "held")
    tied = held.select(extra(1, k).alias("u"), "v", "t")
    among = held.select("t").distinct().select("t", extra(1, k + 1).alias("u")).select("u", extra(1, k + 1).alias("v"), "t").filter("u < v")
    rest = core_times(stored(pairs.unionByName(tied).unionByName(among).distinct(), "small-cliques"), [k], t_max).filter(F.col("v") > HUB)
    return own.unionByName(rest)


def core_links_hub(times: DataFrame) -> DataFrame:
    """Links of the k-core as one set: each vertex to a hub, one link per change of its core time."""
    return times.select("k", F.lit(HUB).alias("u"), "v", F.col("ts_to").alias("t1"), F.col("ct").alias("t2"))


def _thin_steps(e: pd.DataFrame, c: pd.DataFrame, lo: int, hi: int, thin: bool) -> pd.DataFrame:
    """The links of the starts lo..hi (``thin``: those that no stronger ones replace) from the contacts and the runs of core times of these starts."""
    u, v, t = e.u.to_numpy(), e.v.to_numpy(), e.t.to_numpy().astype(np.int32)
    order = np.lexsort((t, v, u))
    u, v, t = u[order], v[order], t[order]
    ids, (a, b) = dense(u, v)
    begin = np.flatnonzero(np.append(True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])))
    edge_of = np.cumsum(np.bincount(begin, minlength=len(t))) - 1
    later = np.append(t[1:], np.int32(NEVER))
    later[np.append(begin[1:], len(t)) - 1] = NEVER
    by = np.argsort(t, kind="stable")
    bound = np.searchsorted(t[by], np.arange(lo, hi + 2))
    a, b, first, out = a[begin].astype(np.int32), b[begin].astype(np.int32), t[begin], []
    c = c[c.v.isin(ids)]
    for k, own in c.groupby("k"):
        at, since, upto, value = np.searchsorted(ids, own.v.to_numpy()), np.maximum(own.ts_from.to_numpy(), lo), own.ts_to.to_numpy(), own.ct.to_numpy()
        starts, ends = np.argsort(since, kind="stable"), np.argsort(upto, kind="stable")
        s_cut, e_cut = np.searchsorted(since[starts], np.arange(lo, hi + 2)), np.searchsorted(upto[ends], np.arange(lo, hi + 2))
        ct, contact, was = np.full(len(ids), NEVER, np.int32), first.copy(), None
        for ts in range(lo, hi + 2):
            if ts <= hi:
                if ts > lo:
                    gone = by[bound[ts - 1 - lo] : bound[ts - lo]]
                    contact[edge_of[gone]] = later[gone]
                    ct[at[ends[e_cut[ts - 1 - lo] : e_cut[ts - lo]]]] = NEVER
                now = starts[s_cut[ts - lo] : s_cut[ts - lo + 1]]
                ct[at[now]] = value[now]
                ect = np.maximum(np.maximum(ct[a], ct[b]), contact)
            if was is not None:
                some = np.flatnonzero(was < NEVER)
                goes = was[some] != ect[some] if ts <= hi else np.ones(len(some), bool)
                if goes.any():
                    rank = np.argsort(was[some].astype(np.int64) * 2 + goes, kind="stable")
                    some, goes = some[rank], goes[rank]
                    kept = min_forest(len(ids), a[some], b[some]) if thin else np.arange(len(some))
                    told = some[kept[goes[kept]]]
                    out.append((np.full(len(told), k), ids[a[told]], ids[b[told]], np.full(len(told), ts - 1), was[told]))
            was = ect
    columns = [np.concatenate(x) for x in zip(*out)] if out else [np.empty(0, np.int64)] * 5
    return pd.DataFrame(dict(zip(("k", "u", "v", "t1", "t2"), columns))).astype({"k": "int32", "u": "int64", "v": "int64", "t1": "int32", "t2": "int32"})


def core_links_connected(edges: DataFrame, times: DataFrame, blocks: int = 16, thin: bool = False) -> DataFrame:
    """Links of the connected k-core: an edge counts from max(core times of its ends, next contact); one link per value.

    A task has a block of starts, with its contacts as for ``core_times`` and its runs of core times. ``thin``: of the links of a start it passes on those whose
    ends are not joined by stronger ones, ``min_forest`` by (value, links that go on first, u, v): at most n - 1, whatever the edges, and the forest of these is the forest of all.
    """
    top = times.agg(F.max("ts_to")).first()[0]
    bounds = _bounds(top or 1, blocks)
    block = lambda c: F.size(F.filter(F.array(*[F.lit(hi) for _, hi in bounds]), lambda hi: hi < F.col(c)))
    runs = times.withColumn("block", F.explode(F.sequence(block("ts_from"), block("ts_to"))))

    def run(e: pd.DataFrame, c: pd.DataFrame) -> pd.DataFrame:
        if not len(e) or not len(c):
            return pd.DataFrame({x: [] for x in ("k", "u", "v", "t1", "t2")}).astype({"k": "int32", "u": "int64", "v": "int64", "t1": "int32", "t2": "int32"})
        return _thin_steps(e, c, *bounds[int(e.block.iloc[0])], thin)

    out = _dealt(edges.filter(F.col("t").isNotNull()), bounds).groupBy("block").cogroup(runs.groupBy("block")).applyInPandas(run, LINK)
    return stored(out.groupBy("k", "u", "v", "t2").agg(F.max("t1").alias("t1")).select("k", "u", "v", "t1", "t2"), "core-links")


def core_links_from_members(members: DataFrame, windows: DataFrame) -> DataFrame:
    """Links from evaluated sets: a star per set from its smallest vertex, with the set's window."""
    m = members.filter("v <> comp").join(windows, "qid")
    return m.select("k" if "k" in m.columns else F.lit(0).alias("k"), F.col("comp").alias("u"), "v", F.col("ts").alias("t1"), F.col("te").alias("t2")).distinct()


def build_links_core(edges: DataFrame, ks: list[int], t_max: int, connected: bool = True, blocks: int | None = None, thin: bool = False) -> tuple[DataFrame, DataFrame]:
    """(links, core times) for all ``ks`` in one build. ``thin``: without connected links that are in no forest."""
    times = stored(core_times(edges, ks, t_max, blocks), "core-times")
    return (core_links_connected(edges, times, thin=thin) if connected else core_links_hub(times)), times


def thin_cells(links: DataFrame) -> DataFrame:
    """Of the links of one cell (t1, t2) keep a spanning forest, in the canonical order."""

    def run(p: pd.DataFrame) -> pd.DataFrame:
        p = p.sort_values(["u", "v"], kind="stable")
        _, (a, b) = dense(p.u.to_numpy(), p.v.to_numpy())
        gone = sweep(int(max(a.max(), b.max())) + 1, a, b, -np.arange(len(p)))
        return p[gone != -2]

    return links.select("k", "u", "v", "t1", "t2").groupBy("k", "t1", "t2").applyInPandas(run, LINK)


def check_link_graph(links: DataFrame, edges: DataFrame, model: CohesionModel, windows: DataFrame) -> DataFrame:
    """Rows in which the model and the components of the contained links differ: none for a valid link graph."""
    from .models import components

    asked = batch(windows)
    held = asked.join(edges, F.col("t").between(F.col("ts"), F.col("te"))).select("qid", "u", "v")
    inside = asked.join(links, (F.col("t1") >= F.col("ts")) & (F.col("t2") <= F.col("te"))).select("qid", "u", "v")
    return diff(model.evaluate(held), components(inside.distinct()))


def diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """(qid, v, comp_a, comp_b) where two results differ."""
    j = a.select("qid", "v", F.col("comp").alias("comp_a")).join(b.select("qid", "v", F.col("comp").alias("comp_b")), ["qid", "v"], "full")
    return j.filter(~F.col("comp_a").eqNullSafe(F.col("comp_b")))
