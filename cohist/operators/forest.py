"""Window forests: for each link the last window end (``tau``) up to which it is in the forest of its windows.

Canonical orders: links enter by (t2 rising, t1 falling, u, v); of two links the stronger has the later t1, then the earlier t2, then the smaller
(u, v). A link with tau below its own t2 is in no forest and is dropped, which refines the link graph.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..schema import FOREST, LINK, LIVE, batch
from ..session import stored
from .kernels import NONE, REJECTED, MaxForest, component_labels, dense, max_forest, sweep

#: Links that make another time block worth its rounds.
BLOCK_LINKS = 300_000
#: Pairs that a task follows through the ends.
LANE_PAIRS = 20_000
_BLOCKED = "k int, block int, u long, v long, t1 int, t2 int"


def _arrive(p: pd.DataFrame) -> pd.DataFrame:
    return p.sort_values(["t2", "t1", "u", "v"], ascending=[True, False, True, True], kind="stable")


def _strength(p: pd.DataFrame) -> np.ndarray:
    """Distinct ranks, higher is stronger."""
    order = np.lexsort((-p.v.to_numpy(), -p.u.to_numpy(), -p.t2.to_numpy(), p.t1.to_numpy()))
    out = np.empty(len(p), np.int64)
    out[order] = np.arange(len(p))
    return out


def expire_frame(p: pd.DataFrame) -> pd.DataFrame:
    """The sweep over the links of one key: links that are in some forest, with tau."""
    p = _arrive(p)
    ids, (a, b) = dense(p.u.to_numpy(), p.v.to_numpy())
    gone = sweep(len(ids), a, b, _strength(p))
    t2 = p.t2.to_numpy()
    tau = np.where(gone == NONE, LIVE, np.where(gone == REJECTED, -1, t2[np.maximum(gone, 0)] - 1))
    p = p.assign(tau=tau.astype(np.int32))
    return p[tau >= t2][["k", "u", "v", "t1", "t2", "tau"]]


def _kept(p: pd.DataFrame) -> pd.DataFrame:
    _, (a, b) = dense(p.u.to_numpy(), p.v.to_numpy())
    return p.iloc[max_forest(int(max(a.max(), b.max())) + 1, a, b, _strength(p))]


def block_bounds(links: DataFrame, blocks: int) -> list[int]:
    """Upper ends of equal shares of the links along t2: a handful of numbers."""
    at = [i / blocks for i in range(1, blocks)]
    if not at:
        return []
    got = links.agg(F.percentile_approx("t2", F.array(*map(F.lit, at)), F.lit(1000)).alias("q")).first()["q"]
    return sorted(set(got or []))


def merge_forests(a: DataFrame, b: DataFrame) -> DataFrame:
    """Maximum forest of the union of two forests (k, u, v, t1, t2): forests of parts make the forest of the whole."""
    return a.unionByName(b).groupBy("k").applyInPandas(_kept, LINK)


def _expire_star(links: DataFrame) -> DataFrame:
    """The forest of a star keeps the strongest link of each vertex, so its links meet no others: a link enters if none before it starts as late, and
    stays up to the next that does."""
    mine = Window.partitionBy("k", "u", "v").orderBy("t2", F.desc("t1"))
    best = F.max("t1").over(mine.rowsBetween(Window.unboundedPreceding, -1))
    entered = links.select("k", "u", "v", "t1", "t2").withColumn("best", best).filter("best is null or t1 > best")
    tau = F.coalesce(F.lead("t2").over(mine) - 1, F.lit(LIVE)).cast("int")
    return entered.select("k", "u", "v", "t1", "t2", tau.alias("tau")).filter("tau >= t2")


def expire(links: DataFrame, blocks: int | str = "auto", star: bool = False) -> DataFrame:
    """(k, u, v, t1, t2, tau) by the sweep. ``blocks`` time blocks per k run in parallel, each from the forest of all earlier links.

    The forest before a block is the merge of the forests of the blocks before it, found in a logarithmic number of rounds (each a table
    in the shared folder) of at most blocks x (n - 1) links. Inside a block the seeds enter first; what drives a link out, wherever it
    comes from, fixes its tau, so each link is reported once: by the block in which it leaves, or by the last. ``star``: all links of a k have
    one end in common, as those of a core to its hub; then each vertex is swept by itself.
    """
    if star:
        return _expire_star(links)
    links = links.select("k", "u", "v", "t1", "t2")
    if blocks == "auto":
        m = links.count()
        blocks = max(1, m // BLOCK_LINKS)
    if blocks == 1:
        return links.groupBy("k").applyInPandas(expire_frame, FOREST)
    bounds = block_bounds(links, blocks)
    block = F.size(F.filter(F.array(*map(F.lit, bounds)), lambda b: b < F.col("t2"))) if bounds else F.lit(0)
    last = len(bounds)
    dealt = stored(links.withColumn("block", block.cast("int")), "blocks").select("k", "block", "u", "v", "t1", "t2")
    prefix = stored(dealt.groupBy("k", "block").applyInPandas(_kept, _BLOCKED), "forests")
    step = 1
    while step <= last:
        moved = prefix.withColumn("block", F.col("block") + step).filter(F.col("block") <= last)
        prefix = stored(prefix.unionByName(moved).groupBy("k", "block").applyInPandas(_kept, _BLOCKED), "forests")
        step *= 2
    seeds = prefix.withColumn("block", F.col("block") + 1).filter(F.col("block") <= last)
    marked = seeds.withColumn("seed", F.lit(True)).unionByName(dealt.withColumn("seed", F.lit(False)))
    keys = dealt.select("k").distinct()
    # The last block reports the survivors even where no link of a key falls into it.
    marked = marked.unionByName(keys.select("k", F.lit(last).alias("block"), *[F.lit(None).cast(t).alias(c) for c, t in (("u", "long"), ("v", "long"), ("t1", "int"), ("t2", "int"))], F.lit(None).cast("boolean").alias("seed")))

    def run(p: pd.DataFrame) -> pd.DataFrame:
        is_last = int(p.block.iloc[0]) == last
        p = p[p.u.notna()]
        if not len(p):
            return pd.DataFrame({c: [] for c in ("k", "u", "v", "t1", "t2", "tau")}).astype({"k": "int32", "u": "int64", "v": "int64", "t1": "int32", "t2": "int32", "tau": "int32"})
        p = p.astype({"u": "int64", "v": "int64", "t1": "int64", "t2": "int64"})
        p = pd.concat([_arrive(p[p.seed == True]), _arrive(p[p.seed == False])])  # noqa: E712
        ids, (a, b) = dense(p.u.to_numpy(), p.v.to_numpy())
        gone = sweep(len(ids), a, b, _strength(p))
        t2 = p.t2.to_numpy()
        tau = np.where(gone == NONE, LIVE if is_last else -1, np.where(gone == REJECTED, -1, t2[np.maximum(gone, 0)] - 1))
        return p.assign(tau=tau)[tau >= t2][["k", "u", "v", "t1", "t2", "tau"]]

    return marked.groupBy("k", "block").applyInPandas(run, FOREST)


def reject_local(links: DataFrame) -> DataFrame:
    """Map-side thinning: each partition sweeps its links and drops those that never enter. Links that enter and are driven out later stay:
    they still serve earlier window ends."""

    def run(frames):
        p = pd.concat(list(frames))
        if len(p):
            p = p.sort_values(["k", "t2", "t1", "u", "v"], ascending=[True, True, False, True, True], kind="stable")
            for _, own in p.groupby("k", sort=False):
                _, (a, b) = dense(own.u.to_numpy(), own.v.to_numpy())
                yield own[sweep(int(max(a.max(), b.max())) + 1, a, b, _strength(own)) != REJECTED]

    return links.select("k", "u", "v", "t1", "t2").mapInPandas(run, LINK)


def refine(forest: DataFrame) -> DataFrame:
    """The links that are in some forest."""
    return forest.select("k", "u", "v", "t1", "t2")


def expire_declarative(links: DataFrame) -> DataFrame:
    """tau without a sweep: one less than the first window end at which stronger links alone join the two ends."""

    def run(p: pd.DataFrame) -> pd.DataFrame:
        ids, (a, b) = dense(p.u.to_numpy(), p.v.to_numpy())
        s, t2 = _strength(p), p.t2.to_numpy()
        tau = np.full(len(p), LIVE, np.int64)
        for i in range(len(p)):
            better = np.flatnonzero(s > s[i])
            root = list(range(len(ids)))

            def find(x, root=root):
                while root[x] != x:
                    root[x] = root[root[x]]
                    x = root[x]
                return x

            for j in better[np.argsort(t2[better], kind="stable")]:
                root[find(a[j])] = find(b[j])
                if find(a[i]) == find(b[i]):
                    tau[i] = t2[j] - 1
                    break
        return p.assign(tau=tau)[tau >= t2][["k", "u", "v", "t1", "t2", "tau"]]

    return links.select("k", "u", "v", "t1", "t2").groupBy("k").applyInPandas(run, FOREST)


def grid_forests(links: DataFrame, t_max: int, limit: int = 200) -> DataFrame:
    """(k, ts, te, u, v, t1, t2): the forest of every window, cell by cell from its neighbours; for tiny timelines."""
    if t_max > limit:
        raise ValueError(f"{t_max} ticks; the grid is for at most {limit}")

    def run(p: pd.DataFrame) -> pd.DataFrame:
        p = _arrive(p).reset_index(drop=True)
        ids, (a, b) = dense(p.u.to_numpy(), p.v.to_numpy())
        t1, t2 = p.t1.to_numpy(), p.t2.to_numpy()
        born: dict[tuple[int, int], list[int]] = {}
        for i in range(len(p)):
            born.setdefault((int(t1[i]), int(t2[i])), []).append(i)
        cell: dict[tuple[int, int], list[int]] = {}
        rows = []
        for te in range(1, t_max + 1):
            for ts in range(te, 0, -1):
                root = list(range(len(ids)))

                def find(x, root=root):
                    while root[x] != x:
                        root[x] = root[root[x]]
                        x = root[x]
                    return x

                kept = []
                for offered in (cell.get((ts + 1, te), []), cell.get((ts, te - 1), []), born.get((ts, te), [])):
                    for i in sorted(offered):
                        x, y = find(a[i]), find(b[i])
                        if x != y:
                            root[x] = y
                            kept.append(i)
                cell[ts, te] = kept
                rows += [(ts, te, i) for i in kept]
        r = np.array(rows, np.int64).reshape(-1, 3)
        return pd.DataFrame({"k": p.k.iloc[0], "ts": r[:, 0], "te": r[:, 1], "u": p.u.to_numpy()[r[:, 2]], "v": p.v.to_numpy()[r[:, 2]], "t1": t1[r[:, 2]], "t2": t2[r[:, 2]]})

    return links.select("k", "u", "v", "t1", "t2").groupBy("k").applyInPandas(run, "k int, ts int, te int, u long, v long, t1 int, t2 int")


def expire_grid(links: DataFrame, t_max: int) -> DataFrame:
    """tau from the forests of all windows: the last end at which a link is in the forest that starts at its t1; live if that is the last tick."""
    own = grid_forests(links, t_max).filter(F.col("ts") == F.col("t1")).groupBy("k", "u", "v", "t1", "t2").agg(F.max("te").alias("te"))
    return own.select("k", "u", "v", F.col("t1").cast("int").alias("t1"), F.col("t2").cast("int").alias("t2"), F.when(F.col("te") == t_max, F.lit(LIVE)).otherwise(F.col("te")).cast("int").alias("tau"))


def expire_dual(links: DataFrame, blocks: int | str = "auto") -> DataFrame:
    """(k, u, v, t1, t2, born): swept by falling start instead; a link serves starts born..t1, where the forest has the earliest ends.

    Time run backwards turns starts into ends, so this is the sweep of the mirrored links, in as many time blocks.
    """
    top = F.lit(1 + (links.agg(F.max(F.greatest("t1", "t2"))).first()[0] or 0))
    turned = lambda c: (top - F.col(c)).cast("int")
    swept = expire(links.select("k", "u", "v", turned("t2").alias("t1"), turned("t1").alias("t2")), blocks)
    born = F.when(F.col("tau") == LIVE, F.lit(1)).otherwise(top - F.col("tau")).cast("int")
    return swept.select("k", "u", "v", turned("t2").alias("t1"), turned("t1").alias("t2"), born.alias("born"))


def forest_at(forest: DataFrame, ts: int, te: int) -> DataFrame:
    """Links of the forest of one window: three ranges that push down to the scan."""
    return forest.filter((F.col("t1") >= ts) & (F.col("t2") <= te) & (F.col("tau") >= te))


def check_forest(forest: DataFrame, links: DataFrame, windows: DataFrame) -> DataFrame:
    """Windows whose forest is not one: a pair twice, or a number of links that is not vertices less components of the contained links."""
    return forest_counts(forest, links, windows).filter(~F.col("need").eqNullSafe(F.col("have")) | (F.col("have") != F.col("pairs")))


def forest_counts(forest: DataFrame, links: DataFrame, windows: DataFrame) -> DataFrame:
    """(qid, need, have, pairs): links that a forest of the window must have, that this one has, and its different pairs."""
    asked = batch(windows)
    inside = asked.join(links, (F.col("t1") >= F.col("ts")) & (F.col("t2") <= F.col("te"))).select("qid", "u", "v").distinct()
    own = asked.join(forest, (F.col("t1") >= F.col("ts")) & (F.col("t2") <= F.col("te")) & (F.col("tau") >= F.col("te"))).select("qid", "u", "v")

    def count(p: pd.DataFrame) -> pd.DataFrame:
        ids, (a, b) = dense(p.u.to_numpy(), p.v.to_numpy())
        label = component_labels(len(ids), a, b)
        return pd.DataFrame({"qid": [p.qid.iloc[0]], "need": [len(ids) - len(np.unique(label))]})

    need = inside.groupBy("qid").applyInPandas(count, "qid long, need long")
    have = own.groupBy("qid").agg(F.count(F.lit(1)).alias("have"), F.count_distinct("u", "v").alias("pairs"))
    return need.join(have, "qid", "full")


def append(forest: DataFrame, new_links: DataFrame, since: int = LIVE) -> DataFrame:
    """The forest table after more links. Links later than all others: the live links are the seed of the next sweep, closed ones stay as they are.

    Late links: ``since`` is their smallest t2. What ended before it is untouched, as more links only ever bring ends forward; all else is
    the seed. Links dropped before need not come back for the same reason.
    """
    closed, open_ = forest.filter(F.col("tau") < since), forest.filter(F.col("tau") >= since).drop("tau")
    return closed.unionByName(resweep(open_, new_links))


def resweep(open_links: DataFrame, new_links: DataFrame) -> DataFrame:
    both = open_links.select("k", "u", "v", "t1", "t2").unionByName(new_links.select("k", "u", "v", "t1", "t2"))
    return both.groupBy("k").applyInPandas(expire_frame, FOREST)


def minimal_windows(forest: DataFrame, pairs: DataFrame) -> DataFrame:
    """(k, u, v, t1, t2): the minimal windows in which the ends of each pair (u, v[, k]) share a set, from the forest table alone.

    At each window end the best start is the weakest link on the pair's path in the forest; a window is minimal where that start rises. A task
    has the forest links of one k and at most about ``LANE_PAIRS`` of its pairs.
    """
    if "k" not in pairs.columns:
        pairs = pairs.withColumn("k", F.lit(0))
    asked = pairs.select(F.col("k").cast("int").alias("k"), F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()
    lanes = max(1, -(-asked.count() // LANE_PAIRS))
    asked = asked.withColumn("lane", F.pmod(F.xxhash64("u", "v"), F.lit(lanes)).cast("int"))
    every = forest.select("k", "u", "v", "t1", "t2", F.explode(F.sequence(F.lit(0), F.lit(lanes - 1))).alias("lane"))

    def run(p: pd.DataFrame, q: pd.DataFrame) -> pd.DataFrame:
        rows = []
        if len(p) and len(q):
            p = _arrive(p)
            ids, (a, b) = dense(p.u.to_numpy(), p.v.to_numpy())
            known = q[q.u.isin(ids) & q.v.isin(ids)]
            x, y = (np.searchsorted(ids, known[c].to_numpy()).tolist() for c in ("u", "v"))
            grown, t1, t2 = MaxForest(len(ids), _strength(p).tolist()), p.t1.to_numpy(), p.t2.to_numpy()
            best = [None] * len(known)
            ends = np.flatnonzero(np.append(t2[1:] != t2[:-1], True))
            start = 0
            for stop in (ends + 1).tolist():
                for i in range(start, stop):
                    grown.insert(int(a[i]), int(b[i]), i)
                start, now = stop, int(t2[stop - 1])
                for j in range(len(known)):
                    weak = grown.weakest(x[j], y[j])
                    if weak != NONE and (best[j] is None or t1[weak] > best[j]):
                        best[j] = int(t1[weak])
                        rows.append((int(q.k.iloc[0]), int(known.u.iloc[j]), int(known.v.iloc[j]), best[j], now))
        return pd.DataFrame(rows, columns=["k", "u", "v", "t1", "t2"]).astype({"k": "int32", "u": "int64", "v": "int64", "t1": "int32", "t2": "int32"})

    return every.groupBy("k", "lane").cogroup(asked.groupBy("k", "lane")).applyInPandas(run, LINK)


def drop_before(forest: DataFrame, tick: int) -> DataFrame:
    """Retention: the forest for windows that start at ``tick`` or later needs no link that starts earlier."""
    return forest.filter(F.col("t1") >= tick)
