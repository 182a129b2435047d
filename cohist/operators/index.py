"""Indexes over forest links (t1, t2, tau): stab tree, range tree and flat table, as sorted tables that prune.

Queries are tables of windows (qid, ts, te), bounded in number (``schema.MAX_BATCH``), and come back as forest links (qid, u, v).
"""

import json
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.scalar import fork_node, node_path, prefix_cover, suffix_cover
from ..schema import LIVE, MAX_BATCH, GraphError, batch
from ..session import shared_dir, stored
from .forest import resweep
from .kernels import PrioritySearchTree
from .models import components
from .relational import range_join


class _Index:
    """A table in the shared folder, with a manifest."""

    def __init__(self, path: str, meta: dict, rows: DataFrame):
        self.path, self.meta, self.rows = path, meta, rows

    def row_count(self) -> int:
        return self.rows.count()

    def parts(self) -> list[str]:
        """Folders that hold this version's rows."""
        return [self.path]

    def size_bytes(self) -> int:
        spark, total = self.rows.sparkSession, 0
        for part in self.parts():
            path = spark._jvm.org.apache.hadoop.fs.Path(part)
            total += path.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(path).getLength()
        return total

    def save(self) -> str:
        spark = self.rows.sparkSession
        spark.createDataFrame([(json.dumps(self.meta),)], "meta string").coalesce(1).write.mode("overwrite").text(f"{self.path}-manifest")
        return self.path

    @classmethod
    def load(cls, spark: SparkSession, path: str):
        meta = json.loads(spark.read.text(f"{path}-manifest").first()[0])
        return cls(path, meta, spark.read.parquet(path))

    def members(self, windows: DataFrame, execution: str = "local") -> DataFrame:
        return components(self.probe(windows), execution)


class StabTreeIndex(_Index):
    """Each link lies at the tree node where its [t2, tau] parts; a window end visits the nodes on its way from the root.

    ``dyadic``: a fixed tree over 1..2^h, pure bit arithmetic, grows without a rebuild. ``median``: split at medians of all t2 and tau,
    level by level, ``levels`` deep; what is left below lies in leaves. Closed links are one sorted run of files by (node, t1) per append, so a node is a
    row-group range. Live links (``node`` 0 of the dyadic tree) have a folder of their own, sorted by t1: an append reads and rewrites the live links
    alone (n - 1 at most), and adds those that it closed.
    """

    ROWS = "k int, u long, v long, t1 int, t2 int, tau int, node long"
    #: Folders of closed links beyond which an append merges them into one.
    MAX_PARTS = 16
    #: log2 of the node ranges and number of the node intervals that a batch may push down to the scan.
    COARSE, INTERVALS = 10, 16
    #: Blocks of t1 by which a batch meets the live links.
    LIVE_BLOCKS = 16

    @classmethod
    def build(cls, forest: DataFrame, t_max: int, layout: str = "dyadic", path: str | None = None, levels: int = 10, ordered: bool = True) -> "StabTreeIndex":
        """``ordered``: no link has t1 after t2 (links of interval edges may)."""
        height = max(1, int(t_max).bit_length())
        spark = forest.sparkSession
        path = path or shared_dir(spark, "stab")
        meta = {"layout": layout, "height": height, "t_max": t_max, "version": 0, "closed": ["closed-0"], "live": [], "ordered": ordered}
        if layout == "dyadic":
            meta["live"] = ["live-0"]
            cls._write_closed(forest, f"{path}/closed-0")
            cls._write_live(forest, f"{path}/live-0")
        else:
            rows, meta["tree"] = cls._median(forest.withColumn("end", F.least("tau", F.lit(t_max))), levels)
            cls._deal(rows, f"{path}/closed-0")
        return cls(path, meta, cls._read(spark, path, [*meta["closed"], *meta["live"]]))

    @staticmethod
    def _deal(rows: DataFrame, path: str) -> None:
        rows.repartitionByRange("node", "t1").sortWithinPartitions("node", "t1").write.parquet(path)

    @classmethod
    def _write_closed(cls, forest: DataFrame, path: str) -> None:
        cls._deal(forest.filter(F.col("tau") < LIVE).withColumn("node", fork_node(F.col("t2"), F.col("tau"))), path)

    @staticmethod
    def _write_live(forest: DataFrame, path: str) -> None:
        live = forest.filter(F.col("tau") == LIVE).select("k", "u", "v", "t1", "t2", "tau", F.lit(0).cast("long").alias("node"))
        live.repartitionByRange("t1").sortWithinPartitions("t1").write.parquet(path)

    @classmethod
    def _read(cls, spark: SparkSession, path: str, names: list[str]) -> DataFrame:
        return spark.read.schema(cls.ROWS).parquet(*[f"{path}/{name}" for name in names]).select("k", "u", "v", "t1", "t2", "tau", "node")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> "StabTreeIndex":
        meta = json.loads(spark.read.text(f"{path}-manifest").first()[0])
        return cls(path, meta, cls._read(spark, path, [*meta["closed"], *meta["live"]]))

    def parts(self) -> list[str]:
        return [f"{self.path}/{name}" for name in [*self.meta["closed"], *self.meta["live"]]]

    def forest(self) -> DataFrame:
        return self.rows.select("k", "u", "v", "t1", "t2", "tau")

    def append(self, new_links: DataFrame, t_max: int) -> "StabTreeIndex":
        """A new version with links later than all others. Files of closed links are shared with the versions before; node names do not depend on the height."""
        if self.meta["layout"] != "dyadic":
            raise GraphError("medians move with the links: build a median tree anew")
        spark, version = self.rows.sparkSession, self.meta["version"] + 1
        live = self._read(spark, self.path, self.meta["live"])
        swept = stored(resweep(live, new_links), "append")
        closed, merged = [*self.meta["closed"], f"closed-{version}"], swept
        if len(closed) > self.MAX_PARTS:
            closed, merged = [f"closed-{version}"], self.forest().filter(F.col("tau") < LIVE).unionByName(swept)
        self._write_closed(merged, f"{self.path}/closed-{version}")
        self._write_live(swept, f"{self.path}/live-{version}")
        meta = self.meta | {"version": version, "closed": closed, "live": [f"live-{version}"], "t_max": t_max, "height": max(1, int(t_max).bit_length())}
        return StabTreeIndex(self.path, meta, self._read(spark, self.path, [*meta["closed"], *meta["live"]]))

    @staticmethod
    def _median(points: DataFrame, levels: int) -> tuple[DataFrame, dict]:
        """Nodes are named 1, 2n, 2n + 1; medians of a level come from one aggregation, and a link's fate is a function of its node's median.
        There are at most 2^levels nodes, so the tree is a small thing whatever the number of links."""
        tree: dict[str, int] = {}
        done, open_ = None, stored(points.withColumn("node", F.lit(1).cast("long")), "median")
        for _ in range(levels):
            ends = open_.select("node", F.explode(F.array("t2", "end")).alias("x"))
            med = {r["node"]: r["m"] for r in ends.groupBy("node").agg(F.percentile_approx("x", 0.5, 10000).alias("m")).collect()}
            if not med:
                break
            tree |= {str(n): int(m) for n, m in med.items()}
            names = open_.sparkSession.createDataFrame([(n, int(m)) for n, m in med.items()], "node long, med int")
            at = open_.join(F.broadcast(names), "node")
            here = at.filter((F.col("t2") <= F.col("med")) & (F.col("end") >= F.col("med"))).drop("med")
            done = here if done is None else done.unionByName(here)
            side = F.when(F.col("end") < F.col("med"), F.col("node") * 2).otherwise(F.col("node") * 2 + 1)
            rest = at.filter((F.col("end") < F.col("med")) | (F.col("t2") > F.col("med")))
            open_ = stored(rest.withColumn("node", side).drop("med"), "median")
        return (done.unionByName(open_) if done is not None else open_).drop("end"), tree

    def paths(self, windows: DataFrame) -> DataFrame:
        """(qid, ts, te[, k], node): the nodes that each window visits."""
        w = windows.select("qid", "ts", "te", *(["k"] if "k" in windows.columns else []))
        if self.meta["layout"] == "dyadic":
            path = F.concat(F.array(F.lit(0).cast("long")), node_path(F.least("te", F.lit((1 << self.meta["height"]) - 1)), self.meta["height"]))
            return w.withColumn("node", F.explode(path))
        tree = {int(n): m for n, m in self.meta["tree"].items()}
        cuts = sorted(set(tree.values()))
        # Ends between the same two medians share their path, so the driver walks one path per gap: as many as there are nodes.
        spans, low = [], -(1 << 30)
        for c in cuts:
            spans += [(low, c - 1), (c, c)]
            low = c + 1
        rows = []
        for lo, hi in [*spans, (low, 1 << 30)]:
            n = 1
            while lo <= hi:
                rows.append((lo, hi, n))
                if n not in tree or lo == hi == tree[n]:
                    break
                n = 2 * n + (lo > tree[n])
        steps = windows.sparkSession.createDataFrame(rows, "lo int, hi int, node long")
        return w.join(F.broadcast(steps), F.least("te", F.lit(self.meta["t_max"])).between(F.col("lo"), F.col("hi"))).drop("lo", "hi")

    def _met(self, windows: DataFrame, keys=("qid", "ts", "te")) -> tuple[DataFrame, DataFrame]:
        """(closed links, live links) with the windows that meet them at their nodes or blocks; nothing but nodes and k is compared yet."""
        spark, by_k = self.rows.sparkSession, "k" in windows.columns
        q = self.paths(windows)
        # One small aggregate says how many windows there are and which node ranges they visit: files and row groups of others are not read.
        shift = max(0, self.meta["height"] - self.COARSE) if self.meta["layout"] == "dyadic" else 0
        coarse = F.call_function("shiftright", F.col("node"), F.lit(shift))
        seen = q.filter("node > 0").agg(F.count_distinct("qid").alias("n"), F.min("ts").alias("ts"), F.max("te").alias("te"), F.collect_set(coarse).alias("nodes")).first()
        hint = F.broadcast if (seen["n"] or 0) <= MAX_BATCH else (lambda df: df)
        q = q.select(*[F.col(c).alias(f"q_{c}") for c in (*keys, "node", *(["k"] if by_k else []))])
        pushed = F.lit(False)
        for lo, hi in intervals(seen["nodes"] or [], self.INTERVALS):
            pushed = pushed | F.col("node").between(lo << shift, ((hi + 1) << shift) - 1)
        first, last = F.lit(seen["ts"] or 0), F.lit(seen["te"] or 0)
        closed = self._read(spark, self.path, self.meta["closed"]).filter(pushed & (F.col("t1") >= first) & (F.col("t2") <= last))
        same_k = (F.col("k") == F.col("q_k")) if by_k else F.lit(True)
        closed = closed.join(hint(q.filter("q_node > 0")), (F.col("node") == F.col("q_node")) & same_k)
        if not self.meta["live"]:
            return closed, closed.limit(0)
        width = max(1, self.meta["t_max"] // self.LIVE_BLOCKS)
        block = lambda c: F.least(F.floor(c / width), F.lit(self.LIVE_BLOCKS)).cast("int")
        until = block(F.col("te")) if self.meta.get("ordered", True) else F.lit(self.LIVE_BLOCKS)
        asked = windows.filter("ts <= te").withColumn("q_block", F.explode(F.sequence(F.greatest(F.lit(0), F.least(block(F.col("ts")), until)), until)))
        asked = asked.select("q_block", *[F.col(c).alias(f"q_{c}") for c in (*keys, *(["k"] if by_k else []))])
        live = self._read(spark, self.path, self.meta["live"]).filter((F.col("t1") >= first) & (F.col("t2") <= last)).withColumn("block", block(F.col("t1")))
        return closed, live.join(hint(asked), (F.col("block") == F.col("q_block")) & same_k)

    def probe(self, windows: DataFrame) -> DataFrame:
        """Forest links of the windows: closed links joined on the nodes that a window visits, live links on blocks of t1."""
        closed, live = self._met(windows)
        mine = (F.col("t1") >= F.col("q_ts")) & (F.col("t2") <= F.col("q_te")) & (F.col("tau") >= F.col("q_te"))
        pick = [F.col("q_qid").alias("qid"), "u", "v"]
        out = closed.filter(mine).select(*pick)
        return out.unionByName(live.filter(mine).select(*pick)) if self.meta["live"] else out

    def one(self, ts: int, te: int, k: int | None = None) -> DataFrame:
        """Forest links (u, v) of one window: node values are literals, so files and row groups are pruned; live links are cut by t1 and t2."""
        spark = self.rows.sparkSession
        w = spark.createDataFrame([(0, ts, te)], "qid long, ts int, te int")
        at = F.lit(False)
        for r in self.paths(w).select("node").collect():
            at = at | (F.col("node") == r["node"])
        rows = self.rows.filter(F.col("k") == k) if k is not None else self.rows
        return rows.filter(at & (F.col("t1") >= ts) & (F.col("t2") <= te) & (F.col("tau") >= te)).select("u", "v")

    def costs(self, windows: DataFrame) -> DataFrame:
        """(method, qid, nodes_visited, points_examined, points_reported): the points of all nodes on the way, live ones included."""
        by_k = "k" in windows.columns
        p = batch(self.paths(windows))
        nodes = p.groupBy("qid").agg(F.count(F.lit(1)).alias("nodes_visited"))
        q = p.select("qid", F.col("node").alias("at"), *([F.col("k").alias("q_k")] if by_k else []))
        on = F.col("node") == F.col("at")
        at = self.rows.join(q, on & (F.col("k") == F.col("q_k")) if by_k else on)
        seen = at.groupBy("qid").agg(F.count(F.lit(1)).alias("points_examined"))
        told = self.probe(windows).groupBy("qid").agg(F.count(F.lit(1)).alias("points_reported"))
        out = nodes.join(seen, "qid", "left").join(told, "qid", "left")
        return out.select(F.lit("stab-" + self.meta["layout"]).alias("method"), "qid", "nodes_visited", F.coalesce("points_examined", F.lit(0)).alias("points_examined"), F.coalesce("points_reported", F.lit(0)).alias("points_reported"))


def intervals(values: list[int], most: int) -> list[tuple[int, int]]:
    """At most ``most`` closed intervals that hold all values, parted at the widest gaps."""
    values = sorted(set(values))
    gaps = sorted(sorted(range(1, len(values)), key=lambda i: values[i - 1] - values[i])[: most - 1])
    cuts = [0, *gaps, len(values)]
    return [(values[a], values[b - 1]) for a, b in zip(cuts, cuts[1:]) if a < b]


class RangeTreeIndex(_Index):
    """A point lies in all aligned blocks around its t1, and within each in all blocks around its t2; a box is a few blocks of blocks.

    Blocks of a level are four of the level below (``FAN_BITS``), so a point is stored (h / 2 + 1)^2 times, a quarter of what halves take."""

    FAN_BITS = 2

    @classmethod
    def build(cls, forest: DataFrame, t_max: int, path: str | None = None, ordered: bool = True) -> "RangeTreeIndex":
        height = max(1, int(t_max).bit_length())
        spark = forest.sparkSession
        path, narrow = path or shared_dir(spark, "range"), stored(forest.repartitionByRange("t1").select("k", "u", "v", "t1", "t2", "tau"), "points")
        levels, parts = range(-(-height // cls.FAN_BITS) + 1), []
        # The points are dealt once; their copies of a pair of levels are sorted and written where the points are.
        for i in levels:
            for j in levels:
                block = lambda c, level: F.shiftright(F.col(c).cast("long"), level * cls.FAN_BITS)
                part = narrow.select("*", F.lit(i).alias("xl"), block("t1", i).alias("xb"), F.lit(j).alias("yl"), block("t2", j).alias("yb"))
                parts.append(part.sortWithinPartitions("xb", "yb", F.desc("tau")))
        reduce(DataFrame.unionByName, parts).write.parquet(path)
        return cls(path, {"height": height, "t_max": t_max, "ordered": ordered}, spark.read.parquet(path))

    def box(self, boxes: DataFrame) -> DataFrame:
        """Points (qid, u, v, t1, t2, tau) of boxes (qid, x1, x2, y1, y2, z1, z2): any six bounds."""
        h, bits = self.meta["height"], self.FAN_BITS
        top = (1 << h) - 1

        @F.pandas_udf("array<struct<level:int,block:long>>")
        def cover(lo: pd.Series, hi: pd.Series) -> pd.Series:
            return pd.Series([dyadic_cover(int(a), int(b), h, bits) for a, b in zip(lo, hi)])

        clip = lambda c: F.least(F.greatest(F.col(c), F.lit(0)), F.lit(top)).cast("long")
        q = boxes.filter("x1 <= x2 and y1 <= y2").withColumn("cx", F.explode(cover(clip("x1"), clip("x2")))).withColumn("cy", F.explode(cover(clip("y1"), clip("y2"))))
        return self._hit(q, (F.col("tau") >= F.col("z1")) & (F.col("tau") <= F.col("z2"))).select("qid", "u", "v", "t1", "t2", "tau")

    def _hit(self, q: DataFrame, more) -> DataFrame:
        q = batch(q)
        on = (F.col("xl") == F.col("cx.level")) & (F.col("xb") == F.col("cx.block")) & (F.col("yl") == F.col("cy.level")) & (F.col("yb") == F.col("cy.block"))
        on = on & (F.col("k") == F.col("qk")) if "qk" in q.columns else on
        return self.rows.join(q, on & more)

    def _covers(self, windows: DataFrame) -> DataFrame:
        """(qid, te, cx, cy[, qk]): the pairs of blocks that a window visits."""
        h = self.meta["height"]
        te = F.least("te", F.lit((1 << h) - 1))
        by_k = [F.col("k").alias("qk")] if "k" in windows.columns else []
        q = windows.select("qid", "te", *by_k, F.explode(suffix_cover(F.col("ts"), h, self.FAN_BITS)).alias("cx"), te.alias("yte"))
        return q.withColumn("cy", F.explode(prefix_cover(F.col("yte"), h, self.FAN_BITS)))

    def probe(self, windows: DataFrame) -> DataFrame:
        return self._hit(self._covers(windows), F.col("tau") >= F.col("te")).select("qid", "u", "v")

    def costs(self, windows: DataFrame) -> DataFrame:
        q = self._covers(windows)
        nodes = q.groupBy("qid").agg(F.count(F.lit(1)).alias("nodes_visited"))
        seen = self._hit(q, F.lit(True)).groupBy("qid").agg(F.count(F.lit(1)).alias("points_examined"))
        told = self.probe(windows).groupBy("qid").agg(F.count(F.lit(1)).alias("points_reported"))
        return nodes.join(seen, "qid", "left").join(told, "qid", "left").select(F.lit("range").alias("method"), "qid", "nodes_visited", F.coalesce("points_examined", F.lit(0)).alias("points_examined"), F.coalesce("points_reported", F.lit(0)).alias("points_reported"))


def dyadic_cover(lo: int, hi: int, height: int, bits: int = 1) -> list[dict]:
    """The fewest aligned blocks that make up lo..hi; a block is 2^bits of those one level below."""
    out, level, fan, last = [], 0, 1 << bits, -(-height // bits)
    hi += 1
    while lo < hi:
        while lo < hi and (lo % fan or level == last):
            out.append({"level": level, "block": lo})
            lo += 1
        while lo < hi and hi % fan:
            hi -= 1
            out.append({"level": level, "block": hi})
        lo, hi, level = lo >> bits, hi >> bits, level + 1
    return out


class FlatForestIndex(_Index):
    """No tree: links sorted by t2; the three comparisons skip row groups by their statistics."""

    @classmethod
    def build(cls, forest: DataFrame, t_max: int, path: str | None = None, ordered: bool = True) -> "FlatForestIndex":
        path = path or shared_dir(forest.sparkSession, "flat")
        forest.repartitionByRange("t2").sortWithinPartitions("t2").write.parquet(path)
        return cls(path, {"t_max": t_max, "ordered": ordered}, forest.sparkSession.read.parquet(path))

    def probe(self, windows: DataFrame) -> DataFrame:
        by_k = "k" in windows.columns
        q = windows.withColumnRenamed("k", "qk") if by_k else windows
        mine = (F.col("t1") >= F.col("ts")) & (F.col("tau") >= F.col("te"))
        lo = F.col("ts") if self.meta["ordered"] else F.lit(0)
        hit = range_join(self.rows, batch(q.withColumn("lo", F.least(lo, "te"))), "t2", "lo", "te", max(1, self.meta["t_max"] // 16))
        return hit.filter(mine & (F.col("k") == F.col("qk")) if by_k else mine).select("qid", "u", "v")

    def costs(self, windows: DataFrame) -> DataFrame:
        n = self.row_count()
        told = self.probe(windows).groupBy("qid").agg(F.count(F.lit(1)).alias("points_reported"))
        return windows.select("qid").join(told, "qid", "left").select(F.lit("flat").alias("method"), "qid", F.lit(1).cast("long").alias("nodes_visited"), F.lit(n).cast("long").alias("points_examined"), F.coalesce("points_reported", F.lit(0)).alias("points_reported"))


def three_sided(points: DataFrame, lo: int, hi: int, least: int, x: str = "t1", y: str = "tau") -> DataFrame:
    """Points with x in [lo, hi] and y of at least ``least``: pushed down to the scan."""
    return points.filter(F.col(x).between(lo, hi) & (F.col(y) >= least))


def local_search_tree(points: DataFrame, x: str = "t1", y: str = "tau", limit: int = 1_000_000) -> PrioritySearchTree:
    """The in-memory tree over a bounded number of points, for embedded use."""
    got = points.select(x, y).limit(limit + 1).toPandas()
    if len(got) > limit:
        raise GraphError(f"more than {limit} points")
    return PrioritySearchTree(got[x], got[y])
