"""Temporal graphs: canonical edges, snapshots, timelines, windows and statistics."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.scalar import dice
from ..schema import batch, require


def canonical(edges: DataFrame, graph: str) -> DataFrame:
    """(graph, u, v, t) with u < v, without loops and repeats."""
    e = require(edges, "u", "v", "t").filter("u <> v")
    return e.select(F.lit(graph).alias("graph"), F.least("u", "v").cast("long").alias("u"), F.greatest("u", "v").cast("long").alias("v"), F.col("t").cast("int").alias("t")).distinct()


def snapshot(edges: DataFrame, ts: int, te: int, semantics: str = "contain") -> DataFrame:
    """Static edges of the window [ts, te]; ``overlap`` is for interval edges (u, v, a, b)."""
    if semantics == "overlap":
        return edges.filter((F.col("a") <= te) & (F.col("b") >= ts)).select("u", "v").distinct()
    return edges.filter(F.col("t").between(ts, te)).select("u", "v").distinct()


def induced(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Edges with both ends in ``vertices`` (v)."""
    s = vertices.select(F.col("v").alias("s")).distinct()
    return edges.join(s, edges.u == s.s, "left_semi").join(s, F.col("v") == s.s, "left_semi")


def symmetric(edges: DataFrame, *keys: str) -> DataFrame:
    """Both directions (x, y) of each edge."""
    return edges.select(*keys, F.explode(F.array(F.struct(F.col("u").alias("x"), F.col("v").alias("y")), F.struct(F.col("v").alias("x"), F.col("u").alias("y")))).alias("e")).select(*keys, "e.x", "e.y")


def ranks(points: DataFrame, value: str, bucket) -> DataFrame:
    """(value, rank): dense ranks of distinct values without a window over all of them.

    Values are ranked inside buckets (``bucket``: a non-decreasing expression of the value) and shifted by the number of values in earlier buckets.
    """
    p = points.select(value).filter(F.col(value).isNotNull()).distinct().withColumn("bucket", bucket)
    before = p.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")).withColumn("before", F.coalesce(F.sum("n").over(Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    inside = F.row_number().over(Window.partitionBy("bucket").orderBy(value))
    return p.withColumn("inside", inside).join(before, "bucket").select(value, (F.col("before") + F.col("inside")).cast("int").alias("rank"))


def discretise(rows: DataFrame, column: str, bucket) -> tuple[DataFrame, DataFrame]:
    """(rows with integer ``t``, timeline (value, rank)) for continuous time points."""
    line = ranks(rows, column, bucket)
    return rows.join(line, column).withColumnRenamed("rank", "t"), line


def map_windows(line: DataFrame, windows: DataFrame, column: str) -> DataFrame:
    """Windows (qid, lo, hi) over raw time points as tick windows: the first point at or after lo, the last at or before hi.

    The windows are few and bounded; each is the minimum and maximum of the ranks it covers.
    """
    inside = batch(windows).join(line, F.col(column).between(F.col("lo"), F.col("hi")))
    return inside.groupBy("qid").agg(F.min("rank").alias("ts"), F.max("rank").alias("te"))


def coarsen(edges: DataFrame, t_max: int, target: int) -> DataFrame:
    """The same graph with ticks merged to 1..target."""
    return edges.withColumn("t", F.ceil(F.col("t") * F.lit(target) / F.lit(t_max)).cast("int")).distinct()


def lag_in_buckets(rows: DataFrame, value: str, key: str, bucket: str, order: list[str]) -> DataFrame:
    """``previous``: the value of the row before, per key, without a window over a whole key: the first row of a bucket takes the last value of the last bucket before."""
    inside = Window.partitionBy(key, bucket).orderBy(*order)
    rows = rows.withColumn("previous", F.lag(value).over(inside)).withColumn("place", F.row_number().over(inside))
    ends = rows.groupBy(key, bucket).agg(F.max_by(value, F.struct(*order)).alias("last"))
    ends = ends.withColumn("carried", F.lag("last").over(Window.partitionBy(key).orderBy(bucket))).drop("last")
    return rows.join(ends, [key, bucket]).withColumn("previous", F.when(F.col("place") == 1, F.col("carried")).otherwise(F.col("previous"))).drop("carried", "place")


def graph_stats(edges: DataFrame) -> DataFrame:
    """n, m, t_max, m_static and d_max per graph."""
    ends = edges.select("graph", F.explode(F.array("u", "v")).alias("x")).distinct().groupBy("graph").agg(F.count(F.lit(1)).alias("n"))
    size = edges.groupBy("graph").agg(F.count(F.lit(1)).alias("m"), F.max("t").cast("long").alias("t_max"))
    static = edges.select("graph", "u", "v").distinct()
    degree = symmetric(static, "graph").groupBy("graph", "x").agg(F.count(F.lit(1)).alias("d")).groupBy("graph").agg((F.sum("d") / 2).cast("long").alias("m_static"), F.max("d").alias("d_max"))
    return ends.join(size, "graph").join(degree, "graph").select("graph", "n", "m", "t_max", "m_static", "d_max")


def timeline(edges: DataFrame) -> DataFrame:
    """Edges per tick with a running total by blocks of ticks."""
    per = edges.groupBy("graph", "t").agg(F.count(F.lit(1)).alias("edges"))
    return per.withColumn("running", F.sum("edges").over(Window.partitionBy("graph").orderBy("t").rowsBetween(Window.unboundedPreceding, Window.currentRow)))


def _asked(spark, n: int, ids: DataFrame | None) -> DataFrame:
    """The query ids 1..n, or those of a table (qid)."""
    return spark.range(1, n + 1).withColumnRenamed("id", "qid") if ids is None else ids.select(F.col("qid").cast("long").alias("qid"))


def uniform_windows(spark, n: int, t_max: int, ids: DataFrame | None = None) -> DataFrame:
    """Random windows: the length first, then a start that fits; by integer dice of the query id. ``ids``: a window for each of a table's ids instead of n."""
    q = _asked(spark, n, ids)
    q = q.withColumn("len", dice(F.col("qid"), 7919, 104729, F.lit(t_max)))
    q = q.withColumn("ts", 1 + dice(F.col("qid"), 15485863, 32452843, F.lit(t_max) - F.col("len")))
    return q.select("qid", F.col("ts").cast("int").alias("ts"), (F.col("ts") + F.col("len")).cast("int").alias("te"))


def fixed_windows(spark, n: int, t_max: int, percents=(20, 40, 60, 80), ids: DataFrame | None = None) -> DataFrame:
    """n windows of each share of the timeline, with ``pct``; qid runs over all of them. ``ids``: a window of each share for each of a table's ids instead."""
    if ids is None:
        q = spark.range(0, n * len(percents)).withColumnRenamed("id", "i")
        q = q.withColumn("pct", F.element_at(F.array(*map(F.lit, percents)), (F.floor(F.col("i") / n) + 1).cast("int")))
    else:
        q = _asked(spark, n, ids).select("qid", F.posexplode(F.array(*map(F.lit, percents))).alias("at", "pct"))
        q = q.select((F.col("qid") * len(percents) + F.col("at")).alias("i"), "pct")
    q = q.withColumn("len", F.floor(F.col("pct") * F.lit(t_max) / 100)).withColumn("qid", F.col("i") + 1)
    q = q.withColumn("ts", 1 + dice(F.col("qid"), 15485863, 32452843, F.lit(t_max) - F.col("len")))
    return q.select("qid", F.col("ts").cast("int").alias("ts"), (F.col("ts") + F.col("len")).cast("int").alias("te"), "pct")


def mixed_windows(spark, n: int, t_max: int, short_share: int = 80, short_pct: int = 5, ids: DataFrame | None = None) -> DataFrame:
    """A skewed mix: ``short_share`` per cent of the windows are at most ``short_pct`` per cent of the timeline. ``ids``: a window for each of a table's ids."""
    q = _asked(spark, n, ids)
    cap = F.greatest(F.lit(1), F.floor(F.lit(t_max * short_pct / 100)).cast("long"))
    q = q.withColumn("len", dice(F.col("qid"), 7919, 104729, F.when(F.pmod(F.col("qid"), F.lit(100)) < short_share, cap).otherwise(F.lit(t_max).cast("long"))))
    q = q.withColumn("ts", 1 + dice(F.col("qid"), 15485863, 32452843, F.lit(t_max) - F.col("len")))
    return q.select("qid", F.col("ts").cast("int").alias("ts"), (F.col("ts") + F.col("len")).cast("int").alias("te"))


def all_windows(spark, t_max: int) -> DataFrame:
    q = spark.range(1, t_max + 1).select(F.col("id").alias("ts"), F.explode(F.sequence(F.col("id"), F.lit(t_max).cast("long"))).alias("te"))
    return q.select((F.col("ts") * (t_max + 1) + F.col("te")).alias("qid"), F.col("ts").cast("int").alias("ts"), F.col("te").cast("int").alias("te"))


def sample_edges(edges: DataFrame, percent: int, step: int = 7919, shift: int = 104729) -> DataFrame:
    """A share of the static edges with all their contacts, by integer dice of the ends: the same edges at every run and in any SQL engine."""
    roll = F.pmod(F.pmod(F.col("u"), F.lit(1 << 20)) * step + F.pmod(F.col("v"), F.lit(1 << 20)) * shift, F.lit(100))
    return edges.filter(roll < percent)
