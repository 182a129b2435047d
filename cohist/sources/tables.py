"""Temporal graphs built on the given tables."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.scalar import day_tick, hour_tick, month_tick, quarter_tick
from ..operators.graph import canonical, discretise, lag_in_buckets

GRAPHS = ("trade", "copart", "cosupp", "handoff", "handoff_raw", "coactive", "nation", "regions", "pagelink")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _orders(spark, d):
    return table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate")


def _lines(spark, d, *cols):
    return table(spark, d, "lineitem").select("l_orderkey", *cols)


def trade(spark, d):
    j = _orders(spark, d).join(_lines(spark, d, "l_suppkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    return canonical(j.select(F.col("o_custkey").alias("u"), (-1 - F.col("l_suppkey")).alias("v"), day_tick("o_orderdate").alias("t")), "trade")


def _co(spark, d, column, graph):
    own = _lines(spark, d, column).distinct()
    pair = own.select("l_orderkey", F.col(column).alias("u")).join(own.select("l_orderkey", F.col(column).alias("v")), "l_orderkey").filter("u < v")
    j = pair.join(_orders(spark, d), F.col("l_orderkey") == F.col("o_orderkey"))
    return canonical(j.select("u", "v", day_tick("o_orderdate").alias("t")), graph)


def copart(spark, d):
    return _co(spark, d, "l_partkey", "copart")


def cosupp(spark, d):
    return _co(spark, d, "l_suppkey", "cosupp")


def _handoffs(spark, d):
    e = table(spark, d, "events").select("event_id", "ts", "user_id", "event_type").withColumn("day", F.to_date("ts"))
    e = lag_in_buckets(e, "user_id", "event_type", "day", ["ts", "event_id"])
    return e.filter("previous is not null and previous <> user_id").select(F.col("previous").alias("u"), F.col("user_id").alias("v"), "ts")


def handoff(spark, d):
    return canonical(_handoffs(spark, d).withColumn("t", hour_tick("ts")), "handoff")


def handoff_raw(spark, d):
    rows, _ = discretise(_handoffs(spark, d), "ts", F.to_date("ts"))
    return canonical(rows, "handoff_raw")


def coactive(spark, d):
    e = table(spark, d, "events").select("user_id", "event_type", hour_tick("ts").alias("t")).distinct()
    pair = e.select("event_type", "t", F.col("user_id").alias("u")).join(e.select("event_type", "t", F.col("user_id").alias("v")), ["event_type", "t"]).filter("u < v")
    return canonical(pair, "coactive")


def coactive_cliques(spark, d) -> DataFrame:
    """(t, clique, v): who is active in which hour by which event type; all that share both are linked in ``coactive``."""
    e = table(spark, d, "events").select(hour_tick("ts").alias("t"), F.col("event_type").alias("clique"), F.col("user_id").cast("long").alias("v"))
    return e.dropna().distinct()


def coactive_thin(spark, d, k: int) -> DataFrame:
    """``coactive`` with the same components (k = 1), and the same j-cores and connected j-cores for all j up to k, in every window.

    Who is active in one hour by one event type is a clique. In a clique of more than k each member keeps its links with the first k: all of
    k + 1 or more still have k neighbours in one piece, so they are in the core of every window with that hour, as before, and no other vertex had
    any of these links. Cliques of at most k keep all. A clique of m has k m links at most instead of m (m - 1) / 2.
    """
    e = table(spark, d, "events").select("user_id", "event_type", hour_tick("ts").alias("t")).distinct()
    e = e.withColumn("place", F.row_number().over(Window.partitionBy("event_type", "t").orderBy("user_id")))
    first = e.filter(F.col("place") <= k).select("event_type", "t", F.col("user_id").alias("u"), F.col("place").alias("before"))
    pair = first.join(e.select("event_type", "t", F.col("user_id").alias("v"), "place"), ["event_type", "t"]).filter("before < place")
    return canonical(pair, "coactive")


def _nations(spark, d, *cols):
    c = table(spark, d, "customer").select("c_custkey", "c_nationkey")
    s = table(spark, d, "supplier").select("s_suppkey", "s_nationkey")
    j = _orders(spark, d).join(_lines(spark, d, "l_suppkey", *cols), F.col("o_orderkey") == F.col("l_orderkey"))
    return j.join(c, F.col("o_custkey") == F.col("c_custkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey"))


def nation(spark, d):
    return canonical(_nations(spark, d).select(F.col("c_nationkey").alias("u"), (100 + F.col("s_nationkey")).alias("v"), month_tick("o_orderdate").alias("t")), "nation")


def regions(spark, d):
    """Prompt trade between the regions of customers and suppliers: lines shipped within a week of their order. A graph of ten vertices at any scale."""
    home = table(spark, d, "nation").select("n_nationkey", F.col("n_regionkey").cast("long").alias("region"))
    j = _nations(spark, d, "l_shipdate").filter(F.datediff("l_shipdate", "o_orderdate").between(0, 7))
    j = j.join(home.select(F.col("n_nationkey").alias("c_nationkey"), F.col("region").alias("u")), "c_nationkey")
    j = j.join(home.select(F.col("n_nationkey").alias("s_nationkey"), (100 + F.col("region")).alias("v")), "s_nationkey")
    return canonical(j.select("u", "v", quarter_tick("o_orderdate").alias("t")), "regions")


def pagelink(spark, d):
    """Host of a page to each path it refers to; names become ids by a hash of 31 bits per side."""
    p = table(spark, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1))).alias("path"))
    ident = lambda c: F.crc32(F.col(c).cast("binary"))
    return canonical(p.filter("host is not null").select(ident("host").alias("u"), (-1 - ident("path")).alias("v"), (F.col("page_id") + 1).alias("t")), "pagelink")


def openorder(spark, d) -> DataFrame:
    """Interval edges (graph, u, v, a, b): months from order to shipping, either way round."""
    j = _orders(spark, d).join(_lines(spark, d, "l_suppkey", "l_shipdate"), F.col("o_orderkey") == F.col("l_orderkey"))
    a, b = month_tick("o_orderdate"), month_tick("l_shipdate")
    return j.select(F.lit("openorder").alias("graph"), (-1 - F.col("l_suppkey")).alias("u"), F.col("o_custkey").alias("v"), F.least(a, b).alias("a"), F.greatest(a, b).alias("b")).distinct()


def similar(spark, d, nearest: int = 5, tile: int = 512) -> DataFrame:
    """Each vector to its most similar earlier ones; tiles of vectors meet in pairs and pass on their best only."""
    e = table(spark, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x")).withColumn("tile", F.floor(F.col("vec_id") / tile))
    last = e.agg(F.max("tile")).first()[0] or 0
    left = e.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("tile")))).withColumn("late", F.lit(True))
    right = e.withColumn("other", F.explode(F.sequence(F.col("tile"), F.lit(last)))).select("vec_id", "x", F.col("other").alias("tile"), F.col("tile").alias("other"), F.lit(False).alias("late"))

    def best(p: pd.DataFrame) -> pd.DataFrame:
        a, b = p[p.late], p[~p.late]
        if not len(a) or not len(b):
            return pd.DataFrame({"v": [], "u": [], "s": []}).astype({"v": "int64", "u": "int64", "s": "float64"})
        unit = lambda z: (m := np.array(z.tolist())) / np.linalg.norm(m, axis=1, keepdims=True)
        s = unit(a.x) @ unit(b.x).T
        ia, ib = a.vec_id.to_numpy(), b.vec_id.to_numpy()
        s[ib[None, :] >= ia[:, None]] = -np.inf
        order = np.lexsort((np.broadcast_to(ib, s.shape), -s), axis=1)[:, :nearest]
        rows = np.repeat(np.arange(len(ia)), order.shape[1])
        out = pd.DataFrame({"v": ia[rows], "u": ib[order.ravel()], "s": s[rows, order.ravel()]})
        return out[np.isfinite(out.s)]

    pairs = left.select("vec_id", "x", "tile", "other", "late").unionByName(right).groupBy("tile", "other").applyInPandas(best, "v long, u long, s double")
    rank = F.row_number().over(Window.partitionBy("v").orderBy(F.desc(F.round("s", 9)), "u"))
    return canonical(pairs.withColumn("rank", rank).filter(F.col("rank") <= nearest).select("u", "v", (F.col("v") + 1).alias("t")), "similar")


def graph(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return {f.__name__: f for f in (trade, copart, cosupp, handoff, handoff_raw, coactive, nation, regions, pagelink, similar)}[name](spark, sf_dir)
