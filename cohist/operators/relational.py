"""Relational operators around the methods: range and as-of joins, top-k, reports, set differences."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def range_join(points: DataFrame, ranges: DataFrame, at: str, lo: str, hi: str, block: int = 64, hint: str | None = None) -> DataFrame:
    """Points within closed ranges, as an equi-join on blocks of the axis and a residual comparison; a wide range is in all of its blocks.

    ``hint``: ``merge``, ``shuffle_hash`` or ``broadcast`` for the ranges, where the optimizer's choice is not wanted.
    """
    p = points.withColumn("block", F.floor(F.col(at) / block))
    r = ranges.withColumn("block", F.explode(F.sequence(F.floor(F.col(lo) / block), F.floor(F.col(hi) / block))))
    return p.join(r.hint(hint) if hint else r, "block").filter(F.col(at).between(F.col(lo), F.col(hi))).drop("block")


def asof_join(left: DataFrame, right: DataFrame, by: list[str], at: str, value: str, direction: str = "backward") -> DataFrame:
    """``value`` of the last row of ``right`` at or before each row of ``left`` (``forward``: the next at or after), within ``by``.

    Both sides share one sort: rows are ordered by time, right rows first at a tie, and the last value seen is carried.
    """
    a = left.withColumn("side", F.lit(1)).withColumn(value, F.lit(None).cast(dict(right.dtypes)[value]))
    b = right.select(*by, at, value).withColumn("side", F.lit(0))
    both = a.unionByName(b, allowMissingColumns=True)
    order = [F.col(at), F.col("side")] if direction == "backward" else [F.desc(at), F.col("side")]
    w = Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(w)).filter("side = 1").drop("side")


def top_sets(members: DataFrame, n: int) -> DataFrame:
    """(qid, comp, size, rank): the largest sets of each window."""
    size = members.groupBy("qid", "comp").agg(F.count(F.lit(1)).alias("size"))
    rank = F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("size"), "comp"))
    return size.withColumn("rank", rank).filter(F.col("rank") <= n)


def sets(members: DataFrame) -> DataFrame:
    """(qid, comp, size, vertices)."""
    return members.groupBy("qid", "comp").agg(F.count(F.lit(1)).alias("size"), F.array_sort(F.collect_set("v")).alias("vertices"))


def churn(members: DataFrame, first: int, second: int) -> DataFrame:
    """(v, change) between two windows: who is in a set of one only."""
    a, b = (members.filter(F.col("qid") == q).select("v").distinct() for q in (first, second))
    return a.exceptAll(b).withColumn("change", F.lit("left")).unionByName(b.exceptAll(a).withColumn("change", F.lit("joined")))


def rolling_edges(edges: DataFrame, width: int) -> DataFrame:
    """(t, active): edges of the last ``width`` ticks, from counts per tick by a range frame."""
    per = edges.groupBy("graph", "t").agg(F.count(F.lit(1)).alias("n"))
    return per.select("graph", "t", F.sum("n").over(Window.partitionBy("graph").orderBy("t").rangeBetween(-width + 1, 0)).alias("active"))


def report_rollup(rows: DataFrame, keys: list[str], value: str) -> DataFrame:
    return rows.rollup(*keys).agg(F.count(F.lit(1)).alias("n"), F.sum(value).alias("total"))


def report_cube(rows: DataFrame, keys: list[str], value: str) -> DataFrame:
    return rows.cube(*keys).agg(F.count(F.lit(1)).alias("n"), F.sum(value).alias("total"))


def pivot_report(rows: DataFrame, key: str, column: str, values: list, measure: str) -> DataFrame:
    return rows.groupBy(key).pivot(column, values).agg(F.sum(measure))
