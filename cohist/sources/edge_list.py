"""Edge lists as text, and edges in the file formats of Spark."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.graph import canonical
from ..schema import EDGE


def read_edge_list(spark: SparkSession, path: str, graph: str, order: tuple[int, int, int] = (0, 1, 2), comment: str = "#") -> DataFrame:
    """Lines ``u v t`` (any blanks between), as public collections have them."""
    parts = F.split(F.trim("value"), r"\s+")
    rows = spark.read.text(path).filter(~F.col("value").startswith(comment) & (F.trim("value") != ""))
    return canonical(rows.select(*[parts[i].cast("long").alias(c) for i, c in zip(order, "uvt")]), graph)


def write_edge_list(edges: DataFrame, path: str) -> None:
    edges.select(F.concat_ws(" ", "u", "v", "t").alias("value")).write.text(path)


def read(spark: SparkSession, path: str, kind: str) -> DataFrame:
    return spark.read.schema(EDGE).format(kind).load(path)


def write(edges: DataFrame, path: str, kind: str) -> None:
    edges.write.format(kind).save(path)
