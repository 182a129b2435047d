"""Schemas of the engine's tables and the checks on entry."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

EDGE = "graph string, u long, v long, t int"
INTERVAL_EDGE = "graph string, u long, v long, a int, b int"
WINDOW = "qid long, ts int, te int"
LINK = "k int, u long, v long, t1 int, t2 int"
FOREST = LINK + ", tau int"
MEMBER = "qid long, v long, comp long"
#: Expiry of links that are still in the forest.
LIVE = 2**31 - 1


class GraphError(ValueError):
    """Input that breaks an invariant of the data model."""


def require(df: DataFrame, *columns: str) -> DataFrame:
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise GraphError(f"columns {missing} are missing; there are {df.columns}")
    return df


#: Rows of a question (windows, pairs) that one call may broadcast: with its tree nodes and blocks (about 30 rows) a kilobyte a window.
MAX_BATCH = 50_000


def batch(rows: DataFrame) -> DataFrame:
    """The question to be broadcast where it is small; a larger one is joined as it is, by shuffle on the same keys."""
    return F.broadcast(rows) if rows.limit(MAX_BATCH + 1).count() <= MAX_BATCH else rows
