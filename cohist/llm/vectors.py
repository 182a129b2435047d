"""Vector rows in bounded blocks: what exact search and approximate search share.

A search goes over all candidates once per block of queries. A block has at most ``BLOCK_QUERIES`` queries and is sent to the workers
as one packed array, so what is sent has a fixed bound whatever the number of queries; more queries mean more passes.
Each task returns its best candidates per query (never more than it needs for a whole result) and a second step ranks them.

Defined cases (both searches): vectors that are null, hold a null or a non-finite component, or differ in length from the
most common length take no part, as do rows with a null id; rows that share an id are candidates each, and as a query that id counts once (the smallest
vector); candidates never include rows with the query's own id; ties go to the smaller id; empty tables give an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BLOCK_QUERIES = 8192
TILE = 4096
RESULT = "query_id long, vec_id long, score {kind}"


def valid(rows: DataFrame, id_col: str = "vec_id", column: str = "embedding") -> DataFrame:
    """(vec_id long, x array<double>) of the rows that take part."""
    x = F.col(column).cast("array<double>")
    sound = F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))
    rows = rows.select(F.col(id_col).cast("long").alias("vec_id"), x.alias("x")).filter(F.col("vec_id").isNotNull() & F.col("x").isNotNull() & (F.size("x") > 0) & sound)
    width = rows.groupBy(F.size("x").alias("n")).count().orderBy(F.desc("count"), "n").first()
    return rows.filter(F.size("x") == (width["n"] if width else 0))


def matrix(column: pa.Array) -> np.ndarray:
    """The rows of a list column, all of one length, as a matrix."""
    n = len(column)
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(n, -1) if n else flat.reshape(0, 0)


def query_blocks(queries: DataFrame, size: int = BLOCK_QUERIES):
    """Blocks (ids, matrix) of the queries (vec_id, x), in the order of their ids; each is fetched by itself."""
    last = None
    while True:
        rest = queries if last is None else queries.filter(F.col("vec_id") > last)
        got = rest.groupBy("vec_id").agg(F.min("x").alias("x")).orderBy("vec_id").limit(size).toArrow()
        if not got.num_rows:
            return
        ids = got.column(0).to_numpy()
        last = int(ids[-1])
        yield ids, matrix(got.column(1).combine_chunks())
        if got.num_rows < size:
            return


def tiles(batches, size: int = TILE, first: int = TILE):
    """(ids, matrix) of at most ``size`` rows; the first tile has ``first``, and each is up to twice the one before."""
    for batch in batches:
        at = 0
        while at < batch.num_rows:
            part = batch.slice(at, first)
            yield part.column(0).to_numpy(), matrix(part.column(1))
            at, first = at + first, min(size, 2 * first)


class Best:
    """The k best candidates of each query so far: by score, then by smaller id."""

    def __init__(self, queries: int, k: int, dtype):
        self.k = k
        self.low = np.iinfo(np.int64).min if dtype == np.int64 else -np.inf
        self.scores = np.full((queries, k), self.low, dtype)
        self.ids = np.full((queries, k), -1, np.int64)
        self.filled = np.zeros(queries, np.int64)

    def floor(self) -> np.ndarray:
        """Scores below this cannot enter."""
        return self.scores[:, -1]

    def offer(self, query: np.ndarray, ids: np.ndarray, scores: np.ndarray) -> None:
        """Pairs (query, candidate, score), in any order."""
        if not len(query):
            return
        keep = (scores >= self.scores[query, -1]) | (self.filled[query] < self.k)
        query, ids, scores = query[keep], ids[keep], scores[keep]
        touched = np.unique(query)
        if not len(touched):
            return
        old = np.arange(self.k)[None, :] < self.filled[touched][:, None]
        q = np.concatenate([query, np.repeat(touched, old.sum(1))])
        c = np.concatenate([ids, self.ids[touched][old]])
        s = np.concatenate([scores, self.scores[touched][old]])
        by = np.lexsort((c, -s, q))
        q, c, s = q[by], c[by], s[by]
        rank = np.arange(len(q)) - np.searchsorted(q, q)
        top = rank < self.k
        self.scores[q[top], rank[top]] = s[top]
        self.ids[q[top], rank[top]] = c[top]
        self.filled[touched] = np.minimum(self.k, np.bincount(np.searchsorted(touched, q), minlength=len(touched)))

    def batch(self, query_ids: np.ndarray) -> pa.RecordBatch:
        rows, cols = np.nonzero(np.arange(self.k)[None, :] < self.filled[:, None])
        arrays = [query_ids[rows], self.ids[rows, cols], self.scores[rows, cols]]
        return pa.RecordBatch.from_arrays([pa.array(a) for a in arrays], names=["query_id", "vec_id", "score"])


def ranked(parts: list[DataFrame], k: int, empty: DataFrame) -> DataFrame:
    """The k best of each query over what all tasks returned."""
    found = parts[0] if parts else empty
    for p in parts[1:]:
        found = found.unionByName(p)
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
