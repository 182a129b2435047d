"""Approximate nearest neighbours by inner product over an inverted multi-index.

Index. Each half of the vectors is quantised by itself (k-means, ``CENTROIDS`` per half, fitted on at most ``SAMPLE`` rows, chosen by a hash of
the id); every row goes to the cell of its centroid pair. The index is a table (cell, id, vector), parted by ranges of cells and sorted by cell.

Search. A query orders the centroids of each half by inner product and walks over pairs by decreasing sum with a heap, cell by cell, until
the cells seen hold its share of the rows. Rows of those cells are reranked by exact inner products, a cell at a time for all queries that reached
it. Cell sizes (at most ``CENTROIDS`` squared numbers) are all that the driver gathers.

The share is fitted too: for sample queries, the share at which their true neighbours within the sample are reached gives the quantile
``RECALL_GOAL``. Neighbours within a sample are further away than those among all rows, so this errs on the safe side. For vectors
without structure (independent directions) the share is large; it falls as vectors cluster. ``recall`` measures against brute force.

Other defined cases: see ``vectors``; zero vectors take no part.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written
from .vectors import RESULT, Best, matrix, query_blocks, ranked, valid

K = 20
QUERY_STEP = 20
CENTROIDS = 16
SAMPLE = 6000
SAMPLE_QUERIES = 200
RECALL_GOAL = 0.97
STEPS = 12


def k_means(x: np.ndarray, k: int, steps: int = STEPS, seed: int = 5) -> np.ndarray:
    r = np.random.default_rng(seed)
    k = min(k, len(x))
    c = x[r.choice(len(x), k, replace=False)].copy()
    for _ in range(steps):
        near = nearest(x, c)
        n = np.bincount(near, minlength=k)
        sums = np.zeros_like(c)
        np.add.at(sums, near, x)
        c = np.where(n[:, None] > 0, sums / np.maximum(n, 1)[:, None], c)
    return c


def nearest(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    return ((c**2).sum(1)[None, :] - 2 * x @ c.T).argmin(1)


def cells_of(x: np.ndarray, halves: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    cut = halves[0].shape[1]
    return nearest(x[:, :cut], halves[0]) * len(halves[1]) + nearest(x[:, cut:], halves[1])


def walk(q: np.ndarray, halves: tuple[np.ndarray, np.ndarray], sizes: np.ndarray, budget: float) -> list[int]:
    """Cells in the order of decreasing summed inner product, until they hold ``budget`` rows."""
    cut = halves[0].shape[1]
    a, b = halves[0] @ q[:cut], halves[1] @ q[cut:]
    by_a, by_b = np.argsort(-a, kind="stable"), np.argsort(-b, kind="stable")
    heap, seen, out, held = [(-(a[by_a[0]] + b[by_b[0]]), 0, 0)], {(0, 0)}, [], 0
    while heap and held < budget:
        _, i, j = heapq.heappop(heap)
        cell = int(by_a[i] * len(b) + by_b[j])
        if sizes[cell]:
            out.append(cell)
            held += int(sizes[cell])
        for i2, j2 in ((i + 1, j), (i, j + 1)):
            if i2 < len(a) and j2 < len(b) and (i2, j2) not in seen:
                seen.add((i2, j2))
                heapq.heappush(heap, (-(a[by_a[i2]] + b[by_b[j2]]), i2, j2))
    return out


class Index:
    def __init__(self, rows: DataFrame, halves, sizes: np.ndarray, share: float):
        self.rows, self.halves, self.sizes, self.share = rows, halves, sizes, share


def _fitted_share(x: np.ndarray, halves, k: int, goal: float) -> float:
    """Share of rows that reaches ``goal`` of the true neighbours within the sample."""
    cell = cells_of(x, halves)
    sizes = np.bincount(cell, minlength=len(halves[0]) * len(halves[1]))
    reached = []
    for i in range(0, len(x), max(1, len(x) // SAMPLE_QUERIES)):
        scores = x @ x[i]
        scores[i] = -np.inf
        true = np.argsort(-scores, kind="stable")[: min(k, len(x) - 1)]
        order = walk(x[i], halves, sizes, np.inf)
        upto = np.cumsum(sizes[order]) / len(x)
        place = {c: n for n, c in enumerate(order)}
        reached += [upto[place[c]] for c in cell[true]]
    return float(min(1.0, np.quantile(reached, goal) + 0.01)) if reached else 1.0


def build(rows: DataFrame, k: int = K, centroids: int = CENTROIDS, sample: int = SAMPLE, goal: float = RECALL_GOAL) -> Index:
    """Fit on a bounded sample, then index every row."""
    sound = valid(rows).filter(F.exists("x", lambda v: v != 0))
    n = sound.count()
    dice = F.pmod(F.xxhash64(F.lit(17), "vec_id"), F.lit(1 << 40)) / float(1 << 40)
    near = sound.filter(dice < 1.5 * sample / n) if n > 10 * sample else sound
    taken = near.orderBy(dice, "vec_id", "x").limit(sample).toArrow()
    x = matrix(taken.column(1).combine_chunks()) if taken.num_rows else np.empty((0, 2))
    cut = max(1, x.shape[1] // 2)
    halves = (k_means(x[:, :cut], centroids), k_means(x[:, cut:], centroids)) if len(x) else (np.zeros((1, cut)), np.zeros((1, x.shape[1] - cut)))

    def assign(batches):
        for batch in batches:
            if batch.num_rows:
                cell = cells_of(matrix(batch.column(1)), halves)
                yield pa.RecordBatch.from_arrays([pa.array(cell, pa.int32()), *batch.columns], names=["cell", "vec_id", "x"])

    indexed = written(sound.mapInArrow(assign, "cell int, vec_id long, x array<double>").repartitionByRange("cell", "vec_id").sortWithinPartitions("cell"), "multi-index")
    sizes = np.zeros(len(halves[0]) * len(halves[1]), np.int64)
    for r in indexed.groupBy("cell").count().collect():  # at most one row per centroid pair
        sizes[r["cell"]] = r["count"]
    return Index(indexed, halves, sizes, _fitted_share(x, halves, k, goal) if len(x) else 1.0)


def search(index: Index, queries: DataFrame, k: int = K, share: float | None = None) -> DataFrame:
    """(query_id, rank, vec_id, score) of ``queries`` (vec_id, x)."""
    parts = []
    total = int(index.sizes.sum())
    budget = max((share or index.share) * total, 2 * k + 1)
    for ids, q in query_blocks(queries):
        visits: dict[int, list[int]] = {}
        for i in range(len(ids)):
            for cell in walk(q[i], index.halves, index.sizes, budget):
                visits.setdefault(cell, []).append(i)
        visits = {c: np.array(v, np.int32) for c, v in visits.items()}

        def run(batches, ids=ids, q=q, visits=visits):
            best = Best(len(ids), k, np.float64)
            for batch in batches:
                cells = batch.column(0).to_numpy()
                order = np.argsort(cells, kind="stable")
                cand, x, cells = batch.column(1).to_numpy()[order], matrix(batch.column(2))[order], cells[order]
                edges = np.flatnonzero(np.diff(cells, prepend=-1, append=-1))
                for a, b in zip(edges, edges[1:]):
                    who = visits.get(int(cells[a]))
                    if who is None:
                        continue
                    for lo in range(a, b, 2048):
                        part, own = x[lo : min(b, lo + 2048)], cand[lo : min(b, lo + 2048)]
                        scores = q[who] @ part.T
                        scores[ids[who][:, None] == own[None, :]] = -np.inf
                        # A product of matrices differs from the sum that counts in its last bits: the comparisons leave room for that.
                        room = 1e-12 * ((q[who] ** 2).sum(1)[:, None] + (part**2).sum(1)[None, :])
                        keep = scores + room >= best.floor()[who][:, None]
                        keep &= scores > -np.inf
                        if len(own) > k:
                            keep &= scores + 2 * room >= np.partition(scores, len(own) - k, axis=1)[:, [len(own) - k]]
                        i, j = np.nonzero(keep)
                        exact = np.einsum("ij,ij->i", q[who[i]], part[j])
                        best.offer(who[i], own[j], exact)
            yield best.batch(ids)

        # At most CENTROIDS squared cells; files are sorted by cell, so those that no query of the block reaches are not read.
        near = index.rows.filter(F.col("cell").isin(sorted(visits))) if len(visits) < int((index.sizes > 0).sum()) else index.rows
        parts.append(near.mapInArrow(run, RESULT.format(kind="double")))
    return ranked(parts, k, index.rows.select(F.col("vec_id").alias("query_id"), "vec_id", F.lit(0.0).alias("score")).limit(0))


def nearest_neighbours(rows: DataFrame, k: int = K, query_step: int = QUERY_STEP) -> DataFrame:
    """Index all rows and search for those whose id ``query_step`` divides."""
    index = build(rows, k)
    return search(index, index.rows.filter(F.col("vec_id") % query_step == 0).select("vec_id", "x"), k)


def brute_force(rows: DataFrame, k: int = K, query_step: int = QUERY_STEP) -> DataFrame:
    """The same result without an index: all rows are one cell that every query visits."""
    sound = valid(rows).filter(F.exists("x", lambda v: v != 0))
    whole = sound.select(F.lit(0).alias("cell"), "vec_id", "x")
    n = whole.count()
    first = whole.first()
    dim = len(first["x"]) if first else 2
    halves = (np.zeros((1, max(1, dim // 2))), np.zeros((1, dim - max(1, dim // 2))))
    return search(Index(whole, halves, np.array([n]), 1.0), whole.filter(F.col("vec_id") % query_step == 0).select("vec_id", "x"), k, 1.0)


def recall(found: DataFrame, true: DataFrame) -> float:
    """Share of the true neighbours that were found."""
    hit = true.join(found.select("query_id", "vec_id"), ["query_id", "vec_id"], "left_semi").count()
    return hit / max(1, true.count())
