"""Exact top-k by inner product of integer vectors, pruned by multi-resolution segment statistics.

A vector is cut into 1, 4, 16, 32 and 48 segments; of each segment the mean and the deviation are kept. For two vectors the squared distance
is at least the sum over segments of length x ((difference of means)^2 + (difference of deviations)^2). With the exact norms this bounds the inner
product from above, (|q|^2 + |c|^2 - bound) / 2. Candidates of a tile are held against the k-th best score so far, coarse resolutions
first; only the survivors of one resolution meet the next, and survivors of all get exact scores, so no true result is lost. Tiles begin small,
so that the best scores are good ones early. For vectors with independent directions the coarse levels exclude little and the fine ones nearly all
(``survivors`` reports the shares; README has them). Bounds are
floating-point numbers and are widened by a relative margin before they exclude anything.

Components are floor(``scale`` x component); scores are exact integers (64-bit; components so large that a sum passes 2^53 are summed in integers).
Other defined cases: see ``vectors``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .vectors import RESULT, Best, query_blocks, ranked, tiles, valid

K = 10
SCALE = 1024
QUERY_STEP = 100
#: Rows of a task's first tile.
FIRST_TILE = 256
LEVELS = (1, 4, 16, 32, 48)
#: Share of pairs above which bounds of whole tiles are cheaper than those of single pairs.
DENSE = 0.05


def segment_statistics(x: np.ndarray, segments: int) -> np.ndarray:
    """Root-length-weighted means and deviations per segment: the bound on the inner product of two rows is that of these rows."""
    cuts = [x.shape[1] * i // segments for i in range(segments + 1)]
    out = []
    for a, b in zip(cuts, cuts[1:]):
        if a < b:
            part = x[:, a:b].astype(np.float64)
            out.append(part.mean(1) * np.sqrt(b - a))
            if b - a > 1:  # one number does not deviate
                out.append(part.std(1) * np.sqrt(b - a))
    return np.stack(out, 1)


def distance_bound(q: np.ndarray, c: np.ndarray, segments: int) -> np.ndarray:
    """Lower bound of squared distances between rows, from segment statistics alone."""
    a, b = segment_statistics(q, segments), segment_statistics(c, segments)
    return np.maximum(0, (a**2).sum(1)[:, None] + (b**2).sum(1)[None, :] - 2 * a @ b.T)


def _exact(q: np.ndarray, c: np.ndarray, at_q: np.ndarray, at_c: np.ndarray, small: bool) -> np.ndarray:
    out = np.empty(len(at_q), np.int64)
    for i in range(0, len(at_q), 1 << 16):
        a, b = q[at_q[i : i + (1 << 16)]], c[at_c[i : i + (1 << 16)]]
        out[i : i + (1 << 16)] = np.einsum("ij,ij->i", a, b).astype(np.int64) if small else (a.astype(np.int64) * b.astype(np.int64)).sum(1)
    return out


def search_block(ids: np.ndarray, q: np.ndarray, batches, k: int, levels=LEVELS, tally: dict[int, int] | None = None):
    """Best candidates of every query among the rows of a task. ``tally``: counts of the pairs (0) and of those that are left after each level."""
    best = Best(len(ids), k, np.int64)
    levels = [s for s in levels if s < q.shape[1]] or [1]
    own = [segment_statistics(q, s) for s in levels]
    norm = (q**2).sum(1)
    biggest = np.abs(q).max(initial=0)
    for cand, c in tiles(batches, first=FIRST_TILE):
        small = biggest * np.abs(c).max(initial=0) * q.shape[1] < 2**53
        alive = ids[:, None] != cand[None, :]
        floor = np.where(best.filled < k, -np.inf, best.floor().astype(np.float64))
        if not np.isfinite(floor).any() and small:
            # Nothing to hold candidates against yet.
            whole = q @ c.T
            if len(cand) > k:
                own_kth = np.partition(np.where(alive, whole, -np.inf), len(cand) - k, axis=1)[:, [len(cand) - k]]
                alive &= whole >= own_kth
            a, b = np.nonzero(alive)
            best.offer(a, cand[b], whole[a, b].astype(np.int64))
            continue
        margin = 1e-9 * (norm[:, None] + (c**2).sum(1)[None, :]) + 1e-6
        pairs = None
        count = lambda: len(pairs[0]) if pairs else int(alive.sum())
        if tally is not None:
            tally[0] = tally.get(0, 0) + count()
        for mine, segments in zip(own, levels):
            theirs = segment_statistics(c, segments)
            if pairs is None:
                # |q|^2 + |c|^2 - (lower bound of the squared distance), halved, is the product of the statistics.
                alive &= mine @ theirs.T + margin >= floor[:, None]
                if alive.mean() < DENSE:
                    pairs = np.nonzero(alive)
            else:
                a, b = pairs
                keep = np.einsum("ij,ij->i", mine[a], theirs[b]) + margin[a, b] >= floor[a]
                pairs = a[keep], b[keep]
            if tally is not None:
                tally[segments] = tally.get(segments, 0) + count()
        a, b = pairs or np.nonzero(alive)
        best.offer(a, cand[b], _exact(q, c, a, b, small))
    yield best.batch(ids)


def integers(rows: DataFrame, scale: int = SCALE) -> DataFrame:
    return valid(rows).select("vec_id", F.transform("x", lambda v: F.floor(v * F.lit(float(scale))).cast("double")).alias("x"))


def top_k(rows: DataFrame, k: int = K, scale: int = SCALE, query_step: int = QUERY_STEP) -> DataFrame:
    """(query_id, rank, vec_id, score): the k highest integer inner products of each row whose id ``query_step`` divides."""
    whole = integers(rows, scale)
    parts = []
    for ids, q in query_blocks(whole.filter(F.col("vec_id") % query_step == 0)):

        def run(batches, ids=ids, q=q):
            yield from search_block(ids, q, batches, k)

        parts.append(whole.mapInArrow(run, RESULT.format(kind="long")))
    return ranked(parts, k, whole.select(F.col("vec_id").alias("query_id"), "vec_id", F.lit(0).cast("long").alias("score")).limit(0))


def survivors(rows: DataFrame, k: int = K, scale: int = SCALE, query_step: int = QUERY_STEP) -> DataFrame:
    """(segments, pairs): pairs that were held against a score (segments 0) and that were left after each level, over the whole search."""
    whole = integers(rows, scale)
    out = None
    for ids, q in query_blocks(whole.filter(F.col("vec_id") % query_step == 0)):

        def run(batches, ids=ids, q=q):
            tally: dict[int, int] = {}
            list(search_block(ids, q, batches, k, tally=tally))
            yield pa.RecordBatch.from_arrays([pa.array(list(tally), pa.int32()), pa.array(list(tally.values()), pa.int64())], names=["segments", "pairs"])

        part = whole.mapInArrow(run, "segments int, pairs long")
        out = part if out is None else out.unionByName(part)
    return out.groupBy("segments").agg(F.sum("pairs").alias("pairs"))


ORACLE_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(1024 * CAST(x AS DOUBLE))) AS z FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NOT NULL AND isfinite(x))) = len(embedding)
), w AS (
  SELECT * FROM v WHERE len(z) = (SELECT len(z) FROM v GROUP BY len(z) ORDER BY count(*) DESC, len(z) LIMIT 1)
), q AS (
  SELECT vec_id AS query_id, min(z) AS y FROM w WHERE vec_id % 100 = 0 GROUP BY vec_id
), s AS (
  SELECT query_id, vec_id, CAST(list_inner_product(y, z) AS BIGINT) AS score FROM q JOIN w ON vec_id <> query_id
), r AS (
  SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 10
"""
