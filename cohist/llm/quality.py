"""Quality classifier by co-training: a text view and a page-metadata view that teach each other, then vote.

Text view: shares of characters and of pairs of character classes, and statistics of words and lines, of the whole text. Metadata view: source and
language (hashed) and the stated length; it never reads the text. Each view is a logistic model. In a round each view labels
those of all unlabelled documents of which it is surest (both classes in the proportion of the labels) for the *other* view, and both learn
anew. Then each view is calibrated and the two are combined by a logistic model over held-back labels.

Features are made once and kept as a table (1.6 KB a document). In a round the workers score every unlabelled document by both views; the surest
``TAUGHT`` of each (an ordered limit for each class) come to the driver, no others. Labelled documents are a sample of about ``LABELLED`` by a hash of
the id. Labels of the ids with remainder ``HELD_OUT`` are never learned from. All documents are scored, on the workers.

Defined cases: a null or empty text has the features of an empty text; null metadata has features of its own; a label that is null is none, and
of several labels for an id the smallest counts; without labels of both classes every score is the share of good labels (0.5 without labels);
of equally sure documents the smaller ids teach; documents with a null id, and all rows but one of an id that repeats, do not teach; an empty table gives
an empty result; repeated rows get equal results; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import remainder, slices, text_bytes, word_hashes, words, written

LABELLED = 12_000
ROUNDS = 4
#: Pseudo-labels of a view in a round, at most.
TAUGHT = 750
#: Labelled ids that are broadcast at most.
MAX_LABELS = 1 << 20
HELD_OUT = (5, 2)
KEEP = 0.5
_CLASSES = np.full(256, 15, np.int64)
for _i, _group in enumerate((b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" ", b"\n\r", b"\t", b".", b",", b"!?", b"'\"`", b"-_", b"()[]{}<>", b"#$%&*@^~", b"|/\\+=", b":;")):
    _CLASSES[list(_group)] = _i
TEXT_WIDTH = 128 + 256 + 14
SOURCES, LANGS, LENGTHS = 256, 32, 20
META_WIDTH = SOURCES + LANGS + LENGTHS + 1


def text_features(arr: pa.Array) -> np.ndarray:
    """One row per text: log shares of bytes and class pairs, and statistics."""
    raw, offs = text_bytes(arr)
    out = np.zeros((len(arr), TEXT_WIDTH), np.float32)
    kind = _CLASSES[raw]
    _, starts, ends, row = words(arr)
    hashes = word_hashes(raw, starts, ends)
    first = np.searchsorted(row, np.arange(len(arr) + 1))
    for i in range(len(arr)):
        a, b = offs[i], offs[i + 1]
        if a == b:
            continue
        n = b - a
        own = raw[a:b]
        count = np.bincount(own, minlength=256)
        out[i, :128] = np.log1p(1000 * count[:128] / n)
        pairs = np.bincount(kind[a : b - 1] * 16 + kind[a + 1 : b], minlength=256) if n > 1 else np.zeros(256)
        out[i, 128:384] = np.log1p(1000 * pairs / n)
        w = slice(first[i], first[i + 1])
        size = ends[w] - starts[w]
        m = len(size)
        lines = np.diff(np.flatnonzero(np.concatenate([[True], own == 10, [True]])))
        out[i, 384:] = [
            np.log1p(n), np.log1p(m), size.mean() if m else 0, size.std() if m else 0, size.max(initial=0) ** 0.5,
            len(np.unique(hashes[w])) / m if m else 0, np.log1p(len(lines)), np.log1p(lines.mean()), np.log1p(lines.std()),
            count[65:91].sum() / n, count[48:58].sum() / n, count[128:].sum() / n, (hashes[w][1:] == hashes[w][:-1]).mean() if m > 1 else 0, 1,
        ]
    return out


def meta_features(source: np.ndarray, lang: np.ndarray, n_chars: np.ndarray) -> np.ndarray:
    """One row per document; ``source`` and ``lang`` are bucket numbers, ``n_chars`` is -1 where null."""
    out = np.zeros((len(source), META_WIDTH), np.float32)
    i = np.arange(len(source))
    out[i, source] = 1
    out[i, SOURCES + lang] = 1
    out[i, SOURCES + LANGS + np.where(n_chars < 0, 0, np.minimum(LENGTHS - 1, 1 + np.log2(np.maximum(n_chars, 1)).astype(int)))] = 1
    out[:, -1] = 1
    return out


class Logistic:
    """L2-regularised logistic regression on standardised features, by damped Newton steps; the last column is the constant."""

    def __init__(self, x: np.ndarray, y: np.ndarray, penalty: float = 3.0, steps: int = 25):
        self.mean, self.scale = x.mean(0), np.maximum(x.std(0), 1e-3)
        self.mean[-1], self.scale[-1] = 0, 1
        z = ((x - self.mean) / self.scale).astype(np.float64)
        self.w = np.zeros(x.shape[1])
        ridge = np.full(x.shape[1], penalty)
        ridge[-1] = 1e-6
        loss = np.inf
        for _ in range(steps):
            p = 1 / (1 + np.exp(-z @ self.w))
            grad = z.T @ (p - y) + ridge * self.w
            step = np.linalg.solve((z * (p * (1 - p) + 1e-6)[:, None]).T @ z + np.diag(ridge), grad)
            size = 1.0
            while size > 1e-4:
                w = self.w - size * step
                logit = z @ w
                now = np.logaddexp(0, logit).sum() - y @ logit + 0.5 * (ridge * w**2).sum()
                if now <= loss:
                    break
                size /= 2
            if not now < loss - 1e-6:
                break
            self.w, loss = w, now

    def logit(self, x: np.ndarray) -> np.ndarray:
        return ((x - self.mean) / self.scale) @ self.w


def _classes(n: int, share: float) -> tuple[int, int]:
    """Bad and good documents of n, in the proportion of the labels, one of each at least."""
    good = int(round(n * share))
    return max(1, n - good), max(1, good)


class ArrayPool:
    """Unlabelled documents in memory (ids ascending): the plain way, for comparison and small tables."""

    def __init__(self, ids: np.ndarray, text: np.ndarray, meta: np.ndarray):
        self.ids, self.text, self.meta, self.size = ids, text, meta, len(ids)

    def surest(self, models, used: list[set], n: int, share: float):
        """Per teacher (text features, metadata features, labels, ids) of the documents of which it is surest and that its pupil has not had."""
        out = []
        for teacher, (model, x) in enumerate(zip(models, (self.text, self.meta))):
            free = np.array([i not in used[1 - teacher] for i in self.ids.tolist()], bool)
            logit = np.where(free, model.logit(x), 0.0)
            bad, good = _classes(n, share)
            low, high = (np.lexsort((self.ids, side * logit))[:k] for side, k in ((1, bad), (-1, good)))
            low, high = low[logit[low] < 0], high[logit[high] > 0]
            rows = np.concatenate([low, high])
            by = np.argsort(rows, kind="stable")
            out.append((self.text[rows][by], self.meta[rows][by], np.concatenate([np.zeros(len(low)), np.ones(len(high))])[by], self.ids[rows][by]))
        return out


class TablePool:
    """The same over a table of features: scored on the workers, the surest fetched."""

    def __init__(self, rows: DataFrame):
        self.rows, self.size = rows, rows.select("doc_id").distinct().count()

    def surest(self, models, used: list[set], n: int, share: float):
        def run(batches):
            for batch in batches:
                t, m = unpacked(batch)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(models[0].logit(t)), pa.array(models[1].logit(m))], names=["doc_id", "by_text", "by_meta"])

        spark = self.rows.sparkSession
        logits = written(self.rows.mapInArrow(run, "doc_id long, by_text double, by_meta double").groupBy("doc_id").agg(F.min("by_text").alias("by_text"), F.min("by_meta").alias("by_meta")), "logits")
        chosen = []
        for teacher, column in enumerate(("by_text", "by_meta")):
            had = spark.createDataFrame([(i,) for i in used[1 - teacher]], "doc_id long")  # at most TAUGHT a round
            free = logits.join(F.broadcast(had), "doc_id", "left_anti")
            bad, good = _classes(n, share)
            low = free.filter(F.col(column) < 0).orderBy(column, "doc_id").limit(bad).select("doc_id").collect()
            high = free.filter(F.col(column) > 0).orderBy(F.desc(column), "doc_id").limit(good).select("doc_id").collect()
            chosen.append({r[0]: 0.0 for r in low} | {r[0]: 1.0 for r in high})
        ids = spark.createDataFrame([(i,) for i in chosen[0].keys() | chosen[1].keys()], "doc_id long")
        first = F.min(F.struct("source", "lang", "n_chars", "x")).alias("f")
        got = self.rows.join(F.broadcast(ids), "doc_id").groupBy("doc_id").agg(first).select("doc_id", "f.*").orderBy("doc_id").toArrow()
        have = got.column(0).to_numpy()
        t, m = unpacked(got.combine_chunks().to_batches()[0]) if len(have) else (np.zeros((0, TEXT_WIDTH), np.float32), np.zeros((0, META_WIDTH), np.float32))
        out = []
        for c in chosen:
            rows = np.flatnonzero([i in c for i in have.tolist()])
            out.append((t[rows], m[rows], np.array([c[i] for i in have[rows].tolist()]), have[rows]))
        return out


class CoTrained:
    def __init__(self, text: np.ndarray, meta: np.ndarray, y: np.ndarray, pool, rounds: int = ROUNDS, taught: int = TAUGHT):
        self.prior = float(y.mean()) if len(y) else 0.5
        self.ready = 0 < y.sum() < len(y) and len(y) >= 10
        if not self.ready:
            return
        held = np.arange(len(y)) % 5 == 4
        if not 0 < y[held].sum() < held.sum() or not 0 < y[~held].sum() < (~held).sum():
            held = np.zeros(len(y), bool)
        views, labels = (text[~held], meta[~held]), y[~held]
        share = float(labels.mean())
        extra, used = [[], []], [set(), set()]
        n = min(taught, max(10, pool.size // (4 * rounds)))
        for step in range(rounds + 1):
            self.models = [Logistic(np.vstack([v, *(e[view] for e in more)]), np.concatenate([labels, *(e[2] for e in more)])) for view, (v, more) in enumerate(zip(views, extra))]
            if step == rounds or not pool.size:
                break
            for teacher, given in enumerate(pool.surest(self.models, used, n, share)):
                extra[1 - teacher].append(given)
                used[1 - teacher] |= set(given[3].tolist())
        check = held if held.any() else ~held
        logits = [m.logit(v[check]) for m, v in zip(self.models, (text, meta))]
        one = np.ones(check.sum())
        self.calibrated = [Logistic(np.stack([v, one], 1).astype(np.float32), y[check], 0.1) for v in logits]
        both = np.stack([*[c.logit(np.stack([v, one], 1)) for c, v in zip(self.calibrated, logits)], one], 1)
        self.combined = Logistic(both.astype(np.float32), y[check], 0.1)

    def scores(self, text: np.ndarray, meta: np.ndarray) -> list[np.ndarray]:
        """Probabilities of being good: combined, text view, metadata view."""
        if not self.ready:
            return [np.full(len(text), self.prior)] * 3
        one = np.ones(len(text))
        each = [c.logit(np.stack([m.logit(v), one], 1)) for m, c, v in zip(self.models, self.calibrated, (text, meta))]
        return [1 / (1 + np.exp(-np.clip(v, -500, 500))) for v in (self.combined.logit(np.stack([*each, one], 1)), *each)]


def _inputs(docs: DataFrame) -> DataFrame:
    bucket = lambda c, n: F.when(F.col(c).isNull(), 0).otherwise(1 + F.pmod(F.xxhash64(c), F.lit(n - 1))).cast("int")
    chars = F.coalesce(F.col("n_chars").cast("long"), F.lit(-1)).alias("n_chars")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), bucket("source", SOURCES).alias("source"), bucket("lang", LANGS).alias("lang"), chars, "text")


FEATURES = "doc_id long, source int, lang int, n_chars long, x binary"


def features(docs: DataFrame) -> DataFrame:
    """(doc_id, source, lang, n_chars, x) of every document: the metadata as numbers and the packed features of the text."""

    def run(batches):
        for part in slices(batches, "text"):
            x = pa.array([r.tobytes() for r in text_features(part.column(4))], pa.binary())
            yield pa.RecordBatch.from_arrays([*part.columns[:4], x], names=["doc_id", "source", "lang", "n_chars", "x"])

    return _inputs(docs).mapInArrow(run, FEATURES)


def unpacked(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """Features of both views from rows of ``features``."""
    x = np.frombuffer(b"".join(batch.column(4).to_pylist()), np.float32).reshape(batch.num_rows, TEXT_WIDTH)
    return x, meta_features(*(batch.column(i).to_numpy() for i in (1, 2, 3)))


def _known(labels: DataFrame, label: str) -> DataFrame:
    """(doc_id, y): the labels that may be learned from."""
    own = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("y")).filter("doc_id is not null and y is not null")
    return own.filter(remainder("doc_id", HELD_OUT[0]) != HELD_OUT[1]).groupBy("doc_id").agg(F.min("y").alias("y"))


def fit(rows: DataFrame, labels: DataFrame, label: str = "quality", labelled: int = LABELLED, rounds: int = ROUNDS, taught: int = TAUGHT) -> CoTrained:
    """Learn from ``rows`` (of ``features``, stored) and their labels; all rows without a label are the pool."""
    dice = F.pmod(F.xxhash64(F.lit(29), "doc_id"), F.lit(1 << 40)) / float(1 << 40)
    own = _known(labels, label)
    # The sample is bounded by ``labelled`` (and its chance spread), whatever the size of the table.
    picked = own.filter(dice < labelled / max(own.count(), 1))
    got = rows.join(F.broadcast(picked), "doc_id").select(*rows.columns, "y").orderBy("doc_id", "x").toArrow().combine_chunks().to_batches()
    text, meta = unpacked(got[0]) if got else (np.zeros((0, TEXT_WIDTH), np.float32), np.zeros((0, META_WIDTH), np.float32))
    y = got[0].column(5).to_numpy().astype(np.float64) if got else np.zeros(0)
    any_label = labels.select(F.col("doc_id").cast("long").alias("doc_id")).filter("doc_id is not null").distinct()
    any_label = F.broadcast(any_label) if any_label.count() <= MAX_LABELS else any_label
    pool = rows.filter("doc_id is not null").join(any_label, "doc_id", "left_anti")
    return CoTrained(text, meta, y, TablePool(pool), rounds, taught)


def score(rows: DataFrame, model: CoTrained, keep: float = KEEP) -> DataFrame:
    """(doc_id, held_out, score, text_score, meta_score, keep) of every row of ``features``."""
    names = ["doc_id", "score", "text_score", "meta_score"]

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(np.asarray(s, np.float64)) for s in model.scores(*unpacked(batch)))], names=names)

    out = rows.mapInArrow(run, "doc_id long, score double, text_score double, meta_score double")
    return out.select("doc_id", (remainder("doc_id", HELD_OUT[0]) == HELD_OUT[1]).alias("held_out"), *names[1:], (F.col("score") >= keep).alias("keep"))


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    rows = written(features(docs), "quality-features")
    return score(rows, fit(rows, labels))
