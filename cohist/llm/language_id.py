"""Language identification by segmentation-marginalised unigrams over a fixed public piece vocabulary.

A language gives each piece a probability. The probability of a word is the sum, over all ways to cut it into pieces, of the
product of the pieces' probabilities, by a forward algorithm; a text is its words. Pieces are those of the vocabulary that are
made of letters, in lower case; a word starts with the vocabulary's word-start mark. A character without a piece has a small
probability in every language, so any word can be cut. Sums over long runs of letters are kept in range by powers that are taken out on the way, so a
run of any length is one word (``forward_long``).

Learning: expectation-maximisation on a bounded sample (``SAMPLE_DOCS`` documents per language, by a hash of the id; all of their
text). Word counts of the sample are a table; each round sums expected piece counts over it on the workers, and the driver gets
languages x pieces numbers. Shares of languages are counted over all training documents.

Scoring: words are found and hashed a slice of texts at a time, distinct words are scored once and kept in a bounded
cache, and texts add up the scores of all their words. ``score`` is the posterior probability of the language predicted.

Defined cases: an empty table gives an empty result; a text that is null or has no letter is ``und`` with score 0, as is any text if no language was learned; a text of any
length is read whole; ties go to the language first by code point; repeated rows get equal results; documents with null lang or null text
are not learned from; other columns are not inputs (and are kept by ``predict``, unless they clash with the names it adds, which win).
"""

from __future__ import annotations

import functools
import re

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import remainder, slices, text_bytes, word_hashes, written

SAMPLE_DOCS = 1500
ROUNDS = 4
#: Letters of a word whose sums stay in range as they are, letters after which long words are scaled, and numbers held for a batch of them.
UNIT = 32
RESCALE = 12
CELLS = 1 << 21
UNKNOWN = 1e-7
SMOOTHING = 0.05
HELD_OUT = (4, 2)
CACHE = 400_000
NO_LANGUAGE = "und"
_RUN = regex.compile(r"\p{L}+")
_LETTER = np.ones(256, bool)
_LETTER[:128] = [chr(c).isalpha() for c in range(128)]
_WORD_BATCH = 40_000


@functools.lru_cache(maxsize=2)
def piece_trie(model_file: str):
    """(sorted transition keys, their child nodes, piece of each node or -1, number of pieces, longest piece)."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=model_file)
    pieces = sorted({p.lower() for p in (model.id_to_piece(i) for i in range(model.get_piece_size())) if re.fullmatch("▁?[^\\W\\d_]*", p) and p})
    child: dict[int, int] = {}
    end = [-1]
    for number, piece in enumerate(pieces):
        node = 0
        for c in map(ord, piece):
            key = node << 21 | c
            if key not in child:
                child[key] = len(end)
                end.append(-1)
            node = child[key]
        end[node] = number
    keys = np.fromiter(sorted(child), np.int64, len(child))
    return keys, np.array([child[k] for k in keys.tolist()], np.int64), np.array(end, np.int64), len(pieces), max(map(len, pieces))


def _model_file(model_file: str | None) -> str:
    from cohist import _tokenizer_assets

    return model_file or _tokenizer_assets.path("piece_bpe_32k.model")


def units(word: str) -> list[str]:
    """The letter runs of a word, in lower case, with the word-start mark."""
    return ["▁" + run for run in _RUN.findall(word.lower())]


def _batches(found: list[str]):
    """(places, codes, sizes) of words in batches of bounded size, short words first; the long ones among themselves."""
    size = np.array([len(u) for u in found], np.int64)
    by = np.argsort(size, kind="stable")
    short = int(np.searchsorted(size[by], UNIT + 1, "right"))
    at = 0
    while at < len(by):
        if at < short:
            stop = min(short, at + _WORD_BATCH)
        else:  # as many as fit when each is as long as the longest
            fits = np.arange(1, len(by) - at + 1) * size[by[at:]] <= CELLS
            stop = at + max(1, int(fits.sum()))
        own = by[at:stop]
        width = int(size[own].max())
        wide = np.array([found[i] for i in own], dtype=f"U{width}")
        yield own, np.ascontiguousarray(wide).view(np.uint32).reshape(len(own), width).astype(np.int64), size[own]
        at = stop


def _matches(codes: np.ndarray, size: np.ndarray, trie, low: int = 0, high: int | None = None):
    """For each start (from ``low`` to before ``high``): (start, length, rows, pieces) of all pieces found there; piece -1 stands for a character without one."""
    keys, children, end, _, longest = trie
    for s in range(low, min(int(size.max()), high if high is not None else int(size.max()))):
        rows = np.flatnonzero(size > s)
        node = np.zeros(len(rows), np.int64)
        for n in range(1, longest + 1):
            inside = size[rows] >= s + n
            rows, node = rows[inside], node[inside]
            if not len(rows):
                break
            want = node << 21 | codes[rows, s + n - 1]
            at = np.minimum(np.searchsorted(keys, want), len(keys) - 1)
            hit = keys[at] == want
            if n == 1:
                piece = np.where(hit, end[children[at]], -1)
                yield s, n, rows, piece
            rows, node = rows[hit], children[at[hit]]
            if n > 1:
                piece = end[node]
                full = piece >= 0
                if full.any():
                    yield s, n, rows[full], piece[full]


def forward(codes: np.ndarray, size: np.ndarray, trie, p: np.ndarray):
    """(log probability per word and language, forward sums, matches). ``p`` has a last row for the character without a piece."""
    alpha = np.zeros((int(size.max()) + 1, len(size), p.shape[1]))
    alpha[0] = 1
    found = []
    for s, n, rows, piece in _matches(codes, size, trie):
        alpha[s + n][rows] += alpha[s][rows] * p[piece]
        found.append((s, n, rows, piece))
    return np.log(alpha[size, np.arange(len(size))]), alpha, found


def forward_long(codes: np.ndarray, size: np.ndarray, trie, p: np.ndarray, keep: bool = False):
    """(log probability per word and language, sums, logs taken out of them) for words of any length.

    Every ``RESCALE`` letters the sums from there on are divided by the present one, per word and language, and its logarithm is put aside. Only as many
    sums as the longest piece are held, unless all are asked for (``keep``).
    """
    n, k, longest, length = len(size), p.shape[1], trie[4], int(size.max())
    ring = length + 1 if keep else longest + 1
    alpha = np.zeros((ring, n, k))
    alpha[0] = 1
    out, logs, taken = np.zeros((n, k)), np.zeros((n, k)), []
    todo, step = _matches(codes, size, trie), None
    for s in range(length + 1):
        now = s % ring
        ended = np.flatnonzero(size == s)
        out[ended] = np.log(alpha[now][ended]) + logs[ended]
        if s % RESCALE == 0:
            if s:
                c = np.where((size >= s)[:, None], alpha[now], 1.0)
                for at in range(s, min(s + longest, length) + 1):
                    alpha[at % ring] /= c
                logs += np.log(c)
            taken.append(logs.copy() if keep else None)
        while s < length:
            step = step or next(todo, None)
            if step is None or step[0] != s:
                break
            _, m, rows, piece = step
            alpha[(s + m) % ring][rows] += alpha[now][rows] * p[piece]
            step = None
        if not keep:
            alpha[now] = 0
    return out, alpha, taken


def _expected_long(codes: np.ndarray, size: np.ndarray, counts: np.ndarray, trie, p: np.ndarray, out: np.ndarray) -> None:
    """Add the expected piece counts of long words to ``out``: backwards a stretch of ``RESCALE`` letters at a time, whose pieces are looked up again."""
    total, alpha, taken = forward_long(codes, size, trie, p, keep=True)
    n, k, longest, length = len(size), p.shape[1], trie[4], int(size.max())
    beta, logs = np.zeros((longest + 1 + RESCALE, n, k)), np.zeros((n, k))
    ring = len(beta)
    for block in range(length // RESCALE, -1, -1):
        low, high = block * RESCALE, min(length, (block + 1) * RESCALE)
        # All sums in sight are scaled by the one at the end of this stretch.
        if high < length:
            c = np.where((size > high)[:, None], beta[high % ring], 1.0)
            for at in range(high, min(high + longest, length) + 1):
                beta[at % ring] /= c
            logs += np.log(c)
        for s in range(low, high):
            beta[s % ring] = 0
        for s in range(low + 1, high + 1):
            beta[s % ring][size == s] = 1
        room = np.exp(taken[block] + logs - total) * counts
        for s, m, rows, piece in reversed(list(_matches(codes, size, trie, low, high))):
            flow = beta[(s + m) % ring][rows] * p[piece]
            np.add.at(out, piece, flow * alpha[s][rows] * room[rows])
            beta[s % ring][rows] += flow


def expected_counts(words: list[str], counts: np.ndarray, trie, p: np.ndarray) -> np.ndarray:
    """Expected number of each piece per language, for words seen ``counts[word, language]`` times."""
    out = np.zeros_like(p)
    for own, codes, size in _batches(words):
        c = counts[own]
        if size.max() > UNIT + 1:
            _expected_long(codes, size, c, trie, p, out)
            continue
        _, alpha, found = forward(codes, size, trie, p)
        beta = np.zeros_like(alpha)
        beta[size, np.arange(len(size))] = c / alpha[size, np.arange(len(size))]
        for s, n, rows, piece in reversed(found):
            flow = beta[s + n][rows] * p[piece]
            np.add.at(out, piece, flow * alpha[s][rows])
            beta[s][rows] += flow
    return out


def _distinct(arr: pa.Array):
    """(hashes of distinct words, their bytes, index per word, row per word) of a string array."""
    raw, offs = text_bytes(arr)
    solid = _LETTER[raw]
    first = np.zeros(len(raw) + 1, bool)
    first[offs] = True
    before, after = np.zeros(len(raw), bool), np.zeros(len(raw), bool)
    before[1:], after[:-1] = solid[:-1], solid[1:]
    starts = np.flatnonzero(solid & (~before | first[:-1]))
    ends = np.flatnonzero(solid & (~after | first[1:])) + 1
    row = np.searchsorted(offs, starts, "right") - 1
    hashes, at, back = np.unique(word_hashes(raw, starts, ends), return_index=True, return_inverse=True)
    return hashes, lambda i: raw[starts[at[i]] : ends[at[i]]].tobytes().decode("utf-8", "replace"), back, row


class Model:
    """Languages, their log shares and the piece probabilities (pieces + 1, languages)."""

    def __init__(self, languages: list[str], shares: np.ndarray, p: np.ndarray):
        self.languages, self.shares, self.p = languages, shares, p


def _word_counts(sample: DataFrame, languages: list[str]) -> DataFrame:
    index = {x: i for i, x in enumerate(languages)}

    def run(batches):
        for part in slices(batches, "text"):
            lang = np.array([index[x] for x in part.column(0).to_pylist()])
            hashes, word, back, row = _distinct(part.column(1))
            if not len(hashes):
                continue
            pair, n = np.unique(back * len(languages) + lang[row], return_counts=True)
            out: dict[tuple[int, str], int] = {}
            for i, k in zip(pair.tolist(), n.tolist()):
                for u in units(word(i // len(languages))):
                    out[i % len(languages), u] = out.get((i % len(languages), u), 0) + k
            if out:
                yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in out], pa.int32()), pa.array([k[1] for k in out]), pa.array(out.values(), pa.int64())], names=["lang", "word", "n"])

    return sample.select("lang", "text").mapInArrow(run, "lang int, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))


def fit(docs: DataFrame, sample_docs: int = SAMPLE_DOCS, rounds: int = ROUNDS, model_file: str | None = None) -> Model:
    """Learn from the rows with a language and a text. ``sample_docs``: documents per language whose words are counted (about; by hash of the id)."""
    known = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "lang", "text").filter("lang is not null and text is not null")
    total = known.groupBy("lang").count().orderBy(F.col("lang").cast("binary")).collect()  # one row per language
    languages = [r["lang"] for r in total]
    trie = piece_trie(_model_file(model_file))
    if not languages:
        return Model([], np.zeros(0), np.zeros((trie[3] + 1, 0)))
    n = np.array([r["count"] for r in total], float)
    dice = F.pmod(F.xxhash64(F.lit(3), F.coalesce("doc_id", F.lit(-1))), F.lit(1 << 40)) / float(1 << 40)
    share = F.create_map(*[F.lit(x) for lang, count in zip(languages, n) for x in (lang, sample_docs / count)])
    keep = dice < share[F.col("lang")]
    counted = written(_word_counts(known.filter(keep), languages), "language-words")
    k = len(languages)
    p = np.full((trie[3] + 1, k), 1.0 / trie[3])
    p[-1] = UNKNOWN

    def rounds_of(p):
        def run(batches):
            own = piece_trie(_model_file(model_file))
            total = np.zeros_like(p)
            for batch in batches:
                words, back = np.unique(np.array(batch.column(1).to_pylist(), dtype=object).astype(str), return_inverse=True)
                c = np.zeros((len(words), k))
                np.add.at(c, (back, batch.column(0).to_numpy()), batch.column(2).to_numpy())
                total += expected_counts(words.tolist(), c, own, p)
            piece, lang = np.nonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array(piece, pa.int32()), pa.array(lang, pa.int32()), pa.array(total[piece, lang])], names=["piece", "lang", "n"])

        return run

    for _ in range(rounds):
        rows = counted.mapInArrow(rounds_of(p), "piece int, lang int, n double").groupBy("piece", "lang").agg(F.sum("n").alias("n")).toArrow()
        c = np.zeros((trie[3] + 1, k))
        c[rows.column(0).to_numpy(), rows.column(1).to_numpy()] = rows.column(2).to_numpy()
        c = c[:-1].round(6) + SMOOTHING
        p = np.vstack([c / c.sum(0) * (1 - UNKNOWN), np.full((1, k), UNKNOWN)])
    return Model(languages, np.log(n / n.sum()), p)


class Scorer:
    """Log probabilities of words per language, with a bounded cache."""

    def __init__(self, model: Model, model_file: str):
        self.m, self.trie = model, piece_trie(model_file)
        self.keys, self.values = np.empty(0, np.uint64), np.empty((0, len(model.languages) + 1))

    def _new(self, words: list[str]) -> np.ndarray:
        cut = [units(w) for w in words]
        flat = [u for x in cut for u in x]
        owner = np.repeat(np.arange(len(words)), [len(x) for x in cut])
        out = np.zeros((len(words), len(self.m.languages) + 1))
        for own, codes, size in _batches(flat):
            logs = (forward if size.max() <= UNIT + 1 else forward_long)(codes, size, self.trie, self.m.p)[0]
            np.add.at(out, owner[own], np.column_stack([logs, np.ones(len(logs))]))
        return out

    def words(self, hashes: np.ndarray, word) -> np.ndarray:
        at = np.searchsorted(self.keys, hashes)
        known = np.zeros(len(hashes), bool)
        inside = at < len(self.keys)
        known[inside] = self.keys[at[inside]] == hashes[inside]
        out = np.empty((len(hashes), self.values.shape[1]))
        out[known] = self.values[at[known]]
        new = np.flatnonzero(~known)
        if len(new):
            out[new] = self._new([word(i) for i in new])
            if len(self.keys) + len(new) > CACHE:
                self.keys, self.values = hashes, out
            else:
                keys = np.concatenate([self.keys, hashes[new]])
                by = np.argsort(keys)
                self.keys, self.values = keys[by], np.concatenate([self.values, out[new]])[by]
        return out

    def texts(self, arr: pa.Array) -> tuple[list[str], np.ndarray]:
        k, n = len(self.m.languages), len(arr)
        hashes, word, back, row = _distinct(arr)
        each = self.words(hashes, word)
        sums = np.stack([np.bincount(row, each[back, i], n) for i in range(k + 1)], 1) if len(row) else np.zeros((n, k + 1))
        if not k:
            return [NO_LANGUAGE] * n, np.zeros(n)
        logit = sums[:, :k] + self.m.shares
        best = logit.argmax(1)
        score = 1 / np.exp(logit - logit.max(1, keepdims=True)).sum(1)
        seen = sums[:, k] > 0
        return [self.m.languages[b] if s else NO_LANGUAGE for b, s in zip(best, seen)], np.where(seen, score, 0.0)


def predict(docs: DataFrame, model: Model, model_file: str | None = None, text: str = "text", names: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """``docs`` with the predicted language and its posterior probability."""
    kept = [c for c in docs.columns if c not in names]

    def run(batches):
        scorer = Scorer(model, _model_file(model_file))
        for part in slices(batches, text):
            lang, score = scorer.texts(part.column(part.schema.get_field_index(text)))
            yield pa.RecordBatch.from_arrays([*part.columns, pa.array(lang, pa.string()), pa.array(score)], names=[*kept, *names])

    return docs.select(*kept).mapInArrow(run, docs.select(*kept).schema.add(names[0], "string").add(names[1], "double"))


def identify(docs: DataFrame, held_out: tuple[int, int] = HELD_OUT) -> DataFrame:
    """(doc_id, held_out, lang_pred, score): learn outside the held-out remainder, predict all."""
    model = fit(docs.filter(remainder("doc_id", held_out[0]) != held_out[1]))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (remainder("doc_id", held_out[0]) == held_out[1]).alias("held_out"), "text")
    return predict(rows, model).drop("text")
