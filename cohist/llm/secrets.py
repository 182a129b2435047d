"""Secret scans: fixed patterns, and a battery of randomness tests over strings of an inferred encoding.

Base kinds (always kept): ``assign`` (a key word, a sign and a value), ``access`` (access-key ids) and ``hex`` (long lower-case hex).
Matches are leftmost and do not overlap within a kind; those that are too short are dropped afterwards.

Added kind ``random``. Candidates are runs of ``MIN_CHARS`` or more characters of the encodings' alphabets that overlap no base span. The
encoding is inferred from the characters used: hexadecimal in one case, base 32, letters and digits in both cases, base 64 or its
URL form. A run that no encoding has whole is cut at the characters foreign to letters and digits, to base 64 and to its URL form, each apart, and all
pieces of ``MIN_CHARS`` or more are candidates; of those reported, overlapping ones make one span. Letters in one case (with a capital at most) are words, and digits are numbers: they are not tested. Three tests hold the
symbols against uniform randomness: chi-squared of the alphabet's use, the number of runs above and below the middle symbol, and the
serial correlation of neighbours. A string is reported when

* each test is consistent with randomness (two-sided ``ALPHA``, chi-squared upper-sided), and
* ordinary text is rejected: its chi-squared would be shifted by (length x unevenness of ordinary text), a non-central law, and
  the probability of a value as low as that seen is the string's p-value. It falls with the length for a random string, so short strings
  have little power. Rejections are controlled in each document by the step-up procedure for a false-discovery rate ``RATE`` over its candidates,
  with p-values weighted by length (weights average 1), so that long strings spend more of the error budget.

Offsets are code points, ends exclusive; spans are ordered by start, then by kind in the order of ``KINDS``.

Defined cases: a null text counts as empty and has no spans; a text of any length is scanned whole; an empty table gives an empty result; repeated rows
get equal results; equal p-values are reported or not together; other columns are not read (``redact`` keeps them).
"""

from __future__ import annotations

import bisect
import itertools
import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices

KINDS = ("assign", "access", "hex", "random")
#: The base patterns; letters of the key words in either case, ASCII only.
_ASSIGN = re.compile(
    r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])"""
    r"""["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
)
_ACCESS = re.compile("AKIA[A-Z0-9]+")
_HEX = re.compile("[0-9a-f]{32,}")
MIN_CHARS = 20
_CANDIDATE = re.compile(f"[A-Za-z0-9+/_-]{{{MIN_CHARS},}}={{0,2}}")
_PIECES = [re.compile(f"[A-Za-z0-9{extra}]{{{MIN_CHARS},}}={{0,2}}") for extra in ("", "+/", "_-")]
_WORD = re.compile("[A-Za-z]?[a-z]*|[A-Z]+|[0-9]+|[_/+-]+")
_HEX_LOW, _HEX_UP = "0123456789abcdef", "0123456789ABCDEF"
_DIGITS_LETTERS = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
ENCODINGS = (
    ("hex", _HEX_LOW),
    ("hex-upper", _HEX_UP),
    ("base32", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"),
    ("upper-digits", "ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789"),
    ("lower-digits", "abcdefghijklmnopqrstuvwxyz0123456789"),
    ("base62", _DIGITS_LETTERS),
    ("base64", _DIGITS_LETTERS + "+/"),
    ("base64-url", _DIGITS_LETTERS + "-_"),
)
ALPHA = 0.001
RATE = 0.01
#: Sum of squared symbol shares of ordinary identifiers and words (uniform letters have about 0.04): how uneven ordinary text is.
ORDINARY_CONCENTRATION = 0.075


def encoding_of(token: str) -> tuple[str, str] | None:
    """The first encoding whose alphabet has all symbols of the token; None for words and numbers."""
    body = token.rstrip("=")
    if _WORD.fullmatch(body):
        return None
    used = set(body)
    return next(((name, alphabet) for name, alphabet in ENCODINGS if used <= set(alphabet)), None)


def pieces(run: str) -> list[tuple[int, int, str]]:
    """(start, end, alphabet) of the candidates in a run: itself, or what is left of it between characters that an encoding lacks."""
    whole = encoding_of(run)
    if whole:
        return [(0, len(run), whole[1])]
    if _WORD.fullmatch(run.rstrip("=")):
        return []
    spans = {m.span() for cut in _PIECES for m in cut.finditer(run)}
    named = [(s, e, encoding_of(run[s:e])) for s, e in sorted(spans)]
    return [(s, e, inferred[1]) for s, e, inferred in named if inferred]


def _normal_tail(z: float) -> float:
    return 0.5 * math.erfc(z / math.sqrt(2))


def _cube_root_z(x: float, k: float, shift: float = 0.0) -> float:
    """Normal score of a (non-central) chi-squared value: cube-root approximation, matched to the first moments."""
    mean, var = k + shift, 2 * (k + 2 * shift)
    h = 1 - 2 * mean * (k + 3 * shift) / (3 * (k + 2 * shift) ** 2) if shift else 1 / 3
    h = max(h, 0.05)
    m = 1 + h * (h - 1) * var / (2 * mean**2)
    s = h * math.sqrt(var) / mean
    return ((max(x, 1e-9) / mean) ** h - m) / s


def battery(token: str, alphabet: str) -> dict[str, float]:
    """p-values: ``uniform``, ``runs``, ``serial`` under randomness and ``ordinary`` under ordinary text."""
    place = {c: i for i, c in enumerate(alphabet)}
    x = np.array([place[c] for c in token.rstrip("=")])
    n, a = len(x), len(alphabet)
    expect = n / a
    chi = float(((np.bincount(x, minlength=a) - expect) ** 2 / expect).sum())
    high = x >= a / 2
    up, down = int(high.sum()), int(n - high.sum())
    if up and down:
        runs = 1 + int((high[1:] != high[:-1]).sum())
        mean = 1 + 2 * up * down / n
        var = (mean - 1) * (mean - 2) / max(n - 1, 1)
        run_z = (runs - mean) / math.sqrt(var) if var > 0 else 0.0
    else:
        run_z = math.sqrt(n)
    centred = x - x.mean()
    spread = float((centred**2).sum())
    serial_z = ((float((centred[1:] * centred[:-1]).sum()) / spread) + 1 / n) * math.sqrt(n) if spread else math.sqrt(n)
    uneven = max(0.0, ORDINARY_CONCENTRATION * a - 1) if a > 20 else max(0.0, (ORDINARY_CONCENTRATION + 0.06) * a - 1)
    return {
        "uniform": _normal_tail(_cube_root_z(chi, a - 1)),
        "runs": 2 * _normal_tail(abs(run_z)),
        "serial": 2 * _normal_tail(abs(serial_z)),
        "ordinary": 1 - _normal_tail(_cube_root_z(chi, a - 1, n * uneven)),
    }


def discoveries(p: list[float], lengths: list[int], rate: float = RATE) -> list[bool]:
    """Step-up selection at false-discovery rate ``rate`` of p-values divided by length weights."""
    if not p:
        return []
    weight = np.array(lengths, float) / np.mean(lengths)
    q = np.minimum(np.array(p) / weight, 1)
    order = np.argsort(q, kind="stable")
    ok = np.flatnonzero(q[order] <= rate * np.arange(1, len(q) + 1) / len(q))
    chosen = np.zeros(len(q), bool)
    if len(ok):
        chosen[order[: ok[-1] + 1]] = True
    return chosen.tolist()


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind number, end) of the base kinds, ordered."""
    out = [(m.start(), 0, m.end()) for m in _ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 8]
    out += [(m.start(), 1, m.end()) for m in _ACCESS.finditer(text) if m.end() - m.start() >= 16]
    out += [(m.start(), 2, m.end()) for m in _HEX.finditer(text)]
    return sorted(out)


def random_spans(text: str, base: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    starts = [s for s, _, _ in base]
    reach = list(itertools.accumulate((e for _, _, e in base), max))  # how far the base spans up to each one go
    found, p, lengths = [], [], []
    for m in _CANDIDATE.finditer(text):
        for low, high, alphabet in pieces(m.group()):
            start, end = m.start() + low, m.start() + high
            before = bisect.bisect_left(starts, end)
            if before and reach[before - 1] > start:
                continue
            tests = battery(text[start:end], alphabet)
            found.append((start, 3, end, min(tests["uniform"], tests["runs"], tests["serial"])))
            p.append(tests["ordinary"])
            lengths.append(end - start)
    out = []
    for start, kind, end in sorted((s, k, e) for (s, k, e, least), yes in zip(found, discoveries(p, lengths)) if yes and least >= ALPHA):
        if out and start < out[-1][2]:
            out[-1] = (out[-1][0], kind, max(end, out[-1][2]))
        else:
            out.append((start, kind, end))
    return out


def scan_text(text: str) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """(base spans, all spans) as (start, kind number, end)."""
    base = base_spans(text)
    return base, sorted(base + random_spans(text, base))


def _said(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)


def scan(docs: DataFrame) -> DataFrame:
    """(doc_id, spans array<struct<kind, start, end>>, base array of the same) of every text."""
    shape = "array<struct<kind:string,start:long,end:long>>"
    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))

    def run(batches):
        for part in slices(batches, "text"):
            found = [scan_text(x or "") for x in part.column(1).to_pylist()]
            listed = [[[{"kind": KINDS[k], "start": s, "end": e} for s, k, e in f[i]] for f in found] for i in (1, 0)]
            yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(x, kind) for x in listed)], names=["doc_id", "spans", "base"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, f"doc_id long, spans {shape}, base {shape}")


def digest(docs: DataFrame) -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, n_random, base_sha256, spans) of every text."""
    said = lambda c: F.array_join(F.transform(c, lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"])), ",")
    count = lambda k: F.size(F.filter("spans", lambda x: x["kind"] == k)).cast("long").alias(f"n_{k}")
    return scan(docs).select("doc_id", *map(count, KINDS), F.sha2(said("base"), 256).alias("base_sha256"), said("spans").alias("spans"))


def redact(docs: DataFrame, mark: str = "[{kind}]") -> DataFrame:
    """``docs`` with each secret in its text replaced by a mark of its kind (overlapping spans by one) and n_chars following."""
    names = docs.columns

    def clean(text: str) -> str:
        out, at = [], 0
        for s, k, e in scan_text(text)[1]:
            if s >= at:
                out += [text[at:s], mark.format(kind=KINDS[k])]
            at = max(at, e)
        return "".join([*out, text[at:]]) if out else text

    def run(batches):
        for part in slices(batches, "text"):
            i = part.schema.get_field_index("text")
            texts = [None if x is None else clean(x) for x in part.column(i).to_pylist()]
            cols = list(part.columns)
            cols[i] = pa.array(texts, part.schema.field(i).type)
            yield pa.RecordBatch.from_arrays(cols, names=names)

    out = docs.mapInArrow(run, docs.schema)
    if "n_chars" in names:
        kind = dict(docs.dtypes)["n_chars"]
        out = out.withColumn("n_chars", F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.char_length("text")).cast(kind))
    return out
