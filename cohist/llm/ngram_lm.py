"""Interpolated modified Kneser-Ney n-gram model, counted in Spark and scored from memory-mapped sorted hash arrays.

Tokens are the words of a text in lower case and one end mark; the first words see ``order - 1`` start marks. In an n-gram a word is known by
44 bits of its hash (``common.word_hashes``; of a billion words, one in 15,000 shares them with another); the counts of single tokens keep all 64.

Counting. A task sorts the n-grams of its texts, adds up equal ones and deals them by key into ``WAYS`` ranges as packed arrays (a row per
task and range, so a frequent n-gram is one entry per task). Ranges with more than ``SHARD_BYTES`` of text are dealt again, ``WAYS`` ways
at a time, until none is (``deals``): rows stay long, whatever the size, and a task never holds more than one shard. A shard merges its rows
in bounded steps, writes the arrays ``gram<k>`` (keys and counts) and ``context<k>`` (per context the total and the numbers of
n-grams seen once, twice and more often) and passes on, again packed, the n-grams shorter by their first word with one count for each n-gram
that ends with them, which is the continuation count of the next order. Levels go from ``order`` to 1; each is a table in the shared folder that
goes when the next one is there. The driver sees one row of sums per level (counts of counts) and which shards have rows.

Keys put bits of the context first, so that a context lies in one shard; contexts of one word, among which are the most frequent, lie in 4 to 16
places by bits of the last word, and with more shards than those bits tell apart a context lies in up to 8 neighbours. What a shard knows of a context is a
part then, and scoring adds the parts up: contexts are never shuffled.

Arrays. Keys of a shard are sorted; a directory over their leading bits (about 32 keys an entry) and the next 32 bits of each are stored. So an unseen
n-gram is taken for a stored one about once in 10^8 lookups, at any size. Counts are numbers of the shard's distinct counts, the frequent ones in a
byte. That is about 5.2 bytes an n-gram or context. Single tokens keep whole keys, so n_known and the base score are exact.

Scoring. Workers map the arrays and look up the distinct n-grams of a slice of texts with binary search; nothing is loaded whole.
p_k(w | h) = (c - D(c)) / total(h) + (D1 n1(h) + D2 n2(h) + D3 n3(h)) / total(h) * p_{k-1}(w | shorter h), down to
1 / (V + 1) over the V training tokens and the unknown one; an unseen context passes straight on. Where a count of counts is zero,
which leaves a discount undefined (tiny inputs), that discount falls back to 0.5, 1, 1.5.

Defined cases: a null or empty text is the end mark alone; without training tokens every token has probability 1 (V + 1 = 1);
an empty table gives an empty result; repeated rows count and score each; a null id trains as the id of empty text; other columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import dropped, mapped, mix, put, remainder, shared_dir, slices, word_hashes, words, written

ORDER = 3
HELD_OUT = (7, 2)
START, END = np.uint64(0x5BD1E995), np.uint64(0x1B873593)
#: Bits of a word's hash that an n-gram does not keep.
SHORT = np.uint64(20)
#: Entries that a task gathers before it adds up equal ones and passes them on.
GATHER = 3 << 19
#: Entries of a packed row.
PACK = 1 << 18
#: Key ranges of one deal (a power of two), and bytes of text for each shard.
WAYS = 32
SHARD_BYTES = 32 << 20
#: Text that a task takes when ranges are dealt again.
DEAL_BYTES = 256 << 20
#: Bits of a context in a key, at least, and log2 of the shards that a context may lie in beyond its places.
CONTEXT_BITS, CONTEXT_FAN = 12, 3
#: log2 of the places of a one-word context: least and most, and shards (log2) for each place.
PLACES = (2, 4, 3)
#: Keys that are written at a time.
STEP = 1 << 18
#: Number of the distinct counts of a shard from which on they are told apart by a list beside the bytes.
RARE = 255
#: Arrays of one kind that a worker keeps open.
OPEN = 1024
#: Contexts whose sums a worker keeps.
KEPT = 1 << 19
_ROWS = "kind string, shard int, width int, payload binary, n long, c1 long, c2 long, c3 long, c4 long, total long"
_NAMES = [x.split()[0] for x in _ROWS.split(", ")]


def _chain(cols: list[np.ndarray]) -> list[np.ndarray]:
    """Keys of the columns without the last and of all of them."""
    chain = [np.full(len(cols[0]), 0x2545F491, np.uint64)]
    for c in cols:
        chain.append(mix(chain[-1] * np.uint64(0x9E3779B97F4A7C15) + c))
        del chain[:-2]
    return chain


def _places(order: int, shard_bits: int) -> int:
    least, most, share = PLACES
    return max(least, min(most, shard_bits - share)) if order == 2 else 0


def _context_bits(order: int, shard_bits: int) -> int:
    return max(CONTEXT_BITS, shard_bits - _places(order, shard_bits) - CONTEXT_FAN)


def _gram_key(cols: list[np.ndarray], shard_bits: int) -> np.ndarray:
    """One key for the columns of an n-gram, oldest word first: bits of the last word (its context's places), of the context, and of all."""
    chain = _chain(cols)
    if len(cols) == 1:
        return chain[-1]
    places, bits = _places(len(cols), shard_bits), _context_bits(len(cols), shard_bits)
    last = mix(cols[-1] + np.uint64(0x632BE5AB)) >> np.uint64(64 - places) << np.uint64(64 - places) if places else np.uint64(0)
    context = chain[-2] >> np.uint64(64 - bits) << np.uint64(64 - bits) >> np.uint64(places)
    return last | context | (chain[-1] & np.uint64((1 << (64 - places - bits)) - 1))


def _context_shards(key: np.ndarray, order: int, shard_bits: int):
    """The shards that hold parts of each context, one array per part."""
    places, bits = min(_places(order, shard_bits), shard_bits), _context_bits(order, shard_bits)
    own = min(bits, shard_bits - places)
    fan = shard_bits - places - own
    at = (key >> np.uint64(64 - own) if own else np.zeros(len(key), np.uint64)).astype(np.int64) << fan
    for place in range(1 << places):
        for i in range(1 << fan):
            yield (place << (own + fan)) | at | i


def _added(cols: list[np.ndarray], counts: list[np.ndarray], key: np.ndarray) -> tuple[list[np.ndarray], list[np.ndarray], np.ndarray]:
    """Rows with equal keys become one, with summed counts; sorted by key."""
    if not len(key):
        return cols, counts, key
    by = np.argsort(key)
    key = key[by]
    first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    return [c[by[first]] for c in cols], [np.add.reduceat(c[by], first) for c in counts], key[first]


def _planes(x: np.ndarray) -> bytes:
    """The numbers in as many bytes as the largest takes, bytes of equal weight together."""
    width = max(1, (int(x.max()).bit_length() + 7) // 8) if len(x) else 1
    return bytes([width]) + np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T).tobytes()


def _segmented(steps: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Running sums that begin anew where ``starts``."""
    total, at = np.cumsum(steps), np.flatnonzero(starts)
    return total - np.repeat(total[at] - steps[at], np.diff(at, append=len(steps)))


def _pack(cols: list[np.ndarray], counts: list[np.ndarray]) -> bytes:
    """The distinct words once, the frequent ones first (by powers of two), and the rows as their places, sorted; differences of both."""
    known, place, times = np.unique(np.concatenate(cols), return_inverse=True, return_counts=True)
    order = np.lexsort((known, -np.frexp(times)[1]))
    rank = np.empty(len(known), np.int64)
    rank[order] = np.arange(len(known))
    known, places = known[order], np.split(rank[place], len(cols))
    by = np.lexsort(places[::-1])
    places = [p[by] for p in places]
    said, fresh = [_planes(np.diff(known, prepend=np.uint64(0)))], np.zeros(len(by), bool)
    fresh[:1] = True
    for p in places:
        steps = np.where(fresh, p, np.diff(p, prepend=0))
        said.append(_planes(steps))
        fresh = fresh | (steps != 0)
    said += [_planes(c[by]) for c in counts]
    return zstandard.ZstdCompressor(level=1).compress(b"".join([len(known).to_bytes(8, "little"), *said]))


def _unpack(payload: bytes, width: int, counts: int, n: int) -> list[np.ndarray]:
    """Columns of words, then ``counts`` columns of counts, ``width`` in all."""
    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(payload), np.uint8)
    at = 8

    def take(rows: int) -> np.ndarray:
        nonlocal at
        size = int(raw[at])
        out = np.zeros((rows, 8), np.uint8)
        out[:, :size] = raw[at + 1 : at + 1 + rows * size].reshape(size, rows).T
        at += 1 + rows * size
        return out.view("<u8").ravel()

    known = np.cumsum(take(int.from_bytes(raw[:8].tobytes(), "little")), dtype=np.uint64)
    cols, fresh = [], np.zeros(n, bool)
    fresh[:1] = True
    for _ in range(width - counts):
        steps = take(n).astype(np.int64)
        cols.append(known[_segmented(steps, fresh)])
        fresh = fresh | (steps != 0)
    return [*cols, *(take(n) for _ in range(counts))]


def _code(rows: np.ndarray) -> np.ndarray:
    code = np.zeros(len(rows), np.uint64)
    for c in rows.T:
        code = mix(code * np.uint64(0x9E3779B97F4A7C15) + c.astype(np.uint64))
    return code


def _array(key: np.ndarray, rows: np.ndarray, skip: int, whole: bool = False) -> np.ndarray:
    """The bytes of a hash array: sorted ``key`` (all alike in their first ``skip`` bits) and the rows of numbers that belong to them.

    A directory tells where the keys with the same next bits begin; of each key the 32 bits after those are kept (``whole``: all). Works through the
    keys a part at a time, so that it takes little beside them.
    """
    n = len(key)
    bits = min(max(0, (n // 32).bit_length()), 60 - skip)
    parts = [slice(i, min(n, i + STEP)) for i in range(0, n, STEP)]
    directory = np.full((1 << bits) + 1, n, np.uint32)
    directory[:-1] = np.searchsorted(key, (np.arange(1 << bits, dtype=np.uint64) << np.uint64(64 - skip - bits) if bits else np.zeros(1, np.uint64)) | _lead(key, skip))
    low = np.empty(n, np.uint64 if whole else np.uint32)
    seen, times, distinct = np.empty(0, np.uint64), np.empty(0, np.int64), np.empty((0, rows.shape[1]), np.int64)
    for at in parts:
        rest = key[at] << np.uint64(skip) << np.uint64(bits)
        low[at] = rest if whole else rest >> np.uint64(32)
        code, first, count = np.unique(_code(rows[at]), return_index=True, return_counts=True)
        both, place, back = np.unique(np.concatenate([seen, code]), return_index=True, return_inverse=True)
        times = np.bincount(back, np.concatenate([times, count]), len(both)).astype(np.int64)
        distinct, seen = np.concatenate([distinct, rows[at][first]])[place], both
    by = np.argsort(-times, kind="stable")
    rank = np.empty(len(by), np.int64)
    rank[by] = np.arange(len(by))
    which, rare, rare_which = np.empty(n, np.uint8), [], []
    for at in parts:
        own = rank[np.searchsorted(seen, _code(rows[at]))]
        which[at] = np.minimum(own, RARE)
        far = np.flatnonzero(own >= RARE)
        rare.append((far + at.start).astype(np.uint32))
        rare_which.append(own[far].astype(np.uint32))
    rare, rare_which = (np.concatenate([np.empty(0, np.uint32), *x]) for x in (rare, rare_which))
    head = np.array([n, skip, bits, int(whole), len(distinct), rows.shape[1], len(rare)], np.int64)
    said = [head, distinct[by].ravel(), directory, low, which, rare, rare_which]
    return np.frombuffer(b"".join(x.tobytes() + bytes(-x.nbytes % 8) for x in said), np.uint8)


def _lead(key: np.ndarray, skip: int) -> np.uint64:
    """The first ``skip`` bits, which all keys have."""
    return key[0] >> np.uint64(64 - skip) << np.uint64(64 - skip) if skip and len(key) else np.uint64(0)


class HashArray:
    """Lookups in the bytes that ``_array`` made, wherever they lie."""

    def __init__(self, raw: np.ndarray):
        self.n, self.skip, self.bits, whole, kinds, width, rare = (int(x) for x in raw[:56].view(np.int64))
        at = 56

        def take(count: int, kind: str) -> np.ndarray:
            nonlocal at
            out = raw[at : at + count * np.dtype(kind).itemsize].view(kind)
            at += -(-out.nbytes // 8) * 8
            return out

        self.rows = np.array(take(kinds * width, "i8")).reshape(kinds, width)
        self.directory, self.low = take((1 << self.bits) + 1, "u4"), take(self.n, "u8" if whole else "u4")
        self.which, self.rare, self.rare_which = take(self.n, "u1"), take(rare, "u4"), take(rare, "u4")

    def get(self, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(found, rows of those found)."""
        rest = key << np.uint64(self.skip)
        bucket = (rest >> np.uint64(64 - self.bits) if self.bits else np.zeros(len(key), np.uint64)).astype(np.int64)
        rest = rest << np.uint64(self.bits)
        want = rest if self.low.dtype.itemsize == 8 else (rest >> np.uint64(32)).astype(np.uint32)
        low, high = self.directory[bucket].astype(np.int64), self.directory[bucket + 1].astype(np.int64)
        end = high
        while (open_ := low < high).any():
            mid = (low + high) >> 1
            less = open_ & (self.low[np.minimum(mid, self.n - 1)] < want)
            low, high = np.where(less, mid + 1, low), np.where(less | ~open_, high, mid)
        at = np.minimum(low, max(0, self.n - 1))
        found = (low < end) & (self.low[at] == want) if self.n else np.zeros(len(key), bool)
        at = at[found]
        which = self.which[at].astype(np.int64)
        rare = which == RARE
        which[rare] = self.rare_which[np.searchsorted(self.rare, at[rare])]
        return found, self.rows[which]


def _dealt(kind: str, cols: list[np.ndarray], counts: list[np.ndarray], key: np.ndarray, bits: int) -> list[tuple]:
    """Packed rows of (sorted) keys, one per range of keys that has any; a range has its first ``bits`` in common."""
    shard = (key >> np.uint64(64 - bits)).astype(np.int64)
    cuts = [0, *(np.flatnonzero(np.diff(shard)) + 1).tolist(), len(key)] if len(key) else [0]
    rows = []
    for low, high in zip(cuts, cuts[1:]):
        for a in range(low, high, PACK):
            b = min(high, a + PACK)
            rows.append((kind, int(shard[low]), len(cols) + len(counts), _pack([c[a:b] for c in cols], [c[a:b] for c in counts]), b - a, 0, 0, 0, 0, 0))
    return rows


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.string(), pa.int32(), pa.int32(), pa.binary(), *[pa.int64()] * 6]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=_NAMES)


class _Gathered:
    """Rows of one kind, added up whenever they pass the limit."""

    def __init__(self, width: int):
        self.width, self.parts, self.n, self.summed = width, [], 0, False

    def add(self, cols: list[np.ndarray], counts: np.ndarray, key: np.ndarray) -> None:
        self.parts.append([*cols, counts, key])
        self.n += len(key)
        self.summed = False

    def _column(self, i: int) -> np.ndarray:
        out = np.concatenate([p[i] for p in self.parts])
        for p in self.parts:
            p[i] = None
        return out

    def sum(self) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
        """(columns, counts, keys), sorted by key. A column at a time, so that no more than one is held twice."""
        if not self.parts:
            return [np.empty(0, np.uint64)] * self.width, np.empty(0, np.int64), np.empty(0, np.uint64)
        if not self.summed:
            key = self._column(self.width + 1)
            by = np.argsort(key)
            key = key[by]
            first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.empty(0, np.int64)
            key = key[first]
            counts = self._column(self.width)[by]
            counts = np.add.reduceat(counts, first) if len(first) else counts
            by = by[first]
            self.parts = [[*(self._column(i)[by] for i in range(self.width)), counts, key]]
            self.summed = True
        *cols, counts, key = self.parts[0]
        self.n = len(key)
        return cols, counts, key


def token_hashes(part: pa.RecordBatch, column: int) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, row) of all tokens of the texts, each text closed by the end mark."""
    raw, starts, ends, row = words(part.column(column))
    hashes = word_hashes(raw, starts, ends)
    n = np.bincount(row, minlength=part.num_rows)
    close = np.cumsum(n + 1) - 1
    all_rows = np.repeat(np.arange(part.num_rows), n + 1)
    out = np.full(len(all_rows), END, np.uint64)
    keep = np.ones(len(out), bool)
    keep[close] = False
    out[keep] = hashes
    return out, all_rows


def _short(tokens: np.ndarray) -> np.ndarray:
    """What n-grams keep of a token's hash; the end mark stays as it is."""
    return np.where(tokens == END, END, tokens >> SHORT)


def _history(tokens: np.ndarray, row: np.ndarray, order: int) -> list[np.ndarray]:
    """Columns of the n-gram that ends at each token, oldest word first; start marks before the text."""
    cols = []
    for back in range(order - 1, 0, -1):
        col = np.full(len(tokens), START, np.uint64)
        same = row[back:] == row[:-back]
        col[back:][same] = tokens[:-back][same]
        cols.append(col)
    return [*cols, tokens]


def _count_task(order: int, bits: int, shard_bits: int, text_at: int):
    """Count the tokens and n-grams of texts; deal them by the first ``bits`` of their keys."""

    def run(batches):
        held = {"gram": _Gathered(order), "token": _Gathered(1)}

        def out(*kinds):
            rows = []
            for kind in kinds:
                own = held[kind]
                cols, counts, key = own.sum()
                rows += _dealt(kind, cols, [counts], key, bits)
                own.parts, own.n = [], 0
            return [_batch(rows)] if rows else []

        for part in slices(batches, "text"):
            tokens, row = token_hashes(part, text_at)
            for kind, cols in (("gram", _history(_short(tokens), row, order)), ("token", [tokens])):
                cols, counts, key = _added(cols, [np.ones(len(tokens), np.int64)], _gram_key(cols, shard_bits))
                held[kind].add(cols, counts[0], key)
            for kind, own in held.items():
                if own.n > GATHER:
                    own.sum()
                    if own.n > GATHER * 2 // 3:
                        yield from out(kind)
        yield from out(*held)

    return run


def _pieces(batches, shard_bits: int):
    """((kind, shard), columns, counts, keys) of packed rows."""
    for batch in batches:
        for kind, shard, width, payload, n in zip(*(batch.column(i).to_pylist() for i in range(5))):
            *cols, counts = _unpack(payload, width, 1, n)
            yield (kind, shard), cols, counts.astype(np.int64), _gram_key(cols, shard_bits)


def _deal_task(bits: int, shard_bits: int):
    """Deal the rows of wider ranges by the first ``bits`` of their keys; rows of one (kind, range) come one after the other."""

    def run(batches):
        now, held = None, None
        for own, cols, counts, key in _pieces(batches, shard_bits):
            if own != now or held.n > GATHER:
                if held:
                    cols_, counts_, key_ = held.sum()
                    yield _batch(_dealt(now[0], cols_, [counts_], key_, bits))
                now, held = own, _Gathered(len(cols))
            held.add(cols, counts, key)
        if held:
            cols, counts, key = held.sum()
            yield _batch(_dealt(now[0], cols, [counts], key, bits))

    return run


def _merge_task(folder: str, order: int, bits: int, shard_bits: int):
    """Merge the packed rows of each (kind, shard), which come one after the other; write the arrays, pass on shorter n-grams dealt by ``bits``."""

    def stat(kind: str, shard: int, c: np.ndarray) -> tuple:
        return (kind, shard, 0, None, len(c), *[int((c == i).sum()) for i in (1, 2, 3, 4)], int(c.sum()))

    def finish(kind: str, shard: int, held: _Gathered) -> list[tuple]:
        cols, c, key = held.sum()
        held.parts = []
        if kind == "token":
            put(folder, f"token-{shard:08d}", _array(key, c[:, None], shard_bits, whole=True))
            return [stat("token", shard, c)]
        put(folder, f"gram{order}-{shard:08d}", _array(key, c[:, None], shard_bits))
        del key
        rows = [stat("gram", shard, c)]
        if order > 1:
            context = _chain(cols[:-1])[-1]
            by = np.argsort(context)
            context, number = context[by], c[by]
            del by, c
            first = np.flatnonzero(np.concatenate([[True], context[1:] != context[:-1]]))
            context = context[first]
            numbers = np.empty((len(first), 4), np.int64)
            for i, x in enumerate((number, number == 1, number == 2, number > 2)):
                numbers[:, i] = np.add.reduceat(x, first, dtype=np.int64)
            fixed = min(_context_bits(order, shard_bits), max(0, shard_bits - _places(order, shard_bits)))
            put(folder, f"context{order}-{shard:08d}", _array(context, numbers, fixed))
            del context, numbers, number, first
            cols = cols[1:]
            shorter, counts, key = _added(cols, [np.ones(len(cols[0]), np.int64)], _gram_key(cols, shard_bits))
            del cols
            rows += _dealt("gram", shorter, counts, key, bits)
        return rows

    def run(batches):
        now, held = None, None
        for own, cols, counts, key in _pieces(batches, shard_bits):
            if own != now:
                if held:
                    yield _batch(finish(*now, held))
                now, held = own, _Gathered(len(cols))
            held.add(cols, counts, key)
            if held.n > GATHER and len(held.parts) > 8:
                held.sum()
        if held:
            yield _batch(finish(*now, held))

    return run


@dataclass
class Model:
    """Where the arrays are, and the numbers that the driver knows."""

    folder: str
    order: int
    shard_bits: int
    tokens: int = 0
    types: int = 0
    discounts: dict[int, tuple[float, float, float]] = field(default_factory=dict)
    #: Total and numbers of types of the empty context.
    root: tuple[int, int, int, int] = (0, 0, 0, 0)
    shards: dict[str, frozenset[int]] = field(default_factory=dict)


def _discounts(c: list[int]) -> tuple[float, float, float]:
    y = c[0] / (c[0] + 2 * c[1]) if c[0] + c[1] else 0.0
    found = []
    for i, fallback in enumerate((0.5, 1.0, 1.5)):
        d = (i + 1) - (i + 2) * y * c[i + 1] / c[i] if c[i] else fallback
        found.append(d if 0 < d <= i + 1 and c[0] and c[1] else fallback)
    return tuple(found)


def train(docs: DataFrame, order: int = ORDER, text: str = "text", ways: int = WAYS, shard_bytes: int = SHARD_BYTES) -> Model:
    """Count the n-grams of all texts of ``docs``; shards of about ``shard_bytes`` of text at most, dealt ``ways`` ways at a time."""
    spark = docs.sparkSession
    texts = docs.select(F.col(text).alias("text"))
    size = texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    step, deals = ways.bit_length() - 1, 1
    while size > shard_bytes * ways**deals:
        deals += 1
    shard_bits = step * deals
    folder = shared_dir(spark, "ngrams")
    model = Model(folder, order, shard_bits)
    level, old = texts.mapInArrow(_count_task(order, step, shard_bits, 0), _ROWS), []
    for k in range(order, 0, -1):
        for done_deals in range(1, deals):
            wide = ways**done_deals
            lanes = max(1, -(-size // (DEAL_BYTES * wide)))
            lane = F.col("shard") * F.lit(lanes) + F.pmod(F.xxhash64("payload"), F.lit(lanes)).cast("int")
            dealt = level.repartitionById(wide * lanes, lane).sortWithinPartitions("kind", "shard")
            level = written(dealt.mapInArrow(_deal_task(step * (done_deals + 1), shard_bits), _ROWS), f"ngrams-{k}-deal")
            dropped(*old)
            old = [level]
        dealt = level.repartitionById(1 << shard_bits, F.col("shard")).sortWithinPartitions("kind", "shard")
        done = written(dealt.mapInArrow(_merge_task(folder, k, step, shard_bits), _ROWS), f"ngrams-{k}")
        dropped(*old)
        old = [done]
        sums = [F.sum(c).alias(c) for c in ("n", "c1", "c2", "c3", "c4", "total")]
        for r in done.filter("payload is null").groupBy("kind").agg(*sums, F.collect_set("shard").alias("shards")).collect():
            if r.kind == "token":
                model.tokens, model.types = r.total, r.n
                model.shards["token"] = frozenset(r.shards)
                continue
            model.discounts[k] = _discounts([r.c1, r.c2, r.c3, r.c4])
            model.root = (r.total, r.c1, r.c2, r.n - r.c1 - r.c2)
            model.shards |= {f"gram{k}": frozenset(r.shards), f"context{k}": frozenset(r.shards)}
        level = done.filter("payload is not null")
    dropped(*old)
    return model


class _Arrays:
    """Lookups in the mapped arrays of one kind; the ``OPEN`` last used stay open."""

    def __init__(self, model: Model, name: str, width: int = 1):
        self.have, self.bits, self.folder, self.name, self.width = model.shards.get(name, frozenset()), model.shard_bits, model.folder, name, width
        self.open: dict[int, HashArray] = {}
        self.kept, self.kept_rows = np.empty(0, np.uint64), np.empty((0, 4), np.int64)

    def _shard(self, s: int) -> HashArray:
        own = self.open.pop(s, None) or HashArray(mapped(self.folder, f"{self.name}-{s:08d}"))
        self.open[s] = own
        if len(self.open) > OPEN:
            del self.open[next(iter(self.open))]
        return own

    def add(self, keys: np.ndarray, shard: np.ndarray, out: np.ndarray) -> None:
        """Add the numbers of sorted distinct keys, which lie in (ascending) shards, to ``out``."""
        cuts = [0, *(np.flatnonzero(np.diff(shard)) + 1).tolist(), len(keys)] if len(keys) else [0]
        for a, b in zip(cuts, cuts[1:]):
            if int(shard[a]) in self.have:
                found, rows = self._shard(int(shard[a])).get(keys[a:b])
                out[a:b][found] += rows

    def counts(self, keys: np.ndarray) -> np.ndarray:
        out = np.zeros((len(keys), 1), np.int64)
        self.add(keys, (keys >> np.uint64(64 - self.bits)).astype(np.int64), out)
        return out[:, 0]

    def contexts(self, keys: np.ndarray, order: int) -> np.ndarray:
        """Sums over the parts of each context. Those of contexts in many parts are kept (up to ``KEPT``), as the frequent words come back in every slice."""
        if not _places(order, self.bits):
            return self._parts(keys, order)
        at = np.minimum(np.searchsorted(self.kept, keys), max(0, len(self.kept) - 1))
        have = self.kept[at] == keys if len(self.kept) else np.zeros(len(keys), bool)
        out = np.empty((len(keys), 4), np.int64)
        out[have] = self.kept_rows[at[have]]
        out[~have] = new = self._parts(keys[~have], order)
        if len(self.kept) + len(new) > KEPT:
            self.kept, self.kept_rows = keys, out
        else:
            both = np.concatenate([self.kept, keys[~have]])
            by = np.argsort(both, kind="stable")
            self.kept, self.kept_rows = both[by], np.concatenate([self.kept_rows, new])[by]
        return out

    def _parts(self, keys: np.ndarray, order: int) -> np.ndarray:
        out = np.zeros((len(keys), 4), np.int64)
        for shard in _context_shards(keys, order, self.bits):
            self.add(keys, shard, out)
        return out


class Scorer:
    def __init__(self, model: Model):
        self.m = model
        self.grams = {k: _Arrays(model, f"gram{k}") for k in range(1, model.order + 1)}
        self.contexts = {k: _Arrays(model, f"context{k}") for k in range(2, model.order + 1)}
        self.token = _Arrays(model, "token")

    def probabilities(self, tokens: np.ndarray, row: np.ndarray) -> np.ndarray:
        m = self.m
        cols = _history(_short(tokens), row, m.order)
        p = np.full(len(tokens), 1.0 / (m.types + 1))
        for k in range(1, m.order + 1):
            own = cols[m.order - k :]
            keys, back = np.unique(_gram_key(own, m.shard_bits), return_inverse=True)
            c = self.grams[k].counts(keys)[back]
            if k > 1:
                keys, back = np.unique(_chain(own[:-1])[-1], return_inverse=True)
                h = self.contexts[k].contexts(keys, k)[back]
            else:
                h = np.repeat(np.array([m.root], np.int64), len(tokens), 0)
            d = np.array([0.0, *m.discounts.get(k, (0.5, 1.0, 1.5))])
            seen = h[:, 0] > 0
            total = np.where(seen, h[:, 0], 1)
            mixed = (c - d[np.minimum(c, 3)]) / total + (h[:, 1:] @ d[1:]) / total * p
            p = np.where(seen, mixed, p)
        return p

    def base(self, tokens: np.ndarray) -> np.ndarray:
        keys, back = np.unique(_gram_key([tokens], self.m.shard_bits), return_inverse=True)
        return self.token.counts(keys)[back]


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text: str = "text", held_out: tuple[int, int] = HELD_OUT) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, perplexity) of every text."""
    names = ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score", "perplexity"]

    def run(batches):
        scorer = Scorer(model)
        for part in slices(batches, "text"):
            tokens, row = token_hashes(part, 2)
            rows = part.num_rows
            n = np.bincount(row, minlength=rows)
            c = scorer.base(tokens)
            base = np.bincount(row, np.log10((c + 1) / (model.tokens + 1.0 * (model.types + 1))), rows)
            logs = np.bincount(row, np.log10(scorer.probabilities(tokens, row)), rows)
            known = np.bincount(row, c > 0, rows).astype(np.int64)
            cols = [pa.array(n, pa.int64()), pa.array(known), pa.array(np.full(rows, model.tokens, np.int64)), pa.array(base), pa.array(logs), pa.array(10.0 ** np.minimum(-logs / n, 300))]
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), *cols], names=names)

    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), (remainder(id_col, held_out[0]) == held_out[1]).alias("held_out"), F.col(text).alias("text"))
    return source.mapInArrow(run, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, perplexity double")


def train_and_score(docs: DataFrame, order: int = ORDER, held_out: tuple[int, int] = HELD_OUT) -> DataFrame:
    """Learn from the documents outside the held-out remainder and score all."""
    model = train(docs.filter(remainder("doc_id", held_out[0]) != held_out[1]), order)
    return score(docs, model, held_out=held_out)
