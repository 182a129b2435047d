"""Near copies: SimHash for near duplicates of a given similarity of their word shingles, each link checked by the exact Jaccard similarity.

Sets. Words in lower case (A-Z), shingles of ``shingle`` words, each once, as 64-bit hashes; fewer words make one shingle, no words the
empty set. Equal sets are one from then on.

Fingerprints. Wide SimHash fingerprints (``simhash.wide_fingerprints``, 1,152 bits): at a similarity of 0.8 they differ in 15 % of the bits, texts of eight
and nine words in 19 %; pairs further apart than ``RADIUS`` bits (25 %, over five deviations above both) are not looked at.

Candidates. As in ``simhash`` the fingerprints are dealt by equal slices of their bits, here ``SLICES`` of 12: pairs that differ in fewer bits than there are
slices share one for certain; at a similarity of 0.8 two fingerprints share one with probability 1 - (1 - 0.85^12)^96, short of 1 by 10^-6. Sets of up to ``SHORT`` shingles (ten words), whose
fingerprints differ most, are dealt by 8 of each slice's bits: 10^-8.
The members of a slice's value are ordered by size, and each is compared, by exclusive-or and bit counts, with those whose size allows the similarity. Fingerprints,
sizes and slices lie as arrays in the shared folder and tasks map them: no fingerprint is shuffled once a slice. What has a near one under the first slice that the pair
shares is dealt on, in tiles of about ``TILE``. Rows are members and tiles, never pairs.

Links are candidates with a similarity of ``similar`` or more, counted on the whole sets. In a tile pair one set after the other is held against those
that are not in its component yet, so a large group of near copies costs about one count a member, and a tile pair returns a spanning forest of its links.

The sets of candidates lie with their sizes and fingerprints as arrays in the shared folder, sorted by set; workers map them. No set moves for
a comparison.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import dropped, mapped, mix, put, released, removed, shared_dir, slices, word_hashes, words, written
from .simhash import components, wide_fingerprints

SHINGLE = 5
SIMILAR = 0.8
#: Longs of a wide fingerprint, its slices, the bits in which candidates may differ, and those of the first ``FIRST`` longs.
LONGS = 18
SLICES = LONGS * 64 // 12
RADIUS = 289
FIRST, FIRST_RADIUS = 4, 84
#: Pairs with a smaller set of up to ``SHORT`` shingles and a larger one of up to ``SHORT_TOO`` (none is larger at ``SIMILAR``) are dealt by the low 8 bits of slices.
SHORT, SHORT_TOO = 6, 7
COARSE = 4096
#: Fingerprints of a tile (about), and members up to which all pairs of a group are listed in a task at once.
TILE = 1024
SMALL = 16
#: Hashes of candidates (8 bytes each) that are broadcast at most.
MAX_WANTED = 1 << 20
#: Bytes of the sets in one file.
SHARD_BYTES = 32 << 20
#: Fingerprints in one file, those that a task of the comparison holds the slice of (about), and pairs compared at once.
SHARD_PRINTS = 1 << 17
HELD = 1 << 20
PAIRS = 1 << 15
_STEP = np.uint64(0x9E3779B97F4A7C15)


def shingle_sets(arr: pa.Array, shingle: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, offsets): the sorted distinct shingles of each text."""
    raw, starts, ends, row = words(arr)
    w = word_hashes(raw, starts, ends)
    count = np.bincount(row, minlength=len(arr)).astype(np.int64)
    first = np.cumsum(count) - count
    left = (first + count)[row] - np.arange(len(w)) if len(w) else np.empty(0, np.int64)  # words from here to the end of the text
    begins = (left >= shingle) | ((count[row] < shingle) & (left == count[row]))
    at = np.flatnonzero(begins)
    size = np.minimum(left[at], shingle)
    h = mix(size.astype(np.uint64))
    for i in range(shingle):
        inside = size > i
        h[inside] = mix(h[inside] * _STEP + w[at[inside] + i])
    own = row[at]
    order = np.lexsort((h, own))
    h, own = h[order], own[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (own[1:] != own[:-1])
    h, own = h[new], own[new]
    return h, np.concatenate([[0], np.cumsum(np.bincount(own, minlength=len(arr)))]).astype(np.int64)


def bit_slices(sim: np.ndarray) -> np.ndarray:
    """(fingerprints, ``SLICES``): 12 bits each."""
    x = np.ascontiguousarray(sim).astype("<u8", copy=False).view(np.uint8).reshape(len(sim), -1, 3).astype(np.uint16)
    return np.stack([x[:, :, 0] | (x[:, :, 1] & 15) << 8, x[:, :, 1] >> 4 | x[:, :, 2] << 4], 2).reshape(len(sim), -1)


def first_shared(both: np.ndarray, coarse) -> np.ndarray:
    """The first slice that two fingerprints share (``both``: their exclusive-or), ``SLICES`` if none; ``coarse``: by its low 8 bits."""
    same = bit_slices(both) & np.where(coarse, 255, 4095).astype(np.uint16)[..., None] == 0
    return np.where(same.any(1), same.argmax(1), SLICES)


def apart(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Bits in which two lists of fingerprints differ."""
    return np.bitwise_count(x ^ y).sum(1, dtype=np.int64)


def prints(docs: DataFrame, shingle: int = SHINGLE, text: str = "text") -> DataFrame:
    """``docs`` without its text and with ``fp`` (equal for equal sets), ``n`` (size) and ``sim`` (the bytes of the fingerprint)."""
    rest = [c for c in docs.columns if c != text]

    def run(batches):
        for part in slices(batches, text):
            h, at = shingle_sets(part.column(part.schema.get_field_index(text)), shingle)
            kept = [part.column(part.schema.get_field_index(c)) for c in rest]
            sim = pa.array([x.tobytes() for x in wide_fingerprints(h, at, LONGS)], pa.binary())
            yield pa.RecordBatch.from_arrays([*kept, pa.array(names_of(h, at).view(np.int64)), pa.array(np.diff(at)), sim], names=[*rest, "fp", "n", "sim"])

    return docs.mapInArrow(run, docs.select(*rest).schema.add("fp", "long").add("n", "long").add("sim", "binary"))


def names_of(h: np.ndarray, at: np.ndarray) -> np.ndarray:
    """A number for each set: the sum of its scrambled shingles, scrambled."""
    n = np.diff(at)
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix(h), dtype=np.uint64)])
    return np.where(n > 0, mix(total[at[1:]] - total[at[:-1]] + n.astype(np.uint64)), np.uint64(0))


def store_prints(distinct: DataFrame, folder: str, shards: int) -> list[int]:
    """Write ``distinct`` (fp, n, sim) into ``folder``: by shard the numbers, sizes, fingerprints and slices (an array of each slice). Returns the shards with rows."""

    def keep(batches):
        shard, fp, n, sim = None, [], [], []
        for batch in batches:
            if batch.num_rows:
                shard = batch.column(0)[0].as_py()
                fp.append(batch.column(1).to_numpy().view(np.uint64))
                n.append(batch.column(2).to_numpy())
                sim.append(np.frombuffer(b"".join(batch.column(3).to_pylist()), np.uint64).reshape(-1, LONGS))
        if shard is not None:
            fp, n, sim = (np.concatenate(x) for x in (fp, n, sim))
            by = np.argsort(fp)
            for name, x in (("all-fp", fp), ("all-n", n), ("all-sim", sim)):
                put(folder, f"{name}-{shard:08d}", x[by])
            put(folder, f"all-slices-{shard:08d}", np.ascontiguousarray(bit_slices(sim[by]).T))
            yield pa.RecordBatch.from_arrays([pa.array([shard], pa.int32()), pa.array([len(fp)], pa.int64())], names=["shard", "n"])
        released()

    dealt = distinct.filter("n > 0").select(F.pmod(F.xxhash64("fp"), F.lit(shards)).cast("int").alias("shard"), "fp", "n", "sim").repartitionById(shards, F.col("shard"))
    done = written(dealt.mapInArrow(keep, "shard int, n long"), "stored")
    found = sorted(r["shard"] for r in done.collect())
    dropped(done)
    return found


def _pairs(upto: np.ndarray):
    """(i, j) with i < j < upto[i], about ``PAIRS`` at a time."""
    count = np.maximum(upto - np.arange(len(upto)) - 1, 0)
    ends, a = np.cumsum(count), 0
    while a < len(count):
        b = max(a + 1, int(np.searchsorted(ends, ends[a] - count[a] + PAIRS, "right")))
        if b == a + 1:
            for c in range(a + 1, int(upto[a]), PAIRS):
                j = np.arange(c, min(c + PAIRS, int(upto[a])))
                yield np.full(len(j), a), j
        elif ends[b - 1] > ends[a] - count[a]:
            own = count[a:b]
            i = np.repeat(np.arange(a, b), own)
            yield i, np.arange(len(i)) - np.repeat(np.cumsum(own) - own, own) + i + 1
        a = b


def _near_in_slice(key: np.ndarray, n: np.ndarray, look, s: int, similar: float) -> np.ndarray:
    """Which members of slice ``s``, ordered by value and size, are near another one of their value and share no slice with it before. ``look(low, high)``: fingerprints."""
    hit, order = np.zeros(len(n), bool), key.astype(np.int64) << 40 | n
    upto = np.searchsorted(order, key.astype(np.int64) << 40 | np.floor(n / similar + 1e-9).astype(np.int64), "right")
    for i, j in _pairs(upto):
        x, y = look(int(i[0]), int(i[-1]) + 1), look(int(j.min()), int(j.max()) + 1)
        left, right = i - i[0], j - j.min()
        keep = np.flatnonzero(apart(x[left, :FIRST], y[right, :FIRST]) <= FIRST_RADIUS)
        both = x[left[keep]] ^ y[right[keep]]
        keep, both = (z[np.bitwise_count(both).sum(1, dtype=np.int64) <= RADIUS] for z in (keep, both))
        if len(keep):
            keep = keep[first_shared(both, key[i[keep]] >= COARSE) == s]
            hit[i[keep]] = hit[j[keep]] = True
    return hit


def members(spark, folder: str, shards: list[int], total: int, similar: float = SIMILAR) -> DataFrame:
    """(key, fp): by slice and value (``key``) the fingerprints that are near another one of the same key, each pair under the first slice it shares."""
    ranges = 1 << min(8, max(0, -(-total // HELD) - 1).bit_length())

    def run(batches):
        for batch in batches:
            for task in batch.column(0).to_pylist():
                s, part = divmod(task, ranges)
                key, place, own, size = [], [], [], []
                for g, shard in enumerate(shards):
                    k, n = np.asarray(mapped(folder, f"all-slices-{shard:08d}")[s]), np.asarray(mapped(folder, f"all-n-{shard:08d}"))
                    fine = np.flatnonzero((n > SHORT) & (k // (4096 // ranges) == part))
                    coarse = np.flatnonzero((n <= SHORT_TOO) & ((k & 255) // (256 // ranges) == part))
                    at = np.concatenate([fine, coarse]).astype(np.int32)
                    key.append(np.concatenate([k[fine], COARSE | k[coarse] & 255]))
                    place.append(at)
                    own.append(np.full(len(at), g, np.int32))
                    size.append(n[at])
                key, place, own, size = (np.concatenate(x) for x in (key, place, own, size))
                by = np.lexsort((size, key))
                key, place, own, size = key[by], place[by], own[by], size[by]
                sims, fps = ([mapped(folder, f"{name}-{shard:08d}") for shard in shards] for name in ("all-sim", "all-fp"))

                def looked(arrays, at, width=()):
                    out = np.empty((len(at), *width), np.uint64)
                    for g in np.unique(own[at]).tolist():
                        mine = own[at] == g
                        out[mine] = arrays[g][place[at[mine]]]
                    return out

                hit = np.flatnonzero(_near_in_slice(key, size, lambda low, high: looked(sims, np.arange(low, high), (LONGS,)), s, similar))
                if len(hit):
                    yield pa.RecordBatch.from_arrays([pa.array(s << 13 | key[hit].astype(np.int64)), pa.array(looked(fps, hit).view(np.int64))], names=["key", "fp"])
        released()

    tasks = SLICES * ranges if shards else 0
    return spark.range(0, tasks, 1, max(1, min(tasks, 8 * spark.sparkContext.defaultParallelism))).mapInArrow(run, "key long, fp long")


def store_sets(docs: DataFrame, folder: str, bits: int, shingle: int = SHINGLE) -> None:
    """Write the sets of ``docs`` (text) into ``folder``, a file of each array for each value of the first ``bits`` of their numbers."""

    def sets(batches):
        for part in slices(batches, "text"):
            h, at = shingle_sets(part.column(0), shingle)
            some = np.flatnonzero(np.diff(at))
            fp = names_of(h, at)
            for i in some.tolist():
                yield pa.RecordBatch.from_arrays([pa.array([int(fp[i] >> np.uint64(64 - bits)) if bits else 0], pa.int32()), pa.array([h[at[i] : at[i + 1]].tobytes()], pa.binary())], names=["shard", "x"])

    def keep(batches):
        shard, found = None, {}
        for batch in batches:
            for s, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                h = np.frombuffer(x, np.uint64)
                shard = s
                found[int(names_of(h, np.array([0, len(h)]))[0])] = h  # rows that are equal make one set
        if found:
            fp = np.array(sorted(found), np.uint64)
            held = [found[int(i)] for i in fp]
            at = np.concatenate([[0], np.cumsum([len(h) for h in held])]).astype(np.int64)
            h = np.concatenate(held)
            for name, x in (("fp", fp), ("at", at), ("sim", wide_fingerprints(h, at, LONGS)), ("h", h)):
                put(folder, f"{name}-{shard:08d}", x)
        yield pa.RecordBatch.from_arrays([pa.array([len(found)], pa.int64())], names=["n"])
        found.clear()
        released()

    dealt = docs.select("text").mapInArrow(sets, "shard int, x binary").repartitionById(1 << bits, F.col("shard"))
    dropped(written(dealt.mapInArrow(keep, "n long"), "stored"))


class Sets:
    """Lookups in the arrays of ``store_sets``."""

    def __init__(self, folder: str, bits: int):
        self.folder, self.bits, self.open = folder, bits, {}

    def _shard(self, s: int) -> dict[str, np.ndarray]:
        if s not in self.open:
            self.open[s] = {name: mapped(self.folder, f"{name}-{s:08d}") for name in ("fp", "at", "sim", "h")}
        return self.open[s]

    def looks(self, fp: np.ndarray):
        """(shard, place, size, fingerprint) of each set."""
        shard = (fp >> np.uint64(64 - self.bits)).astype(np.int64) if self.bits else np.zeros(len(fp), np.int64)
        place, size = np.empty(len(fp), np.int64), np.empty(len(fp), np.int64)
        sim = np.empty((len(fp), LONGS), np.uint64)
        by = np.argsort(shard, kind="stable")
        for own in np.split(by, np.flatnonzero(np.diff(shard[by])) + 1):
            if len(own):
                held = self._shard(int(shard[own[0]]))
                place[own] = at = np.searchsorted(held["fp"], fp[own])
                size[own] = held["at"][at + 1] - held["at"][at]
                sim[own] = held["sim"][at]
        return shard, place, size, sim

    def grams(self, shard: int, place: int) -> np.ndarray:
        held = self._shard(shard)
        return held["h"][held["at"][place] : held["at"][place + 1]]


class _Compared:
    """The sets of some groups, side by side."""

    def __init__(self, sets: Sets, fp: np.ndarray, similar: float):
        self.sets, self.fp, self.similar = sets, fp, similar
        self.shard, self.place, self.size, self.sim = sets.looks(fp)

    def near(self, i: np.ndarray, j: np.ndarray, key: np.ndarray) -> np.ndarray:
        """Which pairs may be similar, by size and fingerprint, and share no slice before that of ``key``."""
        low, high = np.minimum(self.size[i], self.size[j]), np.maximum(self.size[i], self.size[j])
        keep = np.flatnonzero(low >= self.similar * high)
        keep = keep[apart(self.sim[i[keep], :FIRST], self.sim[j[keep], :FIRST]) <= FIRST_RADIUS]
        keep = keep[apart(self.sim[i[keep]], self.sim[j[keep]]) <= RADIUS]
        first = first_shared(self.sim[i[keep]] ^ self.sim[j[keep]], key[keep] & np.uint64(COARSE) > 0)
        return keep[first == (key[keep] >> np.uint64(13)).astype(np.int64)]

    def alike(self, i: int, j: int) -> bool:
        x, y = (self.sets.grams(int(self.shard[a]), int(self.place[a])) for a in (i, j))
        both = len(np.intersect1d(x, y, assume_unique=True))
        return both >= self.similar * (len(x) + len(y) - both)

    def forest(self, a: np.ndarray, b: np.ndarray) -> list[tuple[int, int]]:
        """Links among the pairs, as many as part no component: each set in turn is held against those not in its component yet."""
        label, links = np.arange(len(self.fp)), []
        by = np.lexsort((b, a))
        a, b = a[by], b[by]
        while len(a):
            lead = int(a[0])
            upto = int(np.searchsorted(a, lead, "right"))
            for other in b[:upto].tolist():
                if label[other] != label[lead] and self.alike(lead, other):
                    links.append((lead, other))
                    label[label == label[other]] = label[lead]
            a, b = a[upto:], b[upto:]
            apart = label[a] != label[b]
            a, b = a[apart], b[apart]
        return links


def _small_groups(sets: Sets, keys: np.ndarray, groups: list[np.ndarray], similar: float):
    """Links of groups of which all pairs are listed."""
    fp, back = np.unique(np.concatenate(groups), return_inverse=True)
    held = _Compared(sets, fp, similar)
    size = np.array([len(g) for g in groups])
    start = np.cumsum(size) - size
    a, b, of = [], [], []
    for m in np.unique(size).tolist():
        i, j = np.triu_indices(m, 1)
        own = np.flatnonzero(size == m)
        a.append((start[own][:, None] + i[None, :]).ravel())
        b.append((start[own][:, None] + j[None, :]).ravel())
        of.append(np.repeat(own, len(i)))
    a, b, of = (np.concatenate(x) for x in (a, b, of))
    a, b = back[a], back[b]
    for at in range(0, len(a), 1 << 16):
        part = slice(at, at + (1 << 16))
        for p in held.near(a[part], b[part], keys[of[part]]) + at:
            if held.alike(int(a[p]), int(b[p])):
                yield int(fp[a[p]]), int(fp[b[p]])


def _tile_pair(sets: Sets, key: int, x: np.ndarray, y: np.ndarray | None, similar: float):
    """Links inside one tile, or between two."""
    fp = np.unique(x if y is None else np.concatenate([x, y]))
    held = _Compared(sets, fp, similar)
    left, right = np.searchsorted(fp, x), np.searchsorted(fp, x if y is None else y)
    found = []
    for rows in np.array_split(left, max(1, len(left) * len(right) >> 16)):
        i, j = np.repeat(rows, len(right)), np.tile(right, len(rows))
        if y is None:
            i, j = i[i < j], j[i < j]
        near = held.near(i, j, np.full(len(i), key, np.uint64))
        found.append((np.minimum(i[near], j[near]), np.maximum(i[near], j[near])))
    a, b = (np.concatenate(z) for z in zip(*found))
    for i, j in held.forest(a, b):
        yield int(fp[i]), int(fp[j])


def links(member: DataFrame, folder: str, bits: int, similar: float = SIMILAR, tile: int = TILE) -> DataFrame:
    """(a, b): links that connect what is similar among the members (key, fp, m) of each key."""
    ways = F.ceil(F.col("m") / tile).cast("int")
    way = F.when(ways > 1, F.pmod(F.xxhash64("fp"), ways)).otherwise(F.lit(0)).cast("int")
    tiles = member.select("key", "fp", ways.alias("ways"), way.alias("way")).groupBy("key", "ways", "way").agg(F.collect_list("fp").alias("fps"))
    alone = tiles.filter("ways = 1").select("key", "fps", F.lit(None).cast("array<long>").alias("other"))
    wide = written(tiles.filter("ways > 1"), "tiles")
    left = wide.select("key", "fps", F.col("way").alias("own"), F.explode(F.sequence("way", F.col("ways") - 1)).alias("way"))
    crossed = left.join(wide.select("key", "way", F.col("fps").alias("other")), ["key", "way"]).select("key", "fps", F.when(F.col("own") != F.col("way"), F.col("other")).alias("other"))

    def run(batches):
        sets = Sets(folder, bits)
        for batch in batches:
            keys = batch.column(0).to_numpy().view(np.uint64)
            out, small = [], []
            for n, (x, y) in enumerate(zip(batch.column(1), batch.column(2))):
                one = x.values.to_numpy().view(np.uint64)
                if not y.is_valid and len(one) <= SMALL:
                    small.append((n, one))
                    continue
                out += _tile_pair(sets, int(keys[n]), one, y.values.to_numpy().view(np.uint64) if y.is_valid else None, similar)
            if small:
                out += _small_groups(sets, keys[[n for n, _ in small]], [g for _, g in small], similar)
            if out:
                a, b = np.array(out, np.uint64).view(np.int64).T
                yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(a)), pa.array(np.ascontiguousarray(b))], names=["a", "b"])

    return alone.unionByName(crossed).mapInArrow(run, "a long, b long")


def classes(rows: DataFrame, texts: DataFrame, similar: float = SIMILAR, tile: int = TILE) -> DataFrame:
    """(fp, label) for each distinct set of ``rows`` (row_hash, fp, n, sim) of ``texts`` (row_hash, text): equal labels for linked sets."""
    spark = rows.sparkSession
    told = written(rows.groupBy("fp").agg(F.min_by(F.struct("row_hash", "n", "sim"), "row_hash").alias("x")).select("fp", "x.*"), "sets")
    distinct, total = told.select("fp", "row_hash", "n"), told.count()
    folder = shared_dir(spark, "near-sets")
    shards = store_prints(told, folder, -(-total // SHARD_PRINTS) or 1)
    held = written(members(spark, folder, shards, total, similar), "near")
    member = written(held.join(held.groupBy("key").agg(F.count(F.lit(1)).alias("m")), "key"), "members")
    dropped(held)
    wanted = written(distinct.join(member.select("fp").distinct(), "fp", "left_semi"), "wanted")
    size = 8 * (wanted.agg(F.sum("n")).first()[0] or 0)
    bits = max(0, int(-(-size // SHARD_BYTES) - 1).bit_length())
    # A list of hashes: up to a bounded length it is broadcast, and no text is shuffled.
    few = wanted.select("row_hash")
    few = F.broadcast(few) if few.count() <= MAX_WANTED else few
    store_sets(texts.join(few, "row_hash", "left_semi"), folder, bits)
    found = written(links(member, folder, bits, similar, tile), "alike")
    label = components(found)
    dropped(member, wanted, found)
    removed(spark, folder)
    return distinct.join(label, distinct.fp == label.node, "left").select("fp", F.coalesce("label", "fp").alias("label"))
