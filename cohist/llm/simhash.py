"""SimHash near duplicates: 64-bit fingerprints of word shingles, linked at a small Hamming distance by tiled exact comparison.

Fingerprints. Words in lower case (A-Z), shingles of ``shingle`` words with repeats, hashed by XXH64 (seed 42); a bit is set
when it is set in over half of the hashes. Fewer words make one shingle; no words make fingerprint zero.

Links. Only distinct fingerprints are compared. Two that differ in at most ``radius`` bits agree in at least two of
``radius + 2`` equal slices of the bits (no more than ``radius`` slices can differ), so each pair of slices deals the
fingerprints by those bits and no link is lost. What agrees there is cut into tiles of at most ``TILE``
fingerprints, ordered by population count; tile pairs of one group whose counts lie further apart than the radius are
skipped, the others are compared whole with numpy's exclusive-or and bit counts. A comparison returns a spanning forest of its links,
never all pairs. A group of any size is so spread over many tile pairs.

Components. Links are contracted by alternating star steps (each node's neighbours move to the smallest one), which end after a
logarithmic number of rounds in practice; every round is a table in the shared folder.

Defined cases: a null text counts as empty, and all texts without words share fingerprint zero; repeated rows get equal results;
a null id takes part in linking, but a component's id is the smallest id that is not null (null if there is none); an empty table
gives an empty result; other columns are not read.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import dropped, mix, slices, words, written

SHINGLE = 3
RADIUS = 2
SEED = 42
TILE = 2048
BITS = 64


def fingerprint_batch(arr: pa.Array, shingle: int = SHINGLE) -> np.ndarray:
    """Fingerprints (uint64) of a string array."""
    raw, starts, ends, row = words(arr)
    out = np.zeros(len(arr), np.uint64)
    if not len(starts):
        return out
    # The words again, one blank apart within a text, so that each shingle is a range of bytes.
    size = ends - starts
    at = np.concatenate([[0], np.cumsum(size + 1)])
    line = np.full(at[-1], 0x20, np.uint8)
    keep = np.repeat(at[:-1] - starts, size)
    inside = np.zeros(len(raw) + 1, np.int32)
    np.add.at(inside, starts, 1)
    np.add.at(inside, ends, -1)
    picked = np.flatnonzero(np.cumsum(inside[:-1]))
    line[picked + keep] = raw[picked]
    view = memoryview(line.tobytes())
    first = np.searchsorted(row, np.arange(len(arr)))
    count = np.bincount(row, minlength=len(arr))
    digest = xxhash.xxh64_intdigest
    begin, stop = at[:-1], at[1:] - 1
    for i in np.flatnonzero(count):
        a, n = first[i], count[i]
        if n <= shingle:
            out[i] = digest(view[begin[a] : stop[a + n - 1]], SEED)
            continue
        total, seen = np.zeros(BITS, np.int64), n - shingle + 1
        for c in range(a, a + seen, 1 << 16):
            d = min(c + (1 << 16), a + seen)
            pairs = zip(begin[c:d].tolist(), stop[c + shingle - 1 : d + shingle - 1].tolist())
            h = np.array([digest(view[x:y], SEED) for x, y in pairs], "<u8")
            total += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
        out[i] = np.packbits(total * 2 > seen, bitorder="little").view("<u8")[0]
    return out


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, text: str = "text", name: str = "fp") -> DataFrame:
    """``docs`` without its text and with the fingerprint as a signed 64-bit number."""
    rest = [c for c in docs.columns if c != text]

    def run(batches):
        for part in slices(batches, text):
            fp = fingerprint_batch(part.column(part.schema.get_field_index(text)), shingle)
            kept = [part.column(part.schema.get_field_index(c)) for c in rest]
            yield pa.RecordBatch.from_arrays([*kept, pa.array(fp.view(np.int64))], names=[*rest, name])

    schema = docs.select(*rest).schema.add(name, "long")
    return docs.mapInArrow(run, schema)


def wide_fingerprints(h: np.ndarray, at: np.ndarray, longs: int) -> np.ndarray:
    """(texts, ``longs``) fingerprints of 64 ``longs`` bits from the shingle hashes ``h`` of each text (offsets ``at``): every hash is drawn out to as many bits."""
    out = np.zeros((len(at) - 1, longs), np.uint64)
    some = np.flatnonzero(at[1:] > at[:-1])
    for j in range(longs):
        drawn = mix(h + np.uint64((0x9E3779B97F4A7C15 * (j + 1)) % 2**64))
        total = np.zeros((len(some), BITS), np.int64)
        # A part of the hashes at a time: their bits take 64 bytes each.
        for low in range(0, len(h), 1 << 16):
            high = min(len(h), low + (1 << 16))
            bits = np.unpackbits(drawn[low:high].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
            first, last = np.searchsorted(at[some], low, "right") - 1, np.searchsorted(at[some], high, "left")
            own = np.maximum(at[some[first:last]], low) - low
            total[first:last] += np.add.reduceat(bits, own, axis=0, dtype=np.int32)
        out[some, j] = np.packbits(total * 2 > (at[some + 1] - at[some])[:, None], axis=1, bitorder="little").view("<u8").ravel()
    return out


def as_hex(column):
    return F.lpad(F.lower(F.hex(column)), 16, "0")


def _forest(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Smallest member of each node's component, by repeated halving; nodes are sorted by value, so an index stands for it."""
    label = np.arange(n)
    while True:
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, label[a], low)
        np.minimum.at(new, label[b], low)
        while not np.array_equal(new, new[new]):
            new = new[new]
        if np.array_equal(new, label):
            return label
        label = new


def compare_tiles(x: np.ndarray, y: np.ndarray | None, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """(node, smaller node): a star forest of the links between two tiles, or inside one."""
    both = np.unique(x if y is None else np.concatenate([x, y]))
    found_a, found_b = [], []
    right = x if y is None else y
    step = max(1, (1 << 20) // max(1, len(right)))
    for i in range(0, len(x), step):
        near = np.bitwise_count(x[i : i + step, None] ^ right[None, :]) <= radius
        p, q = np.nonzero(near)
        keep = x[p + i] != right[q]
        found_a.append(x[p[keep] + i])
        found_b.append(right[q[keep]])
    a, b = np.searchsorted(both, np.concatenate(found_a)), np.searchsorted(both, np.concatenate(found_b))
    label = _forest(a, b, len(both))
    moved = np.flatnonzero(label != np.arange(len(both)))
    return both[moved], both[label[moved]]


def links(distinct: DataFrame, radius: int = RADIUS, tile: int = TILE, column: str = "fp") -> DataFrame:
    """(a, b) with a > b as unsigned numbers: links that connect what lies within ``radius`` of each other."""
    parts = radius + 2
    edges = [BITS * i // parts for i in range(parts + 1)]
    masks = [((1 << (hi - lo)) - 1) << lo for lo, hi in zip(edges, edges[1:])]
    signed = lambda m: m - (1 << 64) if m >= 1 << 63 else m
    pairs = [signed(masks[i] | masks[j]) for i, j in itertools.combinations(range(parts), 2)]
    if parts < 3:  # radius 0: equal fingerprints are one already
        return distinct.select(F.col(column).alias("a"), F.col(column).alias("b")).limit(0)
    keyed = distinct.select(F.col(column).alias("fp")).select(
        "fp",
        F.explode(F.array(*[F.struct(F.lit(i).alias("part"), F.col("fp").bitwiseAND(F.lit(m)).alias("bits")) for i, m in enumerate(pairs)])).alias("k"),
    ).select("fp", "k.part", "k.bits")
    # Groups of one have no pairs; larger ones are dealt into tiles by population count and a hash.
    pop = F.bit_count("fp")
    sized = keyed.groupBy("part", "bits", pop.alias("pop")).agg(F.count(F.lit(1)).alias("n")).groupBy("part", "bits").agg(F.sum("n").alias("n"), F.max("n").alias("most")).filter("n > 1")
    member = keyed.join(sized, ["part", "bits"])
    # Enough ways that the most frequent count's tiles hold about half a tile each, with room for chance.
    ways = F.ceil(F.col("most") / F.lit(tile // 2)).cast("int")
    small = F.col("n") <= tile
    member = member.withColumns({
        "pop": F.when(small, F.lit(-1)).otherwise(pop),
        "way": F.when(small, F.lit(0)).otherwise(F.pmod(F.xxhash64("fp"), ways).cast("int")),
        "ways": F.when(small, F.lit(1)).otherwise(ways),
        "whole": small,
    })
    tiles = member.groupBy("part", "bits", "pop", "way", "ways", "whole").agg(F.collect_list("fp").alias("fps"))
    # A tile meets itself, the later ways of its count and all ways of the next ``radius`` counts; those further away are skipped.
    met = F.flatten(F.transform(F.sequence(F.lit(0), F.when(F.col("pop") < 0, F.lit(0)).otherwise(F.lit(radius))), lambda d: F.transform(
        F.sequence(F.when(d == 0, F.col("way")).otherwise(F.lit(0)), F.col("ways") - 1),
        lambda w: F.struct((F.col("pop") + d).alias("pop"), w.alias("way")),
    )))
    alone = tiles.filter("whole").select("fps", F.lit(None).cast("array<long>").alias("other"))
    wide = tiles.filter("not whole")
    left = wide.select("part", "bits", "fps", F.col("pop").alias("own_pop"), F.col("way").alias("own_way"), F.explode(met).alias("m"))
    left = left.select("part", "bits", "fps", "own_pop", "own_way", F.col("m.pop").alias("pop"), F.col("m.way").alias("way"))
    right = wide.select("part", "bits", "pop", "way", F.col("fps").alias("other"))
    same = (F.col("own_pop") == F.col("pop")) & (F.col("own_way") == F.col("way"))
    crossed = left.join(right, ["part", "bits", "pop", "way"]).select("fps", F.when(~same, F.col("other")).alias("other"))

    def run(batches):
        for batch in batches:
            a, b = [], []
            for x, y in zip(batch.column(0), batch.column(1)):
                one = x.values.to_numpy().view(np.uint64)
                two = y.values.to_numpy().view(np.uint64) if y.is_valid else None
                if two is None and len(one) == 2:
                    if int(one[0] ^ one[1]).bit_count() <= radius and one[0] != one[1]:
                        a.append(one.max(keepdims=True))
                        b.append(one.min(keepdims=True))
                    continue
                p, q = compare_tiles(one, two, radius)
                a.append(p)
                b.append(q)
            if a:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(z).view(np.int64)) for z in (a, b)], names=["a", "b"])

    return alone.unionByName(crossed).mapInArrow(run, "a long, b long")


def components(edges: DataFrame, rounds: int = 50) -> DataFrame:
    """(node, label): the smallest node of each component, for all nodes that have a link, as a table that the caller may drop.

    A round: every node with its neighbours' minimum m (itself included) ties its larger neighbours to m, then its smaller ones and itself.
    A node with a great many neighbours is a sum of partial minima and a join whose large side can be split.
    """
    flip = 1 << 63  # signed order of the flipped numbers is the unsigned order
    e = written(edges.select((F.col("a").bitwiseXOR(F.lit(-flip))).alias("a"), (F.col("b").bitwiseXOR(F.lit(-flip))).alias("b")).filter("a <> b").distinct(), "links")
    seen = None
    for _ in range(rounds):
        both = e.select("a", "b").unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("m"))
        large = both.filter("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b")
        large = large.distinct()
        down = large.filter("b < a")
        low = down.groupBy("a").agg(F.min("b").alias("m"))
        small = down.join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b")
        old, e = e, written(small.unionByName(low.select("a", F.col("m").alias("b"))).distinct(), "links")
        dropped(old)
        state = e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first()
        if state == seen:
            out = e.select(F.col("a").bitwiseXOR(F.lit(-flip)).alias("node"), F.col("b").bitwiseXOR(F.lit(-flip)).alias("label"))
            out.written_at = e.written_at
            return out
        seen = state
    raise RuntimeError(f"links did not settle in {rounds} rounds")


def classes(prints: DataFrame, radius: int = RADIUS, id_col: str = "doc_id") -> DataFrame:
    """(fp, component_id) for each distinct fingerprint of ``prints`` (``id_col``, fp)."""
    distinct = written(prints.groupBy("fp").agg(F.min(id_col).alias("low")), "fingerprints")
    label = components(links(distinct, radius))
    named = distinct.join(label, distinct.fp == label.node, "left").select("fp", "low", F.coalesce("label", "fp").alias("label"))
    named = written(named, "labels")
    dropped(distinct, label)
    ids = named.groupBy("label").agg(F.min("low").alias("component_id"))
    return named.join(ids, "label").select("fp", "component_id")


def near_duplicates(docs: DataFrame, radius: int = RADIUS, shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, fingerprint, component_id) of every document."""
    prints = written(fingerprints(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), shingle), "prints")
    return prints.join(classes(prints, radius), "fp").select("doc_id", as_hex("fp").alias("fingerprint"), "component_id")
