"""Column expressions of the engine: canonical edges, dyadic tree arithmetic, h-index, integer dice that SQL can repeat."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def day_tick(c) -> Column:
    return (F.datediff(F.to_date(c), F.lit("1995-01-01")) + 1).cast("int")


def month_tick(c) -> Column:
    return ((F.year(c) - 1995) * 12 + F.month(c)).cast("int")


def quarter_tick(c) -> Column:
    return ((F.year(c) - 1995) * 4 + F.quarter(c)).cast("int")


def hour_tick(c) -> Column:
    return (F.floor(F.unix_seconds(F.col(c).cast("timestamp")) / 3600) - 473352 + 1).cast("int")  # hours since 2024-01-01 UTC


def dice(qid: Column, step: int, shift: int, modulus: Column) -> Column:
    """(qid x step + shift) mod modulus, which any SQL engine computes alike."""
    return F.pmod(qid * F.lit(step) + F.lit(shift), modulus)


def fork_node(t2: Column, tau: Column) -> Column:
    """Node of the fixed dyadic tree at which [t2, tau] parts: the multiple of the highest power of two within it."""
    bit = F.floor(F.log2((t2.cast("long") - 1).bitwiseXOR(tau.cast("long")).cast("double") + 0.5)).cast("int")
    return F.call_function("shiftleft", F.call_function("shiftright", tau.cast("long"), bit), bit)


def node_path(te: Column, height: int) -> Column:
    """Nodes on the way from the root to ``te``: te's bits above each position, then a one."""
    bits = F.sequence(F.lit(height - 1), F.lit(0), F.lit(-1))
    long = te.cast("long")
    node = lambda b: F.call_function("shiftleft", F.call_function("shiftright", long, b + 1), b + 1).bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), b))
    low = long.bitwiseAND(-long)
    return F.filter(F.transform(bits, node), lambda n: n.bitwiseAND(-n) >= low)


def _shift(x: Column, by) -> Column:
    return F.call_function("shiftright", x, by)


def prefix_cover(x: Column, height: int, bits: int = 1) -> Column:
    """(level, block) of the aligned blocks that make up 0..x: blocks of level l hold 2^(bits l) numbers, and each digit of x + 1 is so many blocks."""
    y = x.cast("long") + 1
    levels = F.sequence(F.lit(0), F.lit(-(-height // bits)))

    def of(level):
        upto, below = _shift(y, level * bits), F.call_function("shiftleft", _shift(y, (level + 1) * bits), F.lit(bits))
        none = F.expr("cast(array() as array<bigint>)")
        return F.transform(F.when(upto > below, F.sequence(below, upto - 1)).otherwise(none), lambda b: F.struct(level.alias("level"), b.alias("block")))

    return F.flatten(F.transform(levels, of))


def suffix_cover(x: Column, height: int, bits: int = 1) -> Column:
    """(level, block) of the aligned blocks that make up x and all that follow: the mirror of a prefix."""
    digits = -(-height // bits)
    top = (1 << digits * bits) - 1
    return F.transform(prefix_cover(F.lit(top) - x.cast("long"), height, bits), lambda s: F.struct(
        s["level"].alias("level"), (F.call_function("shiftleft", F.lit(1).cast("long"), (F.lit(digits) - s["level"]) * bits) - 1 - s["block"]).alias("block"),
    ))


def ancestors(x: Column, height: int, bits: int = 1) -> Column:
    """(level, block) of all aligned blocks that hold x."""
    return F.transform(F.sequence(F.lit(0), F.lit(-(-height // bits))), lambda l: F.struct(l.alias("level"), _shift(x.cast("long"), l * bits).alias("block")))


def h_index(values: Column) -> Column:
    """Largest h with at least h values of h or more."""
    ordered = F.reverse(F.array_sort(values))
    return F.aggregate(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size(values))), F.lit(0), lambda h, i: F.when(F.get(ordered, i - 1) >= i, i).otherwise(h))


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q), F.lit(0.0), lambda s, z: s + z)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))
