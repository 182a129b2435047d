"""Mixing sources to target weights with a multivariate-hypergeometric splitting tree; DataFrame and SQL functions only.

1. Sources share the words of the corpus by weight; no source gets more than ``max_repeats`` times its own words, and
   what is over goes to the others by weight (``targets``: one pass over the sources in order of the ratio at which they fill).
2. Each source takes every document ``floor(target / words)`` times and a part of them once more. How many of each size is exact:
   documents of equal size are exchangeable, so going from the largest size down each size gives the number of documents that
   brings the words taken nearest to what is due so far; the remainder goes to the next size.
3. What a source gives is a number of blocks of at most ``BLOCK_DOCS`` copies. A binary tree over the output shards splits these quotas: a node with M of N
   blocks going left draws its sources' numbers from the multivariate hypergeometric law (one source after the other, by inversion from the mode).
   A leaf holds the exact block quotas of a shard.
4. The documents of a source and size are permuted (by hash) and cut into one run for each shard, in proportion to its leaf quotas. Runs are
   disjoint and hold every document. A shard takes its runs of ``floor(target / words)`` whole passes, each a shift of the permutation, so that copies of
   a document part; of the documents that are due once more it takes those at the head of its own run. So the leaves decide which documents are taken
   and where to.
5. Within a shard copies are ordered by ``shuffle_key``; ``mix`` brings each shard together and sorts it so, ``write_mix`` writes a folder per shard.

All draws are hashes of (seed, what is drawn), so reruns agree. No key is gathered: sizes are counted with map-side sums, the
ranking key is (source, size, hash bucket), and only tables of the size of the source list are broadcast, after a check. The sizes of one source
are one array: sizes that differ add up to the source's words, so there are at most the root of twice those. Sources beyond ``MAX_CELLS`` are split by
trees of their own, so many at a time.

Defined cases: a null text has size 0; a null source is a source of its own and comes last; repeated rows are
documents of their own, and equal ones are drawn in any order, with the same result (rows equal in id, source and text are ranked by one task);
sources without words have target 0 and nothing is taken of them; documents of size 0 are taken ``floor(target / words)`` times, with no words; an
empty table gives an empty result; other columns are kept by ``mix`` unless they clash with the columns it adds, which win.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, written

WEIGHTS = (5, 2, 1)
MAX_REPEATS = 3
SHARDS = 16
#: Copies of a block at most, and blocks of a shard that there are at least where the copies do (small corpora have smaller blocks).
BLOCK_DOCS = 64
SHARD_BLOCKS = 64
BUCKETS = 512
SEED = 11
#: Bounds of what is broadcast (one row per source, with one number per shard), of the numbers in a row of the splitting tree, and of a fold's run over
#: the sizes of a source.
MAX_SOURCES = 4096
MAX_CELLS = 1 << 16
RUN = 256
#: Words of one file of a shard.
FILE_WORDS = 20_000_000


def word_count(text: Column) -> Column:
    return F.coalesce(F.size(F.regexp_extract_all(text, F.lit(WORD), F.lit(0))), F.lit(0)).cast("long")


def _uniform(*parts) -> Column:
    """A number in (0, 1) that only depends on ``parts``."""
    return (F.pmod(F.xxhash64(*parts), F.lit(1 << 52)).cast("double") + 0.5) / float(1 << 52)


def targets(sizes: DataFrame, weights=WEIGHTS, max_repeats: int = MAX_REPEATS) -> DataFrame:
    """(source, n_docs, source_size, weight, target) from (source, n_docs, source_size).

    The capped shares are min(cap, level x weight) for the level at which they add up to all words. Sources fill in order of
    cap / weight, so the level is the first (words left) / (weight left) that does not exceed the next source's ratio.
    The window runs over one row per source.
    """
    place = Window.orderBy(F.col("source").cast("binary").asc_nulls_last())
    order = F.array(*[F.lit(float(w)) for w in weights])
    ranked = sizes.withColumn("weight", F.element_at(order, (F.pmod(F.row_number().over(place) - 1, F.lit(len(weights))) + 1).cast("int")))
    ranked = ranked.withColumn("cap", F.lit(float(max_repeats)) * F.col("source_size"))
    whole = Window.partitionBy(F.lit(0))
    filling = whole.orderBy(F.col("cap") / F.col("weight"), F.col("source").cast("binary").asc_nulls_last())
    before = filling.rowsBetween(Window.unboundedPreceding, -1)
    left = F.sum("source_size").over(whole).cast("double") - F.coalesce(F.sum("cap").over(before), F.lit(0.0))
    rest = F.sum("weight").over(filling.rowsBetween(Window.currentRow, Window.unboundedFollowing))
    levels = ranked.withColumn("level", left / rest)
    open_ = F.when(F.col("level") <= F.col("cap") / F.col("weight"), F.col("level"))
    levels = levels.withColumn("level", F.max(open_).over(whole))
    share = F.when(F.col("level").isNull(), F.col("cap")).otherwise(F.least(F.col("cap"), F.col("level") * F.col("weight")))
    return levels.select("source", "n_docs", "source_size", "weight", share.alias("target"))


def keyed(docs: DataFrame, seed: int = SEED, text: str = "text", id_col: str = "doc_id", source: str = "source") -> DataFrame:
    """``docs`` with ``mix_size``, ``mix_hash`` (fixed by the row's id, source and text) and ``mix_bucket``."""
    h = F.xxhash64(F.lit(seed), F.coalesce(F.col(id_col).cast("long"), F.lit(-1)), F.coalesce(F.col(source), F.lit("")), F.coalesce(F.col(text), F.lit("")))
    out = docs.withColumns({"mix_size": word_count(F.col(text)), "mix_hash": h})
    return out.withColumn("mix_bucket", F.pmod(F.shiftrightunsigned("mix_hash", 20), F.lit(BUCKETS)).cast("int"))


def _let(value: Column, body) -> Column:
    return F.element_at(F.transform(F.array(value), body), 1)


def hypergeometric(n: Column, k: Column, m: Column, u: Column) -> Column:
    """How many of ``m`` draws without replacement from ``n`` items fall on ``k`` marked ones, by inversion of ``u``.

    The law is walked from its mode, where its weight is set to 1, by the ratio of neighbours: upwards, then downwards, to ten standard deviations.
    """
    d = lambda c: c.cast("double")
    p = F.struct(d(n).alias("n"), d(k).alias("k"), d(m).alias("m"), u.alias("u"))

    def bounds(p):
        low, high = F.greatest(F.lit(0.0), p["m"] - p["n"] + p["k"]), F.least(p["k"], p["m"])
        mode = F.least(high, F.greatest(low, F.floor((p["m"] + 1) * (p["k"] + 1) / (p["n"] + 2)).cast("double")))
        spread = F.sqrt(F.greatest(F.lit(0.0), p["m"] * (p["k"] / p["n"]) * (1 - p["k"] / p["n"]) * (p["n"] - p["m"]) / F.greatest(p["n"] - 1, F.lit(1.0))))
        reach = F.ceil(spread * 10).cast("double") + 10
        rest = p["n"] - p["k"] - p["m"]
        return F.struct(
            p["k"].alias("k"), p["m"].alias("m"), p["u"].alias("u"), rest.alias("r"), mode.alias("mode"),
            F.sequence(mode.cast("long"), F.least(high, mode + reach).cast("long")).alias("up"),
            F.when(mode - 1 >= F.greatest(low, mode - reach), F.sequence((mode - 1).cast("long"), F.greatest(low, mode - reach).cast("long"), F.lit(-1)))
            .otherwise(F.expr("cast(array() as array<bigint>)")).alias("down"),
        )

    def walk(b, side: str, acc: Column, goal: Column) -> Column:
        fall = lambda j: j * (b["r"] + j) / ((b["k"] - j + 1) * (b["m"] - j + 1))
        rise = lambda j: (b["k"] - j) * (b["m"] - j) / ((j + 1) * (b["r"] + j + 1))
        start = F.struct((F.lit(1.0) if side == "up" else fall(b["mode"])).alias("w"), acc.alias("acc"), F.lit(-1).cast("long").alias("at"))

        def step(s, j):
            x = d(j)
            return F.struct(
                (s["w"] * (rise(x) if side == "up" else fall(x))).alias("w"),
                (s["acc"] + s["w"]).alias("acc"),
                F.when((s["at"] < 0) & (s["acc"] + s["w"] >= goal), j).otherwise(s["at"]).alias("at"),
            )

        return F.aggregate(b[side], start, step)

    def invert(b):
        never = F.lit(float("inf"))
        up = walk(b, "up", F.lit(0.0), never)["acc"]
        return _let(F.struct(up.alias("up"), walk(b, "down", up, never)["acc"].alias("all")), lambda z: _let(
            F.struct(walk(b, "up", F.lit(0.0), b["u"] * z["all"])["at"].alias("a"), walk(b, "down", z["up"], b["u"] * z["all"])["at"].alias("b")),
            lambda x: F.when(x["a"] >= 0, x["a"]).when(x["b"] >= 0, x["b"]).otherwise(b["mode"].cast("long")),
        ))

    drawn = _let(p, lambda p: _let(bounds(p), invert))
    return F.when((n <= 0) | (m <= 0) | (k <= 0), F.lit(0).cast("long")).when(m >= n, k.cast("long")).otherwise(drawn)


def splitting_tree(root: DataFrame, shards: int, seed: int = SEED) -> DataFrame:
    """(tree, shard, counts array<long>): exact quotas per shard, from rows (tree, counts) with the number of blocks of each source."""
    nodes = root.select("tree", F.lit(0).alias("lo"), F.lit(shards).alias("hi"), F.col("counts"))
    total = lambda c: F.aggregate(c, F.lit(0).cast("long"), lambda a, x: a + x)
    for _ in range(max(0, (shards - 1).bit_length())):
        mid = F.floor((F.col("lo") + F.col("hi")) / 2).cast("int")
        goes = F.floor(total(F.col("counts")) * (mid - F.col("lo")) / (F.col("hi") - F.col("lo"))).cast("long")

        def draw(out, i):
            left = total(F.slice("counts", i, F.size("counts")))
            u = _uniform(F.lit(seed), F.col("tree"), F.col("lo"), F.col("hi"), i)
            return F.concat(out, F.array(hypergeometric(left, F.element_at("counts", i), F.col("goes") - total(out), u)))

        empty = F.expr("cast(array() as array<bigint>)")
        split = nodes.withColumns({"mid": mid, "goes": goes}).withColumn("left", F.aggregate(F.sequence(F.lit(1), F.size("counts")), empty, draw))
        right = F.zip_with("counts", "left", lambda a, b: a - b)
        halves = F.array(
            F.struct(F.col("lo"), F.col("mid").alias("hi"), F.col("left").alias("counts")),
            F.struct(F.col("mid").alias("lo"), F.col("hi"), right.alias("counts")),
        )
        single = F.array(F.struct("lo", "hi", "counts"))
        nodes = split.select("tree", F.explode(F.when(F.col("hi") - F.col("lo") > 1, halves).otherwise(single)).alias("x")).select("tree", "x.*")
    return nodes.select("tree", F.col("lo").alias("shard"), "counts")


def _extra_quota(classes: DataFrame) -> DataFrame:
    """(sid, size, quota): how many documents of each size a source takes once more, from (sid, share, size, n), one row per size.

    The fold goes down the sizes and keeps the words that are due. It runs over runs of sizes, so that the list it appends to stays short.
    """
    listed = classes.groupBy("sid", "share").agg(F.reverse(F.array_sort(F.collect_list(F.struct("size", "n")))).alias("sizes"))
    listed = listed.withColumn("runs", F.expr(f"transform(sequence(0, cast((size(sizes) - 1) / {RUN} as int)), i -> slice(sizes, i * {RUN} + 1, {RUN}))"))
    none = F.expr("cast(array() as array<struct<size:bigint,quota:bigint>>)")

    def step(s, item):
        due = s["due"] + F.col("share") * item["size"] * item["n"]
        take = F.when(item["size"] > 0, F.least(item["n"], F.greatest(F.lit(0), F.floor(due / item["size"] + 0.5)))).otherwise(F.lit(0)).cast("long")
        return F.struct((due - take * item["size"]).alias("due"), F.concat(s["out"], F.array(F.struct(item["size"].alias("size"), take.alias("quota")))).alias("out"))

    def run(s, items):
        return _let(
            F.aggregate(items, F.struct(s["due"].alias("due"), none.alias("out")), step),
            lambda r: F.struct(r["due"].alias("due"), F.concat(s["out"], F.array(r["out"])).alias("out")),
        )

    start = F.struct(F.lit(0.0).alias("due"), F.expr("cast(array() as array<array<struct<size:bigint,quota:bigint>>>)").alias("out"))
    folded = F.flatten(F.aggregate("runs", start, run)["out"])
    return listed.select("sid", F.explode(folded).alias("x")).select("sid", "x.size", "x.quota")


def _checked(df: DataFrame) -> DataFrame:
    """``df`` (a row per source) to be broadcast where it is small, else as it is."""
    return F.broadcast(df) if df.count() <= MAX_SOURCES else df


def plan(keys: DataFrame, weights=WEIGHTS, max_repeats: int = MAX_REPEATS, shards: int = SHARDS, seed: int = SEED, source: str = "source") -> tuple[DataFrame, DataFrame]:
    """(sources, buckets): targets and cuts between the shards of each source (shares, rising to 1); for each (source, size, bucket) the documents before it,
    in all, and due once more."""
    sizes = keys.groupBy(F.col(source).alias("source")).agg(F.count(F.lit(1)).alias("n_docs"), F.sum("mix_size").alias("source_size"))
    goal = targets(sizes, weights, max_repeats)
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    whole = F.least(F.floor(ratio + 1e-12), F.lit(max_repeats)).cast("int")
    goal = goal.withColumns({"repeats": whole, "share": F.greatest(F.lit(0.0), ratio - whole)})
    goal = written(goal.withColumn("sid", F.row_number().over(Window.orderBy(F.col("source").cast("binary").asc_nulls_last()))), "mix-sources")
    named = keys.withColumnRenamed(source, "mix_source").join(_checked(goal.select("source", "sid", "share")), F.col("mix_source").eqNullSafe(F.col("source")))
    counted = written(named.groupBy("sid", "share", F.col("mix_size").alias("size"), F.col("mix_bucket").alias("bucket")).agg(F.count(F.lit(1)).alias("n_bucket")), "mix-sizes")
    classes = counted.groupBy("sid", "share", "size").agg(F.sum("n_bucket").alias("n"))
    quota = written(_extra_quota(classes), "mix-quota")
    inside = Window.partitionBy("sid", "size")
    upto = F.sum("n_bucket").over(inside.orderBy("bucket").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    buckets = counted.withColumns({"upto": upto, "n": F.sum("n_bucket").over(inside)}).join(quota, ["sid", "size"])
    buckets = buckets.select("sid", "size", "bucket", (F.col("upto") - F.col("n_bucket")).alias("before"), F.col("n").alias("class_docs"), F.col("quota").alias("due"))
    extra = quota.groupBy("sid").agg(F.sum("quota").alias("extra"))
    goal = goal.join(extra, "sid", "left").withColumn("copies", F.col("repeats") * F.col("n_docs") + F.coalesce("extra", F.lit(0)))
    every = F.floor(F.sum("copies").over(Window.partitionBy(F.lit(0))) / (shards * SHARD_BLOCKS))
    goal = goal.withColumn("blocks", F.ceil(F.col("copies") / F.greatest(F.lit(1), F.least(F.lit(BLOCK_DOCS), every))).cast("long"))
    many = max(1, MAX_CELLS // shards)  # sources of one tree
    tree, at = F.floor((F.col("sid") - 1) / many).cast("long"), F.pmod(F.col("sid") - 1, F.lit(many)).cast("int")
    root = goal.groupBy(tree.alias("tree")).agg(F.transform(F.array_sort(F.collect_list(F.struct("sid", "blocks"))), lambda x: x["blocks"]).alias("counts"))
    cells = splitting_tree(root, shards, seed).select("tree", "shard", F.posexplode("counts").alias("i", "quota"))
    ends = F.sum("quota").over(Window.partitionBy("tree", "i").orderBy("shard").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    whole = F.sum("quota").over(Window.partitionBy("tree", "i"))
    cells = cells.withColumn("end", F.when(whole > 0, ends / whole).otherwise(F.lit(1.0)))
    cells = cells.groupBy("tree", "i").agg(F.transform(F.array_sort(F.collect_list(F.struct("shard", "end"))), lambda x: x["end"]).alias("ends"))
    goal = goal.withColumns({"tree": tree, "i": at}).join(cells, ["tree", "i"]).drop("tree", "i")
    return written(goal, "mix-plan"), buckets


def apply_plan(rows: DataFrame, planned: tuple[DataFrame, DataFrame], shards: int = SHARDS, seed: int = SEED, source: str = "source") -> DataFrame:
    """``rows`` (from ``keyed``) with source_size, target, copies and, for each copy, its place ``mix_places`` (copy, shard, shuffle_key)."""
    sources, buckets = planned
    own = sources.select(F.col("source").alias("mix_source"), "sid", "source_size", "target", "repeats", "ends")
    clash = [c for c in ("mix_source", "sid", "source_size", "target", "repeats", "ends", "before", "class_docs", "due", "copies", "mix_places") if c in rows.columns]
    rows = rows.drop(*clash).join(_checked(own), F.col(source).eqNullSafe(F.col("mix_source")))
    quota = buckets.select(F.col("sid").alias("q_sid"), F.col("size").alias("q_size"), F.col("bucket").alias("q_bucket"), "before", "class_docs", "due")
    rows = rows.join(quota, (rows.sid == quota.q_sid) & (rows.mix_size == quota.q_size) & (rows.mix_bucket == quota.q_bucket), "left")
    turn = F.row_number().over(Window.partitionBy("sid", "mix_size", "mix_bucket").orderBy("mix_hash"))
    rows = rows.withColumn("mix_turn", turn).withColumn("mix_rank", F.col("before") + F.col("mix_turn") - 1)
    # The runs of the shards in this class end here, rounded by a draw of the class (else all small classes would go to the same shards); the document
    # lies in the run of the first shard whose end it is before.
    u = _uniform(F.lit(seed + 1), F.col("sid"), F.col("mix_size"))
    rows = rows.withColumn("mix_ends", F.transform("ends", lambda e: F.ceil(F.col("class_docs") * e - u)))
    shard_of = lambda rank: F.least(F.size(F.filter("mix_ends", lambda e: e <= rank)), F.lit(shards - 1))
    rows = rows.withColumn("mix_shard", shard_of(F.col("mix_rank")))
    rows = rows.withColumns({
        "mix_first": F.when(F.col("mix_shard") > 0, F.element_at("mix_ends", F.greatest(F.col("mix_shard"), F.lit(1)))).otherwise(F.lit(0)),
        "mix_last": F.element_at("mix_ends", F.col("mix_shard") + 1),
    })
    # Of the ``due`` documents of the class, a shard has those of its run: numbers of ends, rounded down, less those of the run before.
    upto = "cast({} as decimal(19,0)) * cast(due as decimal(19,0)) div class_docs"
    drawn = F.expr(upto.format("mix_last")) - F.expr(upto.format("mix_first"))
    rows = rows.withColumn("mix_extra", (F.col("mix_rank") - F.col("mix_first") < drawn).cast("int"))
    rows = rows.withColumn("copies", F.col("repeats") + F.col("mix_extra"))

    def place(copy):
        # The copy once more lies in the document's own run, whole passes in that of a document so many ranks on.
        passes = F.when(copy > F.col("repeats"), F.lit(0)).otherwise(copy)
        rank = F.pmod(F.col("mix_rank") + F.floor(passes * F.col("class_docs") / F.lit(MAX_REPEATS + 1)), F.col("class_docs"))
        return F.struct(copy.alias("copy"), shard_of(rank).alias("shard"), F.xxhash64(F.lit(seed + 2), F.col("mix_hash"), F.col("mix_turn"), copy).alias("shuffle_key"))

    none = F.expr("cast(array() as array<struct<copy:int,shard:int,shuffle_key:bigint>>)")
    rows = rows.withColumn("mix_places", F.when(F.col("copies") > 0, F.transform(F.sequence(F.lit(1), F.col("copies")), place)).otherwise(none))
    return rows.drop("mix_source", "sid", "repeats", "ends", "q_sid", "q_size", "q_bucket", "before", "class_docs", "due", "mix_turn", "mix_rank", "mix_ends", "mix_shard", "mix_first", "mix_last", "mix_extra")


def mix(docs: DataFrame, weights=WEIGHTS, max_repeats: int = MAX_REPEATS, shards: int = SHARDS, seed: int = SEED, places: bool = True) -> DataFrame:
    """One row per copy taken, shard by shard in shuffled order, with the columns of ``docs`` and (``places``) mix_copy, mix_shard, mix_shuffle_key, which win
    over columns so named. A shard is a run of partitions of about ``FILE_WORDS`` words."""
    keys = written(keyed(docs.select("doc_id", "source", "text"), seed).select("source", "mix_size", "mix_hash", "mix_bucket"), "mix-keys")
    names = docs.columns
    held = docs.select(*[F.col(f"`{c}`").alias(f"in_{i}") for i, c in enumerate(names)], F.col("doc_id").alias("mix_id"), F.col("source").alias("mix_from"), F.col("text").alias("mix_text"))
    planned = plan(keys, weights, max_repeats, shards, seed)
    rows = apply_plan(keyed(held, seed, "mix_text", "mix_id", "mix_from").drop("mix_text"), planned, shards, seed, "mix_from")
    rows = rows.select(*[f"in_{i}" for i in range(len(names))], F.explode("mix_places").alias("mix_place"))
    words = planned[0].agg(F.sum("target")).first()[0] or 0.0
    files = max(1, int(-(-words // (FILE_WORDS * shards))))
    file = F.floor(_uniform(F.lit(seed + 3), F.col("mix_place.shuffle_key")) * files).cast("int")
    rows = rows.repartitionById(shards * files, F.col("mix_place.shard") * files + file).sortWithinPartitions("mix_place.shuffle_key")
    added = {"mix_copy": "copy", "mix_shard": "shard", "mix_shuffle_key": "shuffle_key"} if places else {}
    own = [F.col(f"in_{i}").alias(c) for i, c in enumerate(names) if c not in added]
    return rows.select(*own, *[F.col(f"mix_place.{f}").alias(c) for c, f in added.items()])


def write_mix(mixed: DataFrame, path: str) -> None:
    """One folder per shard, the files of each in shuffled order, from ``mix`` (which has brought them together)."""
    mixed.sortWithinPartitions("mix_shard", "mix_shuffle_key").write.partitionBy("mix_shard").parquet(path)


def taken(docs: DataFrame, weights=WEIGHTS, max_repeats: int = MAX_REPEATS, shards: int = SHARDS, seed: int = SEED) -> DataFrame:
    """(doc_id, size, source_size, target, taken, copies, shards): what the mix takes of each document."""
    rows = keyed(docs.select("doc_id", "source", "text"), seed).select(F.col("doc_id").cast("long").alias("doc_id"), "source", "mix_size", "mix_hash", "mix_bucket")
    keys = written(rows, "mix-keys")
    out = apply_plan(keys, plan(keys, weights, max_repeats, shards, seed), shards, seed)
    return out.select(
        "doc_id", F.col("mix_size").alias("size"), F.col("source_size").cast("long").alias("source_size"), "target",
        (F.col("copies") * F.col("mix_size")).cast("long").alias("taken"), "copies",
        F.array_join(F.transform("mix_places", lambda x: x["shard"].cast("string")), ",").alias("shards"),
    )
