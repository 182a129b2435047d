"""Corpus pipeline: language ID, near-duplicate removal, secret redaction, mixing to weights, byte-level BPE.

Each stage takes (spark, docs, sf_dir) and all rows its predecessor kept; ``run`` writes each stage's result as a table in the shared folder and hands
it to the next. The first four return the columns of ``docs`` (whatever they are), the last one row of token ids per document copy.
"""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cohist.llm import bpe, language_id, mixing, near_copies, secrets
from cohist.llm.common import dropped, table, written

#: Row hashes (8 bytes each) that are broadcast at most.
MAX_TOLD = 1 << 20
#: Rows that pass between Spark and its workers at once: with the default of 10,000 a task's whole texts lie in both at one time.
BATCH_ROWS = 1000


def _plain(docs: DataFrame, prefix: str) -> tuple[DataFrame, list[str]]:
    """``docs`` with every column renamed by its place, and doc_id and text repeated: no name can clash with those that a stage adds."""
    names = docs.columns
    held = [F.col(f"`{c}`").alias(f"{prefix}{i}") for i, c in enumerate(names)]
    return docs.select(*held, F.col("doc_id").cast("long").alias("doc_id"), F.col("text").alias("text")), names


def _back(rows: DataFrame, names: list[str], prefix: str) -> DataFrame:
    return rows.select(*[F.col(f"{prefix}{i}").alias(c) for i, c in enumerate(names)])


def detect_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language cannot be told (no letters, null text) go; all others stay."""
    model = language_id.fit(docs)
    names = docs.columns
    held = docs.select(*[F.col(f"`{c}`").alias(f"in_{i}") for i, c in enumerate(names)])
    judged = language_id.predict(held, model, text=f"in_{names.index('text')}", names=("lid_lang", "lid_score"))
    return _back(judged.filter(F.col("lid_lang") != language_id.NO_LANGUAGE), names, "in_")


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of linked near duplicates (Jaccard similarity of five-word shingles 0.8 or more) stays: the one with the smallest id
    (of repeated rows with that id, one)."""
    held, names = _plain(docs, "in_")
    held = held.withColumn("row_hash", F.xxhash64(*[f"in_{i}" for i in range(len(names))]))
    prints = written(near_copies.prints(held.select("doc_id", "row_hash", "text")), "prints")
    label = written(near_copies.classes(prints, held.select("row_hash", "text")), "classes")
    grouped = prints.select("doc_id", "row_hash", "fp").join(label, "fp")
    first = grouped.groupBy("label").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row_hash")).alias("k"))
    # Rows that are equal in all columns have one hash; of those one stays.
    rows = prints.groupBy("row_hash").agg(F.count(F.lit(1)).alias("rows"))
    first = first.select(F.col("k.row_hash").alias("row_hash"), F.lit(True).alias("stays"))
    told = written(rows.join(first, "row_hash", "left").filter("stays is null or rows > 1").select("row_hash", "stays"), "told")
    dropped(prints, label)
    # The list of rows that go, or stay once, is short beside the texts: where it may be broadcast, no text is shuffled.
    told = F.broadcast(told) if told.count() <= MAX_TOLD else told
    once = held.join(told, "row_hash", "left_anti")
    repeated = held.join(told.filter("stays"), "row_hash", "left_semi").dropDuplicates(["row_hash"])
    return _back(once.unionByName(repeated), names, "in_")


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets in the texts are replaced by marks; every document stays."""
    return secrets.redact(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix takes some documents repeatedly and some not at all; one row per copy."""
    return mixing.mix(docs, places=False)


def encode_bytes(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256, exact) of every document copy."""
    return bpe.round_trip(docs)


def _in_small_batches(stage):
    @functools.wraps(stage)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS)
        return stage(spark, docs, sf_dir)

    return run


STAGES = [
    ("language_id", _in_small_batches(detect_language)),
    ("near_duplicates", _in_small_batches(drop_near_duplicates)),
    ("secrets", _in_small_batches(redact_secrets)),
    ("mixing", _in_small_batches(mix_sources)),
    ("bpe", _in_small_batches(encode_bytes)),
]

#: The forward algorithm, the splitting tree and the byte-pair merges cannot be expressed in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
