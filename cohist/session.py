"""Make the package importable on the workers of any session, as given."""

from __future__ import annotations

import hashlib
import os
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession

_SHIPPED: set[tuple[str, str]] = set()


def ship(spark: SparkSession) -> SparkSession:
    """Send the package's sources to the executors once per application, through Spark's own file server."""
    root = os.path.dirname(os.path.abspath(__file__))
    files = sorted(os.path.join(d, f) for d, _, names in os.walk(root) for f in names if f.endswith(".py"))
    top = os.path.join(os.path.dirname(root), "corpus_pipeline.py")
    files += [top] if os.path.exists(top) else []
    mark = hashlib.sha256(b"".join(open(f, "rb").read() for f in files)).hexdigest()[:12]
    key = (spark.sparkContext.applicationId, mark)
    if key not in _SHIPPED:
        path = os.path.join(tempfile.mkdtemp(prefix="cohist-"), f"cohist_{mark}.zip")
        with zipfile.ZipFile(path, "w") as z:
            for f in files:
                z.write(f, os.path.relpath(f, os.path.dirname(root)))
        spark.sparkContext.addPyFile(path)
        _SHIPPED.add(key)
    return spark


def shared_dir(spark: SparkSession, name: str) -> str:
    """A new folder below ``spark.checkpoint.dir``; a temporary one where that is unset (tests)."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("cohist.scratch", None)
    if not base:
        base = tempfile.mkdtemp(prefix="cohist-")
        spark.conf.set("cohist.scratch", base)
    return f"{base.rstrip('/')}/cohist-{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, name: str) -> DataFrame:
    """Cut the lineage by a table in the shared folder: a lost executor costs a read."""
    path = shared_dir(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
