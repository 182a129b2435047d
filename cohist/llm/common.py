"""Helpers shared by the training-data operators: shared folders, Arrow slices and vectorised word hashing."""

from __future__ import annotations

import contextlib
import ctypes
import os
import shutil
import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes that part words: space and the controls from tab to carriage return.
SEPARATORS = bytes([0x20, *range(0x09, 0x0E)])
WORD = r"[^\x20\x09-\x0D]+"
SLICE_BYTES = 2 << 20
_SEPARATOR = np.zeros(256, bool)
_SEPARATOR[list(SEPARATORS)] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_STEP = 0x9E3779B97F4A7C15 | 1
_WINDOW = 1 << 20
_TABLE = np.random.Generator(np.random.PCG64(7)).integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession, name: str) -> str:
    """A new folder below ``spark.checkpoint.dir``, which driver and executors share; a temporary one if unset (tests)."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("cohist.llm.scratch", None)
    if not base:
        base = tempfile.mkdtemp(prefix="cohist-")
        spark.conf.set("cohist.llm.scratch", base)
    return f"{base.rstrip('/')}/cohist-{name}-{uuid.uuid4().hex}"


#: With it on, the shuffle files of a query go when the query ends, not when the driver happens to collect garbage.
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextlib.contextmanager
def tidy(spark: SparkSession):
    """Within it, queries leave no shuffle files behind."""
    was = spark.conf.get(_CLEANUP, "false")
    spark.conf.set(_CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.set(_CLEANUP, was)


def written(df: DataFrame, name: str) -> DataFrame:
    """Cut the lineage of ``df`` by a Parquet table in the shared folder, so that a lost executor costs a read and no recomputation."""
    spark = df.sparkSession
    path = shared_dir(spark, name)
    with tidy(spark):
        df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.written_at = path
    return out


def removed(spark: SparkSession, folder: str) -> None:
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def dropped(*tables: DataFrame) -> None:
    """Remove tables made by ``written`` that no later read needs."""
    for df in tables:
        removed(df.sparkSession, df.written_at)


def is_local(uri: str) -> bool:
    return uri.startswith("file:") or "://" not in uri


def local(uri: str) -> str:
    """The path of a shared folder that is mounted on each machine."""
    return uri.removeprefix("file:").replace("///", "/", 1).replace("//", "/", 1) if uri.startswith("file:") else uri


def put(uri: str, name: str, array: np.ndarray) -> None:
    """Write an array into a shared folder, whole or not at all: attempts of one task write the same bytes and the last rename wins."""
    if is_local(uri):
        folder = local(uri)
        os.makedirs(folder, exist_ok=True)
        own = f"{folder}/.{name}.{uuid.uuid4().hex}"
        with open(own, "wb") as f:
            np.save(f, array)
        os.replace(own, f"{folder}/{name}.npy")
    else:
        from pyarrow import fs

        store, path = fs.FileSystem.from_uri(uri)
        store.create_dir(path, recursive=True)
        with store.open_output_stream(f"{path}/{name}.npy") as f:
            f.write(_npy(array))


def _npy(array: np.ndarray) -> bytes:
    import io

    out = io.BytesIO()
    np.save(out, array)
    return out.getvalue()


def mapped(uri: str, name: str) -> np.ndarray:
    """Memory-map an array of a shared folder; from a store that cannot be mapped, fetch the file once per worker first."""
    if is_local(uri):
        path = f"{local(uri)}/{name}.npy"
    else:
        from pyarrow import fs

        path = f"{tempfile.gettempdir()}/{abs(hash(uri))}-{name}.npy"
        if not os.path.exists(path):
            store, source = fs.FileSystem.from_uri(uri)
            with store.open_input_stream(f"{source}/{name}.npy") as f, open(f"{path}.{os.getpid()}", "wb") as out:
                shutil.copyfileobj(f, out)
            os.replace(f"{path}.{os.getpid()}", path)
    try:
        return np.load(path, mmap_mode="r")
    except ValueError:  # an empty file cannot be mapped
        return np.load(path)


def released() -> None:
    """Give freed memory back to the system: workers are used again, and what their allocators keep adds up over the stages."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # not every C library can
        ctypes.CDLL(None).malloc_trim(0)


def slices(batches, column: str, limit: int = SLICE_BYTES):
    """Cut record batches into slices of about ``limit`` text bytes; a longer text comes alone."""
    for batch in batches:
        if not batch.num_rows:
            continue
        arr = batch.column(batch.schema.get_field_index(column))
        size = np.asarray(pc.fill_null(pc.binary_length(arr), 0)).astype(np.int64)
        group = np.cumsum(size) // limit
        cuts = [0, *(np.flatnonzero(np.diff(group)) + 1).tolist(), len(size)]
        for a, b in zip(cuts, cuts[1:]):
            yield batch.slice(a, b - a)
    released()


def text_bytes(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string array without copying; a null is an empty text."""
    arr = pc.fill_null(arr, "") if arr.null_count else arr
    wide = pa.types.is_large_string(arr.type)
    _, offsets, data = arr.buffers()
    offs = np.frombuffer(offsets, np.int64 if wide else np.int32)[arr.offset : arr.offset + len(arr) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8)[offs[0] : offs[-1]] if data is not None else np.empty(0, np.uint8)
    return raw, offs - offs[0]


def words(arr: pa.Array, lower: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(bytes, starts, ends, row) of the words of a string array; A-Z in lower case if asked."""
    raw, offs = text_bytes(arr)
    if lower:
        raw = _LOWER[raw]
    solid = ~_SEPARATOR[raw]
    first = np.zeros(len(raw) + 1, bool)
    first[offs] = True
    before = np.concatenate([[False], solid[:-1]]) if len(raw) else solid
    after = np.concatenate([solid[1:], [False]]) if len(raw) else solid
    starts = np.flatnonzero(solid & (~before | first[:-1]))
    ends = np.flatnonzero(solid & (~after | first[1:])) + 1
    row = np.searchsorted(offs, starts, "right") - 1
    return raw, starts, ends, row


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit words."""
    x = x.astype(np.uint64, copy=True)
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x ^= x >> np.uint64(shift)
        x *= np.uint64(factor)
    return x ^ (x >> np.uint64(31))


_POWERS: dict[str, np.ndarray] = {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS.get("up", ())) < n:
        inverse = pow(_STEP, -1, 2**64)
        for key, base in (("up", _STEP), ("down", inverse)):
            steps = np.full(n, base, np.uint64)
            steps[0] = 1
            _POWERS[key] = np.multiply.accumulate(steps)
    return _POWERS["up"], _POWERS["down"]


def word_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each byte range (ordered, disjoint) by prefix sums of a random polynomial, a window of the bytes at a time."""
    out = np.empty(len(starts), np.uint64)
    a = 0
    while a < len(starts):
        base = starts[a]
        b = max(a + 1, int(np.searchsorted(ends, base + _WINDOW, "right")))
        part = raw[base : ends[b - 1]]
        up, down = _powers(max(len(part), _WINDOW))
        sums = np.zeros(len(part) + 1, np.uint64)
        np.cumsum(_TABLE[part] * up[: len(part)], out=sums[1:])
        s, e = starts[a:b] - base, ends[a:b] - base
        out[a:b] = mix((sums[e] - sums[s]) * down[s] + (e - s).astype(np.uint64))
        a = b
    return out


def remainder(doc_id: str, modulus: int):
    """crc32 of the id as text, by ``modulus``; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % modulus


def with_columns(batch: pa.RecordBatch, **extra) -> pa.RecordBatch:
    names = [*batch.schema.names, *extra]
    return pa.RecordBatch.from_arrays([*batch.columns, *extra.values()], names=names)
