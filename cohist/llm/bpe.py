"""Byte-level BPE encoding and decoding with the tiktoken library and a local rank file.

Each match of the splitting pattern is encoded by itself, special tokens are ordinary text, and decoding goes to raw bytes.
A long text is cut before the library sees it, at positions where a match must end: a white-space character that follows
another character starts a match, whatever stands around it. So the ids of the parts, joined, are the ids of the text.

Defined cases: a null text counts as empty; an empty text has no ids (digests of empty strings); an empty table gives an empty result; repeated rows give
repeated results; a text without a safe cut is passed whole; white space without end, on which the library's splitter
overflows its stack, is encoded as the single match that it is; other columns are not read.
"""

from __future__ import annotations

import base64
import functools
import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import slices

PART_CHARS = 1 << 15
#: The characters of the Unicode property White_Space, which the library's \\s stands for.
_SPACE = "\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
_LONG_RUN = re.compile(f"[{_SPACE}]{{4096,}}")
_CUT = re.compile(r"(?<=\S)(?=[ \n])")


@functools.lru_cache(maxsize=4)
def encoding(rank_file: str, pattern: str):
    """Two coders over the same ranks: one that splits by the pattern, one that takes a text as a single match."""
    import tiktoken

    with open(rank_file, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tuple(tiktoken.Encoding("local", pat_str=p, mergeable_ranks=ranks, special_tokens={}) for p in (pattern, r"[\s\S]+"))


def parts(text: str, size: int = PART_CHARS):
    """Cut a text at safe boundaries into (part, is one match) of about ``size`` characters.

    A long run of white space is a match by itself, without its last character if another character follows the run.
    """
    runs, at = [], 0
    for run in _LONG_RUN.finditer(text):
        end = run.end() - (run.end() < len(text))
        runs += [(at, run.start(), False), (run.start(), end, True)]
        at = end
    for a, b, whole in [*runs, (at, len(text), False)]:
        while not whole and b - a > size:
            cut = _CUT.search(text, a + size, b)
            if cut is None:
                break
            yield text[a : cut.start()], False
            a = cut.start()
        if a < b:
            yield text[a:b], whole


def encode(text: str, coder) -> list[int]:
    split, whole = coder
    if len(text) <= PART_CHARS:
        return split.encode_ordinary(text)
    return [i for part, one in parts(text) for i in (whole if one else split).encode_ordinary(part)]


def _rank_file(rank_file: str | None) -> str:
    from cohist import _tokenizer_assets

    return rank_file or _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def _pattern(pattern: str | None) -> str:
    from cohist import _tokenizer_assets

    return pattern or _tokenizer_assets.PATTERN


def encode_documents(docs: DataFrame, rank_file: str | None = None, pattern: str | None = None, text: str = "text", id_col: str = "doc_id") -> DataFrame:
    """(doc_id, ids array<int>) of every text. The rank file is read on the workers; its path is the same on all machines."""

    def run(batches):
        coder = encoding(_rank_file(rank_file), _pattern(pattern))
        for part in slices(batches, text):
            ids = [encode(x or "", coder) for x in part.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    source = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text].alias(text))
    return source.mapInArrow(run, "doc_id long, ids array<int>")


def decode_ids(tokens: DataFrame, rank_file: str | None = None, pattern: str | None = None) -> DataFrame:
    """(doc_id, content binary): the raw bytes of each id list, which need not be whole characters."""

    def run(batches):
        coder = encoding(_rank_file(rank_file), _pattern(pattern))
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                data = [coder[0].decode_bytes(x or []) for x in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(data, pa.binary())], names=["doc_id", "content"])

    return tokens.select("doc_id", "ids").mapInArrow(run, "doc_id long, content binary")


def round_trip(docs: DataFrame, rank_file: str | None = None, pattern: str | None = None, text: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Encode and decode in one pass over the text: (doc_id, n_tokens, ids_sha256, decoded_sha256, exact)."""

    def run(batches):
        coder = encoding(_rank_file(rank_file), _pattern(pattern))
        names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "exact"]
        for part in slices(batches, text):
            rows = []
            for x in part.column(1).to_pylist():
                ids = encode(x or "", coder)
                back = coder[0].decode_bytes(ids)
                said = hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
                rows.append((len(ids), said, hashlib.sha256(back).hexdigest(), back == (x or "").encode()))
            cols = list(zip(*rows))
            kinds = (pa.int64(), pa.string(), pa.string(), pa.bool_())
            yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(c, k) for c, k in zip(cols, kinds))], names=names)

    source = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text].alias(text))
    return source.mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, exact boolean")
