"""Byte-level BPE encoding and decoding with a local rank file.

``encode`` adds the token ids of every text, ``decode`` turns ids back into raw bytes.  The ids
are those that the tiktoken library gives for the whole text without special tokens.  A long
text is cut before it reaches the library, but only where a blank or a line feed follows an
ASCII letter, digit, comma or full stop: no match of the pre-splitting pattern reaches over such
a place and none looks past it, so the ids of the parts are the ids of the whole.

Null texts count as empty: no ids, no bytes.  Rows are independent of each other, so repeated
rows and ties need no rule, an empty table gives an empty result, and columns other than the two
that are named in the call are never read.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

SAFE = re.compile(r"(?<=[A-Za-z0-9.,])(?=[ \n])")
PART_CHARS = 1 << 16
_encoders: dict[tuple[str, str], object] = {}


def encoder(rank_file: str, pattern: str):
    """The tiktoken encoder of a rank file, one for each worker process."""
    import tiktoken

    key = (rank_file, pattern)
    if key not in _encoders:
        with open(rank_file, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in lines if x.strip())}
        _encoders[key] = tiktoken.Encoding("local", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    return _encoders[key]


def parts(text: str, size: int = PART_CHARS) -> Iterator[str]:
    """The text in order, cut at safe places at least ``size`` characters apart."""
    at = 0
    while len(text) - at > size:
        found = SAFE.search(text, at + size)
        if not found:
            break
        yield text[at : found.start()]
        at = found.start()
    yield text[at:]


def encode_text(enc, text: str | None, size: int = PART_CHARS) -> list[int]:
    text = text or ""
    if len(text) <= size:
        return enc.encode_ordinary(text)
    return [i for part in parts(text, size) for i in enc.encode_ordinary(part)]


def encode(df: DataFrame, id_col: str, text_col: str, rank_file: str, pattern: str) -> DataFrame:
    """(id, n_tokens, ids array<int>) of every row."""

    def run(batches):
        enc = encoder(rank_file, pattern)
        for b in batches:
            ids = [encode_text(enc, t) for t in b.column(1).to_pylist()]
            yield pa.record_batch([b.column(0), pa.array([len(x) for x in ids], pa.int64()), pa.array(ids, pa.list_(pa.int32()))], names=[id_col, "n_tokens", "ids"])

    kind = df.schema[id_col].dataType.simpleString()
    return df.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {kind}, n_tokens bigint, ids array<int>")


def decode(df: DataFrame, id_col: str, ids_col: str, rank_file: str, pattern: str) -> DataFrame:
    """(id, data binary): the raw bytes of every row of ids; null ids give no bytes."""

    def run(batches):
        enc = encoder(rank_file, pattern)
        for b in batches:
            yield pa.record_batch([b.column(0), pa.array([enc.decode_bytes(x or []) for x in b.column(1).to_pylist()], pa.binary())], names=[id_col, "data"])

    kind = df.schema[id_col].dataType.simpleString()
    return df.select(id_col, ids_col).mapInArrow(run, f"`{id_col}` {kind}, data binary")


def round_trip_digests(df: DataFrame, id_col: str, text_col: str, rank_file: str, pattern: str) -> DataFrame:
    """(id, n_tokens, ids_sha256, decoded_sha256): encodes and decodes in one pass over the texts,
    so that the ids never leave the worker."""

    def run(batches):
        enc = encoder(rank_file, pattern)
        for b in batches:
            n, ids_hex, text_hex = [], [], []
            for t in b.column(1):
                ids = encode_text(enc, t.as_py())
                n.append(len(ids))
                ids_hex.append(hashlib.sha256(np.asarray(ids, "<u4").tobytes()).hexdigest())
                text_hex.append(hashlib.sha256(enc.decode_bytes(ids)).hexdigest())
            yield pa.record_batch([b.column(0), pa.array(n, pa.int64()), pa.array(ids_hex, pa.string()), pa.array(text_hex, pa.string())], names=[id_col, "n_tokens", "ids_sha256", "decoded_sha256"])

    kind = df.schema[id_col].dataType.simpleString()
    return df.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {kind}, n_tokens bigint, ids_sha256 string, decoded_sha256 string")
