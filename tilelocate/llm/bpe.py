"""Byte-level BPE encoding and decoding with the tiktoken library and a local rank file.

``encode`` gives ids (little-endian unsigned 32-bit integers in a binary column), ``decode`` the raw bytes of ids,
``roundtrip`` both in one pass with one Python worker a task. The rank file's path is a parameter and has to be
readable on every machine, as an installed package is. Texts beyond ``LONG`` characters go to the library in parts that
end just before a single space between two non-space characters: the pattern lets a space stand only first in a match
or in a run of white space, so a match always ends there and the ids are those of the whole text.

Null text: no ids. Empty text: no ids. Rows that repeat and null doc_ids each give a row of their own. Columns other
than doc_id and text are not read, so they may have any names.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

LONG = 65_536
_SAFE = re.compile(r"(?<=\S) (?=\S)")


@lru_cache(maxsize=4)
def encoding(ranks_path: str, pattern: str):
    import tiktoken

    with open(ranks_path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
    return tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def safe_parts(text: str, size: int = LONG) -> Iterator[str]:
    """Parts of about size characters; a text without a safe boundary stays in one part."""
    at = 0
    while len(text) - at > size:
        cut = _SAFE.search(text, at + size - 1)
        if cut is None:
            break
        yield text[at : cut.start()]
        at = cut.start()
    yield text[at:]


def encode_text(enc, text: str | None) -> np.ndarray:
    if not text:
        return np.zeros(0, "<u4")
    if len(text) <= LONG:
        return np.asarray(enc.encode_to_numpy(text, disallowed_special=()), "<u4")
    return np.concatenate([np.asarray(enc.encode_to_numpy(part, disallowed_special=()), "<u4") for part in safe_parts(text)])


def decode_ids(enc, ids: np.ndarray) -> bytes:
    """Raw bytes, which need not be valid UTF-8 when ids are a part of a text's."""
    return b"".join(enc.decode_bytes(ids[i : i + LONG].tolist()) for i in range(0, len(ids), LONG))


def _rows(batches, kinds: list[tuple[str, pa.DataType]], one, every: int = 512):
    schema = pa.schema(kinds)
    for batch in batches:
        keys, values = batch.column(0), batch.column(1)
        for lo in range(0, batch.num_rows, every):
            rows = [one(v.as_py()) for v in values.slice(lo, every)]
            columns = [keys.slice(lo, every), *(pa.array([r[i] for r in rows], kind) for i, (_, kind) in enumerate(kinds[1:]))]
            yield pa.RecordBatch.from_arrays([c.cast(k) for c, (_, k) in zip(columns, kinds, strict=True)], schema=schema)


def encode(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """doc_id, ids binary (little-endian unsigned 32-bit)."""

    def run(batches):
        enc = encoding(ranks_path, pattern)
        yield from _rows(batches, [("doc_id", pa.int64()), ("ids", pa.binary())], lambda t: (encode_text(enc, t).tobytes(),))

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].alias("text")).mapInArrow(run, "doc_id long, ids binary")


def decode(tokens: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """doc_id, data binary: the raw bytes of the ids."""

    def run(batches):
        enc = encoding(ranks_path, pattern)
        yield from _rows(batches, [("doc_id", pa.int64()), ("data", pa.binary())], lambda b: (decode_ids(enc, np.frombuffer(b or b"", "<u4")),))

    return tokens.select("doc_id", "ids").mapInArrow(run, "doc_id long, data binary")


def roundtrip(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """Each text encoded and decoded again: doc_id, n_tokens, ids_sha256, decoded_sha256 (lowercase hex)."""

    def one(enc, text):
        ids = encode_text(enc, text)
        return len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256(decode_ids(enc, ids)).hexdigest()

    def run(batches):
        enc = encoding(ranks_path, pattern)
        kinds = [("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())]
        yield from _rows(batches, kinds, lambda t: one(enc, t))

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].alias("text")).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
