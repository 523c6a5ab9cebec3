"""Best-fit packing of token sequences, planned on the histogram of lengths.

``pieces`` tokenizes and cuts, ``plan`` packs counts instead of documents on the driver (at most ``capacity`` numbers go
there, whatever the input), ``pack`` lets each piece take the slot of its rank within its length. Ranks come from
counts by (length, salt), so a length that a third of all rows share is ranked by many tasks.

Null text: as empty, that is the closing id alone. Null doc_ids and repeated rows are documents of their own. Empty
table: no rows. Only doc_id and text are read.
"""

from __future__ import annotations

import re
import struct
import zlib
from bisect import bisect_left, insort
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize, shuffle_partitions

#: Words whose ids a worker keeps; beyond it the memo starts anew.
MEMO_WORDS = 300_000
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


@lru_cache(maxsize=2)
def tokenizer(path: str):
    from tokenizers import Tokenizer

    found = Tokenizer.from_file(path)
    found.encode_special_tokens = True  # their strings in a text are ordinary text
    return found


#: Letters that normalisation leaves whole, with a trailing full stop or comma at most: the library's merges can be
#: asked for such a word's lower-cased letters directly.
_PLAIN = re.compile("([A-Za-zÀ-ÖØ-öø-ÿ]+)([.,]?)")


#: Words that short cuts are tried out on.
_TRIED = ("the", "Engine", "l'eau", "AGES,", "Straße.", "niños", "É", "a.b", "12,5", "x", "I'm", "ÀÉÎ", "don't,", "été.", "#tag", "über")


class WordIds(dict):
    """Ids (little-endian unsigned 32-bit) of words in UTF-8; a word that is missing is looked up in the library and
    kept. What the short cuts assume of a tokenizer file is tried out on it first: without ``apart`` (no token spans
    ASCII white space, which gives none) whole texts go to the library, without ``plain`` (the model may be asked for
    lower-cased letters) all words do."""

    def __init__(self, path: str):
        super().__init__()
        self.tok, self.cores = tokenizer(path), {}
        self.packed = np.arange(self.tok.get_vocab_size(with_added_tokens=True), dtype="<u4").tobytes()
        self.mapped, self.ends, self.plain = {}, {}, False
        encode = lambda t: self.tok.encode(t, add_special_tokens=False).ids
        self.apart = all(encode(s.join(ws)) == sum((encode(w) for w in ws), []) for s in " \t\n\r\x0b\x0c" for ws in (_TRIED[k : k + 3] for k in range(len(_TRIED))))
        try:
            letters = sorted({c.lower() for c in map(chr, range(65, 256)) if _PLAIN.fullmatch(c)} | {".", ","})
            self.mapped = {ord(c): self.tok.pre_tokenizer.pre_tokenize_str(c)[0][0] for c in letters}
            self.ends = {c.encode(): self._ids(c) for c in ".,"}
            self.plain = True
            self.plain = all(self[w.encode()] == self._whole(w) for w in [*_TRIED, *(x + c for c in map(chr, range(65, 256)) if _PLAIN.fullmatch(c) for x in ("a", "Es", ""))])
        except Exception:  # a tokenizer without these parts
            self.plain = False
        self.clear()
        self.cores.clear()

    def _whole(self, text: str) -> bytes:
        ids = self.tok.encode(text, add_special_tokens=False).ids
        return struct.pack(f"<{len(ids)}I", *ids)

    def _ids(self, letters: str) -> bytes:
        packed = self.packed
        return b"".join([packed[4 * t.id : 4 * t.id + 4] for t in self.tok.model.tokenize(letters)])

    def __missing__(self, w: bytes) -> bytes:
        if not self.plain:
            self[w] = found = self._whole(w.decode("utf-8", "replace"))
            return found
        end = self.ends.get(w[-1:])
        body = w if end is None else w[:-1]
        key = body.lower()  # ASCII letters only
        found = self.cores.get(key)
        if found is None:
            if body.isalpha():  # ASCII letters stand for themselves
                found = self.cores[key] = self._ids(key.decode())
            else:
                text = w.decode("utf-8", "replace")
                plain = _PLAIN.fullmatch(text)
                if not plain:
                    self[w] = found = self._whole(text)
                    return found
                found = self.cores[key] = self._ids(plain[1].lower().translate(self.mapped))
        self[w] = found = found if end is None else found + end
        return found

    def batch(self, texts: list[bytes | None]) -> list[bytes]:
        if len(self) > MEMO_WORDS:
            self.clear()
            self.cores.clear()
        if not self.apart:
            return [self._whole(t.decode("utf-8", "replace")) if t else b"" for t in texts]
        of = self.__getitem__
        return [b"".join(map(of, t.split())) if t else b"" for t in texts]


@lru_cache(maxsize=2)
def word_ids(path: str) -> WordIds:
    """One for each worker, which keeps it from task to task."""
    return WordIds(path)


def pieces(docs: DataFrame, tokenizer_path: str, capacity: int = 2048, end_id: int = 0) -> DataFrame:
    """One row for each piece of a document's ids and the closing id: cut only where they exceed capacity."""

    def run(batches):
        ids_of, end, step = word_ids(tokenizer_path), np.array([end_id], "<u4").tobytes(), 4 * capacity
        for batch in batches:
            keys, texts, lo = batch.column(0), batch.column(1), 0  # UTF-8 bytes
            while lo < batch.num_rows:
                part, size, hi = [], 0, lo
                while hi < batch.num_rows and (hi == lo or size < 2_000_000):
                    part.append(texts[hi].as_py())
                    size += len(part[-1] or "")
                    hi += 1
                out = [[] for _ in range(5)]
                for key, ids in zip(keys.slice(lo, hi - lo).to_pylist(), ids_of.batch(part), strict=True):
                    ids += end
                    for n, at in enumerate(range(0, len(ids), step)):
                        cut = ids[at : at + step]
                        for column, value in zip(out, (key, n, at // 4, len(cut) // 4, zlib.crc32(cut)), strict=True):
                            column.append(value)
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32"])
                lo = hi

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("binary").alias("text")).mapInArrow(run, PIECES)


def plan(counts: dict[int, int], capacity: int = 2048) -> list[tuple[int, int, int, int, int, int]]:
    """Best-fit-decreasing over counts: rows (length, first rank, end rank, first sequence, items a sequence, offset).

    Items of one length fill sequences one after another, those with the least room that still fits first. Sequences
    with equal room stay together as runs, so the work depends on the number of distinct lengths, not of items."""
    rooms: list[int] = []  # sorted distinct free sizes
    runs: dict[int, list[tuple[int, int]]] = {}  # free size -> [(first sequence, how many)]
    rows, opened = [], 0

    def put(free: int, first: int, n: int) -> None:
        if free and n:
            if free not in runs:
                insort(rooms, free)
                runs[free] = []
            runs[free].append((first, n))

    for length in sorted(counts, reverse=True):
        left, rank = counts[length], 0
        if not 0 < length <= capacity:
            raise ValueError(f"length {length} is not between 1 and {capacity}")
        while left:
            at = bisect_left(rooms, length)
            if at < len(rooms):
                free = rooms[at]
                first, n = runs[free].pop()
                if not runs[free]:
                    del runs[free], rooms[at]
            else:
                free = capacity
                first, n = opened, -(-left // (capacity // length))
                opened += n
            each = free // length
            full = min(n, left // each)
            rest = min(left - full * each, each) if full < n else 0
            if full:
                rows.append((length, rank, rank + full * each, first, each, capacity - free))
                put(free - each * length, first, full)
            if rest:
                rows.append((length, rank + full * each, rank + full * each + rest, first + full, rest, capacity - free))
                put(free - rest * length, first + full, 1)
            put(free, first + full + bool(rest), n - full - bool(rest))
            rank += full * each + rest
            left -= full * each + rest
    return rows


def pack(cut: DataFrame, capacity: int = 2048) -> DataFrame:
    """Adds sequence_id and offset to rows with doc_id, piece and length."""
    spark, salts = cut.sparkSession, max(64, shuffle_partitions(cut.sparkSession))
    salted = cut.withColumn("_salt", F.pmod(F.xxhash64("doc_id", "piece", "start"), F.lit(salts)).cast("int"))
    by_salt = materialize(salted.groupBy("length", "_salt").count(), "pack-counts")  # capacity * salts rows at most
    counts = {int(r["length"]): int(r["n"]) for r in by_salt.groupBy("length").agg(F.sum("count").alias("n")).collect()}
    slots = spark.createDataFrame(plan(counts, capacity) or [(0, 0, 0, 0, 1, 0)], "length long, _lo long, _hi long, _first long, _each long, _used long")
    before = by_salt.select("length", "_salt", (F.sum("count").over(Window.partitionBy("length").orderBy("_salt")) - F.col("count")).alias("_before"))
    ranked = salted.withColumn("_n", F.row_number().over(Window.partitionBy("length", "_salt").orderBy("doc_id", "piece")) - 1)
    # the window's partitioning serves the join too
    ranked = ranked.join(before, ["length", "_salt"]).withColumn("_rank", F.col("_before") + F.col("_n"))
    within = (ranked["length"] == slots["length"]) & (ranked["_rank"] >= slots["_lo"]) & (ranked["_rank"] < slots["_hi"])
    placed = ranked.join(F.broadcast(slots), within).drop(slots["length"])  # a few rows for each length
    step = F.col("_rank") - F.col("_lo")
    return placed.select(
        *cut.columns,
        (F.col("_first") + F.expr("(_rank - _lo) div _each")).alias("sequence_id"),
        (F.col("_used") + F.pmod(step, F.col("_each")) * F.col("length")).alias("offset"),
    )


def pack_documents(docs: DataFrame, tokenizer_path: str, capacity: int = 2048) -> DataFrame:
    return pack(materialize(pieces(docs, tokenizer_path, capacity), "pack-pieces"), capacity)
