"""Language-model scoring: stupid backoff, leave-one-out, on n-gram count tables of the whole corpus.

Three relations, each partitioned by hash and carried in packed rows:

* ``blocks``: documents in batches of about ``BLOCK_BYTES`` of text.
* ``exploded``: the n-grams of orders 1 to ``ORDER`` of each block, summed within it, as rows (part, block, grams,
  counts). ``part`` is a range of the 64-bit hash; a row holds all of a block's n-grams in that range.
* the count table: for each part its distinct n-grams with the sums over all blocks (``count_table`` gives it as plain
  rows). It is joined to the exploded n-grams of the part, gram by gram; the totals go back to their blocks.

A block then has the count of every n-gram and sums the logarithms of each document. What moves is proportional to the
distinct n-grams of blocks, so an n-gram that a third of all rows hold weighs one entry a block. Parts and tasks follow
the bytes of text, so that a part stays at a few million n-grams. Plain rows would move about 40 bytes an n-gram and
order, some thirty times the input.

Score of a word: count of the n-gram / count of its context, of the longest order (3 at most) that the rest of the
corpus has seen, times ``BACKOFF`` for each order given up; the document's own counts are taken off first. A word
that no other document has counts as a half. Words are those of ``shingles.words``. Two n-grams share a 64-bit key
with a chance of about n / 2^64, where n is the number of distinct ones.

Null, empty or blank text: n_tokens 0, log_score 0, mean_log_score null. Rows that repeat are other documents. A text
beyond BLOCK_BYTES is a block of its own. Only doc_id and text are read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import shingles
from .common import mix64, seeded, shuffle_partitions, text_chunks

ORDER, BACKOFF = 3, 0.4
BLOCK_BYTES = 8 << 20
#: Bytes of text to a part of the count table, and to a task.
PART_BYTES, TASK_BYTES = 4 << 20, 32 << 20
_CELL = "part int, block long, grams binary, counts binary"


def ngrams(hashes: np.ndarray, place: np.ndarray, order: int) -> list[np.ndarray]:
    """For orders 1 .. order: keys of the n-grams that end at each word that has one. place: the word's number within
    its document."""
    out, key = [], np.zeros(len(hashes), np.uint64)
    factors = seeded(51, order) | np.uint64(1)
    for n in range(order):
        key[n:] += hashes[: len(hashes) - n] * factors[n]
        out.append(mix64(key[place >= n] + np.uint64(n + 1)))
    return out


def _places(first: np.ndarray) -> np.ndarray:
    n = int(first[-1])
    return (np.arange(n) - np.repeat(first[:-1], np.diff(first))).astype(np.int32)


#: The key of the empty n-gram, whose count is the corpus's words.
EMPTY = mix64(np.zeros(1, np.uint64))


def _pack(values: np.ndarray) -> bytes:
    """Byte planes of 64-bit integers, compressed."""
    planes = np.ascontiguousarray(values.astype("<u8").view(np.uint8).reshape(-1, 8).T)
    return zstandard.ZstdCompressor(level=1).compress(planes.tobytes())


def _unpack(blob: bytes) -> np.ndarray:
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), np.uint8)
    return np.ascontiguousarray(planes.reshape(8, -1).T).view("<u8").ravel()


def blocks(docs: DataFrame) -> DataFrame:
    """(block, ids, sizes, body): documents in batches of about BLOCK_BYTES of text, compressed."""

    def run(batches):
        from pyspark import TaskContext

        task, n = TaskContext.get().partitionId(), 0
        held: list = []
        size = 0

        def flush():
            nonlocal n, size
            ids, sizes, body = zip(*held, strict=True)
            held.clear()
            size = 0
            n += 1
            packed = zstandard.ZstdCompressor(level=3).compress(b"".join(body))
            columns = [
                pa.array([(task << 32) + n], pa.int64()),
                pa.array([sum(ids, [])], pa.list_(pa.int64())),
                pa.array([np.concatenate(sizes)], pa.list_(pa.int64())),
                pa.array([packed], pa.binary()),
            ]
            return pa.RecordBatch.from_arrays(columns, names=["block", "ids", "sizes", "body"])

        for batch in batches:
            for part, data, offsets in text_chunks(batch):
                if held and size + len(data) > BLOCK_BYTES:
                    yield flush()
                held.append((part.column(0).to_pylist(), np.diff(offsets), data.tobytes()))
                size += len(data)
        if held:
            yield flush()

    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").alias("text"))
    return own.mapInArrow(run, "block long, ids array<long>, sizes array<long>, body binary")


def _words(sizes: np.ndarray, body: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes of a block and each document's first, hashed a megabyte at a time."""
    offsets = np.concatenate([[0], np.cumsum(sizes)])
    size = int(offsets[-1])
    data = np.frombuffer(zstandard.ZstdDecompressor().decompress(body, max_output_size=size + 1), np.uint8) if size else np.zeros(0, np.uint8)
    hashes, first, n, lo = [], [np.zeros(1, np.int64)], 0, 0
    while lo < len(sizes):
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + (1 << 20), "right")) - 1)
        h, f = shingles.words(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
        hashes.append(h)
        first.append(f[1:] + n)
        n += len(h)
        lo = hi
    return np.concatenate(hashes) if hashes else np.zeros(0, np.uint64), np.concatenate(first)


def _keys(grams, n_words: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys of a block, the empty n-gram's among them, and their counts."""
    keys = np.concatenate([EMPTY, *grams])
    keys.sort()
    new = np.concatenate([[True], keys[1:] != keys[:-1]])
    counts = np.diff(np.append(np.flatnonzero(new), len(keys)))
    distinct = keys[new]
    counts[np.searchsorted(distinct, EMPTY[0])] += n_words - 1
    return distinct, counts


def _cuts(distinct: np.ndarray, bits: int) -> np.ndarray:
    """Where each of 2^bits ranges of hash starts among sorted keys, and the end."""
    if not bits:
        return np.array([0, len(distinct)])
    edges = np.arange(1, 1 << bits, dtype=np.uint64) << np.uint64(64 - bits)
    return np.concatenate([[0], np.searchsorted(distinct, edges), [len(distinct)]])


def explode(dealt: DataFrame, bits: int, order: int = ORDER) -> DataFrame:
    """(part, block, grams, counts): each block's n-grams with their counts, by range of hash, packed."""

    def run(batches):
        for batch in batches:
            for block, sizes, body in zip(batch.column(0).to_pylist(), batch.column(2), batch.column(3), strict=True):
                hashes, first = _words(sizes.values.to_numpy().astype(np.int64), body.as_py())
                distinct, counts = _keys(ngrams(hashes, _places(first), order), len(hashes))
                cut = _cuts(distinct, bits)
                used = np.flatnonzero(np.diff(cut))
                for at in range(0, len(used), 256):
                    some = used[at : at + 256]
                    columns = [
                        pa.array(some.astype(np.int32)),
                        pa.array(np.full(len(some), block, np.int64)),
                        pa.array([_pack(np.diff(distinct[cut[p] : cut[p + 1]], prepend=np.uint64(0))) for p in some], pa.binary()),
                        pa.array([_pack(counts[cut[p] : cut[p + 1]]) for p in some], pa.binary()),
                    ]
                    yield pa.RecordBatch.from_arrays(columns, names=["part", "block", "grams", "counts"])

    return dealt.mapInArrow(run, _CELL)


def _table(cells: list[tuple]) -> tuple[np.ndarray, np.ndarray]:
    """The count table of one part: its distinct n-grams, sorted, and their sums over cells (block, grams, counts)."""
    grams = np.concatenate([np.cumsum(_unpack(g), dtype=np.uint64) for _, g, _ in cells])
    distinct, at = np.unique(grams, return_inverse=True)
    sums = np.bincount(at, np.concatenate([_unpack(c) for _, _, c in cells]).astype(np.float64), len(distinct))
    return distinct, sums.astype(np.uint64)


def _elsewhere(keys, places, doc, distinct, counts) -> np.ndarray:
    """For each word the count, in other documents, of the n-gram that ends there (0 where none does). places is
    ascending, so that equal keys stay in the order of their documents."""
    by = np.argsort(keys, kind="stable")
    ks, at = keys[by], places[by]
    del by
    new = np.concatenate([[True], ks[1:] != ks[:-1]]) if len(ks) else np.zeros(0, bool)
    own = new.copy()
    own[1:] |= doc[at[1:]] != doc[at[:-1]]
    firsts = np.flatnonzero(new)
    total = np.repeat(counts[np.searchsorted(distinct, ks[firsts])].astype(np.float64), np.diff(np.append(firsts, len(ks))))
    runs = np.diff(np.append(np.flatnonzero(own), len(ks)))
    out = np.zeros(len(doc))
    out[at] = total - np.repeat(runs, runs)
    return out


def _by_part(batches, use):
    """use(part, cells) for each part of batches that are sorted by it."""
    part, held = None, []
    for batch in batches:
        for p, *cell in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
            if p != part and held:
                yield use(part, held)
                held = []
            part = p
            held.append(tuple(cell))
    if held:
        yield use(part, held)


def _sizes(docs: DataFrame) -> tuple[int, int]:
    """(bits, tasks): ranges of hash and tasks for the bytes of text there are."""
    size = docs.agg(F.sum(F.octet_length("text"))).head()[0] or 0
    least = shuffle_partitions(docs.sparkSession)
    return (max(2 * least, -(-size // PART_BYTES)) - 1).bit_length(), max(least, -(-size // TASK_BYTES))


def _dealt_by_part(cells: DataFrame, tasks: int) -> DataFrame:
    return cells.repartition(2 * tasks, "part").sortWithinPartitions("part")


def count_table(docs: DataFrame, order: int = ORDER) -> DataFrame:
    """(gram, n): the key of every n-gram of docs and its count, partitioned by ranges of the key."""
    bits, tasks = _sizes(docs)

    def rows(part, cells):
        distinct, sums = _table(cells)
        return pa.RecordBatch.from_arrays([pa.array(distinct.view(np.int64)), pa.array(sums.view(np.int64))], names=["gram", "n"])

    def run(batches):
        yield from _by_part(batches, rows)

    return _dealt_by_part(explode(blocks(docs), bits, order), tasks).mapInArrow(run, "gram long, n long")


def score(docs: DataFrame, order: int = ORDER, backoff: float = BACKOFF) -> DataFrame:
    """doc_id, n_tokens, log_score (natural), mean_log_score for each row of docs."""
    bits, tasks = _sizes(docs)
    dealt = blocks(docs).repartition(tasks, "block")

    def joined(part, cells):
        """The part's count table joined to each block's n-grams: their totals in the order of the keys."""
        table, sums = _table(cells)
        totals = [_pack(sums[np.searchsorted(table, np.cumsum(_unpack(g), dtype=np.uint64))]) for _, g, _ in cells]
        columns = [pa.array([b for b, _, _ in cells], pa.int64()), pa.array([part] * len(cells), pa.int32()), pa.array(totals, pa.binary())]
        return pa.RecordBatch.from_arrays(columns, names=["block", "part", "totals"])

    def join(batches):
        yield from _by_part(batches, joined)

    # all columns, so that the exchange is the one that the join reads
    answers = _dealt_by_part(explode(dealt, bits, order), tasks).mapInArrow(join, "block long, part int, totals binary")
    heard = answers.repartition(tasks, "block").groupBy("block").agg(F.array_sort(F.collect_list(F.struct("part", "totals"))).alias("t"))
    heard = heard.select("block", F.col("t.totals").alias("totals"))

    def rate(batches):
        for batch in batches:
            for ids, sizes, body, totals in zip(*(batch.column(k) for k in range(4)), strict=True):
                hashes, first = _words(sizes.values.to_numpy().astype(np.int64), body.as_py())
                place, n_words = _places(first), len(hashes)
                grams = ngrams(hashes, place, order)
                del hashes
                distinct, _ = _keys(grams, n_words)
                counts = np.concatenate([_unpack(t.as_py()) for t in totals.values])
                words = np.diff(first)
                doc = np.repeat(np.arange(len(words), dtype=np.int32), words)
                rest = []
                for k in range(order):
                    rest.append(_elsewhere(grams.pop(0), np.flatnonzero(place >= k).astype(np.int32), doc, distinct, counts))
                everything = np.maximum(counts[np.searchsorted(distinct, EMPTY[0])].astype(np.float64) - words, 1.0)[doc]
                del distinct, counts
                value = np.where(rest[0] > 0, rest[0], 0.5) / everything
                for k in range(1, order):
                    has = place >= k
                    context = np.concatenate([[0.0], rest[k - 1][:-1]]) if n_words else rest[k - 1]
                    seen = has & (rest[k] > 0)
                    value = np.where(seen, rest[k] / np.maximum(context, 1.0), np.where(has, backoff * value, value))
                sums = np.bincount(doc, np.log(value), len(words)) if n_words else np.zeros(len(words))
                mean = np.divide(sums, words, out=np.zeros(len(words)), where=words > 0)
                columns = [ids.values, pa.array(words.astype(np.int64)), pa.array(sums), pa.array(mean, mask=words == 0)]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_tokens", "log_score", "mean_log_score"])

    # a left join, which filters nothing: the other use of the exchange is the same
    rated = dealt.join(heard, "block", "left").select("ids", "sizes", "body", "totals")
    return rated.mapInArrow(rate, "doc_id long, n_tokens long, log_score double, mean_log_score double")
