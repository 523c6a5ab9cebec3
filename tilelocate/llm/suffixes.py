"""Suffix-array deduplication of repeated byte strings by deep-shallow sorting.

Each byte of a text goes that a string of ``LENGTH`` bytes covers which also starts earlier: in a smaller doc_id, or
earlier in the same document. Strings are judged on the input. The result is exact.

Only suffixes at anchors are sorted. A window of LENGTH bytes has LENGTH - GRAM + 1 grams; the one with the smallest
hash, the leftmost of equals, is its anchor, so equal windows have equal anchors at equal places, and about one
position in 35 is an anchor of a run of neighbouring windows.

1. ``anchors``: each text's runs, with the hash of the anchor's gram; one shuffle counts grams, single ones go. Grams
   that a sample of the rows shows to be very frequent (``heavy_grams``) are known to repeat; they need no counting and
   are spread over all tasks.
2. The others' contexts (all bytes of a run's windows) are fetched and dealt by gram, in compressed blocks. Where more
   than ``HOT`` rows share a gram, single windows are dealt by their own hash instead, and equal rows of one batch
   collapse before they are sent, so a passage that a third of all documents share arrives in one task a few times.
3. ``sort_suffixes``: three-way multikey quicksort on characters of eight bytes down to a shallow depth, then blind
   tries order each group that is still equal. Equal contexts are neighbours: all windows but those of the first are
   repeats. Different contexts of one gram share the windows between their common prefixes to the left and to the
   right; where they are many, their windows are sorted in the same way, place by place.
4. Repeated runs return to their documents; what is left is hashed or rebuilt.

A document is a row's (doc_id, text): rows with both equal are one document given several times, and each of them loses
what that document loses. Rows that share a doc_id but not the text are different documents, in the order of a hash of
the text; null doc_ids come last and are told apart in the same way. Documents are keyed by a 64-bit hash of both.

Null text: as empty, 0 bytes. Texts shorter than LENGTH lose nothing. Empty table: no rows. Only doc_id and text are
read, whatever other columns there are.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import materialize, mix64, seeded, shuffle_partitions, text_chunks
from .shingles import _powers

LENGTH, GRAM = 100, 32  # GRAM is a multiple of 8
HOT = 2048
#: Groups of up to so many different contexts are compared in pairs; larger ones window by window.
PAIRWISE = 12
#: So many strings go to a trie without a quicksort.
FEW = 64
#: Grams with this share of the anchors of a sample of rows are spread. Only the balance of tasks depends on it.
HEAVY_SHARE, HEAVY_SAMPLE = 0.001, 0.02
_SEGMENT = 8 << 20  # positions fit 24 bits
_LAST = (1 << 63) - 1  # stands for a null doc_id
_MASK = np.uint64((1 << 24) - 1)


def _gram_hashes(data: np.ndarray, gram: int) -> np.ndarray:
    n = len(data) - gram + 1
    up, down = _powers(1 << max(16, (len(data) - 1).bit_length()))
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(seeded(41, 256)[data] * up[: len(data)], dtype=np.uint64, out=sums[1:])
    return mix64((sums[gram:] - sums[:n]) * down[:n])


def find_runs(data: np.ndarray, offsets: np.ndarray, length: int = LENGTH, gram: int = GRAM):
    """Runs of windows with one anchor: (document, first window, windows, anchor, hash of its gram), places within the
    document."""
    out = []
    lo = 0
    ends = offsets[1:]
    while lo < len(offsets) - 1:
        if offsets[lo + 1] - offsets[lo] > _SEGMENT:  # one very long text, in overlapping segments
            a, b = int(offsets[lo]), int(offsets[lo + 1])
            for at in range(a, b - length + 1, _SEGMENT):
                stop = min(b, at + _SEGMENT + length - 1)
                doc, first, n, anchor, h = _runs(data[at:stop], np.array([0, stop - at]), length, gram)
                out.append((doc + lo, first + (at - a), n, anchor + (at - a), h))
            lo += 1
            continue
        hi = max(lo + 1, int(np.searchsorted(ends, offsets[lo] + _SEGMENT, "right")))
        doc, first, n, anchor, h = _runs(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], length, gram)
        out.append((doc + lo, first, n, anchor, h))
        lo = hi
    if not out:
        return (*(np.zeros(0, np.int64) for _ in range(4)), np.zeros(0, np.uint64))
    return tuple(np.concatenate([o[k] for o in out]) for k in range(5))


def _runs(data, offsets, length, gram):
    empty = np.zeros(0, np.int64)
    n = len(data) - length + 1
    if n < 1:
        return empty, empty, empty, empty, np.zeros(0, np.uint64)
    h = _gram_hashes(data, gram)
    key = (h & ~_MASK) | np.arange(len(h), dtype=np.uint64)
    width, span = 1, length - gram + 1
    while width * 2 <= span:
        key = np.minimum(key[: len(key) - width], key[width:])
        width *= 2
    low = np.minimum(key[:n], key[span - width : span - width + n])
    anchor = (low & _MASK).astype(np.int32)
    edges = np.zeros(n + 1, np.int32)
    sizes = np.diff(offsets)
    long = np.flatnonzero(sizes >= length)
    edges[offsets[long]] += 1
    edges[offsets[long] + sizes[long] - length + 1] -= 1
    valid = np.cumsum(edges[:n]) > 0
    start = valid.copy()
    start[1:] &= (anchor[1:] != anchor[:-1]) | ~valid[:-1]
    start[offsets[long]] = True
    first = np.flatnonzero(start)
    stop = valid.copy()
    stop[:-1] &= start[1:] | ~valid[1:]
    last = np.flatnonzero(stop)
    at = anchor[first].astype(np.int64)
    doc = np.searchsorted(offsets, first, "right") - 1
    return doc, first - offsets[doc], last - first + 1, at - offsets[doc], h[at]


def anchors(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, heavy: np.ndarray | None = None) -> DataFrame:
    """(gram, row, code) of every run of docs (row, text): code packs the anchor's place, how far before it the run
    starts, its windows, and whether the gram is one of heavy (sorted hashes). A heavy gram's rows carry a hash of
    their own in place of the gram."""
    heavy = np.zeros(0, np.int64) if heavy is None else heavy

    def run(batches):
        for batch in batches:
            for part, data, offsets in text_chunks(batch):
                doc, first, n, anchor, h = find_runs(data, offsets, length, gram)
                rows = part.column(0).to_numpy(zero_copy_only=False)[doc].astype(np.int64)
                grams = h.view(np.int64)
                known = np.isin(grams, heavy)
                own = mix64(mix64(rows.view(np.uint64)) + anchor.astype(np.uint64)).view(np.int64)
                code = anchor << 17 | (anchor - first) << 9 | n << 1 | known
                columns = [pa.array(np.where(known, own, grams)), pa.array(rows), pa.array(code)]
                yield pa.RecordBatch.from_arrays(columns, names=["gram", "row", "code"])

    return docs.select("row", "text").mapInArrow(run, "gram long, row long, code long")


def heavy_grams(docs: DataFrame, length: int = LENGTH, gram: int = GRAM) -> np.ndarray:
    """Grams with at least HEAVY_SHARE of the anchors of a sample: 1 / HEAVY_SHARE hashes at most."""
    counted = anchors(docs.sample(HEAVY_SAMPLE, seed=1), length, gram).groupBy("gram").count()
    counted = materialize(counted.where("count > 1"), "grams")
    total = counted.agg(F.sum("count")).head()[0] or 0
    top = counted.where(F.col("count") >= max(8, HEAVY_SHARE * total)).orderBy(F.desc("count")).limit(int(1 / HEAVY_SHARE))
    return np.array(sorted(r["gram"] for r in top.collect()), np.int64)


class BlindTrie:
    """Strings of equal length as integers; inner nodes hold only the first bit that differs. An insertion goes down
    blindly, compares once with the leaf that it meets, and branches where they differ."""

    __slots__ = ("width", "root")

    def __init__(self, width: int):
        self.width, self.root = width, None

    def insert(self, value: int, item) -> None:
        if self.root is None:
            self.root = [-1, value, [item]]
            return
        top, node = self.width - 1, self.root
        while node[0] >= 0:
            node = node[2] if value >> (top - node[0]) & 1 else node[1]
        differs = node[1] ^ value
        if not differs:
            node[2].append(item)
            return
        bit = self.width - differs.bit_length()
        above, node = None, self.root
        while 0 <= node[0] < bit:
            above, side = node, 2 if value >> (top - node[0]) & 1 else 1
            node = node[side]
        leaf = [-1, value, [item]]
        inner = [bit, node, leaf] if value >> (top - bit) & 1 else [bit, leaf, node]
        if above is None:
            self.root = inner
        else:
            above[side] = inner

    def leaves(self) -> list[list]:
        """Items of equal strings together, in the strings' order."""
        out, stack = [], [self.root] if self.root else []
        while stack:
            node = stack.pop()
            if node[0] < 0:
                out.append(node[2])
            else:
                stack += [node[2], node[1]]
        return out


def _words(strings: list[bytes], size: int) -> np.ndarray:
    """The first size bytes (zeros beyond a string) as big-endian 8-byte characters."""
    return np.frombuffer(b"".join(s[:size].ljust(size, b"\0") for s in strings), ">u8").reshape(len(strings), size // 8).astype(np.uint64)


def shallow(words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Three-way multikey quicksort of strings of 8-byte characters: the order, and where groups of equals start.

    Every round splits all open segments at once. A segment's pivot is the median of its first, middle and last
    characters at the segment's depth; the smaller and the larger strings stay at that depth, the equal ones go on to
    the next character. A segment of one string, or one without characters left, is done."""
    n, depths = words.shape
    order, new = np.arange(n), np.zeros(n, bool)
    new[:1] = True
    lo, size, depth = np.array([0]), np.array([n]), np.array([0])
    while True:
        live = (size > 1) & (depth < depths)
        lo, size, depth = lo[live], size[live], depth[live]
        if not len(lo):
            return order, np.flatnonzero(new)
        seg = np.repeat(np.arange(len(lo)), size)
        base = np.cumsum(size) - size
        place = np.arange(len(seg)) - base[seg] + lo[seg]
        at = order[place]
        char = words[at, depth[seg]]
        a, b, c = char[base], char[base + size // 2], char[base + size - 1]
        pivot = np.maximum(np.minimum(a, b), np.minimum(np.maximum(a, b), c))[seg]
        side = np.where(char < pivot, 0, np.where(char == pivot, 1, 2))
        counts = np.bincount(3 * seg + side, minlength=3 * len(lo)).reshape(-1, 3)
        starts = lo[:, None] + np.cumsum(counts, axis=1) - counts
        to = np.empty(len(seg), np.int64)
        for k in range(3):
            own = np.flatnonzero(side == k)
            nth = np.arange(len(own)) - (np.cumsum(counts[:, k]) - counts[:, k])[seg[own]]
            to[own] = starts[seg[own], k] + nth
        order[to] = at
        new[starts[counts > 0]] = True
        lo, size = starts.ravel(), counts.ravel()
        depth = (depth[:, None] + np.array([0, 1, 0])).ravel()


def sort_suffixes(strings: list[bytes], depth: int = GRAM) -> list[list[list[int]]]:
    """Deep-shallow sort: groups that agree in the first depth bytes, in order; in each, the groups of wholly equal
    strings, in order."""
    order, starts = shallow(_words(strings, depth))
    order, out = order.tolist(), []
    for lo, hi in zip(starts.tolist(), [*starts[1:].tolist(), len(order)], strict=True):
        group = order[lo:hi]
        if hi - lo == 1:
            out.append([group])
            continue
        out.append(_deep(strings, group, depth))
    return out


def _deep(strings: list[bytes], group: list[int], depth: int) -> list[list[int]]:
    """Groups of equal strings, in order, among those that agree in the first depth bytes."""
    size = max(len(strings[i]) for i in group) - depth
    trie = BlindTrie(8 * max(size, 0) + 32)
    for i in group:
        rest = strings[i][depth:]
        trie.insert(int.from_bytes(rest.ljust(size, b"\0") + len(strings[i]).to_bytes(4, "big"), "big"), i)
    return trie.leaves()


def _equals(strings: list[bytes]) -> list[list[int]]:
    """Groups of equal strings; a few go to one trie at once."""
    if len(strings) <= FEW:
        return _deep(strings, list(range(len(strings))), 0)
    return [same for group in sort_suffixes(strings) for same in group]


def _intervals(flags: np.ndarray):
    """(first, how many) of each run of True."""
    padded = np.concatenate([[False], flags, [False]])
    at = np.flatnonzero(padded[1:] != padded[:-1])
    return zip(at[::2].tolist(), (at[1::2] - at[::2]).tolist(), strict=True)


def _shared(rows, reps: list[int], length: int):
    """Repeated windows among different contexts with one gram; rows: (doc, first, windows, before, context), where doc
    is a document's (doc_id, row), in the order of documents."""
    if len(reps) <= PAIRWISE:
        reps = sorted(reps, key=lambda i: (rows[i][0], rows[i][1] + rows[i][3]))
        for y in range(1, len(reps)):
            doc, first, n, before, context = rows[reps[y]]
            flags = None
            right, left = context[before:], context[:before][::-1]
            for x in range(y):
                _, _, n2, before2, context2 = rows[reps[x]]
                r, q = _common(right, context2[before2:]), _common(left, context2[:before2][::-1])
                lo, hi = max(length - r, before - n + 1, before2 - n2 + 1), min(q, before, before2)
                if lo <= hi:
                    flags = np.zeros(n, bool) if flags is None else flags
                    flags[before - hi : before - lo + 1] = True
            if flags is not None:
                for at, k in _intervals(flags):
                    yield doc, first + at, k
        return
    repeated = {i: np.zeros(rows[i][2], bool) for i in reps}
    for back in range(length):
        own = [i for i in reps if 0 <= rows[i][3] - back < rows[i][2]]
        if len(own) < 2:
            continue
        windows = [rows[i][4][rows[i][3] - back : rows[i][3] - back + length] for i in own]
        for same in _equals(windows):
            if len(same) < 2:
                continue
            group = [own[k] for k in same]
            least = min((rows[i][0], rows[i][1] + rows[i][3] - back) for i in group)
            for i in group:
                at = rows[i][3] - back
                if (rows[i][0], rows[i][1] + at) > least:
                    repeated[i][at] = True
    for i, flags in repeated.items():
        for at, k in _intervals(flags):
            yield rows[i][0], rows[i][1] + at, k


def _common(a: bytes, b: bytes) -> int:
    """Length of the common prefix."""
    n = min(len(a), len(b))
    x = int.from_bytes(a[:n], "big") ^ int.from_bytes(b[:n], "big")
    return n if not x else (8 * n - x.bit_length()) // 8


def repeats_among(rows: list[tuple], length: int = LENGTH, gram: int = GRAM):
    """(doc, first window, windows) of every repeat among rows (doc, first, windows, before, context)."""
    strings = [c[b:] + c[:b] + bytes((b, n)) for _, _, n, b, c in rows]
    for group in sort_suffixes(strings, gram):
        reps = []
        for same in group:
            if len(same) > 1:
                first = min(same, key=lambda i: rows[i][:2])
                least = rows[first][:2]
                for i in same:
                    if rows[i][:2] > least:
                        yield rows[i][:3]
                reps.append(first)
            else:
                reps += same
        if len(reps) > 1:
            yield from _shared(rows, reps, length)


def merged(runs: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """Runs (doc, first, windows) that touch or overlap as one, of at most 255 windows."""
    out: list[tuple[int, int, int]] = []
    for doc, first, n in sorted(runs):
        if out and out[-1][0] == doc and first <= out[-1][1] + out[-1][2] and first + n - out[-1][1] <= 255:
            out[-1] = (doc, out[-1][1], max(out[-1][2], first + n - out[-1][1]))
        else:
            out.append((doc, first, n))
    return out


def _squeeze(docs: DataFrame) -> DataFrame:
    """docs (row, doc_id, text, ..) with body, the text compressed by itself for the shuffle, in place of text; null
    stays."""
    at = docs.columns.index("text")
    rest = [k for k in range(len(docs.columns)) if k != at]

    def run(batches):
        press = zstandard.ZstdCompressor(level=1)
        for batch in batches:
            bodies = [press.compress(t.as_py().encode("utf-8", "replace")) if t.is_valid else None for t in batch.column(at)]
            columns = [*(batch.column(k) for k in rest), pa.array(bodies, pa.binary())]
            yield pa.RecordBatch.from_arrays(columns, names=[*(batch.schema.names[k] for k in rest), "body"])

    return docs.mapInArrow(run, T.StructType([*(docs.schema[k] for k in rest), T.StructField("body", T.BinaryType())]))


def _planes(values: list[int]) -> bytes:
    return np.ascontiguousarray(np.array(values, "<i8").view(np.uint8).reshape(-1, 8).T).tobytes()


def _unplanes(data: bytes, n: int) -> list[int]:
    return np.ascontiguousarray(np.frombuffer(data, np.uint8).reshape(8, n).T).view("<i8").ravel().tolist()


def pack_rows(rows: list[tuple]) -> bytes:
    """Rows ((doc_id, row), first, windows, before, context or None) as one compressed block."""
    doc, first, n, before, context = zip(*rows, strict=True)
    numbers = (_planes([d for d, _ in doc]), _planes([r for _, r in doc]), _planes(first))
    own = bytes(c is not None for c in context)
    parts = [len(rows).to_bytes(4, "little"), *numbers, bytes(n), bytes(before), own, *(c for c in context if c is not None)]
    return zstandard.ZstdCompressor(level=1).compress(b"".join(parts))


def unpack_rows(block: bytes, length: int) -> list[tuple]:
    data = zstandard.ZstdDecompressor().decompress(block)
    k = int.from_bytes(data[:4], "little")
    doc, row, first = (_unplanes(data[4 + 8 * k * i : 4 + 8 * k * (i + 1)], k) for i in range(3))
    at = 4 + 24 * k
    n, before, own = (data[at + i * k : at + (i + 1) * k] for i in range(3))
    at += 3 * k
    out = []
    for i in range(k):
        size = n[i] - 1 + length if own[i] else 0
        out.append(((doc[i], row[i]), first[i], n[i], before[i], data[at : at + size] if own[i] else None))
        at += size
    return out


def _fetch(grouped: DataFrame, length: int, gram: int, parts: int) -> DataFrame:
    """(part, block): contexts of the listed anchors of each text, dealt by gram, or by window where the gram is hot;
    rows that repeat an earlier one of the same batch go on as found, without a context."""

    def deal(rows, keys):
        least: dict[tuple, int] = {}
        gone = []
        for i, r in enumerate(rows):
            j = least.setdefault(r[2:], i)
            if j != i:
                if r[:2] < rows[j][:2]:
                    least[r[2:]], i, j = i, j, i
                if rows[i][:2] > rows[j][:2]:
                    gone.append(i)
        by: dict[int, list] = {}
        for i in least.values():
            by.setdefault(xxhash.xxh3_64_intdigest(keys[i]) % parts, []).append(rows[i])
        for k, run in enumerate(merged([rows[i][:3] for i in gone])):
            by.setdefault(k % parts, []).append((*run, 0, None))
        columns = [pa.array(list(by), pa.int32()), pa.array([pack_rows(r) for r in by.values()], pa.binary())]
        return pa.RecordBatch.from_arrays(columns, names=["part", "block"])

    def run(batches):
        press = zstandard.ZstdDecompressor()
        for batch in batches:
            rows, keys = [], []
            for row, doc, body, codes in zip(*(batch.column(k) for k in range(4)), strict=True):
                if not codes.is_valid or not body.is_valid:
                    continue
                key, data = (doc.as_py(), row.as_py()), press.decompress(body.as_py())
                for code in codes.values.to_pylist():
                    p, before, n = code >> 17, code >> 9 & 255, code >> 1 & 255
                    first = p - before
                    context = data[first : first + n - 1 + length]
                    if len(context) < n - 1 + length:
                        continue  # an anchor of another text with this hash
                    if code & 1:
                        for k in range(n):
                            window = context[k : k + length]
                            keys.append(window)
                            rows.append((key, first + k, 1, before - k, window))
                    else:
                        keys.append(context[before : before + gram])
                        rows.append((key, first, n, before, context))
                if len(rows) >= 60_000:
                    yield deal(rows, keys)
                    rows, keys = [], []
            if rows:
                yield deal(rows, keys)

    return grouped.mapInArrow(run, "part int, block binary")


def repeated_runs(docs: DataFrame, bodies: DataFrame, length: int = LENGTH, gram: int = GRAM, hot: int = HOT) -> DataFrame:
    """(row, doc_id, run): windows first .. first+n-1 of the document also start earlier; run packs first * 256 + n.
    docs: row, doc_id, text without nulls in doc_id; bodies: the same compressed."""
    found = anchors(docs, length, gram, heavy_grams(docs, length, gram))
    known = F.col("code").bitwiseAND(1) == 1  # heavy: spread, not counted
    found = found.withColumn("c", F.count("*").over(Window.partitionBy("gram"))).where((F.col("c") > 1) | known)
    code = F.when(F.col("c") > hot, F.col("code").bitwiseOR(1)).otherwise(F.col("code"))
    lists = found.groupBy("row").agg(F.collect_list(code).alias("codes"))
    parts = 2 * shuffle_partitions(bodies.sparkSession)
    contexts = _fetch(bodies.join(lists, "row", "left").select("row", "doc_id", "body", "codes"), length, gram, parts)

    def run(batches):
        part, rows, out = None, [], []

        def flush():
            out.extend(repeats_among(rows, length, gram) if rows else ())
            rows.clear()
            doc, first, n = zip(*merged(out), strict=True) if out else ((), (), ())
            out.clear()
            runs = [f << 8 | k for f, k in zip(first, n, strict=True)]
            columns = [pa.array([r for _, r in doc], pa.int64()), pa.array([d for d, _ in doc], pa.int64()), pa.array(runs, pa.int64())]
            return pa.RecordBatch.from_arrays(columns, names=["row", "doc_id", "run"])

        for batch in batches:
            for p, block in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if p != part and rows:
                    yield flush()
                part = p
                for row in unpack_rows(block.as_py(), length):
                    (rows if row[4] is not None else out).append(row if row[4] is not None else row[:3])
        yield flush()

    return contexts.repartition("part").sortWithinPartitions("part").mapInArrow(run, "row long, doc_id long, run long")


def cover(first: np.ndarray, n: np.ndarray, length: int = LENGTH) -> list[tuple[int, int]]:
    """Maximal byte spans covered by runs of windows."""
    order = np.argsort(first, kind="stable")
    lo, hi = first[order], first[order] + n[order] - 1 + length
    top = np.maximum.accumulate(hi)
    start = np.flatnonzero(np.concatenate([[True], lo[1:] > top[:-1]]))
    return list(zip(lo[start].tolist(), top[np.append(start[1:] - 1, len(top) - 1)].tolist(), strict=True))


def _joined(docs: DataFrame, length: int, gram: int, hot: int) -> DataFrame:
    """Each row's other columns, body and the list of its repeated runs."""
    own = docs.withColumn("doc_id", F.coalesce("doc_id", F.lit(_LAST)))
    own = own.withColumn("row", F.xxhash64("doc_id", "text"))
    bodies = _squeeze(own)  # the same exchange serves both joins
    runs = repeated_runs(own.select("row", "doc_id", "text"), bodies, length, gram, hot)
    runs = runs.groupBy("row").agg(F.collect_list(F.struct("doc_id", "run")).alias("runs"))
    return bodies.join(runs, "row", "left")


def _kept(doc: int, body, runs, length: int) -> tuple[bytes, list[tuple[int, int]], bytes]:
    """The text's bytes, the spans that go, the bytes left; runs: (doc_id, run) of all documents with the row's hash."""
    data = zstandard.ZstdDecompressor().decompress(body) if body is not None else b""
    spans = []
    if runs is not None:
        ids, found = (runs.field(k).to_numpy() for k in range(2))
        found = found[ids == doc]
        spans = cover(found >> 8, found & 255, length) if len(found) else []
    at, parts = 0, []
    for a, b in spans:
        parts.append(data[at:a])
        at = b
    return data, spans, b"".join([*parts, data[at:]])


def _each(batches, length: int):
    """For slices of batches (doc_id, body, runs, ..): the slice and, for each row, doc_id and what _kept gives."""
    for batch in batches:
        for lo in range(0, batch.num_rows, 256):
            part, out = batch.slice(lo, 256), []
            for doc, body, runs in zip(*(part.column(k) for k in range(3)), strict=True):
                key = doc.as_py()
                out.append((None if key == _LAST else key, *_kept(key, body.as_py(), runs.values if runs.is_valid else None, length)))
            yield part, out


def dedup(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, hot: int = HOT) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, spans ([from, to) in bytes) for each row of docs."""
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").alias("text"))
    joined = _joined(own, length, gram, hot).select("doc_id", "body", "runs")
    kinds = {
        "doc_id": pa.int64(), "n_bytes": pa.int64(), "n_removed": pa.int64(), "n_spans": pa.int64(),
        "kept_sha256": pa.string(), "spans": pa.list_(pa.list_(pa.int64())),
    }

    def run(batches):
        for _, rows in _each(batches, length):
            out = [(doc, len(data), len(data) - len(left), len(spans), hashlib.sha256(left).hexdigest(), [list(x) for x in spans]) for doc, data, spans, left in rows]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in out], t) for k, t in enumerate(kinds.values())], names=list(kinds))

    return joined.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, spans array<array<long>>")


def cut(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, hot: int = HOT) -> DataFrame:
    """docs with texts that have lost their repeats, other columns as they are; a null text stays null, and bytes that a
    span cuts out of a character go with it."""
    others = [docs[c] for c in docs.columns if c not in ("doc_id", "text")]
    own = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].alias("text"), F.struct(F.lit(0).alias("_"), *others).alias("rest"))
    joined = _joined(own, length, gram, hot).select("doc_id", "body", "runs", "rest")

    def run(batches):
        for part, rows in _each(batches, length):
            texts = [left.decode("utf-8", "ignore") if body.is_valid else None for (_, _, _, left), body in zip(rows, part.column(1), strict=True)]
            columns = [pa.array([r[0] for r in rows], pa.int64()), pa.array(texts, pa.string()), part.column(3)]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "text", "rest"])

    out = joined.mapInArrow(run, T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), own.schema["rest"]]))
    return out.select(*(F.col(c) if c in ("doc_id", "text") else F.col("rest")[c].alias(c) for c in docs.columns))
