"""MinHash near-duplicates by an inverted join of signature coordinates.

1. ``sketch``: each text's shingle set in numpy: its size, a 128-bit hash of the set and a signature.
2. Texts with equal sets become one class, whose smallest doc_id stands for it.
3. Classes are posted under (coordinate, value) pairs. Two signatures with ``matches`` equal coordinates of
   ``coordinates`` share a pair within the coordinates - matches + 1 rarest ones of each (prefix); only those lists are
   merged, the frequent ones are skipped and their collisions counted on the signatures themselves.
4. What shares a list, directly or through others, is a family. A family is dealt into blocks of bounded size. Block 0
   meets every block, then the other pairs of blocks meet where they hold classes still apart. A task holds two
   blocks: it counts equal coordinates, confirms pairs with enough of them on the full sets, skips pairs that are
   already connected, and gives back only the links of a spanning forest.
5. Connected components of those links.

Links are exact on the full sets; a true link is missed only if its signatures agree in fewer than ``matches``
coordinates (about 2 in a million at the similarity limit with 32 and 12, less above it) and no other path connects.
A family of thousands costs blocks^2 small tasks at worst, where it is really many components.

Null, empty or blank text: no shingles, linked with nothing, its own component. Rows that share a doc_id share its
component. Null doc_id: linked with nothing, component_id null, kept. Only doc_id and text are read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import shingles
from .common import materialize, mix64, seeded, text_chunks
from .components import components

COORDINATES, MATCHES = 32, 12
#: similarity >= 75 / 100
SIMILARITY = 75
BLOCK_ROWS, BLOCK_BYTES = 256, 8 << 20
_SKETCH = "doc_id long, n_shingles long, h1 long, h2 long, sig binary"


def _kernel(batch: pa.RecordBatch):
    """For each slice: doc ids, distinct sorted sets, sizes, two set hashes, signatures."""
    for part, data, offsets in text_chunks(batch):
        hashes, first = shingles.words(data, offsets)
        values, places = shingles.shingles(hashes, first)
        sets = [np.unique(values[places[i] : places[i + 1]]) for i in range(part.num_rows)]
        yield part.column(0), sets, values, places


def _set_hashes(sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit sums over each set's members, mixed."""
    n = np.array([len(s) for s in sets], np.int64)
    full = np.flatnonzero(n)
    out = np.zeros((2, len(sets)), np.uint64)
    if len(full):
        joined, at = np.concatenate([sets[i] for i in full]), np.concatenate([[0], np.cumsum(n[full])[:-1]])
        for k, key in enumerate(seeded(31, 2)):
            out[k, full] = mix64(np.add.reduceat(mix64(joined ^ key), at) + n[full].astype(np.uint64))
    return out[0].view(np.int64), out[1].view(np.int64)


def sketch(docs: DataFrame, coordinates: int = COORDINATES) -> DataFrame:
    def run(batches):
        for batch in batches:
            for ids, sets, values, places in _kernel(batch):
                h1, h2 = _set_hashes(sets)
                sig = shingles.signatures(values, places, coordinates)
                yield pa.RecordBatch.from_arrays([ids, pa.array([len(s) for s in sets], pa.int64()), pa.array(h1), pa.array(h2), pa.array([row.tobytes() for row in sig], pa.binary())], names=["doc_id", "n_shingles", "h1", "h2", "sig"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").alias("text")).mapInArrow(run, _SKETCH)


def shingle_sets(docs: DataFrame, coordinates: int = COORDINATES) -> DataFrame:
    """doc_id, h1, sig, members (sorted distinct 64-bit shingle hashes)."""

    def run(batches):
        for batch in batches:
            for ids, sets, values, places in _kernel(batch):
                h1, _ = _set_hashes(sets)
                sig = shingles.signatures(values, places, coordinates)
                yield pa.RecordBatch.from_arrays([ids, pa.array(h1), pa.array([row.tobytes() for row in sig], pa.binary()), pa.array([s.tobytes() for s in sets], pa.binary())], names=["doc_id", "h1", "sig", "members"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").alias("text")).mapInArrow(run, "doc_id long, h1 long, sig binary, members binary")


def prefix_postings(classes: DataFrame, coordinates: int = COORDINATES, matches: int = MATCHES) -> DataFrame:
    """(rep, h1, token): each class under the rarest coordinate-value pairs that it shares with another class."""
    places = F.sequence(F.lit(0), F.lit(coordinates - 1))
    value = lambda k: F.conv(F.hex(F.substring(F.col("sig"), k * 4 + 1, F.lit(4))), 16, 10).cast("long")
    posted = classes.select("rep", "h1", F.explode(F.transform(places, lambda k: F.shiftleft(k.cast("long"), 32).bitwiseOR(value(k)))).alias("token"))
    shared = posted.groupBy("token").agg(F.count("*").alias("df")).where("df > 1")
    own = Window.partitionBy("rep", "h1")
    ranked = posted.join(shared, "token").withColumn("n", F.count("*").over(own)).withColumn("r", F.row_number().over(own.orderBy("df", "token")))
    # pairs that nobody shares come first in the order and use up the prefix
    return ranked.where(F.col("r") <= F.col("n") - (matches - 1)).select("rep", "h1", "token")


def _links(rows: list[tuple], matches: int, similarity: int):
    """Spanning links of one task's rows (rep, part, comp, sig, members): pairs of different parts or of the same."""
    k = len(rows)
    reps = np.array([r[0] for r in rows], np.int64)
    parts = np.array([r[1] for r in rows])
    comps = np.array([r[2] for r in rows], np.int64)
    sigs = np.stack([np.frombuffer(r[3], np.uint32) for r in rows])
    sets = [np.frombuffer(r[4], np.uint64) for r in rows]
    sizes = np.array([len(s) for s in sets])
    root = {int(c): int(c) for c in comps}

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    # first what lies nearest to the others: a class that links with many spares most confirmations
    for i in range(k - 1):
        same = (sigs[i + 1 :] == sigs[i]).sum(axis=1)
        small, large = np.minimum(sizes[i + 1 :], sizes[i]), np.maximum(sizes[i + 1 :], sizes[i])
        ok = (same >= matches) & (100 * small >= similarity * large) & ((parts[i + 1 :] == 1) | (parts[i] == 1)) & (comps[i + 1 :] != comps[i])
        js = np.flatnonzero(ok) + i + 1
        for j in js[np.argsort(-same[js - i - 1], kind="stable")].tolist():
            a, b = find(int(comps[i])), find(int(comps[j]))
            if a == b:
                continue
            both = np.intersect1d(sets[i], sets[j], assume_unique=True).size
            if 100 * both >= similarity * (sizes[i] + sizes[j] - both):
                root[max(a, b)] = min(a, b)
                yield int(reps[i]), int(reps[j])


def _meet(members: DataFrame, matches: int, similarity: int) -> DataFrame:
    """Links (a, b) found among rows of equal (family, x, y); part 1 meets all, part 0 only part 1."""

    def run(batches):
        key, rows = None, []
        for batch in (part for whole in batches for part in (whole.slice(lo, 256) for lo in range(0, whole.num_rows, 256))):
            got = batch.to_pydict()
            found = []
            for at in zip(got["family"], got["x"], got["y"], got["rep"], got["part"], got["comp"], got["sig"], got["members"], strict=True):
                if at[:3] != key:
                    found += _links(rows, matches, similarity) if len(rows) > 1 else []
                    key, rows = at[:3], []
                rows.append(at[3:])
            yield pa.RecordBatch.from_arrays([pa.array([a for a, _ in found], pa.int64()), pa.array([b for _, b in found], pa.int64())], names=["a", "b"])
        found = list(_links(rows, matches, similarity)) if len(rows) > 1 else []
        yield pa.RecordBatch.from_arrays([pa.array([a for a, _ in found], pa.int64()), pa.array([b for _, b in found], pa.int64())], names=["a", "b"])

    dealt = members.select("family", "x", "y", "rep", "part", "comp", "sig", "members").repartition("family", "x", "y").sortWithinPartitions("family", "x", "y", F.desc("part"))
    return dealt.mapInArrow(run, "a long, b long")


def classify(docs: DataFrame, coordinates: int = COORDINATES, matches: int = MATCHES, similarity: int = SIMILARITY) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for each row of docs."""
    sketched = materialize(sketch(docs, coordinates), "sketch")
    classes = sketched.where("n_shingles > 0 and doc_id is not null").groupBy("h1", "h2", "n_shingles").agg(F.min("doc_id").alias("rep"), F.min("sig").alias("sig"))
    classes = materialize(classes, "classes")
    postings = materialize(prefix_postings(classes, coordinates, matches), "postings")
    heads = postings.groupBy("token").agg(F.min("rep").alias("a"))
    family = components(postings.join(heads, "token").select("a", F.col("rep").alias("b")))
    family = family.select(F.col("node").alias("rep"), F.col("component").alias("family"))
    members = classes.join(family, "rep").select("rep", "h1", "family", "n_shingles")
    sizes = members.groupBy("family").agg(F.ceil(F.greatest(F.count("*") / BLOCK_ROWS, 8 * F.sum("n_shingles") / BLOCK_BYTES)).cast("int").alias("blocks"))
    members = materialize(members.join(sizes, "family").withColumn("block", F.pmod(F.xxhash64("rep", "h1"), F.col("blocks")).cast("int")), "members")
    wanted = members.select(F.col("rep").alias("doc_id")).distinct()
    sets = shingle_sets(docs.select("doc_id", "text").join(wanted, "doc_id"), coordinates).dropDuplicates(["doc_id", "h1"])
    sets = materialize(members.join(sets.withColumnRenamed("doc_id", "rep"), ["rep", "h1"]), "sets")
    # block 0 (part 1) against every block; each block's own pairs too
    zero = sets.where("block = 0").select("*", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("y")).withColumn("part", F.lit(1))
    rest = sets.where("block > 0").withColumn("y", F.col("block")).withColumn("part", F.lit(0))
    own = sets.where("block > 0").withColumn("y", F.col("block")).withColumn("part", F.lit(1))
    first = zero.unionByName(rest).withColumn("x", F.lit(0)).unionByName(own.withColumn("x", F.col("block"))).withColumn("comp", F.col("rep"))
    links = materialize(_meet(first, matches, similarity), "links")
    found = components(links).select(F.col("node").alias("rep"), F.col("component").alias("comp"))
    # the other pairs of blocks, where classes are still apart
    large = sets.where("blocks > 2 and block > 0").drop("sig", "members")
    if not large.isEmpty():
        at = materialize(large.join(found, "rep", "left").withColumn("comp", F.coalesce("comp", "rep")), "apart")
        by = at.groupBy("family", "block").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"))
        other = by.select("family", *(F.col(c).alias(f"{c}_") for c in ("block", "lo", "hi")))
        pairs = by.join(other, "family").where("block < block_ and not (lo = hi and lo_ = hi_ and lo = lo_)").select("family", F.col("block").alias("x"), F.col("block_").alias("y"))
        bodies = sets.select("rep", "h1", "sig", "members").join(at, ["rep", "h1"])
        left = bodies.join(pairs.withColumn("block", F.col("x")), ["family", "block"]).withColumn("part", F.lit(1))
        right = bodies.join(pairs.withColumn("block", F.col("y")), ["family", "block"]).withColumn("part", F.lit(0))
        more = _meet(left.unionByName(right), matches, similarity)
        links = materialize(links.unionByName(more), "links")
        found = components(links).select(F.col("node").alias("rep"), F.col("component").alias("comp"))
    labelled = classes.select("h1", "h2", "n_shingles", "rep").join(found, "rep", "left").select("h1", "h2", "n_shingles", F.coalesce("comp", "rep").alias("comp"))
    empty = (F.col("n_shingles") == 0) | F.col("doc_id").isNull()
    out = sketched.select("doc_id", "n_shingles", "h1", "h2").join(labelled, ["h1", "h2", "n_shingles"], "left")
    return out.select("doc_id", "n_shingles", F.when(empty, F.col("doc_id")).otherwise(F.col("comp")).alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
