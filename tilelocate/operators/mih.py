"""Multi-index search in Hamming space: sub-indexes by code chunk, probes, emit-once, exact verification."""

from __future__ import annotations

from itertools import combinations
from math import comb

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .binary import CHUNK, hamming

#: Probes of a checked number of queries that are broadcast.
FEW_PROBES = 100_000
#: Queries and codes that meet in one task of a widened search, and probes or hits that are held at once there.
BLOCK, PART, CELLS = 4096, 1 << 20, 1 << 20


def masks(radius: int, bits: int = CHUNK) -> list[int]:
    """All words of the given bits with at most radius ones."""
    return [sum(1 << b for b in c) for n in range(radius + 1) for c in combinations(range(bits), n)]


def radii(r: int, m: int, tight: bool = False) -> list[int]:
    """Radius of each chunk: floor(r / m); tight: one less for chunks beyond the first r mod m + 1 (-1: not probed)."""
    base = r // m
    return [base - (tight and k > r - m * base) for k in range(m)]


def span_for(features: int) -> int:
    """16-bit words in a bucket's key for so many features: buckets then hold a hundred or fewer on average."""
    return next((w for w in (1, 2) if features <= 100 << (16 * w)), 4)


def _bucket(code: Column, k: int, span: int) -> Column:
    """Chunk k: span words of the code as one number."""
    if span == 1:
        return code[k]
    out = F.lit(0).cast("long")
    for j in range(span):
        out = out.bitwiseOR(F.shiftleft(code[k * span + j].cast("long"), 16 * j))
    return out


def _distance(q: Column, c: Column, k: int, span: int) -> Column:
    """Bits that differ in chunk k."""
    out = F.bit_count(q[k * span].bitwiseXOR(c[k * span]))
    for j in range(1, span):
        out = out + F.bit_count(q[k * span + j].bitwiseXOR(c[k * span + j]))
    return out


def build(codes: DataFrame, m: int = 4, extra: list[str] | None = None, span: int = 1) -> DataFrame:
    """chunk_no, bucket, feature_id, tile_id, code: one row for each of m chunks of span 16-bit words."""
    keep = ["feature_id", "tile_id", *(extra or [])]
    each = F.array(*(_bucket(F.col("code"), k, span) for k in range(m)))
    return codes.where("code is not null").select(*keep, "code", F.posexplode(each).alias("chunk_no", "bucket")).select("chunk_no", "bucket", *keep, "code")


def probes(queries: DataFrame, r: int, m: int = 4, tight: bool = False, span: int = 1) -> DataFrame:
    """Each query chunk with each mask of its radius. Masks are a joined table: the planner multiplies its size in, while
    rows that ``explode`` adds count for nothing, and probes of any number would be broadcast through the driver."""
    own = F.array(*(_bucket(F.col("qcode"), k, span) for k in range(m)))
    each = queries.where("qcode is not null").select("*", F.posexplode(own).alias("chunk_no", "bucket"))
    if not any(radii(r, m, tight)):
        return each
    rows = [(k, x) for k, radius in enumerate(radii(r, m, tight)) if radius >= 0 for x in masks(radius, CHUNK * span)]
    table = queries.sparkSession.createDataFrame(rows, f"chunk_no int, _mask {'int' if span == 1 else 'long'}")
    near = each.join(F.broadcast(table), "chunk_no").withColumn("bucket", F.col("bucket").bitwiseXOR(F.col("_mask")))
    return near.select(*each.columns)


def emit_once(q: Column, c: Column, r: int, m: int, tight: bool = False, span: int = 1) -> Column:
    """True in the lowest chunk whose distance is within its radius: each pair passes in one chunk, with no shuffle."""
    out = F.lit(True)
    for k, radius in enumerate(radii(r, m, tight)):
        out = out & ((F.col("chunk_no") <= k) | (_distance(q, c, k, span) > radius))
    return out


def few(queries: DataFrame, r: int, m: int = 4, span: int = 1) -> bool:
    """Whether so few queries ask that their probes are at most FEW_PROBES; looks at no more rows than that takes."""
    n = FEW_PROBES // sum(comb(CHUNK * span, i) for k in radii(r, m) for i in range(k + 1))
    return len(queries.select("feature_id").take(n + 1)) <= n


def candidates(queries: DataFrame, index: DataFrame, r: int, m: int = 4, tight: bool = False, span: int = 1, small: bool = False) -> DataFrame:
    """Every hit of a probe in a bucket, with duplicates. small: the probes are few (``few``) and are broadcast."""
    asked = probes(queries, r, m, tight, span)
    return (F.broadcast(asked) if small else asked).join(index, ["chunk_no", "bucket"])


def hits(queries: DataFrame, index: DataFrame, r: int, m: int = 4, span: int = 1) -> DataFrame:
    """query_id, work: how many ``candidates`` each query has, from the sizes of buckets, without a row for a hit."""
    sizes = index.groupBy("chunk_no", "bucket").agg(F.count("*").alias("_n"))
    asked = probes(queries, r, m, span=span).groupBy("query_id", "chunk_no", "bucket").agg(F.count("*").alias("_q"))
    return asked.join(sizes, ["chunk_no", "bucket"]).groupBy("query_id").agg(F.sum(F.col("_q") * F.col("_n")).alias("work"))


def votes_by_code(queries: DataFrame, index: DataFrame, r: int, m: int = 4, span: int = 1, unit: str = "query_feature", bits: int = 64) -> DataFrame:
    """query_id, tile_id, votes: ``vote.tally`` of ``search_radius``, where many features share a code. Each code is
    searched once, whatever the number of its features, and votes for each of the tiles near it at once."""
    held = index.where("chunk_no = 0").groupBy("code", "tile_id").agg(F.count("*").alias("_m"))
    codes = index.select("chunk_no", "bucket", "code").distinct()
    near = search_radius(queries.select("qcode").distinct(), codes, r, m, span=span)
    value = {"query_feature": F.lit(1).cast("long"), "match": F.sum("_m")}.get(unit, F.sum(F.col("_m") * (bits - F.col("hd"))))
    tiles = near.join(held, "code").groupBy("qcode", "tile_id").agg(value.alias("_v"))
    own = queries.groupBy("query_id", "qcode").agg((F.countDistinct("qfeature") if unit == "query_feature" else F.count("*")).alias("_n"))
    return own.join(tiles, "qcode").groupBy("query_id", "tile_id").agg(F.sum(F.col("_n") * F.col("_v")).cast("long").alias("votes"))


def search_radius(queries: DataFrame, index: DataFrame, r: int, m: int = 4, tight: bool = False, dedupe: str = "emit_once", span: int = 1, small: bool = False) -> DataFrame:
    """queries (.., qcode) and index -> pairs with hd <= r, once each. The equi-join is by (chunk_no, bucket): a
    sort-merge join whose heavy buckets Spark splits, or a broadcast of the side whose shuffle was measured to be small."""
    hits = candidates(queries, index, r, m, tight, span, small).withColumn("hd", hamming(F.col("qcode"), F.col("code"), m * span)).where(F.col("hd") <= r)
    if dedupe == "emit_once":
        return hits.where(emit_once(F.col("qcode"), F.col("code"), r, m, tight, span)).drop("chunk_no", "bucket")
    return hits.drop("chunk_no", "bucket").distinct()


def neighbours(codes: DataFrame) -> DataFrame:
    """code, other: distinct packed codes of 64 bits that differ in one bit, both ways. Two chunks of 32 bits, one of
    which is equal, so that a pair meets once: ``search_radius`` at radius 1, on codes in place of features. A code moves
    once for each chunk, as a bucket and its other half; only codes that share a bucket are joined."""
    from ..sources.tables import materialize

    low = lambda c: F.col(c).bitwiseAND(0xFFFFFFFF)
    each = codes.select("code", F.posexplode(F.array(F.shiftrightunsigned("code", 32), low("code"))).alias("chunk_no", "half"))
    rest = F.when(F.col("chunk_no") == 0, low("code")).otherwise(F.shiftrightunsigned("code", 32))
    bucket = F.shiftleft(F.col("chunk_no").cast("long"), 32).bitwiseOR(F.col("half"))
    index = each.select(bucket.alias("bucket"), (rest - (1 << 31)).cast("int").alias("rest"))
    index = index.withColumn("_n", F.count("*").over(Window.partitionBy("bucket"))).where("_n > 1")
    met = materialize(index.select("bucket", (F.col("rest").cast("long") + (1 << 31)).alias("rest")), "met")
    pairs = met.join(met.withColumnRenamed("rest", "near"), "bucket").where(F.bit_count(F.col("rest").bitwiseXOR(F.col("near"))) == 1)
    whole = lambda c: F.when(F.col("bucket") < 1 << 32, F.shiftleft(low("bucket"), 32).bitwiseOR(F.col(c))).otherwise(F.shiftleft(c, 32).bitwiseOR(low("bucket")))
    return pairs.select(whole("rest").alias("code"), whole("near").alias("other"))


def _nearest(q: np.ndarray, c: np.ndarray, k: int, r: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows of q, rows of c and distances: the k nearest codes of c within r for each of q, ties to the first. Both hold a
    16-bit word in each column, and each column has a table of buckets. Level n probes with all words of n ones; after it
    all codes within m (n + 1) - 1 are known, so a query whose k-th lies there asks no more."""
    n, m = q.shape
    wide = lambda a: np.pad(a, ((0, 0), (0, -m % 4))).view(np.uint64)
    qw, cw, none = wide(q), wide(c), np.iinfo(np.int64).max
    best, tables, active = np.full((n, k), none), [], np.arange(n)  # best: query << 48 | distance << 32 | row of c
    for j in range(m):
        order = np.argsort(c[:, j], kind="stable")
        tables.append((order, cw[order], np.searchsorted(c[order, j], np.arange((1 << CHUNK) + 1))))
    for level in range(r // m + 1):
        flips = np.array([x for x in masks(level) if x.bit_count() == level], np.uint16)
        for j, (order, codes, starts) in enumerate(tables):
            step = max(1, CELLS // len(flips))
            for rows in (active[lo : lo + step] for lo in range(0, len(active), step)):
                bucket = (q[rows, j][:, None] ^ flips[None]).ravel().astype(np.int64)
                size = starts[bucket + 1] - starts[bucket]
                full = np.flatnonzero(size)
                own, start, size = rows[full // len(flips)], starts[bucket[full]], size[full]
                ends = np.cumsum(size)
                cuts = np.unique(np.r_[0, np.searchsorted(ends, np.arange(CELLS, ends[-1], CELLS), "right"), len(size)]) if len(size) else np.zeros(1, int)
                for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                    s = size[a:b]
                    asks = np.repeat(own[a:b], s)
                    at = np.arange(s.sum()) + np.repeat(start[a:b] - (np.cumsum(s) - s), s)
                    hd = np.bitwise_count(qw[asks] ^ codes[at]).sum(axis=1, dtype=np.int64)
                    most = np.where(best[:, -1] == none, r, best[:, -1] >> 32 & 0xFFFF)
                    near = np.flatnonzero(hd <= most[asks])
                    found = asks[near] << 48 | hd[near] << 32 | order[at[near]]
                    met = best[np.unique(asks[near])].ravel()
                    found = np.unique(np.concatenate([found, met[met < none]]))  # once, by whatever chunk
                    who = found >> 48
                    place = np.arange(len(found)) - np.searchsorted(who, who)
                    best[who[place < k], place[place < k]] = found[place < k]
        active = active[(best[active, -1] == none) | ((best[active, -1] >> 32 & 0xFFFF) >= m * (level + 1))]
    found = best[best < none]
    return found >> 48, found & 0xFFFFFFFF, found >> 32 & 0xFFFF


def nearest_codes(queries: DataFrame, codes: DataFrame, k: int, r: int, m: int, within: str) -> DataFrame:
    """within, qcode, code, hd: the k nearest codes (within, code, first) within r of each query's (within, qcode), ties to
    the smaller first; only equal within meet. Blocks of queries meet parts of the codes, each in one task: no row for a
    probe, and nothing passes the driver."""
    import pyarrow as pa

    blocks, parts = (max(1, -(-df.count() // n)) for df, n in ((queries, BLOCK), (codes, PART)))
    dealt = lambda key, n: F.pmod(F.xxhash64(key), F.lit(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    cell = [within, "_block", "_part"]
    asked = queries.select(within, "qcode", dealt("qcode", blocks).alias("_block"), every(parts).alias("_part"))
    held = codes.select(within, "code", "first", dealt("code", parts).alias("_part"), every(blocks).alias("_block"))
    tasks = max(2 * queries.sparkSession.sparkContext.defaultParallelism, min(4 * blocks * parts, 2000))
    asked, held = (df.repartition(tasks, *cell).groupBy(*cell) for df in (asked, held))

    def words(column):
        return column.combine_chunks().flatten().to_numpy().reshape(-1, m).astype(np.uint16)

    def search(left, right):
        if not len(left) or not len(right):
            return schema.empty_table()
        right = right.sort_by("first")
        q, c = words(left["qcode"]), words(right["code"])
        i, j, hd = _nearest(q, c, k, r)
        lists = lambda a: pa.ListArray.from_arrays(pa.array(np.arange(0, a.size + 1, m, dtype=np.int32)), pa.array(a.astype(np.int32).ravel()))
        return pa.table([left[within].take(pa.array(i)), lists(q[i]), lists(c[j]), pa.array(hd.astype(np.int32))], schema=schema)

    kind = dict(queries.dtypes)[within]
    schema = pa.schema([(within, {"int": pa.int32(), "bigint": pa.int64()}[kind]), ("qcode", pa.list_(pa.int32())), ("code", pa.list_(pa.int32())), ("hd", pa.int32())])
    return asked.cogroup(held).applyInArrow(search, f"{within} {kind}, qcode array<int>, code array<int>, hd int")


def search_knn(queries: DataFrame, index: DataFrame, k: int, r_max: int, m: int = 4, key: str = "qfeature", within: str | None = None) -> DataFrame:
    """The k nearest within r_max, ties to the smaller feature_id. Each code is searched once, whatever the number of its
    features, of which the first k can be among the k nearest. Equal codes meet by an equi-join; queries with fewer than k
    of them are widened in tasks (``nearest_codes``). within: a column of both sides; only equal values meet."""
    from ..sources.tables import materialize

    own = within or "_all"
    queries, index = (df if within else df.withColumn(own, F.lit(0)) for df in (queries, index))
    first = F.row_number().over(Window.partitionBy(own, "code").orderBy("feature_id"))
    held = materialize(index.where("chunk_no = 0").withColumn("_n", first).where(F.col("_n") <= k).drop("_n"), "held")
    codes = held.groupBy(own, "chunk_no", "bucket", "code").agg(F.min("feature_id").alias("first"), F.count("*").alias("_n"))
    asked = queries.where("qcode is not null").select(own, F.lit(0).alias("chunk_no"), F.col("qcode")[0].alias("bucket"), "qcode").distinct()
    codes, asked = materialize(codes, "codes"), materialize(asked, "asked")
    equal = asked.join(codes.withColumn("qcode", F.col("code")), ["chunk_no", "bucket", own, "qcode"], "left")
    full = F.coalesce(F.col("_n"), F.lit(0)) >= k
    rest = materialize(equal.where(~full).select(own, "qcode"), "rest")
    near = nearest_codes(rest, codes, k, r_max, m, own)
    near = equal.where(full & F.col("code").isNotNull()).select(own, "qcode", "code", F.lit(0).alias("hd")).unionByName(near)
    found = queries.join(near, [own, "qcode"]).join(held.drop("chunk_no", "bucket"), [own, "code"])
    w = Window.partitionBy(*dict.fromkeys([*([within] if within else []), key])).orderBy("hd", "feature_id")
    kept = [c for c in (*queries.columns, *held.columns, "hd") if c not in ("chunk_no", "bucket", "_all")]
    return found.select(*dict.fromkeys(kept), F.row_number().over(w).alias("rank")).where(F.col("rank") <= k)


def search_progressive(queries: DataFrame, index: DataFrame, k: int, r_max: int, m: int = 4, key: str = "qfeature", step: int | None = None) -> DataFrame:
    """The same answer by widening: radius m-1, 2m-1, .. until a query has k matches or r_max is reached; only queries
    without enough matches go on. At most r_max / m + 1 rounds, each written to the shared folder."""
    from ..sources.tables import materialize

    step, out, rest, r = step or m, None, queries, min((step or m) - 1, r_max)
    while True:
        found = materialize(search_knn(rest, index, k, r, m, key), "widening")
        full = found.groupBy(key).agg(F.count("*").alias("_n")).where(F.col("_n") >= (0 if r >= r_max else k)).select(key)
        done = found.join(full, key, "left_semi")
        out = done if out is None else out.unionByName(done)
        if r >= r_max:
            return out
        rest = materialize(rest.join(full, key, "left_anti"), "unmatched")
        if rest.isEmpty():
            return out
        r = min(r + step, r_max)
