"""Document fingerprints: homomorphic multiset hashes, in DataFrame operations only.

A text is the multiset of its paragraphs: its lines, each with its line end. Each paragraph is hashed to a wide vector
of ``WIDE`` 32-bit lanes, and the vectors are added modulo 2^32. Sums don't depend on order, and ``add`` takes
paragraphs in or, with sign -1, out without reading the rest again. Two texts with the same paragraphs in another order
are equal by design; a change inside a paragraph, also of the order of its sentences, changes all lanes.

``SIGNS`` further lanes of +1 or -1, added modulo 2^16, serve likeness: they are hashed from the clauses of paragraphs,
so that likeness shows within long ones too. Likeness is 2<f, g> / (|f|^2 + |g|^2) on them, cut to 0..1: an estimate
of the share of common clauses with a standard deviation of at most about 1 / sqrt(SIGNS), 0.09.

Null text: as empty, the zero vector. Two zero vectors are alike (1). Rows that repeat an id follow each other by text;
null ids come last. Empty table: no rows. Only doc_id and text are read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import own_partitions, shuffle_partitions

WIDE = 16
SIGNS = 128
_PAIR = (1 << 32) | 1  # two sums of bits in one 64-bit sum


def _split_after(text: Column, *ends: str) -> Column:
    """Parts that joined are the text (U+0001 in a text is marked, not lost)."""
    c = F.replace(text, F.lit("\x01"), F.lit("\x01\x02"))
    for end in ends:
        c = F.replace(c, F.lit(end), F.lit(end + "\x01"))
    return F.array_remove(F.split(c, "\x01"), "")


def paragraphs(text: Column) -> Column:
    """Lines with their ends."""
    return _split_after(text, "\n")


def clauses(text: Column) -> Column:
    """Paragraphs, cut after sentence and clause ends."""
    return _split_after(text, "\n", ". ", "! ", "? ", ", ")


def _units(text: Column) -> Column:
    """Rows to sum: each paragraph (whole), each clause."""
    tag = lambda parts, whole: F.transform(parts, lambda p: F.struct(F.lit(whole).alias("whole"), p.alias("unit")))
    return F.concat(tag(paragraphs(text), True), tag(clauses(text), False))


def _sums(row: str) -> list[Column]:
    """Aggregates over rows of _units: the lanes, two in each sum of bits."""
    u, whole, out = F.col(row)["unit"], F.col(row)["whole"], []
    part = u.isNotNull() & ~whole
    zero = F.lit(0).cast("long")
    for j in range(WIDE // 2):
        h = F.when(whole, F.xxhash64(F.lit(j), u)).otherwise(zero)
        out += [F.sum(h.bitwiseAND(F.lit(0xFFFFFFFF))).alias(f"w{2 * j}"), F.sum(F.shiftrightunsigned(h, 32)).alias(f"w{2 * j + 1}")]
    for j in range(SIGNS // 64):
        h = F.when(part, F.xxhash64(F.lit(1000 + j), u)).otherwise(zero)
        out += [F.sum(F.shiftrightunsigned(h, k).bitwiseAND(F.lit(_PAIR))).alias(f"s{j}_{k}") for k in range(32)]
    return [*out, F.count_if(part).alias("n")]


def _vector() -> Column:
    """Lanes of a row of _sums in one array of longs: WIDE modulo 2^32, SIGNS modulo 2^16."""
    wide = [F.pmod(F.col(f"w{i}"), F.lit(1 << 32)) for i in range(WIDE)]
    signs = []
    for j in range(SIGNS // 64):
        for k in range(32):
            both = F.col(f"s{j}_{k}")
            signs += [F.pmod(2 * bits - F.col("n"), F.lit(1 << 16)) for bits in (both.bitwiseAND(F.lit(0xFFFFFFFF)), F.shiftrightunsigned(both, 32))]
    return F.array(*wide, *signs)


def text_of(vector: Column) -> Column:
    """The fingerprint as lowercase hex: 8 digits a wide lane, 4 a sign lane."""
    digits = F.transform(vector, lambda x, i: F.when(i < WIDE, F.lpad(F.hex(x), 8, "0")).otherwise(F.lpad(F.hex(x), 4, "0")))
    return F.lower(F.array_join(digits, ""))


def add(a: Column, b: Column, sign: int = 1) -> Column:
    """Lanes of the union of two multisets (sign -1: of the difference)."""
    placed = F.transform(a, lambda x, i: F.struct(x.alias("x"), i.alias("i")))
    top = lambda i: F.when(i < WIDE, F.lit(1 << 32)).otherwise(F.lit(1 << 16))
    return F.zip_with(placed, b, lambda p, y: F.pmod(p["x"] + sign * y, top(p["i"])))


def likeness(a: Column, b: Column) -> Column:
    """0 to 1 from the sign lanes alone."""
    signed = lambda v: F.transform(F.slice(v, WIDE + 1, SIGNS), lambda x: F.when(x >= 1 << 15, x - (1 << 16)).otherwise(x))
    total = lambda v: F.aggregate(v, F.lit(0).cast("long"), lambda s, x: s + x)
    norm = total(F.transform(signed(a), lambda x: x * x)) + total(F.transform(signed(b), lambda x: x * x))
    dot = total(F.zip_with(signed(a), signed(b), lambda x, y: x * y))
    return F.when(norm == 0, 1.0).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), 2.0 * dot / norm)))


def fingerprint(docs: DataFrame) -> DataFrame:
    """doc_id, vector, fingerprint of each row."""
    df = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text")).withColumn("_row", F.monotonically_increasing_id())
    summed = df.select("_row", "doc_id", F.explode_outer(_units(F.col("text"))).alias("_u")).groupBy("_row", "doc_id").agg(*_sums("_u"))
    return summed.select("doc_id", _vector().alias("vector")).withColumn("fingerprint", text_of(F.col("vector")))


def with_next(docs: DataFrame) -> DataFrame:
    """Each row with the text of the row after it in descending doc_id, the first after the last, and its place.

    Buckets are ranges of doc_id between bounds that are ids of the table. A row whose id is a bound comes first in
    its bucket, so it is also sent to the bucket above as a ghost: every bucket then holds all that its rows need, with
    one shuffle by bucket and no global order. Each bucket has a shuffle partition of its own, and one bound for each
    goes to the driver. Rows that share one id, or have none, are put in order by one task."""
    spark = docs.sparkSession
    df = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"))
    n = max(8, shuffle_partitions(spark))
    found = df.agg(F.percentile_approx("doc_id", [i / n for i in range(1, n)], 20 * n).alias("q"), F.max("doc_id").alias("top")).head()
    bounds = sorted({*(found["q"] or []), *([found["top"]] if found["top"] is not None else [])})
    known = F.array(*(F.lit(b).cast("long") for b in bounds)) if bounds else F.array().cast("array<long>")
    number = F.size(F.filter(known, lambda b: b < F.col("doc_id")))
    last = 0  # the lowest bucket, where the order ends; null ids are there too
    label = F.array(*map(F.lit, own_partitions(spark, n)))  # as many buckets as bounds, n at most
    at = lambda b, ghost: F.struct(F.element_at(label, b + 1).alias("b"), F.lit(ghost).alias("g"))
    own = at(F.when(F.col("doc_id").isNull(), last).otherwise(number), False)
    above = F.when(F.col("doc_id") == (bounds[-1] if bounds else None), last).otherwise(number + 1)
    is_first = F.array_contains(known, F.col("doc_id")) if bounds else F.col("doc_id").isNull()
    doubled = F.coalesce(is_first, F.lit(False)) | F.lit(not bounds)
    ghosts = F.when(doubled, F.array(own, at(F.coalesce(above, F.lit(last)), True))).otherwise(F.array(own))
    dealt = df.select("doc_id", "text", F.explode(ghosts).alias("_at")).select("doc_id", "text", F.col("_at.b").alias("_bucket"), F.col("_at.g").alias("_ghost"))
    order = Window.partitionBy("_bucket").orderBy(F.col("_ghost"), F.col("doc_id").desc_nulls_last(), "text")
    return dealt.withColumn("_n", F.row_number().over(order)).withColumn("_next", F.lead("text").over(order))


def edited_and_next(docs: DataFrame) -> DataFrame:
    """Fingerprints of each text and of its edited text: the last floor(n/2) code points replaced by the first as many
    of the next document's in descending doc_id. One shuffle, of the texts; the sums stay in the same partitions."""
    rows = with_next(docs).withColumn("n_chars", F.length("text").cast("long"))
    kept = F.expr("left(text, cast(n_chars - floor(n_chars / 2) as int))")
    taken = F.coalesce(F.expr("left(_next, cast(floor(n_chars / 2) as int))"), F.lit(""))
    rows = rows.withColumn("_edited", F.when(~F.col("_ghost"), F.concat(kept, taken)))
    rows = rows.withColumn("edited_sha256", F.sha2(F.col("_edited").cast("binary"), 256))
    keys = ["_bucket", "_n", "_ghost", "doc_id", "n_chars", "edited_sha256"]
    both = rows.select(*keys, F.posexplode(F.array("text", "_edited")).alias("_which", "_t")).where("_t is not null")
    summed = both.select(*keys, "_which", F.explode_outer(_units(F.col("_t"))).alias("_u")).groupBy(*keys, "_which").agg(*_sums("_u"))
    lanes = summed.select(*keys, "_which", _vector().alias("v"))
    paired = lanes.groupBy(*keys).agg(F.max(F.when(F.col("_which") == 0, F.col("v"))).alias("v"), F.max(F.when(F.col("_which") == 1, F.col("v"))).alias("ve"))
    order = Window.partitionBy("_bucket").orderBy("_n")
    out = paired.withColumn("vn", F.lead("v").over(order)).where("not _ghost")
    return out.select(
        "doc_id", "n_chars", "edited_sha256", text_of(F.col("v")).alias("fingerprint"), text_of(F.col("ve")).alias("edited_fingerprint"),
        likeness(F.col("v"), F.col("ve")).alias("near_edited"), F.coalesce(likeness(F.col("v"), F.col("vn")), F.lit(1.0)).alias("near_next"),
    )
