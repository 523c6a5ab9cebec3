"""The given tables in the role of imagery: vectors as descriptors, documents as strips, events and line items as
regions, vectors as pixel blocks."""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.ints import md5_int, md5_normal, quantize
from .tables import load

PER_TILE, IMAGES = 5, 64
#: White space as Spark's pattern has it.
_WORDS = re.compile("[^ \\t\\n\\x0b\\f\\r]+")


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """feature_id, tile_id (five features each), image_id (of 64), qvec: whole numbers."""
    e = load(spark, sf_dir, "embeddings")
    tile = F.expr(f"vec_id div {PER_TILE}")
    return e.select(F.col("vec_id").alias("feature_id"), tile.alias("tile_id"), (tile % IMAGES).alias("image_id"), quantize(F.col("embedding")).alias("qvec"))


def noisy(features: DataFrame, sigma: int) -> DataFrame:
    """qvec with noise of deviation sigma (in units of the scale) drawn from feature and dimension."""
    if not sigma:
        return features
    own = F.transform("qvec", lambda v, d: v + F.floor((md5_normal(F.concat(F.lit("noise:"), F.col("feature_id").cast("string"), F.lit(":"), d.cast("string"))) * sigma) / 148.0).cast("long"))
    return features.withColumn("qvec", own)


def dimensions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """j: the dimensions of the given vectors."""
    n = load(spark, sf_dir, "embeddings").agg(F.max(F.size("embedding")).alias("n")).where("n > 0")
    return n.select(F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("j"))


def raster_images(spark: SparkSession, sf_dir: str) -> int:
    """How many images of ``raster_blocks`` the given vectors make."""
    return load(spark, sf_dir, "embeddings").select(F.expr("vec_id div 100")).distinct().count()


def image_rank(spark: SparkSession, images: DataFrame | None = None) -> DataFrame:
    """image_id, image_rank: a fixed order of images by digest, so that smaller target sets lie within larger ones.
    images (image_id): those that are ordered, in place of all 64."""
    from pyspark.sql import Window

    images = spark.range(IMAGES).select(F.col("id").alias("image_id")) if images is None else images
    ids = images.select("image_id", md5_int(F.concat(F.lit("image:"), F.col("image_id").cast("string"))).alias("_h"))
    return ids.select("image_id", (F.row_number().over(Window.orderBy("_h", "image_id")) - 1).cast("long").alias("image_rank"))


def tokens(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source, pos, token: white-space words of each text in place; documents as one-dimensional images."""
    words = F.filter(F.split("text", r"\s+"), lambda w: w != "")
    return docs.select("doc_id", "lang", "source", F.posexplode(words).alias("pos", "token"))


def majority(a: Column, b: Column, c: Column) -> Column:
    return a.bitwiseAND(b).bitwiseOR(b.bitwiseAND(c)).bitwiseOR(a.bitwiseAND(c))


def strip_features(toks: DataFrame, length: int) -> DataFrame:
    """One feature for each three tokens in a row: the sign code of the sum of the tokens' +1/-1 vectors of 64
    dimensions, which is the bitwise majority of their digests, in four chunks; tile: length tokens of a document."""
    from pyspark.sql import Window

    w = Window.partitionBy("doc_id").orderBy("pos")
    chunk = [md5_int(F.col("token"), 1 + 4 * k, 4).cast("int") for k in range(4)]
    rows = toks.select("doc_id", "lang", "source", "pos", F.array(*chunk).alias("h"))
    rows = rows.withColumn("h1", F.lead("h", 1).over(w)).withColumn("h2", F.lead("h", 2).over(w)).where("h2 is not null")
    code = F.array(*(majority(F.col("h")[k], F.col("h1")[k], F.col("h2")[k]) for k in range(4)))
    return rows.select("doc_id", "lang", "source", F.col("pos").cast("long").alias("pos"), F.expr(f"cast(pos div {length} as long)").alias("strip"), code.alias("code"))


def packed_codes(text: str) -> Column:
    """The codes of ``strip_features`` of a whole text in order, 64 bits as one number each; words are hashed in numpy."""

    @F.pandas_udf("array<long>")
    def codes(texts: pd.Series) -> pd.Series:
        known: dict[str, int] = {}

        def one(t):
            words = _WORDS.findall(t) if t else ()
            if len(known) > 1_000_000:
                known.clear()
            for w in set(words).difference(known):
                known[w] = int.from_bytes(hashlib.md5(w.encode()).digest()[:8], "big", signed=True)
            h = np.array([known[w] for w in words], np.int64)
            a, b, c = h[:-2], h[1:-1], h[2:]
            return (a & b) | (b & c) | (a & c)

        return texts.map(one)

    return codes(text)


def event_regions(spark: SparkSession, sf_dir: str, weight: str = "binary") -> DataFrame:
    """region_id, x, y, w: a user's events by hour and day; binary: each cell once, value: sums in hundredths."""
    e = load(spark, sf_dir, "events")
    cell = e.select(F.col("user_id").alias("region_id"), F.hour("ts").cast("long").alias("x"), F.dayofmonth("ts").cast("long").alias("y"), F.floor(F.col("value") * 100 + 0.5).cast("long").alias("v"))
    w = F.lit(1).cast("long") if weight == "binary" else F.sum("v")
    return cell.groupBy("region_id", "x", "y").agg(w.alias("w") if weight != "binary" else F.max(w).alias("w"))


def part_regions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """region_id, x, y, w: a part's line items by quantity and discount."""
    li = load(spark, sf_dir, "lineitem")
    cell = li.select(F.col("l_partkey").alias("region_id"), F.col("l_quantity").cast("long").alias("x"), F.floor(F.col("l_discount") * 100 + 0.5).cast("long").alias("y"))
    return cell.distinct().withColumn("w", F.lit(1).cast("long"))


def raster_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """image_id, bx, by, grey (64 whole numbers, row by row): each vector as 8 x 8 pixels, 10 x 10 blocks an image."""
    e = load(spark, sf_dir, "embeddings")
    at = F.expr("vec_id % 100")
    grey = F.transform("embedding", lambda v: F.least(F.lit(255), F.greatest(F.lit(0), F.floor((v.cast("double") + 0.5) * 255 + 0.5))).cast("int"))
    return e.select(F.expr("vec_id div 100").alias("image_id"), (at % 10).cast("int").alias("bx"), F.expr("cast((vec_id % 100) div 10 as int)").alias("by"), grey.alias("grey"))
