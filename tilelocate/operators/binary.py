"""Sign hashing by random hyperplanes."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.ints import md5_int, md5_normal, py_int, py_normal, total

CHUNK = 16


def _name(kind: str, seed: int) -> str:
    return f"plane:{kind}:{seed}:"


def hyperplanes(spark: SparkSession, d: int = 64, bits: int = 64, seed: int = 0, kind: str = "int_irwin", dims: DataFrame | None = None) -> DataFrame:
    """b, j, w: weight j of plane b. int_irwin: near-normal whole numbers; rademacher: +1 or -1. dims (j): the dimensions,
    in place of the first d."""
    text = F.concat(F.lit(_name(kind, seed)), F.col("b").cast("string"), F.lit(":"), F.col("j").cast("string"))
    w = md5_normal(text) if kind == "int_irwin" else F.when(md5_int(text) % 2 == 0, 1).otherwise(-1).cast("long")
    dims = spark.range(d).select(F.col("id").cast("int").alias("j")) if dims is None else dims
    ids = dims.select("j", F.explode(F.sequence(F.lit(0), F.lit(bits - 1))).alias("b"))
    return ids.select("b", "j", w.alias("w"))


def plane_matrix(d: int = 64, bits: int = 64, seed: int = 0, kind: str = "int_irwin") -> np.ndarray:
    """The same planes as a d x bits matrix; gaussian has no whole-number form."""
    if kind == "gaussian":
        return np.random.default_rng(seed).standard_normal((d, bits))
    name = _name(kind, seed)
    one = (lambda t: py_normal(t)) if kind == "int_irwin" else (lambda t: 1 if py_int(t) % 2 == 0 else -1)
    return np.array([[one(f"{name}{b}:{j}") for b in range(bits)] for j in range(d)], np.int64)


def binarize(features: DataFrame, planes: np.ndarray, vector: str = "qvec", center: list | None = None) -> DataFrame:
    """Adds code: one bit a plane (1 where the product is not negative), 16 bits in each int; vectors go to numpy in
    Arrow batches. A null vector has a null code."""
    d, bits = planes.shape
    shared = features.sparkSession.sparkContext.broadcast((planes, np.array(center) if center is not None else None))

    @F.pandas_udf("array<int>")
    def code(v: pd.Series) -> pd.Series:
        m, mean = shared.value
        out = pd.Series([None] * len(v), dtype=object)
        ok = np.flatnonzero(v.notna().to_numpy())
        if len(ok):
            x = np.stack(v.to_numpy()[ok])
            x = x - mean if mean is not None else x
            on = (x @ m >= 0).reshape(len(ok), bits // CHUNK, CHUNK)
            chunks = (on * (1 << np.arange(CHUNK))).sum(axis=2).astype(np.int32)
            for i, row in zip(ok, chunks, strict=True):
                out[i] = row.tolist()
        return out

    return features.withColumn("code", code(vector))


def binarize_relational(features: DataFrame, planes: DataFrame, chunks: int = 4) -> DataFrame:
    """feature_id, chunk_no, bucket without Python: vectors exploded, joined to the planes, summed."""
    comps = features.select("feature_id", F.posexplode("qvec").alias("j", "v"))
    dots = comps.join(F.broadcast(planes), "j").groupBy("feature_id", "b").agg((F.sum(F.col("v") * F.col("w")) >= 0).alias("on"))
    chunk = F.expr(f"cast(b div {CHUNK} as int)")
    return dots.where(chunk < chunks).groupBy("feature_id", chunk.alias("chunk_no")).agg(F.sum(F.when(F.col("on"), F.expr(f"shiftleft(1, b % {CHUNK})")).otherwise(0)).cast("int").alias("bucket"))


def hamming(a: Column, b: Column, chunks: int = 4) -> Column:
    return total(F.bit_count(a[k].bitwiseXOR(b[k])) for k in range(chunks)).cast("int")
