"""Functions in Python where built-in ones cannot say it, and their names in SQL."""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.LongType())
def medoid(ids: pd.Series, vectors: pd.Series) -> int:
    """The id of the vector with the smallest summed squared distance to the group's, ties to the smaller id. By sums,
    so the work is linear in the group: n |v|^2 - 2 v.s + const."""
    x = np.stack(vectors.to_numpy()).astype(np.int64)
    cost = len(x) * (x * x).sum(axis=1) - 2 * (x @ x.sum(axis=0))
    return int(min(zip(cost.tolist(), ids.tolist(), strict=True))[1])


@F.udtf(returnType=T.StructType([T.StructField("mask", T.IntegerType())]))
class Masks:
    """All words of the given bits with at most radius ones."""

    def eval(self, radius: int, bits: int):
        for n in range(radius + 1):
            for c in combinations(range(bits), n):
                yield (sum(1 << b for b in c),)


@F.pandas_udf(T.IntegerType())
def hamming(a: pd.Series, b: pd.Series) -> pd.Series:
    """Differing bits of two codes given as arrays of 16-bit chunks."""
    if not len(a):
        return pd.Series(dtype="int32")
    x = np.stack(a.to_numpy()).astype(np.uint32) ^ np.stack(b.to_numpy()).astype(np.uint32)
    return pd.Series(np.bitwise_count(x).sum(axis=1).astype(np.int32))


def register(spark: SparkSession) -> None:
    spark.udf.register("tl_hamming", hamming)
    spark.udtf.register("tl_masks", Masks)
