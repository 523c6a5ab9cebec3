"""Vocabularies of feature words: training and assignment."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.ints import md5_int


def initial(features: DataFrame, k: int) -> list[list[int]]:
    """The k vectors whose ids have the smallest digests: the fixed start."""
    h = md5_int(F.concat(F.lit("init:"), F.col("feature_id").cast("string")))
    rows = features.select("feature_id", "qvec", h.alias("h")).orderBy("h", "feature_id").limit(k).collect()
    return [list(r["qvec"]) for r in rows]


def _squares(x: np.ndarray, t: np.ndarray) -> np.ndarray:
    """|x - t|^2 in whole numbers, by the product so that memory stays batch x words."""
    return (x * x).sum(axis=1)[:, None] - 2 * (x @ t.T) + (t * t).sum(axis=1)[None]


def _two_level(x: np.ndarray, table: np.ndarray, lead: np.ndarray, homes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nearest leading word, then the nearest of that one's words: about 2 sqrt(k) distances a vector in place of k."""
    first = _squares(x, table[lead]).argmin(axis=1)
    at, dist = np.zeros(len(x), np.int64), np.zeros(len(x), np.int64)
    for k in np.unique(first):
        rows, own = np.flatnonzero(first == k), np.flatnonzero(homes == k)
        d = _squares(x[rows], table[own])
        best = d.argmin(axis=1)
        at[rows], dist[rows] = own[best], d[np.arange(len(rows)), best]
    return at, dist


def assign(features: DataFrame, words: list[list[int]], method: str = "exact") -> DataFrame:
    """Adds word_id and dist (squared). exact: all words; approx: two levels, the nearest of about sqrt(k) leading words
    first, then only the words nearest to that one. Ties go to the smaller word. Whole numbers stay exact."""
    table = np.array(words, np.int64)
    lead = np.arange(0, len(table), max(1, int(round(len(table) ** 0.5))))
    home = ((table[:, None, :] - table[lead][None]) ** 2).sum(axis=2).argmin(axis=1) if len(table) else np.zeros(0, int)
    shared = features.sparkSession.sparkContext.broadcast((table, lead, home))

    @F.pandas_udf("struct<word_id int, dist long>")
    def nearest(v: pd.Series) -> pd.DataFrame:
        t, leaders, homes = shared.value
        if not len(v):
            return pd.DataFrame({"word_id": pd.Series(dtype="int32"), "dist": pd.Series(dtype="int64")})
        x = np.stack(v.to_numpy()).astype(np.int64)
        if method == "approx":
            at, dist = _two_level(x, t, leaders, homes)
        else:
            d = _squares(x, t)
            at = d.argmin(axis=1)
            dist = d[np.arange(len(d)), at]
        return pd.DataFrame({"word_id": at.astype(np.int32), "dist": dist})

    return features.where("qvec is not null").withColumn("_n", nearest("qvec")).select("*", "_n.word_id", "_n.dist").drop("_n")


def train_int(features: DataFrame, k: int, iters: int = 3) -> list[list[int]]:
    """Lloyd rounds in whole numbers; k rows of sums come to the driver each round. A word without features stays."""
    words = initial(features, k)
    for _ in range(iters):
        d = len(words[0]) if words else 0
        sums = assign(features, words).groupBy("word_id").agg(F.count("*").alias("n"), F.array(*(F.sum(F.col("qvec")[j]) for j in range(d))).alias("s"))
        for r in sums.collect():
            words[r["word_id"]] = [int(abs(x) // r["n"]) * (1 if x >= 0 else -1) for x in r["s"]]
    return words


def train_ml(features: DataFrame, k: int, seed: int = 0, iters: int = 20, sample: int | None = None):
    """Spark ML's k-means on float vectors; sample: a fixed share 1 / sample of the features, by digest."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    if sample:
        features = features.where(md5_int(F.concat(F.lit("sample:"), F.col("feature_id").cast("string"))) % sample == 0)
    data = features.select(array_to_vector(F.col("qvec").cast("array<double>")).alias("features"))
    return KMeans(k=k, seed=seed, maxIter=iters).fit(data)


def word_table(spark, words: list[list[int]]) -> DataFrame:
    return spark.createDataFrame([(i, j, v) for i, w in enumerate(words) for j, v in enumerate(w)], "word_id int, j int, v long")


def inertia(assigned: DataFrame):
    return assigned.agg(F.sum("dist").alias("inertia"), F.count("*").alias("n"))


