"""Word histograms of tiles and search by them."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .vote import rank_top

#: Queries and tiles that meet at once in a task of ``search``.
PIECE = 1024


def counts(assigned: DataFrame, key: str = "tile_id") -> DataFrame:
    """key, word_id, n. Rows meet by key alone, so that a tile's total needs no further shuffle; features of a tile are
    counted before they are sent."""
    part = assigned.groupBy(key, "word_id").agg(F.count("*").alias("n"))
    return part.select(key, "word_id", F.col("n").cast("long").alias("n"))


def histograms(assigned: DataFrame, key: str = "tile_id", weight: str = "tf") -> DataFrame:
    """key, word_id, n, tf: n over the key's total. One shuffle, by key: a tile's rows are few, so its words are counted
    where they meet. tfidf: also idf = ln(tiles / tiles with the word) and tfidf."""
    met = assigned.select(key, "word_id").repartition(key)
    h = counts(met, key).withColumn("tf", F.col("n") / F.sum("n").over(Window.partitionBy(key)))
    if weight != "tfidf":
        return h
    tiles = h.select(key).distinct().agg(F.count("*").alias("tiles"))
    df = h.groupBy("word_id").agg(F.count("*").alias("df")).crossJoin(F.broadcast(tiles))
    return h.join(F.broadcast(df), "word_id").select(key, "word_id", "n", "tf", F.log(F.col("tiles") / F.col("df")).alias("idf"), (F.col("tf") * F.log(F.col("tiles") / F.col("df"))).alias("tfidf"))


def alike(hist: DataFrame, key: str = "tile_id") -> DataFrame:
    """Adds same: the smallest key with the same counts of the same words."""
    whole = hist.groupBy(key).agg(F.array_sort(F.collect_list(F.struct("word_id", "n"))).alias("_h"))
    first = whole.groupBy("_h").agg(F.min(key).alias("same"))
    return hist.join(whole.join(first, "_h").select(key, "same"), key)


def with_empty(tiles: DataFrame, hist: DataFrame, key: str = "tile_id") -> DataFrame:
    """Every tile with its number of distinct words and features; a tile without features has zeros."""
    own = hist.groupBy(key).agg(F.count("*").alias("words"), F.sum("n").alias("features"))
    zero = F.lit(0).cast("long")
    return tiles.select(key).distinct().join(own, key, "left").select(key, F.coalesce("words", zero).alias("words"), F.coalesce("features", zero).alias("features"))


def scores(query: DataFrame, reference: DataFrame, metric: str = "l1") -> DataFrame:
    """query_id, tile_id, dist for every pair that shares a word: an equi-join on the word. query: (query_id, word_id,
    tf), reference: (tile_id, word_id, tf), shares that sum to 1. A pair without a common word lies at the metric's
    largest distance and so never goes before one with. Distances are rounded to 9 digits."""
    p, q = F.col("p"), F.col("q")
    shared = query.select("query_id", "word_id", F.col("tf").alias("p")).join(reference.select("tile_id", "word_id", F.col("tf").alias("q")), "word_id")
    pairs = shared.groupBy("query_id", "tile_id")
    if metric in ("l1", "intersect"):
        s = pairs.agg(F.sum(F.least(p, q)).alias("s"))
        dist = 2 - 2 * F.col("s") if metric == "l1" else 1 - F.col("s")
    elif metric == "chi2":
        s = pairs.agg(F.sum(p * q / (p + q)).alias("s"))
        dist = 2 - 4 * F.col("s")
    else:
        norm = lambda df, key, c: df.groupBy(key).agg(F.sum(F.col("tf") * F.col("tf")).alias(c))
        s = pairs.agg(F.sum(p * q).alias("s")).join(norm(query, "query_id", "p2"), "query_id").join(norm(reference, "tile_id", "q2"), "tile_id")
        dist = F.col("p2") + F.col("q2") - 2 * F.col("s") if metric == "l2" else 1 - F.col("s") / F.sqrt(F.col("p2") * F.col("q2"))
    return s.select("query_id", "tile_id", F.round(dist, 9).alias("dist"))


def _near(p: np.ndarray, q: np.ndarray, metric: str) -> np.ndarray:
    """Distances of histograms p (queries) and q (tiles), a row each, as ``scores`` defines them."""
    if metric in ("l1", "intersect"):
        s = np.stack([np.minimum(row, q).sum(axis=1) for row in p])
        return 2 - 2 * s if metric == "l1" else 1 - s
    if metric == "chi2":
        return np.stack([2 - 4 * np.divide(row * q, row + q, out=np.zeros_like(q), where=row + q > 0).sum(axis=1) for row in p])
    dot, p2, q2 = p @ q.T, (p * p).sum(axis=1)[:, None], (q * q).sum(axis=1)[None]
    return p2 + q2 - 2 * dot if metric == "l2" else 1 - dot / np.sqrt(p2 * q2)


def search(query: DataFrame, reference: DataFrame, n: int = 1, metric: str = "l1", max_bytes: int = 64 << 20) -> DataFrame:
    """query_id, tile_id, dist, rank: the n nearest tiles of each query among those with a common word, as ranking
    ``scores`` would give, without a row for each pair: query histograms are broadcast, in blocks of at most max_bytes,
    every task keeps its n best, and only those meet."""
    words = query.select("word_id").union(reference.select("word_id")).agg(F.max("word_id")).head()[0]
    spark, width = query.sparkSession, (words if words is not None else -1) + 1
    own = query.groupBy("query_id").agg(F.collect_list(F.struct("word_id", "tf")).alias("h"))
    tiles = reference.groupBy("tile_id").agg(F.collect_list(F.struct("word_id", "tf")).alias("h")).repartition(spark.sparkContext.defaultParallelism)
    blocks = max(1, -(-own.count() * max(width, 1) * 8 // max_bytes))
    own = own.withColumn("_b", F.pmod(F.xxhash64("query_id"), F.lit(blocks)))

    def dense(rows):
        out = np.zeros((len(rows), width))
        for row, h in zip(out, rows, strict=True):
            for cell in h:
                row[cell["word_id"]] = cell["tf"]
        return out

    def best_of(block):
        held = block.select("query_id", "h").collect()
        shared = spark.sparkContext.broadcast((np.array([r["query_id"] for r in held], np.int64), dense([r["h"] for r in held])))

        def run(batches):
            ids, p = shared.value
            near, tile = np.full((len(ids), n), np.inf), np.zeros((len(ids), n), np.int64)
            for pdf in batches:
                pdf = pdf.sort_values("tile_id")  # the first of equal distances is the smaller tile
                at, q = pdf["tile_id"].to_numpy(np.int64), dense(pdf["h"].tolist())
                for lo, k in ((lo, k) for lo in range(0, len(at), PIECE) for k in range(0, len(ids), PIECE)):
                    own, part, t = p[k : k + PIECE], q[lo : lo + PIECE], at[lo : lo + PIECE]
                    met = (own > 0).astype(np.float32) @ (part > 0).T.astype(np.float32) > 0
                    left = np.where(met, np.round(_near(own, part, metric), 9), np.inf)
                    dist, found, every = [near[k : k + PIECE]], [tile[k : k + PIECE]], np.arange(len(own))
                    for _ in range(min(n, len(t))):
                        i = left.argmin(axis=1)
                        dist.append(left[every, i][:, None])
                        found.append(t[i][:, None])
                        left[every, i] = np.inf
                    dist, found = np.concatenate(dist, axis=1), np.concatenate(found, axis=1)
                    order = np.lexsort((found, dist), axis=1)[:, :n]
                    near[k : k + PIECE], tile[k : k + PIECE] = np.take_along_axis(dist, order, axis=1), np.take_along_axis(found, order, axis=1)
            rows = pd.DataFrame({"query_id": np.repeat(ids, n), "tile_id": tile.ravel(), "dist": near.ravel()})
            yield rows[np.isfinite(rows["dist"])]

        return tiles.mapInPandas(run, "query_id long, tile_id long, dist double")

    out = None
    for b in range(blocks):  # one block unless the queries exceed max_bytes
        one = best_of(own.where(F.col("_b") == b))
        out = one if out is None else out.union(one)
    return rank_top(out, n, "dist", False)


def entropy(hist: DataFrame, key: str = "tile_id") -> DataFrame:
    return hist.groupBy(key).agg((-F.sum(F.col("tf") * F.log("tf"))).alias("entropy"))
