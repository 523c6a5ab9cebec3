"""Votes of features for tiles, and other ways to bring per-feature answers together."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def tally(matches: DataFrame, unit: str = "query_feature", bits: int = 64) -> DataFrame:
    """query_id, tile_id, votes. query_feature: a feature votes once for a tile; match: every pair; weighted: bits - hd."""
    if unit == "query_feature":
        votes = F.countDistinct("qfeature")
    elif unit == "match":
        votes = F.count("*")
    else:
        votes = F.sum(bits - F.col("hd"))
    return matches.groupBy("query_id", "tile_id").agg(votes.cast("long").alias("votes"))


def rank_top(scores: DataFrame, n: int = 1, by: str = "votes", descending: bool = True) -> DataFrame:
    """The best n tiles of each query; ties go to the smaller tile_id."""
    order = F.col(by).desc() if descending else F.col(by).asc()
    w = Window.partitionBy("query_id").orderBy(order, "tile_id")
    return scores.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= n)


def fuse(matches: DataFrame, features: DataFrame, how: str = "intersect", share: float = 1.0) -> DataFrame:
    """Tiles that all (intersect) or at least a share (quorum) of a query's features match. features: query_id, n."""
    found = tally(matches).join(features, "query_id")
    need = F.col("n") if how == "intersect" else F.ceil(F.col("n") * F.lit(share))
    return found.where(F.col("votes") >= need).select("query_id", "tile_id", "votes")


def with_unanswered(queries: DataFrame, top: DataFrame) -> DataFrame:
    """A row for each query; tile_id is null, and votes 0, where nothing matched."""
    return queries.select("query_id").distinct().join(top.select("query_id", "tile_id", "votes"), "query_id", "left").select("query_id", "tile_id", F.coalesce("votes", F.lit(0).cast("long")).alias("votes"))
