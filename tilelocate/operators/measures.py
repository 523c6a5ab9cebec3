"""Accuracy, cost and scaling measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def accuracy(queries: DataFrame, hits: DataFrame, truth: DataFrame, n: int = 1, by: tuple[str, ...] = ("run",)) -> DataFrame:
    """by.., queries, hits, accuracy: a query counts where one of its first n tiles is a true one; unanswered ones fail."""
    good = hits.where(F.col("rank") <= n).join(truth.select("query_id", "tile_id").distinct(), ["query_id", "tile_id"], "left_semi").select("query_id").distinct().withColumn("_ok", F.lit(1))
    each = queries.join(good, "query_id", "left")
    return each.groupBy(*by).agg(F.count("*").alias("queries"), F.count("_ok").alias("hits"), F.round(F.count("_ok") / F.count("*"), 6).alias("accuracy"))


def over_runs(acc: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Mean and sample deviation over runs."""
    return acc.groupBy(*by).agg(F.count("*").alias("runs"), F.round(F.avg("accuracy"), 6).alias("mean_accuracy"), F.round(F.stddev_samp("accuracy"), 6).alias("sd_accuracy"))


def within_std(stats: DataFrame, name: str) -> DataFrame:
    """Pairs of settings whose means differ by no more than the larger deviation."""
    a, b = stats.alias("a"), stats.alias("b")
    pairs = a.join(b, F.col(f"a.{name}") < F.col(f"b.{name}"))  # settings, a handful
    gap = F.abs(F.col("a.mean_accuracy") - F.col("b.mean_accuracy"))
    return pairs.select(F.col(f"a.{name}").alias("left_config"), F.col(f"b.{name}").alias("right_config"), F.round(gap, 6).alias("gap"), (gap <= F.greatest(F.col("a.sd_accuracy"), F.col("b.sd_accuracy"))).alias("within"))


def scaling(results: DataFrame, size: str, value: str, by: tuple[str, ...] = ()) -> DataFrame:
    """Slope of ln(value) on ln(size): 1 is growth in proportion."""
    good = results.where((F.col(size) > 0) & (F.col(value) > 0))
    slope = F.regr_slope(F.log(F.col(value).cast("double")), F.log(F.col(size).cast("double")))
    return good.groupBy(*by).agg(F.round(slope, 6).alias("slope"), F.count("*").alias("points"))


def deltas(results: DataFrame, size: str, value: str, by: str) -> DataFrame:
    w = Window.partitionBy(by).orderBy(size)
    return results.select(by, size, value, F.round(F.col(value) - F.lag(value).over(w), 6).alias("delta"))


def feature_counts(features: DataFrame, key: str) -> DataFrame:
    return features.groupBy(key).agg(F.count("*").alias("features"))


def response_stats(log: DataFrame, key: str, ms: str) -> DataFrame:
    c = F.col(ms)
    return log.groupBy(key).agg(F.count("*").alias("queries"), F.round(F.avg(c), 6).alias("mean_ms"), F.round(F.stddev_samp(c), 6).alias("sd_ms"), F.round(F.percentile(c, F.lit(0.5)), 6).alias("p50_ms"), F.round(F.percentile(c, F.lit(0.99)), 6).alias("p99_ms"), F.round(F.max(c), 6).alias("max_ms"))


def timed(locate, features: DataFrame, key: str, ids: list[int], **tags) -> list[tuple]:
    """(id, tags.., features, ms) of each id: the time that locate takes from the id's features to its answer at the
    driver, one query at a time after one that only warms up. ids: a stated list."""
    rows = []
    for n, i in enumerate([*ids[:1], *ids]):
        own = features.where(F.col(key) == i)
        size = own.count()
        began = time.perf_counter()
        locate(own).collect()
        if n:
            rows.append((i, *tags.values(), size, (time.perf_counter() - began) * 1000))
    return rows
