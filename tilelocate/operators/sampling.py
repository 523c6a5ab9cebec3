"""Query patches drawn at random places, and their true tiles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.ints import md5_int

RUNS, PER_RUN = 10, 100
#: Seeds of the runs, the same in every experiment; tuning uses 100 .. 109 only.
SEEDS = tuple(range(10))
TUNING_SEEDS = tuple(range(100, 110))


def numbers(spark: SparkSession, runs: int = RUNS, per_run: int = PER_RUN, first_seed: int = 0) -> DataFrame:
    """query_id, run, seed, u, ux, uy: three 32-bit draws of each query from its seed and number."""
    ids = spark.range(runs * per_run).select(F.col("id").alias("query_id"), F.expr(f"id div {per_run}").alias("run"), F.expr(f"id div {per_run} + {first_seed}").alias("seed"), F.expr(f"id % {per_run}").alias("_i"))
    text = F.concat(F.lit("draw:"), F.col("seed").cast("string"), F.lit(":"), F.col("_i").cast("string"))
    return ids.select("query_id", "run", "seed", md5_int(text, 1).alias("u"), md5_int(text, 9).alias("ux"), md5_int(text, 17).alias("uy"))


def draw(spark: SparkSession, n_images: int, width: int, height: int, size: int, runs: int = RUNS, per_run: int = PER_RUN, first_seed: int = 0) -> DataFrame:
    """Patches of size x size at a random place of a random image: query_id, run, seed, image_id, x0, y0, x1, y1."""
    n = numbers(spark, runs, per_run, first_seed)
    x0, y0 = F.col("ux") % (width - size + 1), F.col("uy") % (height - size + 1)
    return n.select("query_id", "run", "seed", (F.col("u") % n_images).alias("image_id"), x0.alias("x0"), y0.alias("y0"), (x0 + size).alias("x1"), (y0 + size).alias("y1"))
