"""Reading and writing tables, and cutting long lineages."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: dict[str, str] = {}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The shared folder of spark.checkpoint.dir; only in local mode, where that is unset, one of our own (tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return _own.setdefault("dir", "file://" + tempfile.mkdtemp(prefix="tilelocate-"))


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write under the shared folder and read back."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def numbered(df: DataFrame, *order: str, name: str = "n") -> DataFrame:
    """df with each row's place (from 0) in the order of columns that tell all rows apart, without one task for all:
    ranges are sorted by themselves, and a number for each range tells how many rows lie before it."""
    from pyspark.sql import Window
    from pyspark.sql import functions as F

    rows = materialize(df.repartitionByRange(*order).withColumn("_range", F.spark_partition_id()), "ranges")
    sizes = rows.groupBy("_range").agg(F.count("*").alias("_size"))  # a row for each shuffle partition
    before = sizes.select("_range", (F.sum("_size").over(Window.orderBy("_range")) - F.col("_size")).alias("_before"))
    own = F.row_number().over(Window.partitionBy("_range").orderBy(*order)) - 1
    return rows.withColumn("_own", own).join(F.broadcast(before), "_range").withColumn(name, F.col("_before") + F.col("_own")).drop("_range", "_own", "_before")


def written_index(index: DataFrame, name: str = "index") -> DataFrame:
    """An index written by ``write_index`` under the shared folder, and read back."""
    path = f"{shared_dir(index.sparkSession)}/{name}-{uuid.uuid4().hex}"
    write_index(index, path)
    return index.sparkSession.read.schema(index.schema).parquet(path)


def write_index(index: DataFrame, path: str, mode: str = "overwrite") -> None:
    """A sub-index table: partitioned by chunk, rows sorted by bucket, so that a probe prunes folders and row groups."""
    index.repartition("chunk_no", "bucket").sortWithinPartitions("chunk_no", "bucket").write.mode(mode).partitionBy("chunk_no").parquet(path)


def write_bucketed(index: DataFrame, name: str, buckets: int = 256) -> None:
    """The same as a managed table bucketed by bucket: joins with equally bucketed probes need no exchange."""
    index.write.mode("overwrite").bucketBy(buckets, "chunk_no", "bucket").sortBy("bucket").saveAsTable(name)


def read_images(spark: SparkSession, path: str) -> DataFrame:
    """image_id (the place of the path in their order), origin, width, height, pixels (grey: the mean of the bands, row
    by row) of image files: what ``tiling.to_blocks`` takes. JPEG-2000 has no decoder here."""
    import pandas as pd
    from pyspark.sql import Window
    from pyspark.sql import functions as F

    found = spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path).select("path")
    if found.where(F.lower("path").rlike(r"\.(jp2|j2k|jpx)$")).limit(1).count():
        raise ValueError("JPEG-2000 files need a decoder that is not part of this package; convert them to PNG or JPEG")
    df = spark.read.format("image").option("dropInvalid", "true").option("recursiveFileLookup", "true").load(path)
    names = df.select(F.col("image.origin").alias("origin"))  # names alone are put in one order
    ids = names.select("origin", (F.row_number().over(Window.orderBy("origin")) - 1).cast("long").alias("image_id"))

    def grey(batches):
        import numpy as np

        for pdf in batches:
            rows = []
            for r in pdf.itertuples(index=False):
                bands = np.frombuffer(r.data, np.uint8).reshape(r.height, r.width, r.bands)
                rows.append((r.origin, r.width, r.height, np.floor(bands.mean(axis=2) + 0.5).astype(np.uint8).tobytes()))
            yield pd.DataFrame(rows, columns=["origin", "width", "height", "pixels"])

    bands = df.select("image.origin", "image.width", "image.height", F.col("image.nChannels").alias("bands"), "image.data")
    return bands.mapInPandas(grey, "origin string, width int, height int, pixels binary").join(ids, "origin").select("image_id", "origin", "width", "height", "pixels")
