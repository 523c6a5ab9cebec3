"""Arriving queries: a stream joined to an index, votes over several looks, response-time windows, late rows."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import mih, vote
from ..sources.tables import load, materialize, shared_dir, written_index


def locate(stream: DataFrame, codes: DataFrame, index: DataFrame, r: int, sink, n: int = 1, checkpoint: str | None = None):
    """Start a query that answers each micro-batch: stream (event_id, query_id), codes (query_id, qfeature, qcode).
    Answers (event_id, query_id, tile_id, votes, rank) go to sink(frame, batch_id). The index stays a table
    (``tables.written_index``), and its columns are the codes, not the vectors."""

    def answer(batch: DataFrame, batch_id: int) -> None:
        wanted = codes.join(batch.select("query_id").distinct(), "query_id", "left_semi")
        top = vote.rank_top(vote.tally(mih.search_radius(wanted, index, r)), n)
        sink(batch.join(top, "query_id").select("event_id", "query_id", "tile_id", "votes", "rank"), batch_id)

    writer = stream.writeStream.foreachBatch(answer).trigger(availableNow=True)
    return (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).start()


def _stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event log as a stream."""
    schema = load(spark, sf_dir, "events").schema
    one = _is_file(spark, sf_dir)
    reader = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet" if one else "*.parquet")
    return reader.parquet(sf_dir if one else f"{sf_dir}/events.parquet")


def _answers(frame: DataFrame, name: str) -> DataFrame:
    """All rows that a stream appends, as a table under the shared folder."""
    spark = frame.sparkSession
    out = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    frame.writeStream.format("parquet").option("path", out).option("checkpointLocation", f"{out}-log").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(frame.schema).parquet(out)


def replay(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event log as a stream of queries over the vector carrier, an event for a tile in turn, as a table of answers."""
    from ..plans.vector_plan import RADIUS, SIGMA, as_queries, codes_of

    out = f"{shared_dir(spark)}/answers-{uuid.uuid4().hex}"
    codes = materialize(as_queries(codes_of(spark, sf_dir, SIGMA)), "asked")
    tiles = codes.select("query_id").distinct().count()
    asked = _stream(spark, sf_dir).select("event_id", (F.col("event_id") % tiles).alias("query_id"))
    index = written_index(mih.build(codes_of(spark, sf_dir)))
    sink = lambda frame, batch_id: frame.write.mode("append").parquet(out)
    locate(asked, codes, index, RADIUS, sink, checkpoint=f"{out}-log").awaitTermination()
    return spark.read.schema("event_id long, query_id long, tile_id long, votes long, rank int").parquet(out).select("event_id", "tile_id")


def replay_votes(spark: SparkSession, sf_dir: str, quorum: int = 3) -> DataFrame:
    """Each event as one look of its user at the tile event_id % 7, through ``looks``: what the whole log, arriving at
    once, confirms."""
    seen = _stream(spark, sf_dir).select("user_id", (F.col("event_id") % 7).alias("tile_id"))
    return _answers(looks(seen, quorum, None), "votes")


def replay_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """start, n, mean_ms of the windows that the watermark has closed at the end of the log."""
    kind = dict(load(spark, sf_dir, "events").dtypes)["ts"]  # watermarks take no type but this one
    closed = _answers(response_windows(_stream(spark, sf_dir).select(F.col("ts").cast("timestamp").alias("ts"), "value")), "windows")
    return closed.select(F.col("w.start").cast(kind).alias("start"), "n", F.round("mean_ms", 6).alias("mean_ms"))


def _is_file(spark: SparkSession, sf_dir: str) -> bool:
    """Whether the events table is one file rather than a folder, asked of the file system that Spark uses."""
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/events.parquet")
    return not path.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(path).isDirectory()


def response_windows(stream: DataFrame, late: str = "1 hour", size: str = "10 minutes", slide: str | None = None) -> DataFrame:
    """Counts and mean response time by window of event time; rows later than the watermark are dropped."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return stream.withWatermark("ts", late).groupBy(w.alias("w")).agg(F.count("*").alias("n"), F.avg("value").alias("mean_ms"))


def without_repeats(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def confirmed(queries: DataFrame, confirmations: DataFrame, within: str = "1 hour") -> DataFrame:
    """Queries joined to confirmations of the same user that follow within a time."""
    q = queries.withWatermark("ts", within).select("user_id", F.col("event_id").alias("query"), F.col("ts").alias("asked"))
    c = confirmations.withWatermark("ts", within).select(F.col("user_id").alias("_u"), F.col("event_id").alias("confirmation"), F.col("ts").alias("said"))
    return q.join(c, F.expr(f"user_id = _u AND said >= asked AND said <= asked + interval {within}")).drop("_u")


def looks(stream: DataFrame, quorum: int = 3, silence_ms: int | None = 86_400_000) -> DataFrame:
    """Votes of one user's successive patches (user_id, tile_id) add up until a tile has a quorum; state of a user who is
    silent for silence_ms of processing time goes. None: it stays, so that a bounded log comes to an end."""
    timeout = GroupStateTimeout.ProcessingTimeTimeout if silence_ms else GroupStateTimeout.NoTimeout

    def add(key, frames, state: GroupState):
        votes = dict(zip(*state.get, strict=True)) if state.exists else {}
        if state.hasTimedOut:
            state.remove()
            return
        for pdf in frames:
            for t in pdf["tile_id"]:
                votes[int(t)] = votes.get(int(t), 0) + 1
        best = max(sorted(votes), key=lambda t: votes[t])
        if votes[best] >= quorum:
            state.remove()
            yield pd.DataFrame({"user_id": [key[0]], "tile_id": [best], "votes": [votes[best]]})
        else:
            state.update((list(votes), list(votes.values())))
            if silence_ms:
                state.setTimeoutDuration(silence_ms)

    return stream.groupBy("user_id").applyInPandasWithState(add, "user_id long, tile_id long, votes long", "tiles array<long>, votes array<long>", "append", timeout)
