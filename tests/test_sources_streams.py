"""Sources, sinks, streams."""

import pytest
from pyspark.sql import functions as F
from tilelocate.operators import mih
from tilelocate.sources import patches, tables
from tilelocate.streaming import locate


@pytest.mark.parametrize("kind", ["csv", "json", "orc", "parquet"])
def test_round_trip(spark, sf, tmp_path, kind):
    df = tables.load(spark, sf, "nation")
    df.write.format(kind).option("header", True).save(str(tmp_path / kind))
    back = spark.read.format(kind).schema(df.schema).option("header", True).load(str(tmp_path / kind))
    assert sorted(back.collect()) == sorted(df.select(*back.columns).collect())


def test_index_folders_and_buckets(spark, tmp_path):
    codes = spark.createDataFrame([(i, i // 2, [i, 2 * i, 3, 4]) for i in range(20)], "feature_id long, tile_id long, code array<int>")
    index = mih.build(codes)
    tables.write_index(index, str(tmp_path / "index"))
    back = spark.read.parquet(str(tmp_path / "index"))
    assert back.count() == 80
    plan = back.where("chunk_no = 1 and bucket = 4")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(chunk_no" in plan and "EqualTo(bucket,4)" in plan
    spark.sql("DROP TABLE IF EXISTS tl_index")
    tables.write_bucketed(index, "tl_index", 4)
    assert spark.table("tl_index").count() == 80
    spark.sql("DROP TABLE tl_index")


def test_patch_source_equals_the_drawing(spark):
    from tilelocate.operators import sampling

    patches.register(spark)
    a = spark.read.format("patches").options(images="5", width="320", height="320", size="64").load()
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, sampling.draw(spark, 5, 320, 320, 64).select(*a.columns).collect()))


def test_images(spark, tmp_path):
    import struct
    import zlib

    def png(path, grey):
        raw = b"".join(b"\0" + bytes(row) for row in grey)
        chunk = lambda t, d: struct.pack(">I", len(d)) + t + d + struct.pack(">I", zlib.crc32(t + d))
        path.write_bytes(b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", struct.pack(">IIBBBBB", len(grey[0]), len(grey), 8, 0, 0, 0, 0)) + chunk(b"IDAT", zlib.compress(raw)) + chunk(b"IEND", b""))

    png(tmp_path / "a.png", [[0, 10, 20], [30, 40, 50]])
    r = tables.read_images(spark, str(tmp_path)).head()
    assert (r["image_id"], r["width"], r["height"]) == (0, 3, 2) and list(r["pixels"]) == [0, 10, 20, 30, 40, 50]
    (tmp_path / "b.jp2").write_bytes(b"x")
    with pytest.raises(ValueError, match="JPEG-2000"):
        tables.read_images(spark, str(tmp_path))


def stream_of(spark, tmp_path, parts, schema):
    for i, rows in enumerate(parts):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        for f in (tmp_path / "in").glob("part-*"):
            if not f.name.startswith("part-0_"):
                f.rename(tmp_path / "in" / f"part-0_{i}_{f.name}")
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))


def test_looks_add_up_to_a_quorum(spark, tmp_path):
    s = stream_of(spark, tmp_path, [[(1, 5), (1, 6), (2, 9)], [(1, 5), (2, 9)], [(1, 5), (2, 8)]], "user_id long, tile_id long")
    q = locate.looks(s).writeStream.format("memory").queryName("looks").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert [tuple(r) for r in spark.table("looks").collect()] == [(1, 5, 3)]


def test_late_rows_and_repeats(spark, tmp_path):
    day = "2024-01-01 "
    rows = [[(1, day + "10:00:00", 1.0), (2, day + "15:00:00", 3.0)], [(3, day + "15:01:00", 5.0), (3, day + "15:01:00", 5.0)], [(4, day + "10:01:00", 9.0)], [(5, day + "23:00:00", 1.0)], [(6, day + "23:00:01", 1.0)]]
    s = stream_of(spark, tmp_path, rows, "event_id long, at string, value double").withColumn("ts", F.to_timestamp("at"))
    q = locate.response_windows(s).writeStream.format("memory").queryName("late").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert {r["w"]["start"].hour: r["n"] for r in spark.table("late").collect()} == {10: 1, 15: 3}  # the late one is gone
    q = locate.without_repeats(s).writeStream.format("memory").queryName("once").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert sorted(r["event_id"] for r in spark.table("once").collect()).count(3) == 1


def test_confirmations(spark, tmp_path):
    day = "2024-01-01 "
    s = stream_of(spark, tmp_path, [[(1, 1, day + "10:00:00", "q"), (2, 1, day + "10:30:00", "c"), (3, 1, day + "12:30:00", "c")]], "event_id long, user_id long, at string, kind string").withColumn("ts", F.to_timestamp("at"))
    q = locate.confirmed(s.where("kind = 'q'"), s.where("kind = 'c'")).writeStream.format("memory").queryName("confirmed").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert [(r["query"], r["confirmation"]) for r in spark.table("confirmed").collect()] == [(1, 2)]
