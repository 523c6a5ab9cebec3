"""Tiles, truth, keypoints, regions and the locator."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F
from tilelocate.operators import keypoint, measures, region, sampling, tiling
from tilelocate.plans import image_plan


def texture(seed=0, n=96):
    r = np.random.default_rng(seed)
    small = r.standard_normal((n // 6, n // 6))
    img = keypoint._gauss(np.kron(small, np.ones((6, 6))), 2.0)
    img = (img - img.min()) / (img.max() - img.min()) * 230 + 10
    return np.floor(img).astype(np.uint8)


@pytest.mark.parametrize("x, y, size, want", [(64, 64, 64, 1), (70, 64, 64, 2), (70, 70, 64, 4), (70, 70, 128, 9), (64, 64, 16, 1), (316, 316, 4, 1)])
def test_truth(spark, x, y, size, want):
    q = spark.createDataFrame([(0, 2, x, y, x + size, y + size)], "query_id long, image_id long, x0 long, y0 long, x1 long, y1 long")
    rows = tiling.overlapping(q, 64, F.lit(5), F.lit(5)).collect()
    assert len(rows) == want and sum(r["overlap"] for r in rows) == size * size


def test_edges(spark):
    i = spark.createDataFrame([(0, 331, 290)], "image_id long, width long, height long")
    n = {e: tiling.grid(i, 64, e).agg(F.count("*"), F.sum((F.col("x1") - F.col("x0")) * (F.col("y1") - F.col("y0")))).head() for e in ("drop", "keep", "pad")}
    assert tuple(n["drop"]) == (20, 20 * 4096) and tuple(n["keep"]) == (30, 331 * 290) and tuple(n["pad"]) == (30, 30 * 4096)
    assert tiling.grid(i, 512).count() == 0
    assert 64 * (8831 // 256) * (6964 // 256) == 58_752  # whole tiles of 256 in 64 images of the usual size


def test_draws_are_the_same_each_time(spark):
    a, b = (sampling.draw(spark, 5, 320, 320, 64).collect() for _ in range(2))
    assert a == b and len(a) == 1000 and {r["run"] for r in a} == set(range(10))
    mean = np.mean([r["x0"] for r in a])
    assert abs(mean - 128) < 10 and all(r["x1"] <= 320 for r in a)
    assert sampling.draw(spark, 5, 320, 320, 64, first_seed=100).collect() != a


def test_descriptors_keep_under_light_and_turn():
    img = texture().astype(float)
    a = keypoint.detect(img)
    assert len(a) > 5
    b = keypoint.detect(img * 0.9 + 20, contrast=2.7)
    assert [(x, y) for x, y, _ in a] == [(x, y) for x, y, _ in b]
    turned = np.rot90(img)
    assert len(keypoint.detect(turned, octaves=1)) == len(keypoint.detect(img, octaves=1))
    close = same = seen = 0
    for x, y, s in a:
        if 20 < x < 76 and 20 < y < 76:
            v = keypoint.describe(img, x, y, s, keypoint.orient(img, x, y, s))
            w = keypoint.describe(img * 0.9 + 20, x, y, s, keypoint.orient(img * 0.9 + 20, x, y, s))
            assert len(v) == 128 and abs(np.linalg.norm(v) - 1) < 1e-9 
            same += np.allclose(v, w, atol=1e-6)
            seen += 1
            tx, ty = y, img.shape[1] - 1 - x
            t = keypoint.describe(turned, tx, ty, s, keypoint.orient(turned, tx, ty, s))
            close += np.linalg.norm(v - t) < 0.1
    assert close >= 3 and same > 0.8 * seen
    assert len(keypoint.detect(img, extrema="max")) < len(a)
    assert keypoint.detect(np.full((64, 64), 100.0)) == []


def test_regions_stop_at_the_edges():
    """Two dark corners on opposite edges are two regions, in images of any side; nothing runs on into the next row."""
    for h, w in ((20, 30), (30, 20), (25, 25)):
        img = np.full((h, w), 200, np.uint8)
        img[5:9, :4] = img[4:8, -4:] = 20
        found = sorted(tuple(sorted(px.tolist())) for px in region.stable_regions(img, polarity="dark"))
        corner = lambda ys, xs: tuple(sorted(y * w + x for y in ys for x in xs))
        assert found == sorted([corner(range(5, 9), range(4)), corner(range(4, 8), range(w - 4, w))])


def test_regions_are_components_and_keep_under_light():
    img = texture(3)
    a = region.stable_regions(img, delta=8, min_area=12)
    assert a
    for px in a:
        px = set(px.tolist())
        seen, stack = set(), [next(iter(px))]
        while stack:
            p = stack.pop()
            if p in seen:
                continue
            seen.add(p)
            y, x = divmod(p, img.shape[1])
            stack += [q for q, ok in ((p - 1, x), (p + 1, x < img.shape[1] - 1), (p - img.shape[1], y), (p + img.shape[1], True)) if ok and q in px]
        assert seen == px  # in one piece
    b = region.stable_regions(img + 9, delta=8, min_area=12)
    assert sorted(sorted(p.tolist()) for p in a) == sorted(sorted(p.tolist()) for p in b)
    assert region.stable_regions(np.full((32, 32), 7, np.uint8)) == []


def test_one_dark_square():
    img = np.full((40, 40), 200, np.uint8)
    img[10:20, 5:15] = 50
    dark = region.stable_regions(img, min_area=12, polarity="dark")
    assert [len(p) for p in dark] == [100]


def test_locator_beats_chance(spark, sf):
    hits = image_plan.locate(spark, sf, image_plan.LocatorConfig(k=32))
    share = hits.agg(F.avg(F.col("correct").cast("double"))).head()[0]
    assert share > 0.8


def test_accuracy_counts_silence_as_failure(spark):
    q = spark.createDataFrame([(0, 0), (1, 0), (2, 1)], "query_id long, run long")
    hits = spark.createDataFrame([(0, 5, 1), (2, 6, 1), (2, 7, 2)], "query_id long, tile_id long, rank int")
    truth = spark.createDataFrame([(0, 5), (0, 6), (1, 5), (2, 7)], "query_id long, tile_id long")
    assert {r["run"]: r["accuracy"] for r in measures.accuracy(q, hits, truth).collect()} == {0: 0.5, 1: 0.0}
    assert {r["run"]: r["accuracy"] for r in measures.accuracy(q, hits, truth, n=2).collect()} == {0: 0.5, 1: 1.0}


def test_truth_size_bound(spark):
    for q in (16, 64, 128):
        d = sampling.draw(spark, 5, 320, 320, q)
        n = [r["count"] for r in tiling.overlapping(d, 64, F.lit(5), F.lit(5)).groupBy("query_id").count().collect()]
        assert max(n) <= (math.ceil((q - 1) / 64) + 1) ** 2 and abs(np.mean(n) - ((q - 1) / 64 + 1) ** 2) < 0.25


def test_cutting_blocks_equals_cutting_images(spark):
    r = np.random.default_rng(1)
    imgs = {0: r.integers(0, 256, (90, 131)).astype(np.uint8), 1: r.integers(0, 256, (64, 32)).astype(np.uint8)}
    images = spark.createDataFrame([(i, v.shape[1], v.shape[0], bytearray(v.tobytes())) for i, v in imgs.items()], "image_id long, width int, height int, pixels binary")
    areas = [(1, 0, 0, 0, 64, 64), (2, 0, 30, 20, 131, 90), (3, 0, 33, 31, 65, 63), (4, 1, 0, 0, 32, 64), (5, 0, 130, 89, 131, 90), (6, 1, 10, 10, 20, 64)]
    df = spark.createDataFrame(areas, "id long, image_id long, x0 long, y0 long, x1 long, y1 long")
    whole = {x["id"]: tuple(x) for x in tiling.tile_pixels(images, df).collect()}
    for side in (16, 32, 50):
        got = {x["id"]: tuple(x) for x in tiling.cut_blocks(tiling.to_blocks(images, side), df, side).collect()}
        assert got == whole
    over = spark.createDataFrame([(9, 1, 16, 48, 48, 80)], "id long, image_id long, x0 long, y0 long, x1 long, y1 long")
    img = np.frombuffer(tiling.cut_blocks(tiling.to_blocks(images, 32), over, 32).head()["pixels"], np.uint8).reshape(32, 32)
    assert (img[:16, :16] == imgs[1][48:, 16:]).all() and not img[16:].any() and not img[:, 16:].any()


def test_moments_in_the_kernel_equal_those_of_pixels(spark):
    from tilelocate.operators import moments

    img = texture(5, 72)
    tiles = spark.createDataFrame([(7, 0, 72, 72, bytearray(img.tobytes()))], "id long, image_id long, width int, height int, pixels binary")
    a = sorted(map(tuple, region.raw_moments(tiles).collect()))
    assert a and a == sorted(map(tuple, moments.raw_moments(region.extract(tiles)).collect()))


def test_locator_on_nothing_and_cascade_on_everything(spark):
    from tilelocate.operators.pipeline import Locator, LocatorConfig

    schema = "feature_id long, tile_id long, qvec array<long>"
    r = np.random.default_rng(2)
    ref = spark.createDataFrame([(i, i // 4, r.integers(-1000, 1000, 16).tolist()) for i in range(80)], schema)
    for config in (LocatorConfig(k=8), LocatorConfig(method="bow", k=8)):
        assert Locator(config).fit(ref.limit(0)).locate(ref).count() == 0
    plain = {x["query_id"] for x in Locator(LocatorConfig(k=8)).fit(ref).locate(ref).collect()}
    found = Locator(LocatorConfig(k=8, mode="cascade", shortlist=1)).fit(ref).locate(ref).collect()
    assert {x["query_id"] for x in found} == plain


def test_one_query_is_timed_at_a_time(spark):
    df = spark.createDataFrame([(1, 5), (1, 6), (2, 7)], "tile_id long, x long")
    rows = measures.timed(lambda q: q.select("x"), df, "tile_id", [1, 2], method="copy")
    assert [r[:3] for r in rows] == [(1, "copy", 2), (2, "copy", 1)] and all(r[3] > 0 for r in rows)
