"""Queries on pixels: tiles, overlap truth, keypoints, stable regions, and the four ways to locate a patch."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from ..operators import keypoint, measures, pipeline, region, sampling, tiling, vote
from ..operators.pipeline import Locator, LocatorConfig
from ..sources import carriers
from ..sources.tables import load, materialize
from . import sql as S
from .registry import query

SIDE, TILE, BLOCK = 320, 64, 128
#: Overlap truth and tiles on odd sizes, where the edge policy matters.
ODD_W, ODD_H = 331, 290


def images_of(spark, sf):
    """Image ids with sides; the pixels are 80 x 80 enlarged four times."""
    n = load(spark, sf, "embeddings").select(F.expr("vec_id div 100").alias("image_id")).distinct()
    return n.select("image_id", F.lit(SIDE).cast("long").alias("width"), F.lit(SIDE).cast("long").alias("height"))


def odd_images(spark, sf):
    return images_of(spark, sf).select("image_id", F.lit(ODD_W).cast("long").alias("width"), F.lit(ODD_H).cast("long").alias("height"))


IMAGES = "images AS (SELECT DISTINCT vec_id // 100 AS image_id FROM embeddings)"


def _grid_sql(w, h, t, edge):
    nx, ny = (w // t, h // t) if edge == "drop" else (-(-w // t), -(-h // t))
    x1, y1 = (f"least((tx + 1) * {t}, {w})", f"least((ty + 1) * {t}, {h})") if edge == "keep" else (f"(tx + 1) * {t}", f"(ty + 1) * {t}")
    return f"SELECT image_id * 1000000 + ty * 1000 + tx AS tile_id, image_id, tx, ty, tx * {t} AS x0, ty * {t} AS y0, {x1} AS x1, {y1} AS y1 FROM images, range({nx}) a(tx), range({ny}) b(ty)"


@query("q_tile_grid", S.with_(IMAGES) + _grid_sql(SIDE, SIDE, 64, "drop"))
def _(spark, sf):
    return tiling.grid(images_of(spark, sf), 64)


@query("q_tile_grid_2t", S.with_(IMAGES) + _grid_sql(SIDE, SIDE, 128, "drop"))
def _(spark, sf):
    return tiling.grid(images_of(spark, sf), 128)


_EDGES = ("drop", "keep", "pad")


@query("q_tile_edge_policy", S.with_(IMAGES) + " UNION ALL ".join(f"SELECT '{e}' AS edge, count(*) AS tiles, CAST(sum((x1 - x0) * (y1 - y0)) AS BIGINT) AS area FROM ({_grid_sql(ODD_W, ODD_H, 64, e)})" for e in _EDGES))
def _(spark, sf):
    out = None
    for e in _EDGES:
        one = tiling.grid(odd_images(spark, sf), 64, e).agg(F.lit(e).alias("edge"), F.count("*").alias("tiles"), F.sum((F.col("x1") - F.col("x0")) * (F.col("y1") - F.col("y0"))).cast("long").alias("area"))
        out = one if out is None else out.union(one)
    return out


@query("q_mosaic_extent", S.with_(IMAGES) + f"SELECT image_id, (image_id % 4) * {SIDE} AS gx, (image_id // 4) * {SIDE} AS gy FROM images")
def _(spark, sf):
    return tiling.place_images(images_of(spark, sf), 4).select("image_id", "gx", "gy")


@query("q_area", S.with_(IMAGES) + f"SELECT count(*) AS images, count(*) * {SIDE * SIDE} AS pixels, round(count(*) * {SIDE * SIDE} / 1e6, 6) AS km2, count(*) * {(SIDE // TILE) ** 2} AS tiles, CAST(1.0 AS DOUBLE) AS query_tile_ratio FROM images")
def _(spark, sf):
    i = images_of(spark, sf).agg(F.count("*").alias("images"), F.sum(F.col("width") * F.col("height")).alias("pixels"))
    return i.select("images", "pixels", F.round(F.col("pixels") / 1e6, 6).alias("km2"), (F.col("images") * (SIDE // TILE) ** 2).alias("tiles"), F.lit(1.0).alias("query_tile_ratio"))


def patches(spark, sf, size, first_seed=0):
    n = images_of(spark, sf).count()
    return sampling.draw(spark, n, SIDE, SIDE, size, first_seed=first_seed)


def _patches_sql(size):
    side = SIDE - size + 1
    return f"patches AS MATERIALIZED (SELECT query_id, run, seed, u % (SELECT count(*) FROM images) AS image_id, ux % {side} AS x0, uy % {side} AS y0, ux % {side} + {size} AS x1, uy % {side} + {size} AS y1 FROM draws)"


def truth_of(queries, tile):
    n = F.lit(SIDE // tile)
    return tiling.overlapping(queries, tile, n, n)


def _truth_sql(tile):
    """By comparing rectangles, every patch with every tile of its image."""
    return f"truth AS MATERIALIZED (SELECT p.query_id, t.tile_id, (least(p.x1, t.x1) - greatest(p.x0, t.x0)) * (least(p.y1, t.y1) - greatest(p.y0, t.y0)) AS overlap FROM patches p JOIN ({_grid_sql(SIDE, SIDE, tile, 'drop')}) t ON p.image_id = t.image_id AND p.x0 < t.x1 AND t.x0 < p.x1 AND p.y0 < t.y1 AND t.y0 < p.y1)"


_TRUTH = S.with_(IMAGES, S.draws(), _patches_sql(64), _truth_sql(64)) + "SELECT query_id, tile_id, overlap FROM truth"


@query("q_ground_truth", _TRUTH)
def _(spark, sf):
    return truth_of(patches(spark, sf, 64), 64)


@query("q_overlap_theta", _TRUTH)
def _(spark, sf):
    p = patches(spark, sf, 64).alias("p")
    t = tiling.grid(images_of(spark, sf), 64).alias("t")
    c = F.col
    on = (c("p.image_id") == c("t.image_id")) & (c("p.x0") < c("t.x1")) & (c("t.x0") < c("p.x1")) & (c("p.y0") < c("t.y1")) & (c("t.y0") < c("p.y1"))
    w = F.least(c("p.x1"), c("t.x1")) - F.greatest(c("p.x0"), c("t.x0"))
    h = F.least(c("p.y1"), c("t.y1")) - F.greatest(c("p.y0"), c("t.y0"))
    return p.join(t, on).select("query_id", "tile_id", (w * h).alias("overlap"))


_GT = [(q, t) for q in (16, 32, 64, 128) for t in (64, 128)]


@query("q_gt_size", " UNION ALL ".join(f"SELECT * FROM ({S.with_(IMAGES, S.draws(), _patches_sql(q), _truth_sql(t))} SELECT CAST({q} AS INTEGER) AS query_side, CAST({t} AS INTEGER) AS tile_side, CAST({(-(-(q - 1) // t) + 1) ** 2} AS INTEGER) AS bound, max(n) AS largest, round(avg(n), 6) AS mean_size FROM (SELECT query_id, count(*) AS n FROM truth GROUP BY query_id))" for q, t in _GT))
def _(spark, sf):
    out = None
    for q, t in _GT:
        n = truth_of(patches(spark, sf, q), t).groupBy("query_id").agg(F.count("*").alias("n"))
        one = n.agg(F.lit(q).alias("query_side"), F.lit(t).alias("tile_side"), F.lit((-(-(q - 1) // t) + 1) ** 2).alias("bound"), F.max("n").alias("largest"), F.round(F.avg("n"), 6).alias("mean_size"))
        out = one if out is None else out.union(one)
    return out


@query("q_grid_keypoints", S.with_(IMAGES) + f"SELECT image_id, tile_id, CAST(gx AS DOUBLE) AS x, CAST(gy AS DOUBLE) AS y FROM ({_grid_sql(SIDE, SIDE, 128, 'drop')}), range(8, 128, 16) a(gx), range(8, 128, 16) b(gy)")
def _(spark, sf):
    return keypoint.extract(reference(spark, sf, 128), detector="grid", step=16).select("image_id", "tile_id", "x", "y")


def pixels(spark, sf):
    return tiling.assemble(carriers.raster_blocks(spark, sf))


def blocks(spark, sf):
    """The images in blocks, written once."""
    return materialize(tiling.to_blocks(pixels(spark, sf), BLOCK), "blocks")


def areas(spark, sf, tile):
    return tiling.grid(images_of(spark, sf), tile).withColumnRenamed("tile_id", "id")


def reference(spark, sf, tile):
    return tiling.cut_blocks(tiling.to_blocks(pixels(spark, sf), BLOCK), areas(spark, sf, tile), BLOCK)


@query("q_raster", None)
def _(spark, sf):
    return pixels(spark, sf).select("image_id", "width", "height", F.sha2("pixels", 256).alias("digest"))


@query("q_keypoints")
def _(spark, sf):
    return keypoint.extract(reference(spark, sf, TILE)).drop("vec")


@query("q_keypoint_dims")
def _(spark, sf):
    k = keypoint.extract(reference(spark, sf, TILE))
    norm = F.sqrt(F.aggregate("vec", F.lit(0.0), lambda s, x: s + x * x))
    return k.groupBy(F.size("vec").alias("dimensions")).agg(F.count("*").alias("features"), F.round(F.avg(norm), 6).alias("mean_length"))


@query("q_regions")
def _(spark, sf):
    px = region.extract(reference(spark, sf, 128))
    return px.groupBy("image_id", "tile_id", "region_id").agg(F.count("*").alias("area"))


@query("q_feature_ratio")
def _(spark, sf):
    """Keypoints and regions a tile: the second are fewer."""
    tiles = materialize(reference(spark, sf, TILE), "tiles")
    k = keypoint.extract(tiles).groupBy("tile_id").agg(F.count("*").alias("keypoints"))
    r = region.extract(tiles).groupBy("tile_id").agg(F.countDistinct("region_id").alias("regions"))
    both = tiles.select(F.col("id").alias("tile_id")).join(k, "tile_id", "left").join(r, "tile_id", "left").fillna(0)
    return both.agg(F.count("*").alias("tiles"), F.sum("keypoints").alias("keypoints"), F.sum("regions").alias("regions"))


def locate(spark, sf, config: LocatorConfig, tile: int = TILE, size: int = TILE):
    """query_id, run, tile_id, correct for all drawn patches."""
    kept, q = blocks(spark, sf), patches(spark, sf, size)
    tiles = materialize(tiling.cut_blocks(kept, areas(spark, sf, tile), BLOCK), "tiles")
    cut = materialize(tiling.cut_blocks(kept, q.withColumnRenamed("query_id", "id"), BLOCK), "patches")
    top = Locator(config).fit(pipeline.features(tiles, config.feature)).locate(pipeline.features(cut, config.feature))
    truth = truth_of(q, tile).select("query_id", "tile_id").withColumn("_t", F.lit(True))
    out = q.select("query_id", "run").join(top.select("query_id", "tile_id"), "query_id", "left").join(truth, ["query_id", "tile_id"], "left")
    return out.select("query_id", "run", "tile_id", F.coalesce("_t", F.lit(False)).alias("correct"))


METHODS = ("mih", "bow")


def set_sizes(images: int) -> list[int]:
    """1, 2, 4 .. images, and all of them."""
    return [s for s in (1 << k for k in range(7)) if s < images] + [images]


def _image(tile_id: str):
    return F.expr(f"{tile_id} div 1000000")


def _within(locator: Locator, asked, images: list[int], images_all: int):
    """query_id, images, tile_id: answers among the tiles of the first so many images."""
    out = None
    votes = materialize(locator.votes(asked), "votes") if locator.config.method == "mih" else None
    for n in images:
        if votes is not None:
            one = vote.rank_top(votes.where(_image("tile_id") < n))
        else:
            tiles = None if n == images_all else locator.hist.select("tile_id").distinct().where(_image("tile_id") < n)
            one = locator.by_histogram(asked, 1, tiles)
        one = one.select(F.lit(n).alias("images"), "query_id", "tile_id")
        out = one if out is None else out.unionByName(one)
    return out


def grid_experiment(spark, sf, feature: str, sides: list[tuple[int, int]], nested: bool, **options):
    """Accuracy and cost of feature with both methods for (query side, tile side): tile_side, query_side, method, images,
    queries, answered, mean_accuracy and sd_accuracy over runs, mean_features of a query and mean_work. nested: among the
    first 1, 2, 4 .. images, with the patches that lie in them; else among all. Patches are the same for all methods."""
    kept, total = blocks(spark, sf), images_of(spark, sf).count()
    images, out, asked = set_sizes(total) if nested else [total], None, {}
    for size in dict.fromkeys(q for q, _ in sides):
        cut = tiling.cut_blocks(kept, patches(spark, sf, size).withColumnRenamed("query_id", "id"), BLOCK)
        asked[size] = materialize(pipeline.features(materialize(cut, "patches"), feature), "asked")
    for tile in dict.fromkeys(t for _, t in sides):
        ref = materialize(pipeline.features(materialize(tiling.cut_blocks(kept, areas(spark, sf, tile), BLOCK), "tiles"), feature), "reference")
        for method in options.get("methods", METHODS):
            locator = Locator(LocatorConfig(feature=feature, method=method, k=64, **{k: v for k, v in options.items() if k != "methods"})).fit(ref)
            for size in [q for q, t in sides if t == tile]:
                q = patches(spark, sf, size)
                cost = locator.work(asked[size]).join(measures.feature_counts(asked[size], "tile_id").withColumnRenamed("tile_id", "query_id"), "query_id", "full")
                truth = truth_of(q, tile).select("query_id", "tile_id").withColumn("_t", F.lit(1))
                top = _within(locator, asked[size], images, total).join(truth, ["query_id", "tile_id"], "left")
                sets = q.select("query_id", "run", "image_id").crossJoin(F.broadcast(spark.createDataFrame([(n,) for n in images], "images int"))).where("image_id < images")
                each = sets.join(top, ["images", "query_id"], "left").join(cost, "query_id", "left")
                by_run = each.groupBy("images", "run").agg(F.count("*").alias("n"), F.count("tile_id").alias("a"), F.avg(F.coalesce("_t", F.lit(0))).alias("accuracy"), F.sum(F.coalesce("features", F.lit(0))).alias("f"), F.sum(F.coalesce("work", F.lit(0))).alias("w"))
                one = by_run.groupBy("images").agg(
                    F.sum("n").alias("queries"), F.sum("a").alias("answered"), F.round(F.avg("accuracy"), 6).alias("mean_accuracy"), F.round(F.stddev_samp("accuracy"), 6).alias("sd_accuracy"),
                    F.round(F.sum("f") / F.sum("n"), 6).alias("mean_features"), F.round(F.sum("w") / F.sum("n"), 6).alias("mean_work"),
                )
                one = one.select(F.lit(tile).alias("tile_side"), F.lit(size).alias("query_side"), F.lit(method).alias("method"), "*")
                out = one if out is None else out.unionByName(one)
    return out


#: (query side, tile side): equal ones, and queries that are smaller or larger than tiles.
EQUAL = [(64, 64), (128, 128)]
MIXED = [(q, t) for t in (64, 128) for q in (32, 64, 128)]

for _name, _feature, _sides, _nested in (("q_r_w1_acc", "keypoint", EQUAL, True), ("q_r_w3_acc", "shape", EQUAL, True), ("q_r_w5_acc", "keypoint", MIXED, False), ("q_r_w7_acc", "shape", MIXED, False)):

    @query(_name)
    def _(spark, sf, feature=_feature, sides=_sides, nested=_nested):
        return grid_experiment(spark, sf, feature, sides, nested)


@query("q_r_grid_baseline")
def _(spark, sf):
    """Dense-grid descriptors of tiles, located by both methods, against salient ones."""
    out = None
    kept, q = blocks(spark, sf), patches(spark, sf, TILE)
    tiles = materialize(tiling.cut_blocks(kept, areas(spark, sf, TILE), BLOCK), "tiles")
    cut = materialize(tiling.cut_blocks(kept, q.withColumnRenamed("query_id", "id"), BLOCK), "patches")
    truth = truth_of(q, TILE).select("query_id", "tile_id").withColumn("_t", F.lit(1))
    for detector in ("saliency", "grid"):
        ref, asked = (materialize(pipeline.features(x, "keypoint", detector=detector), "points") for x in (tiles, cut))
        for method in METHODS:
            top = Locator(LocatorConfig(method=method, k=64)).fit(ref).locate(asked)
            each = q.select("query_id").join(top.select("query_id", "tile_id"), "query_id", "left").join(truth, ["query_id", "tile_id"], "left")
            one = each.agg(F.lit(detector).alias("detector"), F.lit(method).alias("method"), F.count("*").alias("queries"), F.round(F.avg(F.coalesce("_t", F.lit(0))), 6).alias("accuracy"))
            out = one if out is None else out.unionByName(one)
    return out


@query("q_r_ablation")
def _(spark, sf):
    """Keypoint hashing and histograms at side 64 with one choice changed at a time: centre, radius, bits, chunks, votes,
    metric, lookup, cascade."""
    base = LocatorConfig(k=64)
    changes = {
        "base": {}, "uncentered": {"centered": False}, "radius 2": {"radius": 2}, "radius 10": {"radius": 10}, "bits 32": {"bits": 32, "chunks": 2, "radius": 3},
        "chunks of 32 bits": {"chunks": 2, "span": 2, "radius": 3}, "unit match": {"unit": "match"}, "unit weighted": {"unit": "weighted"}, "cascade": {"mode": "cascade"},
        **{f"bow {m}": {"method": "bow", "metric": m} for m in ("l1", "l2", "cosine", "intersect", "chi2")}, "bow approx": {"method": "bow", "lookup": "approx"},
    }
    kept, q = blocks(spark, sf), patches(spark, sf, TILE)
    tiles = materialize(tiling.cut_blocks(kept, areas(spark, sf, TILE), BLOCK), "tiles")
    cut = materialize(tiling.cut_blocks(kept, q.withColumnRenamed("query_id", "id"), BLOCK), "patches")
    ref, asked = (materialize(pipeline.features(x, "keypoint"), "points") for x in (tiles, cut))
    truth, out = truth_of(q, TILE).select("query_id", "tile_id").withColumn("_t", F.lit(1)), None
    for name, change in changes.items():
        top = Locator(replace(base, **change)).fit(ref).locate(asked)
        each = q.select("query_id").join(top.select("query_id", "tile_id"), "query_id", "left").join(truth, ["query_id", "tile_id"], "left")
        one = each.agg(F.lit(name).alias("setting"), F.count("*").alias("queries"), F.round(F.avg(F.coalesce("_t", F.lit(0))), 6).alias("accuracy"))
        out = one if out is None else out.unionByName(one)
    return out


def response_times(spark, sf, per_config: int = 5, tile: int = TILE, size: int = TILE):
    """query_id, feature, method, features, ms: the time from one patch's features to its answer against what fit has
    written, for the first per_config patches, one at a time; the first run of each configuration only warms up."""
    kept, q = blocks(spark, sf), patches(spark, sf, size)
    tiles = materialize(tiling.cut_blocks(kept, areas(spark, sf, tile), BLOCK), "tiles")
    cut = materialize(tiling.cut_blocks(kept, q.where(F.col("query_id") < per_config).withColumnRenamed("query_id", "id"), BLOCK), "patches")
    rows = []
    for feature in ("keypoint", "shape"):
        ref, asked = (materialize(pipeline.features(x, feature), "points") for x in (tiles, cut))
        for method in METHODS:
            locator = Locator(LocatorConfig(feature=feature, method=method, k=64)).fit(ref)
            ids = [r["tile_id"] for r in asked.select("tile_id").distinct().orderBy("tile_id").collect()]
            rows += measures.timed(locator.locate, asked, "tile_id", ids, feature=feature, method=method)
    return spark.createDataFrame(rows, "query_id long, feature string, method string, features long, ms double")


@query("q_r_response")
def _(spark, sf):
    return measures.response_stats(response_times(spark, sf).withColumn("config", F.concat_ws("-", "feature", "method")), "config", "ms")


for _name, _feature, _method in (("q_locate_kbow", "keypoint", "bow"), ("q_locate_kmih", "keypoint", "mih"), ("q_locate_sbow", "shape", "bow"), ("q_locate_smih", "shape", "mih")):

    @query(_name)
    def _(spark, sf, feature=_feature, method=_method):
        return locate(spark, sf, LocatorConfig(feature=feature, method=method, k=64))


@query("q_locate_cascade")
def _(spark, sf):
    return locate(spark, sf, LocatorConfig(mode="cascade", k=64))


@query("q_r_experiment")
def _(spark, sf):
    """Accuracy of keypoint hashing by query side on the pixel carrier."""
    found = grid_experiment(spark, sf, "keypoint", [(q, TILE) for q in (16, 32, 64, 128)], False, methods=("mih",))
    return found.select("query_side", "queries", F.col("mean_accuracy").alias("accuracy"))


@query("q_gt_accuracy_oracle", S.with_(IMAGES, S.draws(), _patches_sql(64), _truth_sql(64)) + "SELECT run, count(*) AS queries, count(t.query_id) AS hits, round(count(t.query_id) / count(*), 6) AS accuracy FROM patches p LEFT JOIN truth t ON t.query_id = p.query_id AND t.tile_id = p.image_id * 1000000 + least(p.y0 // 64, 4) * 1000 + least(p.x0 // 64, 4) GROUP BY run")
def _(spark, sf):
    """The accuracy measure itself, on answers that name the tile of a patch's corner: always right."""
    q = patches(spark, sf, 64)
    own = F.col("image_id") * 1_000_000 + F.least(F.expr("y0 div 64"), F.lit(4)) * 1000 + F.least(F.expr("x0 div 64"), F.lit(4))
    return measures.accuracy(q.select("query_id", "run"), q.select("query_id", own.alias("tile_id"), F.lit(1).alias("rank")), truth_of(q, 64))
