"""Cutting images into tiles, and the arithmetic of patches and tiles."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def grid(images: DataFrame, tile: int, edge: str = "drop") -> DataFrame:
    """images (image_id, width, height) -> tile_id, image_id, tx, ty, x0, y0, x1, y1 (half open). drop: whole tiles
    only; keep: cut at the border; pad: whole squares over it. tile_id = image_id * 10^6 + ty * 1000 + tx."""
    count = (lambda side: F.expr(f"{side} div {tile}")) if edge == "drop" else (lambda side: F.expr(f"({side} + {tile - 1}) div {tile}"))
    cells = images.withColumn("_nx", count("width").cast("int")).withColumn("_ny", count("height").cast("int")).where("_nx > 0 and _ny > 0")
    cells = cells.withColumn("_nx", F.when(F.greatest("_nx", "_ny") > 1000, F.raise_error(F.lit("more than 1000 tiles a side"))).otherwise(F.col("_nx")))
    cells = cells.withColumn("ty", F.explode(F.sequence(F.lit(0), F.col("_ny") - 1))).withColumn("tx", F.explode(F.sequence(F.lit(0), F.col("_nx") - 1)))
    x0, y0 = F.col("tx") * tile, F.col("ty") * tile
    x1, y1 = x0 + tile, y0 + tile
    if edge == "keep":
        x1, y1 = F.least(x1, F.col("width").cast("int")), F.least(y1, F.col("height").cast("int"))
    return cells.select((F.col("image_id") * 1_000_000 + F.col("ty") * 1000 + F.col("tx")).alias("tile_id"), "image_id", "tx", "ty", x0.alias("x0"), y0.alias("y0"), x1.alias("x1"), y1.alias("y1"))


def place_images(images: DataFrame, columns: int) -> DataFrame:
    """Adds gx, gy: the image's corner in a mosaic of equal images, row by row."""
    return images.withColumn("gx", (F.col("image_id") % columns) * F.col("width")).withColumn("gy", F.expr(f"image_id div {columns}") * F.col("height"))


def overlapping(queries: DataFrame, tile: int, nx: Column, ny: Column) -> DataFrame:
    """query_id, tile_id, overlap: tiles with an area in common, enumerated by division; nx, ny tiles in an image."""
    q = queries.withColumn("_xs", F.sequence(F.expr(f"x0 div {tile}"), F.expr(f"(x1 - 1) div {tile}"))).withColumn("_ys", F.sequence(F.expr(f"y0 div {tile}"), F.expr(f"(y1 - 1) div {tile}")))
    q = q.withColumn("tx", F.explode("_xs")).withColumn("ty", F.explode("_ys")).where((F.col("tx") < nx) & (F.col("ty") < ny))
    w = F.least(F.col("x1"), (F.col("tx") + 1) * tile) - F.greatest(F.col("x0"), F.col("tx") * tile)
    h = F.least(F.col("y1"), (F.col("ty") + 1) * tile) - F.greatest(F.col("y0"), F.col("ty") * tile)
    return q.select("query_id", (F.col("image_id") * 1_000_000 + F.col("ty") * 1000 + F.col("tx")).cast("long").alias("tile_id"), (w * h).cast("long").alias("overlap"))


def assemble(blocks: DataFrame, upscale: int = 4) -> DataFrame:
    """image_id, width, height, pixels (binary, row by row): blocks of a small image put together and enlarged
    bilinearly."""
    import numpy as np

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        side = 8
        img = np.zeros((side * (int(pdf["by"].max()) + 1), side * (int(pdf["bx"].max()) + 1)))
        for bx, by, grey in zip(pdf["bx"], pdf["by"], pdf["grey"], strict=True):
            img[by * side : by * side + side, bx * side : bx * side + side] = np.asarray(grey).reshape(side, side)
        for axis in (0, 1):
            n = img.shape[axis]
            at = np.clip((np.arange(n * upscale) + 0.5) / upscale - 0.5, 0, n - 1)
            lo = np.minimum(at.astype(int), n - 2)
            f = (at - lo).reshape((-1, 1) if axis == 0 else (1, -1))
            img = np.take(img, lo, axis) * (1 - f) + np.take(img, lo + 1, axis) * f
        out = np.floor(img + 0.5).astype(np.uint8)
        return pd.DataFrame({"image_id": [pdf["image_id"].iloc[0]], "width": [out.shape[1]], "height": [out.shape[0]], "pixels": [out.tobytes()]})

    return blocks.groupBy("image_id").applyInPandas(one, "image_id long, width int, height int, pixels binary")


def tile_pixels(images: DataFrame, areas: DataFrame) -> DataFrame:
    """areas (id, image_id, x0, y0, x1, y1) -> id, image_id, width, height, pixels: the cut-outs."""

    def cut(batches):
        import numpy as np

        for pdf in batches:
            rows = []
            for r in pdf.itertuples(index=False):
                img = np.frombuffer(r.pixels, np.uint8).reshape(r.height, r.width)
                part = img[r.y0 : r.y1, r.x0 : r.x1]
                rows.append((r.id, r.image_id, part.shape[1], part.shape[0], np.ascontiguousarray(part).tobytes()))
            yield pd.DataFrame(rows, columns=["id", "image_id", "width", "height", "pixels"])

    joined = areas.select("id", "image_id", "x0", "y0", "x1", "y1").join(images, "image_id")
    return joined.mapInPandas(cut, "id long, image_id long, width int, height int, pixels binary")


def to_blocks(images: DataFrame, side: int = 256) -> DataFrame:
    """images (image_id, width, height, pixels) -> image_id, bx, by, width, height, pixels: squares of side, smaller at
    the right and lower border. Large images are kept so, and never sent whole."""

    def cut(batches):
        import numpy as np

        for pdf in batches:
            for r in pdf.itertuples(index=False):
                img, rows = np.frombuffer(r.pixels, np.uint8).reshape(r.height, r.width), []
                for y in range(0, r.height, side):
                    for x in range(0, r.width, side):
                        part = img[y : y + side, x : x + side]
                        rows.append((r.image_id, x // side, y // side, part.shape[1], part.shape[0], np.ascontiguousarray(part).tobytes()))
                yield pd.DataFrame(rows, columns=["image_id", "bx", "by", "width", "height", "pixels"])

    return images.select("image_id", "width", "height", "pixels").mapInPandas(cut, "image_id long, bx int, by int, width int, height int, pixels binary")


def cut_blocks(blocks: DataFrame, areas: DataFrame, side: int = 256) -> DataFrame:
    """areas (id, image_id, x0, y0, x1, y1) -> id, image_id, width, height, pixels, as ``tile_pixels`` on whole images.

    An area meets the blocks that it touches by an equi-join on their places; a block gives each area only the piece
    that it shares with it, and the pieces meet by area. An area over the image's border has zeros there; one without
    any block gives no row."""
    places = lambda lo, hi: F.explode(F.sequence(F.expr(f"cast({lo} div {side} as int)"), F.expr(f"cast(({hi} - 1) div {side} as int)")))
    touched = areas.select("id", "image_id", "x0", "y0", "x1", "y1", places("x0", "x1").alias("bx")).select("*", places("y0", "y1").alias("by"))

    def cut(batches):
        import numpy as np

        for pdf in batches:
            rows = []
            for r in pdf.itertuples(index=False):
                img = np.frombuffer(r.pixels, np.uint8).reshape(r.height, r.width)
                left, upper = r.bx * side, r.by * side
                part = img[max(r.y0 - upper, 0) : r.y1 - upper, max(r.x0 - left, 0) : r.x1 - left]
                if part.size:
                    rows.append((r.id, r.image_id, r.x1 - r.x0, r.y1 - r.y0, max(left - r.x0, 0), max(upper - r.y0, 0), part.shape[1], np.ascontiguousarray(part).tobytes()))
            yield pd.DataFrame(rows, columns=["id", "image_id", "width", "height", "px", "py", "pw", "pixels"])

    pieces = touched.join(blocks, ["image_id", "bx", "by"]).mapInPandas(cut, "id long, image_id long, width int, height int, px int, py int, pw int, pixels binary")

    def put(pdf: pd.DataFrame) -> pd.DataFrame:
        import numpy as np

        r = pdf.iloc[0]
        img = np.zeros((r["height"], r["width"]), np.uint8)
        for x, y, w, data in zip(pdf["px"], pdf["py"], pdf["pw"], pdf["pixels"], strict=True):
            part = np.frombuffer(data, np.uint8).reshape(-1, w)
            img[y : y + part.shape[0], x : x + w] = part
        return pd.DataFrame({"id": [r["id"]], "image_id": [r["image_id"]], "width": [r["width"]], "height": [r["height"]], "pixels": [img.tobytes()]})

    return pieces.groupBy("id", "image_id").applyInPandas(put, "id long, image_id long, width int, height int, pixels binary")
