"""Regions that stay stable over grey thresholds, and their pixels. One tile at a time in numpy."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from .moments import ORDERS


def stable_regions(img: np.ndarray, delta: int = 8, min_area: int = 12, max_area: float = 0.25, max_variation: float = 0.5, polarity: str = "both") -> list[np.ndarray]:
    """Flat pixel indices of each region. Pixels are added from dark to bright (and the other way); components are
    joined 4-connected, and a component is kept where its growth over the next delta grey levels, relative to its area,
    is a local minimum along its branch and at most max_variation. Adding a constant to all pixels changes nothing."""
    out = []
    for bright in {"dark": (False,), "bright": (True,), "both": (False, True)}[polarity]:
        out += _one_way(255 - img if bright else img, delta, min_area, max_area * img.size, max_variation)
    return out


def _one_way(img: np.ndarray, delta: int, min_area: int, max_area: float, max_variation: float) -> list[np.ndarray]:
    h, w = img.shape
    wide = w + 2  # a frame of pixels that are never added stands around the image
    flat = img.ravel().astype(int)
    placed = np.argsort(flat, kind="stable")
    order = (placed + 2 * (placed // w) + wide + 1).tolist()
    size = (h + 2) * wide
    up = [-1] * size  # union-find
    node = [-1] * size  # tree node of a component's root; nodes are numbered as their pixels are added
    level, area, parent, first = flat[placed].tolist(), [1] * len(order), [-1] * len(order), order.copy()
    head, tail, link = list(range(size)), list(range(size)), [-1] * size  # pixels of a component as a list

    for n, p in enumerate(order):
        g = level[n]
        up[p] = p
        node[p] = n
        for q in (p - 1, p + 1, p - wide, p + wide):
            b = up[q]
            if b < 0:
                continue
            a = p
            while up[a] != a:
                up[a] = a = up[up[a]]
            while up[b] != b:
                up[b] = b = up[up[b]]
            if a == b:
                continue
            na, nb = node[a], node[b]
            if level[nb] == g:  # the same flat zone: one node
                parent[na] = nb
                area[nb] += area[na]
                keep = nb
            else:
                parent[nb] = na
                area[na] += area[nb]
                keep = na
            up[b] = a
            link[tail[b]] = head[a]  # the older pixels come first
            head[a] = head[b]
            node[a] = keep
            first[keep] = head[a]
    # nodes that stand for a component at a level: those whose parent has another level
    real = [i for i in range(len(level)) if parent[i] < 0 or level[parent[i]] != level[i]]

    def above(i):
        j = parent[i]
        while j >= 0 and parent[j] >= 0 and level[parent[j]] == level[j]:
            j = parent[j]
        return j

    over = {i: above(i) for i in real}
    largest: dict[int, int] = {}
    for i in real:
        j = over[i]
        if j >= 0 and area[i] > area[largest.get(j, i)] - (j not in largest):
            largest[j] = i
    variation = {}
    for i in real:
        hi = i
        while over[hi] >= 0 and level[over[hi]] <= level[i] + delta:
            hi = over[hi]
        variation[i] = (area[hi] - area[i]) / area[i]
    out = []
    for i in real:
        if not (min_area <= area[i] <= max_area) or variation[i] > max_variation:
            continue
        j, k = over[i], largest.get(i, -1)
        if (j < 0 or variation[i] < variation[j] or area[j] > max_area) and (k < 0 or variation[i] <= variation[k]):
            px, at = [], first[i]
            while len(px) < area[i]:
                px.append(at)
                at = link[at]
            px = np.array(px)
            out.append((px // wide - 1) * w + px % wide - 1)
    return out


#: Room for numbers of regions within a tile's id.
PER_TILE = 1 << 20


def _found(pdf: pd.DataFrame, options: dict):
    """(region_id, tile row, x, y) of every region, from the region's own corner."""
    for r in pdf.itertuples(index=False):
        img = np.frombuffer(r.pixels, np.uint8).reshape(r.height, r.width)
        for n, px in enumerate(stable_regions(img, **options)):
            if n >= PER_TILE:
                raise ValueError(f"tile {r.id} has more than {PER_TILE} regions")
            y, x = np.divmod(px, r.width)
            yield r.id * PER_TILE + n, r, x - x.min(), y - y.min()


def extract(tiles: DataFrame, **options) -> DataFrame:
    """tiles (id, image_id, width, height, pixels) -> region_id, tile_id, image_id, x, y, w: one row for each pixel of a
    region, from the region's own corner."""

    def run(batches):
        for pdf in batches:
            parts = [pd.DataFrame({"region_id": i, "tile_id": r.id, "image_id": r.image_id, "x": x, "y": y, "w": 1}) for i, r, x, y in _found(pdf, options)]
            yield pd.concat(parts) if parts else pd.DataFrame({c: pd.Series(dtype="int64") for c in ("region_id", "tile_id", "image_id", "x", "y", "w")})

    return tiles.mapInPandas(run, "region_id long, tile_id long, image_id long, x long, y long, w long")


def raw_moments(tiles: DataFrame, **options) -> DataFrame:
    """region_id, m00 .. m30: the sums of ``moments.raw_moments`` of each region, taken where its pixels are found, so
    that ten numbers leave the kernel and not the pixels."""
    names = [f"m{j}{i}" for j, i in ORDERS]

    def run(batches):
        for pdf in batches:
            rows = [(i, *(int((x**a * y**b).sum()) for a, b in ORDERS)) for i, _, x, y in _found(pdf, options)]
            yield pd.DataFrame(rows, columns=["region_id", *names]).astype("int64")

    return tiles.mapInPandas(run, ", ".join(f"{c} long" for c in ("region_id", *names)))
