"""Local keypoint descriptors of tiles: saliency by differences of Gaussians or a dense grid, dominant orientation,
cells of gradient histograms. Pixel work is numpy, one tile at a time within an Arrow batch."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

SIGMA0, SCALES = 1.6, 3
#: Room for numbers of features within a tile's id.
PER_TILE = 1 << 20
SCHEMA = "feature_id long, tile_id long, image_id long, x double, y double, sigma double, angle double, vec array<double>"


def _gauss(img: np.ndarray, sigma: float) -> np.ndarray:
    r = max(1, int(3 * sigma + 0.5))
    k = np.exp(-0.5 * (np.arange(-r, r + 1) / sigma) ** 2)
    k /= k.sum()
    padded = np.pad(img, ((r, r), (0, 0)), mode="edge")
    rows = sum(w * padded[i : i + img.shape[0]] for i, w in enumerate(k))
    padded = np.pad(rows, ((0, 0), (r, r)), mode="edge")
    return sum(w * padded[:, i : i + img.shape[1]] for i, w in enumerate(k))


def detect(img: np.ndarray, contrast: float = 3.0, extrema: str = "both", octaves: int = 2, edge_ratio: float = 10.0) -> list[tuple[float, float, float]]:
    """(x, y, sigma) of local extrema over place and scale of differences of Gaussians."""
    out, base, zoom = [], img.astype(float), 1
    for _ in range(octaves):
        if min(base.shape) < 12:
            break
        sigmas = [SIGMA0 * 2 ** (k / SCALES) for k in range(SCALES + 3)]
        levels = [_gauss(base, s) for s in sigmas]
        dog = np.stack([b - a for a, b in zip(levels, levels[1:], strict=False)])
        mid = dog[1:-1, 1:-1, 1:-1]
        high, low = np.ones(mid.shape, bool), np.ones(mid.shape, bool)
        for dk in range(3):
            for dy in range(3):
                for dx in range(3):
                    if (dk, dy, dx) != (1, 1, 1):
                        other = dog[dk : dk + mid.shape[0], dy : dy + mid.shape[1], dx : dx + mid.shape[2]]
                        high &= mid > other
                        low &= mid < other
        found = (high & (mid > contrast)) | (low & (mid < -contrast)) if extrema == "both" else high & (mid > contrast)
        for k, y, x in np.argwhere(found).tolist():
            d = dog[k + 1]
            y, x = y + 1, x + 1
            dxx, dyy = d[y, x + 1] + d[y, x - 1] - 2 * d[y, x], d[y + 1, x] + d[y - 1, x] - 2 * d[y, x]
            dxy = (d[y + 1, x + 1] - d[y + 1, x - 1] - d[y - 1, x + 1] + d[y - 1, x - 1]) / 4
            det = dxx * dyy - dxy * dxy
            if det > 0 and (dxx + dyy) ** 2 * edge_ratio < (edge_ratio + 1) ** 2 * det:
                out.append((x * zoom, y * zoom, sigmas[k + 1] * zoom))
        base, zoom = levels[SCALES][::2, ::2], zoom * 2
    return sorted(out)


def grid_points(width: int, height: int, step: int = 8) -> list[tuple[float, float, float]]:
    """A dense regular grid, half a step from the border."""
    return [(float(x), float(y), SIGMA0) for y in range(step // 2, height, step) for x in range(step // 2, width, step)]


def orient(img: np.ndarray, x: float, y: float, sigma: float) -> float:
    """The dominant gradient direction around a point, from 36 bins weighted by strength and distance."""
    r = max(2, int(round(4.5 * sigma)))
    y0, y1, x0, x1 = max(1, int(y) - r), min(img.shape[0] - 1, int(y) + r + 1), max(1, int(x) - r), min(img.shape[1] - 1, int(x) + r + 1)
    if y1 <= y0 or x1 <= x0:
        return 0.0
    gx = img[y0:y1, x0 + 1 : x1 + 1] - img[y0:y1, x0 - 1 : x1 - 1]
    gy = img[y0 + 1 : y1 + 1, x0:x1] - img[y0 - 1 : y1 - 1, x0:x1]
    yy, xx = np.mgrid[y0:y1, x0:x1]
    weight = np.hypot(gx, gy) * np.exp(-((yy - y) ** 2 + (xx - x) ** 2) / (2 * (1.5 * sigma) ** 2))
    hist = np.bincount((np.floor(np.arctan2(gy, gx) / (2 * np.pi) * 36 + 0.5).astype(int) % 36).ravel(), weight.ravel(), 36)
    k = int(hist.argmax())
    l, c, r_ = hist[k - 1], hist[k], hist[(k + 1) % 36]
    return float((k + (0.5 * (l - r_) / (l - 2 * c + r_) if l - 2 * c + r_ else 0.0)) * 2 * np.pi / 36)


def describe(img: np.ndarray, x: float, y: float, sigma: float, angle: float, cells: int = 4, bins: int = 8) -> np.ndarray:
    """cells x cells histograms of bins directions in the patch turned by angle; length 1, entries cut at 0.2."""
    n = cells * 4
    step = 0.75 * sigma
    u = (np.arange(n) - (n - 1) / 2) * step
    uu, vv = np.meshgrid(u, u)
    c, s = np.cos(angle), np.sin(angle)

    def at(px, py):
        px, py = np.clip(px, 0, img.shape[1] - 1.001), np.clip(py, 0, img.shape[0] - 1.001)
        i, j = np.floor(py).astype(int), np.floor(px).astype(int)
        fy, fx = py - i, px - j
        return img[i, j] * (1 - fy) * (1 - fx) + img[i, j + 1] * (1 - fy) * fx + img[i + 1, j] * fy * (1 - fx) + img[i + 1, j + 1] * fy * fx

    place = lambda du, dv: at(x + c * (uu + du) - s * (vv + dv), y + s * (uu + du) + c * (vv + dv))
    gu, gv = place(step / 2, 0) - place(-step / 2, 0), place(0, step / 2) - place(0, -step / 2)
    weight = np.hypot(gu, gv) * np.exp(-(uu**2 + vv**2) / (2 * (n * step / 2) ** 2))
    turn = np.arctan2(gv, gu) / (2 * np.pi) * bins
    cell = (np.arange(n) // 4)[:, None] * cells + (np.arange(n) // 4)[None]
    lo = np.floor(turn).astype(int)
    part = turn - lo
    hist = np.bincount((cell * bins + lo % bins).ravel(), (weight * (1 - part)).ravel(), cells * cells * bins) + np.bincount((cell * bins + (lo + 1) % bins).ravel(), (weight * part).ravel(), cells * cells * bins)
    for _ in range(2):
        norm = np.linalg.norm(hist)
        if norm:
            hist = np.minimum(hist / norm, 0.2)
    norm = np.linalg.norm(hist)
    return hist / norm if norm else hist


def extract(tiles: DataFrame, detector: str = "saliency", contrast: float = 3.0, extrema: str = "both", cells: int = 4, bins: int = 8, step: int = 8) -> DataFrame:
    """tiles (id, image_id, width, height, pixels) -> one row for each feature; a tile without features gives none."""

    def run(batches):
        for pdf in batches:
            rows = []
            for r in pdf.itertuples(index=False):
                img = np.frombuffer(r.pixels, np.uint8).reshape(r.height, r.width).astype(float)
                points = grid_points(r.width, r.height, step) if detector == "grid" else detect(img, contrast, extrema)
                for n, (x, y, sigma) in enumerate(points):
                    angle = orient(img, x, y, sigma)
                    rows.append((r.id * PER_TILE + n, r.id, r.image_id, x, y, sigma, angle, describe(img, x, y, sigma, angle, cells, bins)))
            yield pd.DataFrame(rows, columns=["feature_id", "tile_id", "image_id", "x", "y", "sigma", "angle", "vec"])

    return tiles.mapInPandas(run, SCHEMA)
