"""Moments of regions given as pixels (region, x, y, w): one aggregate, then projections."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Orders (power of x, power of y) up to three.
ORDERS = tuple((j, i) for j in range(4) for i in range(4 - j))
ETA = ("eta02", "eta03", "eta11", "eta12", "eta20", "eta21", "eta30")
INVARIANTS = tuple(f"i{k}" for k in range(7))


def raw_moments(px: DataFrame, key: str = "region_id") -> DataFrame:
    """key, m00 .. m30: sums of w x^j y^i in whole numbers, with x and y taken from the region's own corner as given."""
    out = []
    for j, i in ORDERS:
        term = F.col("w")
        for c, n in (("x", j), ("y", i)):
            for _ in range(n):
                term = term * F.col(c)
        out.append(F.sum(term).cast("long").alias(f"m{j}{i}"))
    return px.groupBy(key).agg(*out)


def to_origin(px: DataFrame, key: str = "region_id") -> DataFrame:
    """Coordinates from each region's smallest x and y, which keeps sums small whatever the global position."""
    low = px.groupBy(key).agg(F.min("x").alias("_x"), F.min("y").alias("_y"))
    return px.join(low, key).withColumn("x", F.col("x") - F.col("_x")).withColumn("y", F.col("y") - F.col("_y")).drop("_x", "_y")


def central_moments(m: DataFrame, key: str = "region_id") -> DataFrame:
    """Moments about the centre of mass from raw sums, without a second pass over pixels. Weightless regions go."""
    d = m.where("m00 <> 0").select(key, *(F.col(f"m{j}{i}").cast("double").alias(f"m{j}{i}") for j, i in ORDERS))
    d = d.withColumn("xb", F.col("m10") / F.col("m00")).withColumn("yb", F.col("m01") / F.col("m00"))
    c = {k: F.col(k) for k in d.columns}
    x, y = c["xb"], c["yb"]
    return d.select(
        key, "m00", "xb", "yb",
        (c["m20"] - x * c["m10"]).alias("mu20"),
        (c["m02"] - y * c["m01"]).alias("mu02"),
        (c["m11"] - x * c["m01"]).alias("mu11"),
        (c["m30"] - 3 * x * c["m20"] + 2 * x * x * c["m10"]).alias("mu30"),
        (c["m03"] - 3 * y * c["m02"] + 2 * y * y * c["m01"]).alias("mu03"),
        (c["m21"] - 2 * x * c["m11"] - y * c["m20"] + 2 * x * x * c["m01"]).alias("mu21"),
        (c["m12"] - 2 * y * c["m11"] - x * c["m02"] + 2 * y * y * c["m10"]).alias("mu12"),
    )


def central_two_pass(px: DataFrame, key: str = "region_id") -> DataFrame:
    """The same by its definition: the centre first, then sums of powers of the distances from it."""
    mid = px.groupBy(key).agg(F.sum("w").alias("m00"), (F.sum(F.col("w") * F.col("x")) / F.sum("w")).alias("xb"), (F.sum(F.col("w") * F.col("y")) / F.sum("w")).alias("yb"))
    both = px.join(mid, key)
    dx, dy = F.col("x") - F.col("xb"), F.col("y") - F.col("yb")
    sums = []
    for j, i in ORDERS:
        if j + i >= 2:
            term = F.col("w").cast("double")
            for c, n in ((dx, j), (dy, i)):
                for _ in range(n):
                    term = term * c
            sums.append(F.sum(term).alias(f"mu{j}{i}"))
    return both.groupBy(key).agg(*sums)


def normalized_moments(mu: DataFrame, key: str = "region_id") -> DataFrame:
    """The seven scale-free moments of order two and three."""
    return mu.select(key, *((F.col(f"mu{e[3:]}") / F.pow("m00", F.lit((int(e[3]) + int(e[4])) / 2 + 1))).alias(e) for e in ETA))


def rotation_invariants(eta: DataFrame, key: str = "region_id", variant: str = "invariant", abs_skew: bool = False) -> DataFrame:
    """Keeps the moments and adds i0 .. i6. as_printed: the fifth with other coefficients, which is not invariant under
    a turn; abs_skew: the last one's sign, which mirroring flips, is dropped."""
    d = eta.withColumns({"_a": F.col("eta30") + F.col("eta12"), "_b": F.col("eta21") + F.col("eta03"), "_c": F.col("eta30") - 3 * F.col("eta12"), "_d": 3 * F.col("eta21") - F.col("eta03"), "_p": F.col("eta20") - F.col("eta02"), "_q": F.col("eta11")})
    a, b, c, e, p, q = (F.col(k) for k in ("_a", "_b", "_c", "_d", "_p", "_q"))
    a2, b2 = a * a, b * b
    if variant == "as_printed":
        s = F.col("eta30") - F.col("eta12")
        i4 = c * a * (a2 - 3 * b2) + 3 * (F.col("eta21") - F.col("eta03")) * b * (3 * s * s - b2)
    else:
        i4 = c * a * (a2 - 3 * b2) + e * b * (3 * a2 - b2)
    i6 = e * a * (a2 - 3 * b2) - c * b * (3 * a2 - b2)
    values = (F.col("eta20") + F.col("eta02"), p * p + 4 * q * q, c * c + e * e, a2 + b2, i4, p * (a2 - b2) + 4 * q * a * b, F.abs(i6) if abs_skew else i6)
    return d.select(key, *ETA, *(v.alias(n) for n, v in zip(INVARIANTS, values, strict=True)))


def shape_features(px: DataFrame, key: str = "region_id", scaling: str = "zscore", variant: str = "invariant", summed: bool = False) -> DataFrame:
    """key and the fourteen values of regions given as pixels, or, where summed, as raw moments. zscore: less the mean
    over the deviation (0 where that is 0); log: sign times log10(1 + |v| 1e9); none."""
    raw = px if summed else raw_moments(px, key)
    f = rotation_invariants(normalized_moments(central_moments(raw, key), key), key, variant)
    names = [*ETA, *INVARIANTS]
    if scaling == "none":
        return f
    if scaling == "log":
        return f.select(key, *((F.signum(n) * F.log10(1 + F.abs(F.col(n)) * 1e9)).alias(n) for n in names))
    stats = f.agg(*(F.avg(n).alias(f"{n}_m") for n in names), *(F.stddev_pop(n).alias(f"{n}_s") for n in names))
    z = f.crossJoin(F.broadcast(stats))  # one row
    return z.select(key, *(F.when(F.col(f"{n}_s") > 0, (F.col(n) - F.col(f"{n}_m")) / F.col(f"{n}_s")).otherwise(0.0).alias(n) for n in names))


def as_vector(features: DataFrame, key: str = "region_id", scale: int = 1000) -> DataFrame:
    """key, qvec: the fourteen values in whole numbers of 1 / scale."""
    return features.select(key, F.array(*(F.floor(F.round(F.col(n), 6) * scale + 0.5).cast("long") for n in (*ETA, *INVARIANTS))).alias("qvec"))
