"""Moments, their invariances, and the printed variant that has none."""

import math

import numpy as np
import pytest
from tilelocate.operators import moments


def px(spark, shapes):
    rows = [(k, int(x), int(y), 1) for k, mask in shapes.items() for y, x in zip(*np.nonzero(mask), strict=True)]
    return spark.createDataFrame(rows, "region_id long, x long, y long, w long")


L = np.zeros((12, 9), bool)
L[:, :3] = True
L[8:, 3:7] = True
L[2, 5] = True


def values(spark, shapes, **kw):
    p = px(spark, shapes)
    eta = moments.normalized_moments(moments.central_moments(moments.raw_moments(p)))
    return {r["region_id"]: r for r in moments.rotation_invariants(eta, **kw).collect()}


def test_turn_leaves_invariants_and_mirror_flips_only_the_last(spark):
    v = values(spark, {0: L, 1: np.rot90(L), 2: L[:, ::-1]})
    for i in range(7):
        assert math.isclose(v[0][f"i{i}"], v[1][f"i{i}"], rel_tol=1e-9)
        sign = -1 if i == 6 else 1
        assert math.isclose(v[0][f"i{i}"], sign * v[2][f"i{i}"], rel_tol=1e-9)
    assert values(spark, {2: L[:, ::-1]}, abs_skew=True)[2]["i6"] == pytest.approx(abs(v[0]["i6"]))


def test_printed_fifth_is_not_invariant(spark):
    v = values(spark, {0: L, 1: np.rot90(L)}, variant="as_printed")
    assert not math.isclose(v[0]["i4"], v[1]["i4"], rel_tol=1e-3)


def test_scale_and_place(spark):
    big = np.kron(L, np.ones((4, 4), bool))
    moved = np.zeros((40, 40), bool)
    moved[20:32, 25:34] = L
    v = values(spark, {0: L, 1: big, 2: moved})
    for i in range(1, 7):
        assert math.isclose(v[0][f"i{i}"], v[1][f"i{i}"], rel_tol=0.05)
        assert math.isclose(v[0][f"i{i}"], v[2][f"i{i}"], rel_tol=1e-6)


def test_one_pass_equals_two(spark):
    p = px(spark, {0: L, 1: L.T})
    a = {r["region_id"]: r for r in moments.central_moments(moments.raw_moments(p)).collect()}
    for r in moments.central_two_pass(p).collect():
        for c in ("mu20", "mu02", "mu11", "mu30", "mu03", "mu21", "mu12"):
            assert math.isclose(r[c], a[r["region_id"]][c], rel_tol=1e-9, abs_tol=1e-6)
        assert abs(r["mu20"]) > 0


def test_one_pixel_and_weightless_regions(spark):
    p = spark.createDataFrame([(1, 5, 7, 1), (2, 1, 1, 0)], "region_id long, x long, y long, w long")
    rows = moments.rotation_invariants(moments.normalized_moments(moments.central_moments(moments.raw_moments(p)))).collect()
    assert [r["region_id"] for r in rows] == [1] and all(rows[0][c] == 0 for c in moments.ETA)
    assert all(v is not None for r in moments.shape_features(p).collect() for v in r)


def test_origin(spark):
    p = px(spark, {0: L})
    far = p.selectExpr("region_id", "x + 10000000 as x", "y + 20000000 as y", "w")
    assert moments.raw_moments(moments.to_origin(far)).collect() == moments.raw_moments(moments.to_origin(p)).collect()
