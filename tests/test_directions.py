"""What the experiments on the pixel carrier show: which method wins, how each measure moves. All 1000 drawn patches."""

import pytest
from tilelocate.plans.queries import QUERIES


class Rows:
    def __init__(self, df):
        self.by = {(r["tile_side"], r["query_side"], r["method"], r["images"]): r for r in df.collect()}
        self.images = sorted({k[3] for k in self.by})

    def __call__(self, tile, query, method, images=None, what="mean_accuracy"):
        return self.by[tile, query, method, images or self.images[-1]][what]


@pytest.fixture(scope="module")
def runs(spark, sf):
    return {n: Rows(QUERIES[n](spark, sf)) for n in ("q_r_w1_acc", "q_r_w3_acc", "q_r_w5_acc", "q_r_w7_acc")}


SIDES = (64, 128)


def test_every_patch_asks_in_ten_runs(runs):
    for r in runs.values():
        assert all(row["queries"] == 1000 for k, row in r.by.items() if k[3] == r.images[-1])


def test_keypoint_hashing_wins_at_every_size_and_stays_near_one(runs):
    r = runs["q_r_w1_acc"]
    for t in SIDES:
        for n in r.images:
            assert r(t, t, "mih", n) >= r(t, t, "bow", n) and r(t, t, "mih", n) >= 0.98
        assert r(t, t, "mih") > r(t, t, "bow")  # one image may be too easy to tell them apart


def test_tile_size_hardly_matters_to_hashing_but_to_histograms(runs):
    r = runs["q_r_w1_acc"]
    assert abs(r(128, 128, "mih") - r(64, 64, "mih")) < 0.02
    assert abs(r(128, 128, "bow") - r(64, 64, "bow")) > 0.2


def test_shape_hashing_wins_at_every_size_and_both_stay_below_keypoint_hashing(runs):
    k, s = runs["q_r_w1_acc"], runs["q_r_w3_acc"]
    for t in SIDES:
        for n in s.images:
            assert s(t, t, "bow", n) < s(t, t, "mih", n) <= k(t, t, "mih", n)


def test_shape_and_histogram_accuracy_fall_as_the_target_set_grows(runs):
    for r, method in ((runs["q_r_w3_acc"], "mih"), (runs["q_r_w3_acc"], "bow"), (runs["q_r_w1_acc"], "bow")):
        for t in SIDES:
            values = [r(t, t, method, n) for n in r.images]
            assert values[-1] < values[0]  # not at every step


def test_larger_tiles_are_better_for_shapes(runs):
    r = runs["q_r_w3_acc"]
    assert all(r(128, 128, m, n) > r(64, 64, m, n) for m in ("mih", "bow") for n in r.images)


def test_keypoint_hashing_gains_with_the_query_and_the_gap_of_tiles_closes(runs):
    r = runs["q_r_w5_acc"]
    for t in SIDES:
        assert r(t, 32, "mih") < r(t, 64, "mih") <= r(t, 128, "mih")
    assert abs(r(64, 128, "mih") - r(128, 128, "mih")) < 0.01


def test_shape_hashing_gains_with_the_query(runs):
    r = runs["q_r_w7_acc"]
    assert r(128, 32, "mih") < r(128, 64, "mih") < r(128, 128, "mih")
    assert r(64, 32, "mih") < r(64, 64, "mih")  # twice the tile goes either way: less at sf0.001, more at sf0.01


def test_histograms_are_poor_for_queries_below_the_tile(runs):
    for name in ("q_r_w5_acc", "q_r_w7_acc"):
        r = runs[name]
        assert r(128, 32, "bow") < r(128, 64, "bow") < r(128, 128, "bow")
        assert all(r(t, q, "bow") < r(t, q, "mih") for t in SIDES for q in (32, 64, 128))


def test_features_grow_about_with_the_area_and_the_work_of_hashing_with_them(runs):
    for name in ("q_r_w5_acc", "q_r_w7_acc"):
        r = runs[name]
        at = lambda q, what, m="mih": r(128, q, m, what=what)  # noqa: B023, E731
        assert at(128, "mean_features") > 3 * at(64, "mean_features") > 6 * at(32, "mean_features")
        assert at(128, "mean_work") > 2.5 * at(64, "mean_work") > 5 * at(32, "mean_work")
        # a histogram has at most as many words as the vocabulary
        assert at(128, "mean_work", "bow") / at(64, "mean_work", "bow") < at(128, "mean_work") / at(64, "mean_work")


def test_small_tiles_make_histogram_search_dearer(runs):
    for name in ("q_r_w1_acc", "q_r_w3_acc"):
        r = runs[name]
        assert r(64, 64, "bow", what="mean_work") > r(128, 128, "bow", what="mean_work")


def test_patches_smaller_than_tiles_are_mostly_found(runs):
    """Half a tile's side: about the share that the text names for a quarter of it."""
    assert 0.75 < runs["q_r_w5_acc"](128, 64, "mih") < 0.9
