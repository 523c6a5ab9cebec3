"""Each query with an oracle gives the same rows; the rest run. The reported directions."""

import duckdb
import pytest
from tilelocate.plans.oracles import ORACLES
from tilelocate.plans.queries import QUERIES
from tilelocate.plans.relational_plan import TABLES

#: Run by the driver; the first row by test_directions too.
SLOW = {
    "q_r_w1_acc", "q_r_w3_acc", "q_r_w5_acc", "q_r_w7_acc", "q_r_grid_baseline", "q_r_ablation", "q_r_response", "q_locate_cascade",
    "q_w13_noise", "q_w5_acc_f", "q_within_std", "q_w6_cost_f", "q_r_experiment", "q_mih_progressive", "q_w14_k", "q_scaling_lag", "q_w5_acc_t",
}


def norm(v):
    return "%.9g" % (v + 0.0) if isinstance(v, float) else str(v)


@pytest.fixture(scope="module")
def db(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(set(QUERIES) - SLOW))
def test_query(spark, sf, db, name):
    df = QUERIES[name](spark, sf)
    columns = sorted(df.columns)
    rows = sorted(tuple(norm(r[c]) for c in columns) for r in df.collect())
    if name in ORACLES:
        found = db.execute(ORACLES[name])
        names = [d[0] for d in found.description]
        assert sorted(names) == columns
        at = [names.index(c) for c in columns]
        assert sorted(tuple(norm(r[i]) for i in at) for r in found.fetchall()) == rows


def test_hashing_is_no_worse_than_words_without_noise(db):
    assert all(r[0] for r in db.execute(f"SELECT hashing_wins FROM ({ORACLES['q_compare_configs']})").fetchall())


def test_more_descriptors_help_hashing_and_cost_more(db):
    acc = dict(db.execute(f"SELECT descriptors, mean_accuracy FROM ({ORACLES['q_w5_acc_f']}) WHERE method = 'mih'").fetchall())
    assert acc[1] <= acc[2] <= acc[5]
    cost = dict(db.execute(f"SELECT descriptors, work FROM ({ORACLES['q_w6_cost_f']}) WHERE method = 'mih'").fetchall())
    assert cost[1] < cost[2] < cost[5]


def test_cost_grows_with_the_target_set(db):
    for method, slope, _ in db.execute(ORACLES["q_scaling_slope"]).fetchall():
        assert slope > 1, method


def test_smaller_tiles_make_more_descriptors(db):
    n = dict(db.execute(f"SELECT tile_length, descriptors FROM ({ORACLES['q_w9_tile_rows']})").fetchall())
    assert n[32] > n[64]


def test_search_plans_have_no_product(spark, sf):
    for name in ("q_mih_pairs", "q_vote_top1", "q_locate_fmih", "q_ground_truth", "q_bow_top1_l1"):
        plan = QUERIES[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan, name


def test_scans_are_pruned(spark, sf):
    plan = QUERIES["q_reference_quality_filter"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [EqualNullSafe(quality,1)" in plan and "text:string" not in plan


@pytest.mark.parametrize("name", ["q_hyperplanes", "q_hyperplanes_rademacher", "q_image_order", "q_patch_source", "q_probe_counts", "q_query_draw", "q_udtf_masks"])
def test_queries_follow_the_given_vectors(spark, sf, tmp_path, name):
    """Fewer vectors, or shorter ones, give other rows."""
    own = "slice(embedding, 1, 32) AS embedding" if "planes" in name else "embedding"
    spark.read.parquet(f"{sf}/embeddings.parquet").where("vec_id < 110").selectExpr("vec_id", own).write.parquet(f"{tmp_path}/embeddings.parquet")
    rows = lambda at: sorted(map(tuple, QUERIES[name](spark, at).collect()))
    assert rows(str(tmp_path)) != rows(sf)
