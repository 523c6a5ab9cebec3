"""Sign hashing, multi-index search, words, votes."""

import math
import random

import duckdb
import numpy as np
import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F
from tilelocate.operators import baseline, binary, bow, mih, vocab, vote
from tilelocate.plans.oracles import ORACLES
from tilelocate.plans.queries import QUERIES


def vectors(spark, n=120, d=64, seed=1):
    r = np.random.default_rng(seed)
    x = (r.standard_normal((n, d)) * 1000).astype(int)
    return x, spark.createDataFrame([(i, i // 5, v.tolist()) for i, v in enumerate(x)], "feature_id long, tile_id long, qvec array<long>")


def test_codes(spark):
    x, v = vectors(spark, 40)
    planes = binary.plane_matrix()
    code = lambda df: {r["feature_id"]: r["code"] for r in binary.binarize(df, planes).collect()}
    a = code(v)
    neg, three = code(v.withColumn("qvec", F.transform("qvec", lambda t: -t))), code(v.withColumn("qvec", F.transform("qvec", lambda t: 3 * t)))
    dots = x @ planes
    for i in range(40):
        if (dots[i] != 0).all():
            assert [c ^ 0xFFFF for c in a[i]] == neg[i]
        assert a[i] == three[i]
    zero = code(spark.createDataFrame([(0, 0, [0] * 64), (1, 0, None)], "feature_id long, tile_id long, qvec array<long>"))
    assert zero[0] == [0xFFFF] * 4 and zero[1] is None
    rel = {(r["feature_id"], r["chunk_no"]): r["bucket"] for r in binary.binarize_relational(v, binary.hyperplanes(spark)).collect()}
    assert all(rel[i, k] == a[i][k] for i in range(40) for k in range(4))


@pytest.mark.parametrize("kind", ["int_irwin", "gaussian", "rademacher"])
def test_distance_follows_angle(kind):
    r = np.random.default_rng(3)
    planes = binary.plane_matrix(64, 1024 if kind == "gaussian" else 256, kind=kind)
    for _ in range(20):
        a, b = r.standard_normal((2, 64))
        b = a + b * r.uniform(0.2, 2)
        angle = math.acos(a @ b / np.linalg.norm(a) / np.linalg.norm(b)) / math.pi
        share = ((a @ planes >= 0) != (b @ planes >= 0)).mean()
        assert abs(share - angle) < 5 * math.sqrt(angle * (1 - angle) / planes.shape[1]) + 0.03


@pytest.mark.parametrize("m, r, tight", [(4, 0, False), (4, 3, False), (4, 9, False), (4, 9, True), (2, 5, False), (2, 5, True), (1, 2, False), (4, 10, True)])
def test_search_equals_scan(spark, m, r, tight):
    rng = random.Random(r)
    codes = [[rng.getrandbits(16) for _ in range(m)] for _ in range(60)]
    for i in range(0, 60, 3):  # close ones
        codes[i] = list(codes[rng.randrange(60)])
        for _ in range(rng.randint(0, r + 2)):
            codes[i][rng.randrange(m)] ^= 1 << rng.randrange(16)
    df = spark.createDataFrame([(i, i // 3, c) for i, c in enumerate(codes)], "feature_id long, tile_id long, code array<int>")
    q = df.select(F.col("tile_id").alias("query_id"), F.col("feature_id").alias("qfeature"), F.col("code").alias("qcode"))
    want = sorted((a, b) for a in range(60) for b in range(60) if sum((x ^ y).bit_count() for x, y in zip(codes[a], codes[b], strict=True)) <= r)
    for dedupe in ("emit_once", "distinct"):
        got = mih.search_radius(q, mih.build(df, m), r, m, tight, dedupe).select("qfeature", "feature_id").collect()
        assert sorted(map(tuple, got)) == want
    assert sorted(map(tuple, baseline.hamming_scan(q, df.drop("tile_id"), r, m).select("qfeature", "feature_id").collect())) == want


def test_a_pair_equal_in_every_chunk_is_found_once_of_four(spark):
    df = spark.createDataFrame([(0, 0, [1, 2, 3, 4])], "feature_id long, tile_id long, code array<int>")
    q = df.select(F.lit(0).alias("query_id"), F.lit(9).alias("qfeature"), F.col("code").alias("qcode"))
    assert mih.candidates(q, mih.build(df), 0).count() == 4
    assert mih.search_radius(q, mih.build(df), 0).count() == 1


def test_widening_equals_one_plan(spark):
    _, v = vectors(spark, 80)
    c = binary.binarize(v, binary.plane_matrix()).drop("qvec")
    q = c.select(F.col("tile_id").alias("query_id"), F.col("feature_id").alias("qfeature"), F.col("code").alias("qcode")).where("qfeature < 15")
    pick = lambda df: sorted(map(tuple, df.select("qfeature", "feature_id", "hd", "rank").collect()))
    assert pick(mih.search_progressive(q, mih.build(c), 2, 19)) == pick(mih.search_knn(q, mih.build(c), 2, 19))


def test_nearest_codes_equal_brute_force(spark, monkeypatch):
    """Copies, ties, queries without a near code, null codes, words of 32 to 80 bits; blocks, parts and pieces."""
    monkeypatch.setattr(mih, "BLOCK", 11)
    monkeypatch.setattr(mih, "PART", 17)
    monkeypatch.setattr(mih, "CELLS", 50)
    for m, r, k in ((2, 9, 1), (4, 20, 3), (4, 2, 2), (5, 13, 4)):
        rng = np.random.default_rng(m * r)
        codes = [[int(w) for w in rng.integers(0, 1 << 16, m)] for _ in range(12)]
        codes += [[w ^ (1 << int(rng.integers(16))) if rng.random() < 0.8 else w for w in codes[int(rng.integers(len(codes)))]] for _ in range(40)]
        codes = [codes[int(i)] for i in rng.integers(0, len(codes), 70)]
        rows = [(int(f), int(f) % 3, c) for f, c in zip(rng.permutation(70), codes, strict=True)]
        df = spark.createDataFrame([*rows, (70, 0, None)], "feature_id long, tile_id long, code array<int>")
        q = df.select(F.col("tile_id").alias("query_id"), F.col("feature_id").alias("qfeature"), F.col("code").alias("qcode"), (F.col("tile_id") % 2).alias("part"))
        near = lambda a, b: sum((x ^ y).bit_count() for x, y in zip(a, b, strict=True))
        for within in (None, "part"):
            found = mih.search_knn(q, mih.build(df.withColumn("part", F.col("tile_id") % 2), m, ["part"] if within else None), k, r, m, within=within)
            pairs = {f: sorted((near(c, d), g, s) for g, s, d in rows if near(c, d) <= r and (not within or s % 2 == t % 2))[:k] for f, t, c in rows}
            want = sorted((f, g, s, d, n + 1) for f, near_ in pairs.items() for n, (d, g, s) in enumerate(near_))
            assert sorted(map(tuple, found.select("qfeature", "feature_id", "tile_id", "hd", "rank").collect())) == want


@pytest.mark.parametrize("name", ["q_mih_knn", "q_mih_progressive"])
def test_every_vector_asks_for_its_nearest(spark, sf, name):
    found = {r["qfeature"] for r in QUERIES[name](spark, sf).select("qfeature").collect()}
    assert found == {r["vec_id"] for r in spark.read.parquet(f"{sf}/embeddings.parquet").collect()}


def test_copies_of_a_code_are_searched_once(spark):
    """200000 features of one code: a row for each pair would be 4 x 10^10."""
    one = spark.range(200_000).select(F.col("id").alias("feature_id"), F.expr("id div 5").alias("tile_id"), F.array(*map(F.lit, (1, 2, 3, 4))).alias("code"))
    asked = one.select(F.col("feature_id").alias("qfeature"), F.col("code").alias("qcode"))
    found = mih.search_knn(asked, mih.build(one), 2, 20).groupBy("feature_id", "hd", "rank").count().collect()
    assert sorted(map(tuple, found)) == [(0, 0, 1, 200_000), (1, 0, 2, 200_000)]


def test_probe_counts():
    assert len(mih.masks(2, 16)) == 137 and len(mih.masks(4, 16)) == 2517 and len(mih.masks(1, 8)) == 9
    assert mih.radii(9, 4, True) == [2, 2, 1, 1] and mih.radii(8, 4, True) == [2, 1, 1, 1] and mih.radii(3, 4, True) == [0, 0, 0, 0] and mih.radii(2, 4, True) == [0, 0, 0, -1]


def test_votes_ties_and_no_match(spark):
    m = spark.createDataFrame([(1, 10, 7, 0), (1, 10, 7, 3), (1, 11, 5, 2), (1, 11, 7, 1), (1, 12, 5, 1), (2, 20, 9, 4), (2, 20, 3, 4)], "query_id long, qfeature long, tile_id long, hd int")
    top = lambda unit: {r["query_id"]: (r["tile_id"], r["votes"]) for r in vote.rank_top(vote.tally(m, unit)).collect()}
    assert top("query_feature") == {1: (5, 2), 2: (3, 1)} and top("match") == {1: (7, 3), 2: (3, 1)} and top("weighted") == {1: (7, 188), 2: (3, 60)}
    n = spark.createDataFrame([(1, 3), (2, 1)], "query_id long, n long")
    assert {(r[0], r[1]) for r in vote.fuse(m, n).collect()} == {(2, 9), (2, 3)}
    assert {(r[0], r[1]) for r in vote.fuse(m, n, "quorum", 0.6).collect()} == {(1, 5), (1, 7), (2, 9), (2, 3)}
    asked = spark.createDataFrame([(1,), (2,), (3,)], "query_id long")
    left = {r["query_id"]: (r["tile_id"], r["votes"]) for r in vote.with_unanswered(asked, vote.rank_top(vote.tally(m))).collect()}
    assert left[3] == (None, 0) and left[1] == (5, 2)


def test_words_and_histograms(spark):
    x, v = vectors(spark, 100)
    words = vocab.train_int(v, 8)
    exact = {r["feature_id"]: (r["word_id"], r["dist"]) for r in vocab.assign(v, words).collect()}
    table = np.array(words)
    for i in range(100):
        d = ((x[i] - table) ** 2).sum(axis=1)
        assert exact[i] == (int(d.argmin()), int(d.min()))
    near = {r["feature_id"]: r["dist"] for r in vocab.assign(v, words, "approx").collect()}
    assert all(near[i] >= exact[i][1] for i in near) and sum(near[i] == exact[i][1] for i in near) > 50
    h = bow.histograms(vocab.assign(v, words))
    assert all(abs(r["s"] - 1) < 1e-9 for r in h.groupBy("tile_id").agg(F.sum("tf").alias("s")).collect())
    dense = np.zeros((20, 8))
    for r in h.collect():
        dense[r["tile_id"], r["word_id"]] = r["tf"]
    q = h.withColumnRenamed("tile_id", "query_id")
    want = {
        "l1": lambda p, s: np.abs(p - s).sum(), "l2": lambda p, s: ((p - s) ** 2).sum(), "cosine": lambda p, s: 1 - p @ s / np.linalg.norm(p) / np.linalg.norm(s),
        "intersect": lambda p, s: 1 - np.minimum(p, s).sum(), "chi2": lambda p, s: sum((a - b) ** 2 / (a + b) for a, b in zip(p, s, strict=True) if a + b),
    }
    for metric, f in want.items():
        for r in bow.scores(q, h, metric).collect():
            assert abs(r["dist"] - f(dense[r["query_id"]], dense[r["tile_id"]])) < 1e-8
        assert all(abs(r["dist"]) < 1e-8 for r in bow.scores(q, h, metric).where("query_id = tile_id").collect())


def test_result_does_not_depend_on_partitions(spark):
    _, v = vectors(spark, 100)
    got = []
    for n in (1, 7):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        c = binary.binarize(v.repartition(n), binary.plane_matrix()).drop("qvec")
        q = c.select(F.col("tile_id").alias("query_id"), F.col("feature_id").alias("qfeature"), F.col("code").alias("qcode"))
        got.append(sorted(map(tuple, vote.rank_top(vote.tally(mih.search_radius(q, mih.build(c), 14)), 3).collect())))
    spark.conf.set("spark.sql.shuffle.partitions", 4)
    assert got[0] == got[1]


@pytest.mark.parametrize("r", [0, 1, 3, 5])
def test_chunks_of_two_words_equal_the_scan(spark, r):
    rng = random.Random(r)
    codes = [[rng.getrandbits(16) for _ in range(4)] for _ in range(50)]
    for i in range(0, 50, 2):
        codes[i] = list(codes[rng.randrange(50)])
        for _ in range(rng.randint(0, r + 1)):
            codes[i][rng.randrange(4)] ^= 1 << rng.randrange(16)
    df = spark.createDataFrame([(i, i // 3, c) for i, c in enumerate(codes)], "feature_id long, tile_id long, code array<int>")
    q = df.select(F.col("tile_id").alias("query_id"), F.col("feature_id").alias("qfeature"), F.col("code").alias("qcode"))
    want = sorted((a, b) for a in range(50) for b in range(50) if sum((x ^ y).bit_count() for x, y in zip(codes[a], codes[b], strict=True)) <= r)
    found = mih.search_radius(q, mih.build(df, 2, span=2), r, 2, span=2).select("qfeature", "feature_id").collect()
    assert sorted(map(tuple, found)) == want
    assert mih.span_for(10**6) == 1 and mih.span_for(10**11) == 2 and mih.span_for(10**13) == 4


def test_histogram_search_equals_ranking_all_pairs(spark):
    rng = random.Random(2)
    rows = [(t, w, rng.randint(1, 4)) for t in range(40) for w in rng.sample(range(12), rng.randint(1, 5))]
    h = spark.createDataFrame(rows, "tile_id long, word_id int, n long").withColumn("tf", F.col("n") / F.sum("n").over(Window.partitionBy("tile_id")))
    q = h.where("tile_id < 15").withColumnRenamed("tile_id", "query_id")
    pick = lambda df: sorted(map(tuple, df.select("query_id", "tile_id", "rank").collect()))
    for metric in ("l1", "l2", "cosine", "intersect", "chi2"):
        want = pick(vote.rank_top(bow.scores(q, h, metric), 3, "dist", False))
        assert pick(bow.search(q, h, 3, metric)) == want
        assert pick(bow.search(q, h, 3, metric, max_bytes=300)) == want  # several blocks
    assert bow.search(q.limit(0), h).count() == 0 and bow.search(q, h.limit(0)).count() == 0


def test_scans_in_blocks_equal_a_broadcast(spark):
    q, r = spark.range(23).withColumnRenamed("id", "q"), spark.range(31).withColumnRenamed("id", "r")
    got = baseline.against_all(q, r, broadcast_rows=5)
    assert "BroadcastNestedLoopJoin" not in got._jdf.queryExecution().executedPlan().toString()
    assert sorted(map(tuple, got.select("q", "r").collect())) == [(a, b) for a in range(23) for b in range(31)]


def test_numbering_without_one_task(spark):
    from tilelocate.sources.tables import numbered

    df = spark.createDataFrame([(x % 3, x * 7 % 101) for x in range(101)], "a int, b int")
    got = numbered(df, "a", "b", name="k").collect()
    assert [(r["a"], r["b"]) for r in sorted(got, key=lambda r: r["k"])] == sorted((r["a"], r["b"]) for r in got)
    assert sorted(r["k"] for r in got) == list(range(101))


def test_histograms_take_one_shuffle(spark):
    _, v = vectors(spark, 40)
    plan = bow.histograms(vocab.assign(v, vocab.train_int(v, 4)))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1


def test_approximate_lookup_measures_fewer_words(monkeypatch):
    seen = []
    squares = vocab._squares
    monkeypatch.setattr(vocab, "_squares", lambda x, t: seen.append(len(x) * len(t)) or squares(x, t))
    r = np.random.default_rng(0)
    table, x = r.integers(-99, 99, (64, 8)), r.integers(-99, 99, (500, 8))
    lead = np.arange(0, 64, 8)
    homes = squares(table, table[lead]).argmin(axis=1)
    at, dist = vocab._two_level(x, table, lead, homes)
    assert sum(seen) < 500 * 64 / 2
    assert all(homes[a] == squares(x[i : i + 1], table[lead]).argmin() and dist[i] == ((x[i] - table[a]) ** 2).sum() for i, a in enumerate(at))


def _bucket_joins(df):
    """How the joins of probes (left) with an index (right) are planned."""
    plan = df._jdf.queryExecution().executedPlan().toString().splitlines()
    return [line for line in plan if "Join [chunk_no" in line and "bucket" in line]


@pytest.mark.parametrize("name", ["q_mih_knn", "q_scaling_slope", "q_self_near_dups", "q_vote_match", "q_vote_weighted", "q_w3_shape_p", "q_w4_cost_p", "q_w7_shape_p", "q_w8_cost_p"])
def test_probes_of_many_queries_do_not_pass_the_driver(spark, sf, name):
    from tilelocate.plans.queries import QUERIES

    df = QUERIES[name](spark, sf)
    joins = _bucket_joins(df)
    assert joins and not [j for j in joins if "BuildLeft" in j]


def test_few_queries_are_told_by_their_probes(spark):
    df = spark.range(1000).withColumnRenamed("id", "feature_id")
    assert mih.few(df.limit(10), 10) and not mih.few(df, 10) and mih.few(df, 3)
    codes = df.select(F.col("feature_id").alias("qfeature"), F.array(*(F.lit(k) for k in range(4))).alias("qcode"))
    index = mih.build(df.select("feature_id", F.lit(0).alias("tile_id"), F.array(*(F.lit(k) for k in range(4))).alias("code")))
    assert "BuildLeft" in _bucket_joins(mih.candidates(codes, index, 10, small=True))[0]
    assert "BuildLeft" not in _bucket_joins(mih.candidates(codes, index, 10))[0]


def test_scans_in_blocks_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(baseline, "BROADCAST_ROWS", 7)
    x, v = vectors(spark, 60)
    x[30:40] = x[:10]  # ties
    v = spark.createDataFrame([(i, i // 5, r.tolist()) for i, r in enumerate(x)] + [(60, 12, None)], "feature_id long, tile_id long, qvec array<long>")
    q = v.where("feature_id % 4 = 0").select(F.col("feature_id").alias("qfeature"), F.col("qvec").alias("qvec_q"))
    found = baseline.exact_features(q, v, 3)
    assert "CartesianProduct" not in (plan := found._jdf.queryExecution().executedPlan().toString()) and "NestedLoop" not in plan
    want = sorted((a, b, int(d), k + 1) for a in range(0, 60, 4) for k, (d, b) in enumerate(sorted((((x[a] - x[b]) ** 2).sum(), b) for b in range(60))[:3]))
    assert sorted(map(tuple, found.select("qfeature", "feature_id", "dist", "rank").collect())) == want
    c = binary.binarize(v, binary.plane_matrix())
    code = {r["feature_id"]: r["code"] for r in c.collect()}
    bins = {}
    for a in range(0, 60, 4):
        for b in set(range(60)) - {a}:
            k = math.floor(math.acos(max(-1.0, min(1.0, float(x[a] @ x[b]) / math.sqrt(float(x[a] @ x[a]) * float(x[b] @ x[b]))))) / math.pi * 20)
            n, hd = bins.get(k, (0, 0))
            bins[k] = n + 1, hd + sum((s ^ t).bit_count() for s, t in zip(code[a], code[b], strict=True))
    got = baseline.angle_bins(c.where("feature_id % 4 = 0"), c).collect()
    assert {r["angle_bin"]: (r["pairs"], r["hd"]) for r in got} == bins


def test_products_of_large_whole_numbers_stay_exact():
    a = np.array([[3_000_000_001, 7]])
    assert baseline._dots(a, a)[0, 0] == 3_000_000_001**2 + 49


def test_best_histograms_make_no_row_for_a_pair(spark, sf, monkeypatch):
    from tilelocate.plans.queries import QUERIES

    for metric in ("chi2", "cosine"):
        assert "Join" not in QUERIES[f"q_bow_top1_{metric}"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(bow, "PIECE", 5)  # in pieces, with ties: tiles 9 to 16 repeat tiles 1 to 8
    r = np.random.default_rng(5)
    counts = r.integers(0, 3, (9, 6))
    rows = [(t, w, float(n)) for t in range(1, 17) for w, n in enumerate(counts[(t - 1) % 8]) if n]
    tf = spark.createDataFrame([(t, w, n / sum(m for s, _, m in rows if s == t)) for t, w, n in rows], "tile_id long, word_id int, tf double")
    for metric in ("l1", "l2", "cosine", "intersect", "chi2"):
        want = vote.rank_top(bow.scores(tf.withColumnRenamed("tile_id", "query_id"), tf, metric), 3, "dist", False).select("query_id", "tile_id", "rank").collect()
        assert sorted(map(tuple, bow.search(tf.withColumnRenamed("tile_id", "query_id"), tf, 3, metric).select("query_id", "tile_id", "rank").collect())) == sorted(map(tuple, want))


def test_equal_histograms_go_by_their_first_tile(spark):
    rows = [(5, 0, 2), (5, 3, 1), (2, 3, 1), (2, 0, 2), (9, 0, 2), (7, 0, 1), (8, 0, 1)]
    hist = spark.createDataFrame(rows, "tile_id long, word_id int, n long")
    assert {(r["tile_id"], r["same"]) for r in bow.alike(hist).collect()} == {(5, 2), (2, 2), (9, 9), (7, 7), (8, 7)}


@pytest.mark.parametrize("name", ["q_w3_shape_p", "q_w7_shape_p"])
def test_shapes_of_large_ids_agree_with_sql(spark, sf, tmp_path, name):
    """Regions with copies of their shape, under ids beyond a million."""
    events = spark.read.parquet(f"{sf}/events.parquet")
    copies = [events.withColumn("user_id", F.col("user_id") + 64_000_000 + 1009 * k) for k in range(3)]
    copies[0].union(copies[1]).union(copies[2]).coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    found = QUERIES[name](spark, str(tmp_path))
    db = duckdb.connect()
    db.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    asked = db.execute(f"SELECT {', '.join(found.columns)} FROM ({ORACLES[name]})").fetchall()
    assert sorted(map(tuple, found.collect())) == sorted(asked)


def _strip_tables(spark, at, texts):
    rows = [(i, t, ("en", "de", "fr")[i % 3], "web", len(t)) for i, t in enumerate(texts)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").coalesce(1).write.parquet(f"{at}/documents.parquet")


@pytest.mark.parametrize("name", ["q_w1_acc_t", "q_w5_acc_t"])
def test_strips_of_few_words_agree_with_sql(spark, tmp_path, name):
    """Texts of three words: most codes are in most strips, so that hardly any is rare."""
    rng = np.random.default_rng(3)
    texts = [" ".join(rng.choice(["a", "b", "c"], p=[0.9, 0.07, 0.03], size=int(n))) for n in rng.integers(1, 150, 60)]
    _strip_tables(spark, tmp_path, texts)
    found = QUERIES[name](spark, str(tmp_path))
    db = duckdb.connect()
    db.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    asked = db.execute(f"SELECT {', '.join(found.columns)} FROM ({ORACLES[name]})").fetchall()
    assert sorted(map(tuple, found.collect())) == sorted(asked)


def test_copies_of_a_strip_cost_no_more_than_one(spark, tmp_path):
    """4000 texts of one word: a row for each pair of patch features and strip features would be some 10^11."""
    _strip_tables(spark, tmp_path, ["a " * 40] * 4000)
    rows = [r for r in QUERIES["q_w1_acc_t"](spark, str(tmp_path)).collect() if r["tile_length"] == 32 and r["groups_n"] == 64]
    assert [(r["queries"], r["answered"]) for r in rows] == [(12000, 12000)]
    assert rows[0]["accuracy"] == round(3 / 12000, 6)  # strip 0 of document 0, which has part of each of its patches


def test_patches_without_rivals_are_not_looked_up(spark, tmp_path):
    """Texts of words of their own, and two that share 40 words: only patches that lie in those are asked."""
    from tilelocate.plans import strip_plan

    common = [f"c{i}" for i in range(40)]
    texts = [" ".join(f"w{i}x{k}" for k in range(90)) for i in range(20)] + [" ".join([f"a{i}x{k}" for k in range(6 * i)] + common + [f"b{i}x{k}" for k in range(30)]) for i in range(2)]
    _strip_tables(spark, tmp_path, texts)
    marks, near = strip_plan.coded_documents(spark, str(tmp_path))
    assert {r["doc_id"]: len(r["codes"]) for r in marks.collect() if r["codes"]} == {20: 38, 21: 38}
    for length in (32, 64):
        drawn, votes = strip_plan.strip_votes(marks, near, length, (8, 16, 32))
        asked = {(r["size"], r["query_id"]) for r in drawn.collect() if r["shared"] >= r["floor"]}
        assert asked and {q // 10 for _, q in asked} <= {20, 21} and {(r["size"], r["query_id"]) for r in votes.collect()} == asked
    db = duckdb.connect()
    db.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    for name in ("q_w1_acc_t", "q_w5_acc_t"):
        found = QUERIES[name](spark, str(tmp_path))
        assert sorted(map(tuple, found.collect())) == sorted(db.execute(f"SELECT {', '.join(found.columns)} FROM ({ORACLES[name]})").fetchall())


def test_neighbours_differ_in_one_bit(spark):
    codes = [0, 1, -(2**63), 1 << 40, 3, 2**62 + 5, 2**62 + 4]
    found = mih.neighbours(spark.createDataFrame([(c,) for c in codes], "code long")).collect()
    assert sorted(map(tuple, found)) == sorted((a, b) for a in codes for b in codes if ((a ^ b) & (2**64 - 1)).bit_count() == 1)


@pytest.mark.parametrize("unit", ["query_feature", "match", "weighted"])
def test_votes_by_code_equal_votes_by_pair(spark, unit):
    """Few codes, many features; a code without a near one, and none at all."""
    rng = np.random.default_rng(5)
    codes = [[int(v) for v in rng.integers(0, 4, 4)] for _ in range(12)] + [[65535] * 4, None]
    pick = lambda n: [codes[int(k)] for k in rng.integers(0, len(codes), n)]
    ref = spark.createDataFrame([(i, i // 10, c) for i, c in enumerate(pick(200))], "feature_id long, tile_id long, code array<int>")
    asked = spark.createDataFrame([(i // 15, i, c) for i, c in enumerate(pick(150))], "query_id long, qfeature long, qcode array<int>")
    index = mih.build(ref)
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert rows(mih.votes_by_code(asked, index, 2, unit=unit)) == rows(vote.tally(mih.search_radius(asked, index, 2), unit))
    assert rows(mih.hits(asked, index, 5)) == rows(mih.candidates(asked, index, 5).groupBy("query_id").count())


def test_equal_codes_are_searched_once(spark):
    """20000 features of one code on each side: a row for each pair would be 4 x 10^8 in each of four chunks."""
    one = spark.range(20_000).select(F.col("id").alias("feature_id"), F.expr("id div 1000").alias("tile_id"), F.array(*map(F.lit, (1, 2, 3, 4))).alias("code"))
    asked = one.select(F.col("tile_id").alias("query_id"), F.col("feature_id").alias("qfeature"), F.col("code").alias("qcode"))
    index = mih.build(one)
    assert {r["votes"] for r in mih.votes_by_code(asked, index, 2).collect()} == {1000}
    assert {r["work"] for r in mih.hits(asked, index, 2).collect()} == {4 * 1000 * 20_000}


def test_bucketed_projections_give_the_pairs_of_spark_ml(spark):
    """With no row for a pair on the way, also where all pairs share buckets."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector

    x, v = vectors(spark, 150)
    v = v.where("feature_id <> 7").union(v.where("feature_id = 8").withColumn("feature_id", F.lit(999).cast("long")))
    found = baseline.spark_lsh(v, 0.3, 2, 1.05)
    data = v.select("feature_id", array_to_vector(F.transform("qvec", lambda t: t / 10_000.0)).alias("v"))
    model = BucketedRandomProjectionLSH(inputCol="v", outputCol="h", bucketLength=0.3, numHashTables=2, seed=1).fit(data)
    pairs = model.approxSimilarityJoin(data, data, 1.05, "dist").where("datasetA.feature_id < datasetB.feature_id")
    asked = pairs.select("datasetA.feature_id", F.col("datasetB.feature_id").alias("b"), F.round("dist", 6)).collect()
    assert asked and sorted(map(tuple, found.collect())) == sorted(map(tuple, asked))
    assert "Join" not in found._jdf.queryExecution().executedPlan().toString()
