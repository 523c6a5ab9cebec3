"""Queries on vectors as descriptors: hashing, multi-index search, votes, words, histograms, and the experiments."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.ints import md5_int
from ..operators import baseline, binary, bow, measures, mih, pipeline, sampling, vocab, vote
from ..sources import carriers
from ..sources.tables import load, materialize, numbered
from . import sql as S
from .registry import query

SIGMA, RADIUS, WORDS = 500, 10, 16
#: The query set of searches: every feature whose id is divisible by 20, against all.
ASKED = "qfeature % 20 = 0"
SIZES = (1, 2, 4, 8, 16, 32, 64)
BASE = (S.COMPS, S.planes(), S.codes())
NOISY = (*BASE, S.noisy(SIGMA), S.codes("ncomps", "ncodes"))


def codes_of(spark, sf, sigma=0, bits=64) -> DataFrame:
    v = carriers.noisy(carriers.vectors(spark, sf), sigma)
    return binary.binarize(v, binary.plane_matrix(64, bits)).drop("qvec")


def as_queries(codes: DataFrame) -> DataFrame:
    return codes.select(F.col("tile_id").alias("query_id"), F.col("image_id").alias("qimage"), F.col("feature_id").alias("qfeature"), F.col("code").alias("qcode"))


def std_matches(spark, sf, where="true", sigma=SIGMA, r=RADIUS) -> DataFrame:
    q = as_queries(codes_of(spark, sf, sigma)).where(where)
    return mih.search_radius(q, mih.build(codes_of(spark, sf), extra=["image_id"]), r)


STD = (*NOISY, S.matches(RADIUS, "true"))


@query("q_quantize", S.with_(S.COMPS) + "SELECT feature_id, tile_id, image_id, CAST(d AS INTEGER) AS d, v FROM comps")
def _(spark: SparkSession, sf: str) -> DataFrame:
    return carriers.vectors(spark, sf).select("feature_id", "tile_id", "image_id", F.posexplode("qvec").alias("d", "v"))


_DIMS = "(SELECT DISTINCT unnest(range(len(embedding))) AS j FROM embeddings) s"


@query("q_hyperplanes", S.with_(S.planes().replace("range(64) s(j)", _DIMS)) + "SELECT b, j, w FROM planes")
def _(spark, sf):
    """Planes for the dimensions of the given vectors."""
    return binary.hyperplanes(spark, dims=carriers.dimensions(spark, sf))


@query("q_hyperplanes_rademacher", f"SELECT CAST(b AS INTEGER) AS b, CAST(j AS INTEGER) AS j, CAST(CASE WHEN {S.md5_int("'plane:rademacher:0:' || b || ':' || j")} % 2 = 0 THEN 1 ELSE -1 END AS BIGINT) AS w FROM range(64) t(b), {_DIMS}")
def _(spark, sf):
    return binary.hyperplanes(spark, kind="rademacher", dims=carriers.dimensions(spark, sf))


_CODES = S.with_(*BASE) + "SELECT feature_id, CAST(k AS INTEGER) AS chunk_no, c AS bucket FROM codes_chunks"


@query("q_lsh_codes", _CODES)
def _(spark, sf):
    return codes_of(spark, sf).select("feature_id", F.posexplode("code").alias("chunk_no", "bucket"))


@query("q_lsh_codes_relational", _CODES)
def _(spark, sf):
    return binary.binarize_relational(carriers.vectors(spark, sf), binary.hyperplanes(spark))


@query("q_lsh_bits_distance", " UNION ALL ".join(f"SELECT * FROM ({S.with_(S.COMPS, S.planes(b), S.codes(bits=b))} SELECT CAST({b} AS INTEGER) AS bits, count(*) AS pairs, CAST(sum({S.hd(chunks=b // 16)}) AS BIGINT) AS total_hd FROM codes a, codes b WHERE a.feature_id % 20 = 0 AND a.feature_id <> b.feature_id)" for b in (16, 32, 64, 128)))
def _(spark, sf):
    out = []
    for bits in (16, 32, 64, 128):
        c = codes_of(spark, sf, bits=bits)
        q = as_queries(c).where(ASKED).select("qfeature", "qcode")
        pairs = baseline.against_all(q, c).where("qfeature <> feature_id")
        out.append(pairs.agg(F.lit(bits).alias("bits"), F.count("*").alias("pairs"), F.sum(binary.hamming(F.col("qcode"), F.col("code"), bits // 16)).cast("long").alias("total_hd")))
    return out[0].union(out[1]).union(out[2]).union(out[3])


@query("q_lsh_balance", S.with_(*BASE) + "SELECT b, CAST(sum(CASE WHEN o THEN 1 ELSE 0 END) AS BIGINT) AS ones, count(*) AS n FROM codes_dots GROUP BY b")
def _(spark, sf):
    c = codes_of(spark, sf).select(F.posexplode("code").alias("k", "c"), F.lit(1)).select("k", "c", F.explode(F.sequence(F.lit(0), F.lit(15))).alias("i"))
    return c.groupBy((F.col("k") * 16 + F.col("i")).alias("b")).agg(F.sum(F.expr("shiftright(c, i) & 1")).cast("long").alias("ones"), F.count("*").alias("n"))


_ANGLE = f"""SELECT CAST(floor(acos(greatest(-1.0, least(1.0, dot / sqrt(CAST(na AS DOUBLE) * nb)))) / pi() * 20) AS INTEGER) AS angle_bin, count(*) AS pairs, round(avg(CAST(hd AS DOUBLE)) / 64, 6) AS mean_share
 FROM (SELECT a.feature_id AS x, b.feature_id AS y, CAST(sum(a.v * b.v) AS BIGINT) AS dot, CAST(sum(a.v * a.v) AS BIGINT) AS na, CAST(sum(b.v * b.v) AS BIGINT) AS nb FROM comps a JOIN comps b ON a.d = b.d AND a.feature_id <> b.feature_id WHERE a.feature_id % 20 = 0 GROUP BY ALL) p
 JOIN (SELECT a.feature_id AS x, b.feature_id AS y, {S.hd()} AS hd FROM codes a, codes b WHERE a.feature_id <> b.feature_id AND a.feature_id % 20 = 0) h USING (x, y) GROUP BY 1"""


@query("q_angle_vs_hamming", S.with_(*BASE) + _ANGLE)
def _(spark, sf):
    c = binary.binarize(carriers.vectors(spark, sf), binary.plane_matrix())
    found = baseline.angle_bins(c.where("feature_id % 20 = 0"), c)
    return found.select("angle_bin", "pairs", F.round(F.col("hd") / F.col("pairs") / 64, 6).alias("mean_share"))


@query("q_mih_index", S.with_(*BASE) + "SELECT CAST(k AS INTEGER) AS chunk_no, c AS bucket, feature_id, tile_id FROM codes_chunks")
def _(spark, sf):
    return mih.build(codes_of(spark, sf)).drop("code")


@query("q_mih_bucket_sizes", S.with_(*BASE) + "SELECT CAST(k AS INTEGER) AS chunk_no, count(*) AS buckets, max(n) AS largest, round(avg(n), 6) AS mean_size, CAST(sum(n * n) AS BIGINT) AS sum_squares, round(quantile_cont(n, 0.99), 6) AS p99 FROM (SELECT k, c, count(*) AS n FROM codes_chunks GROUP BY ALL) GROUP BY k")
def _(spark, sf):
    n = mih.build(codes_of(spark, sf)).groupBy("chunk_no", "bucket").agg(F.count("*").alias("n"))
    return n.groupBy("chunk_no").agg(F.count("*").alias("buckets"), F.max("n").alias("largest"), F.round(F.avg("n"), 6).alias("mean_size"), F.sum(F.col("n") * F.col("n")).alias("sum_squares"), F.round(F.percentile("n", F.lit(0.99)), 6).alias("p99"))


_LEFT = "a.feature_id % 20 = 0"


def _pairs(spark, sf, r, tight=False, dedupe="emit_once"):
    q = as_queries(codes_of(spark, sf)).where(ASKED)
    return mih.search_radius(q, mih.build(codes_of(spark, sf)), r, tight=tight, dedupe=dedupe).select("qfeature", "feature_id", "hd")


def _scan_sql(r):
    return S.with_(*BASE, S.matches(r, _LEFT, "codes")) + "SELECT qfeature, feature_id, hd FROM matches"


@query("q_mih_pairs", _scan_sql(18))
def _(spark, sf):
    return _pairs(spark, sf, 18)


@query("q_mih_pairs_tight", _scan_sql(17))
def _(spark, sf):
    return _pairs(spark, sf, 17, tight=True)


@query("q_mih_pairs_distinct", _scan_sql(14))
def _(spark, sf):
    return _pairs(spark, sf, 14, dedupe="distinct")


def _hinted(spark, sf, hint):
    q = mih.probes(as_queries(codes_of(spark, sf)).where(ASKED), 11)
    hits = q.hint(hint).join(mih.build(codes_of(spark, sf)), ["chunk_no", "bucket"])
    hd = binary.hamming(F.col("qcode"), F.col("code"))
    return hits.withColumn("hd", hd).where((hd <= 11) & mih.emit_once(F.col("qcode"), F.col("code"), 11, 4)).select("qfeature", "feature_id", "hd")


@query("q_mih_pairs_merge", _scan_sql(11))
def _(spark, sf):
    return _hinted(spark, sf, "merge")


@query("q_mih_pairs_shuffle_hash", _scan_sql(11))
def _(spark, sf):
    return _hinted(spark, sf, "shuffle_hash")


@query("q_hamming_scan", _scan_sql(18))
def _(spark, sf):
    q = as_queries(codes_of(spark, sf)).where(ASKED)
    return baseline.hamming_scan(q, codes_of(spark, sf), 18).select("qfeature", "feature_id", "hd")


@query("q_single_table", S.with_(S.COMPS, S.planes(16), S.codes(bits=16), S.matches(2, _LEFT, "codes", 1)) + "SELECT qfeature, feature_id, hd FROM matches")
def _(spark, sf):
    c = codes_of(spark, sf, bits=16)
    return baseline.single_table(as_queries(c).where(ASKED), c, 2).select("qfeature", "feature_id", "hd")


_KNN = S.with_(*BASE, S.matches(20, "true", "codes")) + "SELECT qfeature, feature_id, hd, CAST(rank AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY qfeature ORDER BY hd, feature_id) AS rank FROM matches) WHERE rank <= 3"


@query("q_mih_knn", _KNN)
def _(spark, sf):
    q = as_queries(codes_of(spark, sf))
    return mih.search_knn(q, mih.build(codes_of(spark, sf)), 3, 20).select("qfeature", "feature_id", "hd", "rank")


@query("q_mih_progressive", _KNN)
def _(spark, sf):
    q = materialize(as_queries(codes_of(spark, sf)), "queries")
    return mih.search_progressive(q, materialize(mih.build(codes_of(spark, sf)), "index"), 3, 20).select("qfeature", "feature_id", "hd", "rank")


def _counters_sql(r, base, extra=""):
    near = " + ".join(f"CASE WHEN bit_count(xor(a.c{k}, b.c{k})) <= {base} THEN 1 ELSE 0 END" for k in range(4))
    return f"SELECT CAST(sum(n) AS BIGINT) AS candidates, count(*) FILTER (WHERE n > 0) AS distinct_pairs, CAST(sum(n) - count(*) FILTER (WHERE n > 0) AS BIGINT) AS duplicates, count(*) FILTER (WHERE n > 0 AND hd <= {r}) AS survivors FROM (SELECT {near} AS n, {S.hd()} AS hd FROM ncodes a, codes b)"


@query("q_mih_counters", S.with_(*NOISY) + _counters_sql(10, 2))
def _(spark, sf):
    q = as_queries(codes_of(spark, sf, SIGMA))
    c = mih.candidates(q, mih.build(codes_of(spark, sf)), RADIUS)
    once = mih.emit_once(F.col("qcode"), F.col("code"), RADIUS, 4)
    near = binary.hamming(F.col("qcode"), F.col("code")) <= RADIUS
    return c.agg(F.count("*").alias("candidates"), F.count_if(once).alias("distinct_pairs"), F.count_if(~once).alias("duplicates"), F.count_if(once & near).alias("survivors"))


@query("q_mih_duplicates", S.with_(*NOISY) + f"SELECT qfeature, CAST(sum(n) AS BIGINT) AS hits, count(*) AS pairs FROM (SELECT a.feature_id AS qfeature, {' + '.join(f'CASE WHEN bit_count(xor(a.c{k}, b.c{k})) <= 2 THEN 1 ELSE 0 END' for k in range(4))} AS n FROM ncodes a, codes b) WHERE n > 0 GROUP BY qfeature")
def _(spark, sf):
    q = as_queries(codes_of(spark, sf, SIGMA))
    c = mih.candidates(q, mih.build(codes_of(spark, sf)), RADIUS)
    return c.groupBy("qfeature").agg(F.count("*").alias("hits"), F.count_if(mih.emit_once(F.col("qcode"), F.col("code"), RADIUS, 4)).alias("pairs"))


for _name, _unit, _sum in (("q_vote_top1", "query_feature", "count(DISTINCT qfeature)"), ("q_vote_match", "match", "count(*)"), ("q_vote_weighted", "weighted", "CAST(sum(64 - hd) AS BIGINT)")):

    @query(_name, S.with_(*STD, f"v AS (SELECT query_id, tile_id, {_sum} AS votes FROM matches GROUP BY ALL)", S.top("v")) + "SELECT query_id, tile_id, votes FROM best")
    def _(spark, sf, unit=_unit):
        return vote.rank_top(vote.tally(std_matches(spark, sf), unit)).select("query_id", "tile_id", "votes")


@query("q_top5", S.with_(*STD, S.VOTES, S.top("votes", n=5)) + "SELECT query_id, tile_id, votes, CAST(rank AS INTEGER) AS rank FROM best")
def _(spark, sf):
    return vote.rank_top(vote.tally(std_matches(spark, sf)), 5).select("query_id", "tile_id", "votes", "rank")


@query("q_vote_no_match", S.with_(*NOISY, S.matches(3, "true"), S.VOTES, S.top("votes")) + "SELECT t.query_id, b.tile_id, COALESCE(b.votes, 0) AS votes FROM (SELECT DISTINCT tile_id AS query_id FROM codes) t LEFT JOIN best b USING (query_id)")
def _(spark, sf):
    q = as_queries(codes_of(spark, sf, SIGMA))
    found = mih.search_radius(q, mih.build(codes_of(spark, sf)), 3)
    return vote.with_unanswered(q, vote.rank_top(vote.tally(found)))


_SIZES_SQL = "sizes AS (SELECT tile_id AS query_id, count(*) AS n FROM ncodes GROUP BY ALL)"


def _fused(how, need):
    @query(f"q_fuse_{how}", S.with_(*STD, S.VOTES, _SIZES_SQL) + f"SELECT query_id, tile_id, votes FROM votes JOIN sizes USING (query_id) WHERE votes >= {need}")
    def _(spark, sf):
        q = as_queries(codes_of(spark, sf, SIGMA))
        return vote.fuse(std_matches(spark, sf), q.groupBy("query_id").agg(F.count("*").alias("n")), how, 0.6)


_fused("intersect", "n")
_fused("quorum", "ceil(n * 0.6)")


@query("q_vote_margin", S.with_(*STD, S.VOTES, S.top("votes", n=2)) + "SELECT query_id, CAST(max(CASE WHEN rank = 1 THEN votes END) - COALESCE(max(CASE WHEN rank = 2 THEN votes END), 0) AS BIGINT) AS margin FROM best GROUP BY query_id")
def _(spark, sf):
    best = vote.rank_top(vote.tally(std_matches(spark, sf)), 2)
    at = lambda k: F.max(F.when(F.col("rank") == k, F.col("votes")))
    return best.groupBy("query_id").agg((at(1) - F.coalesce(at(2), F.lit(0).cast("long"))).alias("margin"))


# words and histograms
VOCAB = (S.COMPS, S.lloyd(WORDS), S.assign("words3", "comps", "ra"), S.hist("ra", "rhist"))
VOCAB_N = (*VOCAB, S.noisy(SIGMA), S.assign("words3", "ncomps", "qa"), S.hist("qa", "qhist"))


def word_model(spark, sf, k=WORDS):
    v = carriers.vectors(spark, sf)
    return v, vocab.train_int(v, k)


def histograms_of(spark, sf, sigma=SIGMA, k=WORDS):
    """(query histograms of every tile with noise, reference histograms)."""
    v, words = word_model(spark, sf, k)
    q = bow.histograms(vocab.assign(carriers.noisy(v, sigma), words)).withColumnRenamed("tile_id", "query_id")
    return q, bow.histograms(vocab.assign(v, words))


@query("q_vocab_int_lloyd", S.with_(S.COMPS, S.lloyd(WORDS)) + "SELECT word_id, CAST(d AS INTEGER) AS j, v FROM words3")
def _(spark, sf):
    return vocab.word_table(spark, word_model(spark, sf)[1])


@query("q_vocab_ml")
def _(spark, sf):
    model = vocab.train_ml(carriers.vectors(spark, sf), WORDS)
    return spark.createDataFrame([(i, [float(x) for x in c]) for i, c in enumerate(model.clusterCenters())], "word_id int, centre array<double>")


@query("q_vocab_inertia_by_k", " UNION ALL ".join(f"SELECT * FROM ({S.with_(S.COMPS, S.lloyd(k), S.assign('words3', 'comps', 'ra'))} SELECT CAST({k} AS INTEGER) AS k, CAST(sum(dist) AS BIGINT) AS inertia, count(*) AS n FROM ra)" for k in (8, 16, 32)))
def _(spark, sf):
    out = None
    for k in (8, 16, 32):
        v, words = word_model(spark, sf, k)
        one = vocab.inertia(vocab.assign(v, words)).select(F.lit(k).alias("k"), "inertia", "n")
        out = one if out is None else out.union(one)
    return out


@query("q_assign_exact", S.with_(*VOCAB) + "SELECT feature_id, word_id, dist FROM ra")
def _(spark, sf):
    v, words = word_model(spark, sf)
    return vocab.assign(v, words).select("feature_id", "word_id", "dist")


_APPROX = """lead AS (SELECT DISTINCT word_id AS l FROM words3 WHERE word_id % 4 = 0),
home AS (SELECT word_id, l FROM (SELECT a.word_id, b.word_id AS l, sum((a.v - b.v) * (a.v - b.v)) AS s FROM words3 a JOIN words3 b ON a.d = b.d WHERE b.word_id % 4 = 0 GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY word_id ORDER BY s, l) = 1),
alld AS MATERIALIZED (SELECT c.feature_id, w.word_id, CAST(sum((c.v - w.v) * (c.v - w.v)) AS BIGINT) AS dist FROM comps c JOIN words3 w ON c.d = w.d GROUP BY ALL),
near AS (SELECT feature_id, word_id AS l FROM alld WHERE word_id % 4 = 0 QUALIFY row_number() OVER (PARTITION BY feature_id ORDER BY dist, word_id) = 1),
approx AS (SELECT a.feature_id, a.word_id, a.dist FROM alld a JOIN near USING (feature_id) JOIN home h ON h.word_id = a.word_id AND h.l = near.l QUALIFY row_number() OVER (PARTITION BY a.feature_id ORDER BY a.dist, a.word_id) = 1)"""


@query("q_assign_approx", S.with_(*VOCAB, _APPROX) + "SELECT feature_id, word_id, dist FROM approx")
def _(spark, sf):
    v, words = word_model(spark, sf)
    return vocab.assign(v, words, "approx").select("feature_id", "word_id", "dist")


@query("q_assign_recall", S.with_(*VOCAB, _APPROX) + "SELECT count(*) AS n, count(*) FILTER (WHERE a.word_id = b.word_id) AS same, round(count(*) FILTER (WHERE a.word_id = b.word_id) / count(*), 6) AS recall FROM ra a JOIN approx b USING (feature_id)")
def _(spark, sf):
    v, words = word_model(spark, sf)
    both = vocab.assign(v, words).select("feature_id", "word_id").join(vocab.assign(v, words, "approx").select("feature_id", F.col("word_id").alias("w2")), "feature_id")
    return both.agg(F.count("*").alias("n"), F.count_if(F.col("word_id") == F.col("w2")).alias("same"), F.round(F.count_if(F.col("word_id") == F.col("w2")) / F.count("*"), 6).alias("recall"))


@query("q_bow_counts", S.with_(*VOCAB) + "SELECT tile_id, word_id, n FROM rhist")
def _(spark, sf):
    v, words = word_model(spark, sf)
    return bow.counts(vocab.assign(v, words))


@query("q_bow_hist", S.with_(*VOCAB) + "SELECT tile_id, word_id, n, round(tf, 9) AS tf FROM rhist")
def _(spark, sf):
    return histograms_of(spark, sf)[1].withColumn("tf", F.round("tf", 9))


@query("q_bow_tfidf", S.with_(*VOCAB) + "SELECT tile_id, word_id, n, round(tf, 9) AS tf, round(ln(t.tiles / df), 9) AS idf, round(tf * ln(t.tiles / df), 9) AS tfidf FROM rhist JOIN (SELECT word_id, count(*) AS df FROM rhist GROUP BY ALL) USING (word_id), (SELECT count(DISTINCT tile_id) AS tiles FROM rhist) t")
def _(spark, sf):
    v, words = word_model(spark, sf)
    h = bow.histograms(vocab.assign(v, words), weight="tfidf")
    return h.select("tile_id", "word_id", "n", *(F.round(c, 9).alias(c) for c in ("tf", "idf", "tfidf")))


@query("q_bow_empty_tiles", S.with_(*VOCAB) + "SELECT t AS tile_id, CAST(COALESCE(w, 0) AS BIGINT) AS words, CAST(COALESCE(f, 0) AS BIGINT) AS features FROM (SELECT unnest(range((SELECT max(tile_id) + 51 FROM rhist))) AS t) LEFT JOIN (SELECT tile_id, count(*) AS w, sum(n) AS f FROM rhist GROUP BY ALL) ON tile_id = t")
def _(spark, sf):
    """Fifty tiles beyond the last have no features."""
    hist = materialize(histograms_of(spark, sf)[1], "histograms")
    last = hist.agg(F.max("tile_id").alias("last"))
    tiles = last.select(F.explode(F.sequence(F.lit(0).cast("long"), F.col("last") + 50)).alias("tile_id"))
    return bow.with_empty(tiles, hist)


for _metric in ("l1", "l2", "cosine", "intersect", "chi2"):

    @query(f"q_bow_top1_{_metric}", S.with_(*VOCAB_N, S.bow_scores(metric=_metric), S.top("scores", by="dist")) + "SELECT query_id, tile_id, round(dist, 6) + 0.0 AS dist FROM best")
    def _(spark, sf, metric=_metric):
        q, r = (materialize(h, "histograms") for h in histograms_of(spark, sf))
        return bow.search(q, r, 1, metric).select("query_id", "tile_id", (F.round("dist", 6) + 0.0).alias("dist"))


@query("q_bow_counters", S.with_(*VOCAB) + "SELECT count(*) AS descriptors, count(DISTINCT tile_id) AS tiles, CAST(sum(n) AS BIGINT) AS features FROM rhist")
def _(spark, sf):
    return histograms_of(spark, sf)[1].agg(F.count("*").alias("descriptors"), F.countDistinct("tile_id").alias("tiles"), F.sum("n").alias("features"))


@query("q_word_entropy", S.with_(*VOCAB) + "SELECT tile_id, round(-sum(tf * ln(tf)), 6) AS entropy FROM rhist GROUP BY tile_id")
def _(spark, sf):
    return bow.entropy(histograms_of(spark, sf)[1]).withColumn("entropy", F.round("entropy", 6))


# baselines and measures
@query("q_exact_nn", S.with_(S.COMPS, S.noisy(SIGMA)) + "SELECT qfeature, feature_id, dist, CAST(rank AS INTEGER) AS rank FROM (SELECT a.feature_id AS qfeature, b.feature_id, CAST(sum((a.v - b.v) * (a.v - b.v)) AS BIGINT) AS dist, row_number() OVER (PARTITION BY a.feature_id ORDER BY sum((a.v - b.v) * (a.v - b.v)), b.feature_id) AS rank FROM ncomps a JOIN comps b ON a.d = b.d WHERE a.feature_id % 20 = 0 GROUP BY ALL) WHERE rank <= 2".replace("GROUP BY ALL)", "GROUP BY a.feature_id, b.feature_id)"))
def _(spark, sf):
    v = carriers.vectors(spark, sf)
    q = carriers.noisy(v.where("feature_id % 20 = 0"), SIGMA).select(F.col("feature_id").alias("qfeature"), F.col("qvec").alias("qvec_q"))
    return baseline.exact_features(q, v, 2).select("qfeature", "feature_id", "dist", "rank")


@query("q_recall_binary", S.with_(*BASE, "vd AS (SELECT a.feature_id AS q, b.feature_id AS f, sum((a.v - b.v) * (a.v - b.v)) AS s FROM comps a JOIN comps b ON a.d = b.d AND a.feature_id <> b.feature_id WHERE a.feature_id % 20 = 0 GROUP BY a.feature_id, b.feature_id)", "vn AS (SELECT q, f FROM vd QUALIFY row_number() OVER (PARTITION BY q ORDER BY s, f) <= 10)", f"bn AS (SELECT a.feature_id AS q, b.feature_id AS f FROM codes a, codes b WHERE a.feature_id % 20 = 0 AND a.feature_id <> b.feature_id QUALIFY row_number() OVER (PARTITION BY a.feature_id ORDER BY {S.hd()}, b.feature_id) <= 10)") + "SELECT 10 AS n, count(*) AS common, round(count(*) / (SELECT count(*) FROM vn), 6) AS recall FROM vn JOIN bn USING (q, f)")
def _(spark, sf):
    v = binary.binarize(carriers.vectors(spark, sf), binary.plane_matrix())
    q = v.where("feature_id % 20 = 0").select(F.col("feature_id").alias("q"), F.col("qvec").alias("qv"), F.col("code").alias("qc"))
    p = baseline.against_all(q, v).where("q <> feature_id")
    s = F.aggregate(F.zip_with("qvec", "qv", lambda a, b: (a - b) * (a - b)), F.lit(0).cast("long"), lambda x, y: x + y)
    p = p.select("q", "feature_id", s.alias("s"), binary.hamming(F.col("qc"), F.col("code")).alias("hd"))
    w = lambda c: Window.partitionBy("q").orderBy(c, "feature_id")
    both = p.withColumn("a", F.row_number().over(w("s"))).withColumn("b", F.row_number().over(w("hd"))).where("a <= 10")
    common = F.count_if(F.col("b") <= 10)
    return both.agg(F.lit(10).alias("n"), common.alias("common"), F.round(common / F.count("*"), 6).alias("recall"))


@query("q_spark_lsh")
def _(spark, sf):
    return baseline.spark_lsh(carriers.vectors(spark, sf))


@query("q_self_near_dups", S.with_(*BASE) + f"SELECT a.feature_id AS a, b.feature_id AS b, CAST({S.hd()} AS INTEGER) AS hd FROM codes a, codes b WHERE a.feature_id < b.feature_id AND {S.hd()} <= 12")
def _(spark, sf):
    c = codes_of(spark, sf)
    found = mih.search_radius(as_queries(c), mih.build(c), 12)
    return found.where("qfeature < feature_id").select(F.col("qfeature").alias("a"), F.col("feature_id").alias("b"), "hd")


@query("q_query_draw", S.with_(S.draws()) + "SELECT query_id, run, seed, u % (SELECT count(DISTINCT vec_id // 100) FROM embeddings) AS image_id, ux % 257 AS x0, uy % 257 AS y0, ux % 257 + 64 AS x1, uy % 257 + 64 AS y1 FROM draws")
def _(spark, sf):
    """Patches of the images that the given vectors make."""
    return sampling.draw(spark, carriers.raster_images(spark, sf), 320, 320, 64)


def drawn_tiles(spark, sf, tiles: DataFrame) -> DataFrame:
    """query_id, run, tile_id: each draw's tile among those given, in order of id."""
    ranked = materialize(numbered(tiles.select("tile_id").distinct(), "tile_id", name="_k"), "tiles")
    n = ranked.count()
    return sampling.numbers(spark).withColumn("_k", F.col("u") % n).join(ranked, "_k").select("query_id", "run", "tile_id")


TRUTH = (S.draws(), "tl AS (SELECT tile_id, row_number() OVER (ORDER BY tile_id) - 1 AS k FROM (SELECT DISTINCT tile_id FROM comps))", "asked AS MATERIALIZED (SELECT query_id, run, tile_id AS truth FROM draws, (SELECT count(*) AS nt FROM tl) JOIN tl ON k = u % nt)")
_ACC_BASE = (*BASE, S.noisy(1000), S.codes("ncomps", "ncodes"), S.matches(RADIUS, "a.feature_id % 5 < 2"), S.VOTES)


def _hard(spark, sf):
    """Two noisy descriptors of each tile: answers by tile, drawn queries, true tiles."""
    v = carriers.vectors(spark, sf)
    q = as_queries(codes_of(spark, sf, 1000)).where("qfeature % 5 < 2")
    top = vote.rank_top(vote.tally(mih.search_radius(q, mih.build(codes_of(spark, sf)), RADIUS)), 5)
    asked = drawn_tiles(spark, sf, v)
    hits = asked.select(F.col("query_id").alias("d"), F.col("tile_id").alias("query_id")).join(top, "query_id").select(F.col("d").alias("query_id"), "tile_id", "rank")
    return asked.select("query_id", "run"), hits, asked.select("query_id", "tile_id")


def _acc_sql(n):
    return S.with_(*_ACC_BASE, S.top("votes", n=n), *TRUTH) + "SELECT run, count(*) AS queries, CAST(sum(ok) AS BIGINT) AS hits, round(sum(ok) / count(*), 6) AS accuracy FROM (SELECT run, CASE WHEN EXISTS (SELECT 1 FROM best b WHERE b.query_id = truth AND b.tile_id = truth) THEN 1 ELSE 0 END AS ok FROM asked) GROUP BY run"


@query("q_acc_top1", _acc_sql(1))
def _(spark, sf):
    return measures.accuracy(*_hard(spark, sf))


@query("q_acc_topn", _acc_sql(5))
def _(spark, sf):
    return measures.accuracy(*_hard(spark, sf), n=5)


@query("q_acc_runs", f"SELECT count(*) AS runs, round(avg(accuracy), 6) AS mean_accuracy, round(stddev_samp(accuracy), 6) AS sd_accuracy FROM ({_acc_sql(1)})")
def _(spark, sf):
    return measures.over_runs(measures.accuracy(*_hard(spark, sf)))


_HITS = S.with_(*_ACC_BASE, S.top("votes", n=1), *TRUTH)


@query("q_hits_semi", _HITS + "SELECT query_id, truth AS tile_id FROM asked WHERE EXISTS (SELECT 1 FROM best b WHERE b.query_id = truth AND b.tile_id = truth)")
def _(spark, sf):
    _, hits, truth = _hard(spark, sf)
    return truth.join(hits.where("rank = 1"), ["query_id", "tile_id"], "left_semi")


@query("q_miss_anti", _HITS + "SELECT query_id, truth AS tile_id FROM asked WHERE NOT EXISTS (SELECT 1 FROM best b WHERE b.query_id = truth AND b.tile_id = truth)")
def _(spark, sf):
    _, hits, truth = _hard(spark, sf)
    return truth.join(hits.where("rank = 1"), ["query_id", "tile_id"], "left_anti")


@query("q_locate_fmih", _HITS + "SELECT a.query_id, a.run, b.tile_id, COALESCE(b.tile_id = a.truth, false) AS correct FROM asked a LEFT JOIN best b ON b.query_id = a.truth")
def _(spark, sf):
    queries, hits, truth = _hard(spark, sf)
    t = truth.withColumnRenamed("tile_id", "truth")
    out = queries.join(hits.where("rank = 1"), "query_id", "left").join(t, "query_id")
    return out.select("query_id", "run", "tile_id", F.coalesce(F.col("tile_id") == F.col("truth"), F.lit(False)).alias("correct"))


@query("q_locate_fbow", S.with_(*VOCAB_N, S.bow_scores(), S.top("scores", by="dist"), *TRUTH) + "SELECT a.query_id, a.run, b.tile_id, COALESCE(b.tile_id = a.truth, false) AS correct FROM asked a LEFT JOIN best b ON b.query_id = a.truth")
def _(spark, sf):
    q, r = histograms_of(spark, sf)
    top = vote.rank_top(bow.scores(q, r), 1, "dist", False).select(F.col("query_id").alias("truth"), "tile_id")
    asked = drawn_tiles(spark, sf, carriers.vectors(spark, sf)).withColumnRenamed("tile_id", "truth")
    return asked.join(top, "truth", "left").select("query_id", "run", "tile_id", F.coalesce(F.col("tile_id") == F.col("truth"), F.lit(False)).alias("correct"))


@query("q_locate_region", S.with_(*STD, S.VOTES, S.top("votes")) + "SELECT b.query_id, b.tile_id, b.tile_id % 64 AS image_id, n_name AS nation, r_name AS region FROM best b LEFT JOIN nation ON n_nationkey = (b.tile_id % 64) % 25 LEFT JOIN region ON r_regionkey = n_regionkey")
def _(spark, sf):
    top = vote.rank_top(vote.tally(std_matches(spark, sf))).select("query_id", "tile_id", (F.col("tile_id") % 64).alias("image_id"))
    return pipeline.to_location(top, 64, load(spark, sf, "nation"), load(spark, sf, "region"))


@query("q_coarse_confusion", S.with_(*_ACC_BASE, S.top("votes", n=1)) + "SELECT t.r_name AS true_region, f.r_name AS found_region, count(*) AS n FROM best b JOIN nation tn ON tn.n_nationkey = (b.query_id % 64) % 25 JOIN region t ON t.r_regionkey = tn.n_regionkey JOIN nation fn ON fn.n_nationkey = (b.tile_id % 64) % 25 JOIN region f ON f.r_regionkey = fn.n_regionkey GROUP BY ALL")
def _(spark, sf):
    q = as_queries(codes_of(spark, sf, 1000)).where("qfeature % 5 < 2")
    top = vote.rank_top(vote.tally(mih.search_radius(q, mih.build(codes_of(spark, sf)), RADIUS)))
    place = load(spark, sf, "nation").join(load(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_nationkey").cast("long").alias("k"), "r_name")
    a = place.select(F.col("k").alias("ka"), F.col("r_name").alias("true_region"))
    b = place.select(F.col("k").alias("kb"), F.col("r_name").alias("found_region"))
    at = lambda c: (F.col(c) % 64) % 25
    return top.join(F.broadcast(a), at("query_id") == F.col("ka")).join(F.broadcast(b), at("tile_id") == F.col("kb")).groupBy("true_region", "found_region").agg(F.count("*").alias("n"))


@query("q_chance", S.with_(S.COMPS, *TRUTH) + "SELECT count(*) AS queries, round(1.0 / max(nt), 9) AS chance FROM asked, (SELECT count(*) AS nt FROM tl)")
def _(spark, sf):
    v = carriers.vectors(spark, sf)
    asked = drawn_tiles(spark, sf, v)
    return baseline.chance(asked.select("query_id", "tile_id"), v.select("tile_id").distinct().count())


# experiments: target sizes, query sizes, noise, design choices
def by_size(spark, sf, method, sigma=SIGMA, sizes=SIZES, per_tile=5, bits=64, r=RADIUS, k=WORDS, with_cost=False):
    """size, query tile and its answer within each nested target set; with_cost: candidates (mih) or histogram rows that
    share a word (bow) instead."""
    ranks = F.broadcast(carriers.image_rank(spark))
    size = F.broadcast(spark.createDataFrame([(s,) for s in sizes], "size long"))
    member = lambda df, image, name: df.join(ranks.withColumnRenamed("image_id", image).withColumnRenamed("image_rank", name), image)
    if method == "mih":
        q = as_queries(codes_of(spark, sf, sigma, bits)).where(f"qfeature % 5 < {per_tile}")
        index = mih.build(codes_of(spark, sf, bits=bits), bits // 16, ["image_id"])
        pairs = mih.candidates(q, index, r, bits // 16) if with_cost else mih.search_radius(q, index, r, bits // 16)
    else:
        v, words = word_model(spark, sf, k)
        qh = bow.histograms(vocab.assign(carriers.noisy(v, sigma).where(f"feature_id % 5 < {per_tile}"), words)).withColumnRenamed("tile_id", "query_id")
        rh = bow.histograms(vocab.assign(v, words))
        pairs = qh.select("query_id", "word_id").join(rh.select("tile_id", "word_id"), "word_id") if with_cost else bow.scores(qh, rh)
        pairs = pairs.withColumn("qimage", F.col("query_id") % 64).withColumn("image_id", F.col("tile_id") % 64)
    pairs = member(member(pairs, "image_id", "_r"), "qimage", "_q")
    inside = F.greatest("_r", "_q")  # a pair counts in every set that is larger than this
    if with_cost:
        each = pairs.groupBy(inside.alias("_at")).agg(F.count("*").alias("n"))
        return each.join(size, F.col("_at") < F.col("size")).groupBy("size").agg(F.sum("n").cast("long").alias("work"))
    # the best tile of each image first: sets only add images
    own, order = ["query_id", "_q", "_r"], ("votes", True) if method == "mih" else ("dist", False)
    pairs = pairs.groupBy(*own, "tile_id").agg(F.countDistinct("qfeature").alias("votes")) if method == "mih" else pairs.select(*own, "tile_id", "dist")
    rank = lambda by: F.row_number().over(Window.partitionBy(*by).orderBy(F.col(order[0]).desc() if order[1] else F.col(order[0]), "tile_id"))
    best = pairs.withColumn("_n", rank(own)).where("_n = 1").join(size, inside < F.col("size"))
    top = best.withColumn("_n", rank(["size", "query_id"])).where("_n = 1")
    return top.select("size", F.col("query_id").alias("query_tile"), "tile_id")


def accuracy_by_size(spark, sf, method, **kw):
    """size, runs, mean and deviation of the accuracy over runs of drawn queries."""
    sizes = kw.get("sizes", SIZES)
    tiles = carriers.vectors(spark, sf).select("tile_id", "image_id").distinct().join(F.broadcast(carriers.image_rank(spark)), "image_id")
    sets = tiles.crossJoin(F.broadcast(spark.createDataFrame([(s,) for s in sizes], "size long"))).where("image_rank < size")
    sets = materialize(numbered(sets.select("size", "tile_id"), "size", "tile_id", name="_n"), "sets")
    n = sets.groupBy("size").agg(F.min("_n").alias("_first"), F.count("*").alias("nt"))  # a row for each size
    sets = sets.join(F.broadcast(n), "size").select("size", "tile_id", (F.col("_n") - F.col("_first")).alias("k"))
    asked = sampling.numbers(spark).crossJoin(F.broadcast(n.select("size", "nt"))).withColumn("k", F.col("u") % F.col("nt"))
    asked = asked.join(sets.select("size", "k", F.col("tile_id").alias("query_tile")), ["size", "k"])
    top = by_size(spark, sf, method, **kw)
    each = asked.join(top, ["size", "query_tile"], "left").groupBy("size", "run").agg(F.avg(F.when(F.col("tile_id") == F.col("query_tile"), 1.0).otherwise(0.0)).alias("accuracy"))
    return each.groupBy("size").agg(F.count("*").alias("runs"), F.round(F.avg("accuracy"), 6).alias("mean_accuracy"), F.round(F.stddev_samp("accuracy"), 6).alias("sd_accuracy"))


def _size_rows(sizes):
    return "sizes AS (SELECT unnest([" + ", ".join(map(str, sizes)) + "]) AS size)"


def _asked_sizes(sizes):
    return (S.RANKS, _size_rows(sizes), S.draws(), "sets AS (SELECT size, tile_id, row_number() OVER (PARTITION BY size ORDER BY tile_id) - 1 AS k, count(*) OVER (PARTITION BY size) AS nt FROM (SELECT DISTINCT tile_id, image_id FROM comps) JOIN ranks USING (image_id), sizes WHERE image_rank < size)", "asked AS MATERIALIZED (SELECT s.size, d.run, s.tile_id AS query_tile FROM draws d JOIN sets s ON s.k = d.u % s.nt)")


_MEMBER = "JOIN ranks a ON a.image_id = m.query_id % 64 JOIN ranks b ON b.image_id = m.tile_id % 64, sizes WHERE a.image_rank < size AND b.image_rank < size"


def _answers(method):
    if method == "mih":
        return f"answers AS (SELECT * FROM (SELECT size, query_id, tile_id, row_number() OVER (PARTITION BY size, query_id ORDER BY count(DISTINCT qfeature) DESC, tile_id) AS rank FROM (SELECT size, m.query_id, m.tile_id, qfeature FROM matches m {_MEMBER}) GROUP BY size, query_id, tile_id) WHERE rank = 1)"
    return f"answers AS (SELECT * FROM (SELECT size, m.query_id, m.tile_id, row_number() OVER (PARTITION BY size, m.query_id ORDER BY m.dist, m.tile_id) AS rank FROM scores m {_MEMBER}) WHERE rank = 1)"


def _acc_by_size_sql(method, sizes=SIZES, sigma=SIGMA, per_tile=5, bits=64, r=RADIUS, k=WORDS):
    if method == "mih":
        parts = (S.COMPS, S.planes(bits), S.codes(bits=bits), S.noisy(sigma), S.codes("ncomps", "ncodes", bits), S.matches(r, f"a.feature_id % 5 < {per_tile}", chunks=bits // 16))
    else:
        parts = (S.COMPS, S.lloyd(k), S.assign("words3", "comps", "ra"), S.hist("ra", "rhist"), S.noisy(sigma), f"few AS (SELECT * FROM ncomps WHERE feature_id % 5 < {per_tile})", S.assign("words3", "few", "qa"), S.hist("qa", "qhist"), S.bow_scores())
    return S.with_(*parts, *_asked_sizes(sizes), _answers(method)) + "SELECT size, count(*) AS runs, round(avg(accuracy), 6) AS mean_accuracy, round(stddev_samp(accuracy), 6) AS sd_accuracy FROM (SELECT q.size, q.run, avg(CASE WHEN a.tile_id = q.query_tile THEN 1.0 ELSE 0.0 END) AS accuracy FROM asked q LEFT JOIN answers a ON a.size = q.size AND a.query_id = q.query_tile GROUP BY q.size, q.run) GROUP BY size"


def _labelled(df, **values):
    return df.select(*(F.lit(v).alias(k) for k, v in values.items()), "*")


def _union(frames):
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def _union_sql(parts):
    return " UNION ALL ".join(f"SELECT {', '.join(f'{v!r} AS {k}' if isinstance(v, str) else f'CAST({v} AS INTEGER) AS {k}' for k, v in names.items())}, * FROM ({text})" for names, text in parts)


@query("q_w1_acc_f", _union_sql([({"method": m}, _acc_by_size_sql(m)) for m in ("mih", "bow")]))
def _(spark, sf):
    return _union([_labelled(accuracy_by_size(spark, sf, m), method=m) for m in ("mih", "bow")])


@query("q_compare_configs", f"SELECT a.size, a.mean_accuracy AS mih, b.mean_accuracy AS bow, a.mean_accuracy >= b.mean_accuracy AS hashing_wins FROM ({_acc_by_size_sql('mih', sigma=0)}) a JOIN ({_acc_by_size_sql('bow', sigma=0)}) b USING (size)")
def _(spark, sf):
    a = accuracy_by_size(spark, sf, "mih", sigma=0).select("size", F.col("mean_accuracy").alias("mih"))
    b = accuracy_by_size(spark, sf, "bow", sigma=0).select("size", F.col("mean_accuracy").alias("bow"))
    return a.join(b, "size").withColumn("hashing_wins", F.col("mih") >= F.col("bow"))


_W1 = _union_sql([({"config": f"{m}-{s}"}, _acc_by_size_sql(m, sizes=(64,), sigma=s)) for m in ("mih", "bow") for s in (500, 1000)])


@query("q_within_std", f"SELECT a.config AS left_config, b.config AS right_config, round(abs(a.mean_accuracy - b.mean_accuracy), 6) AS gap, abs(a.mean_accuracy - b.mean_accuracy) <= greatest(a.sd_accuracy, b.sd_accuracy) AS within FROM ({_W1}) a JOIN ({_W1}) b ON a.config < b.config")
def _(spark, sf):
    stats = _union([_labelled(accuracy_by_size(spark, sf, m, sizes=(64,), sigma=s), config=f"{m}-{s}") for m in ("mih", "bow") for s in (500, 1000)])
    return measures.within_std(materialize(stats, "stats"), "config")


def _cost_sql(method, sizes=SIZES, per_tile=5):
    if method == "mih":
        near = " + ".join(f"CASE WHEN bit_count(xor(a.c{k}, b.c{k})) <= 2 THEN 1 ELSE 0 END" for k in range(4))
        body = f"hits AS MATERIALIZED (SELECT a.tile_id AS query_id, b.tile_id, {near} AS n FROM ncodes a, codes b WHERE a.feature_id % 5 < {per_tile})"
        parts = (*NOISY, body)
    else:
        parts = (*VOCAB, S.noisy(SIGMA), f"few AS (SELECT * FROM ncomps WHERE feature_id % 5 < {per_tile})", S.assign("words3", "few", "qa"), S.hist("qa", "qhist"), "hits AS MATERIALIZED (SELECT q.tile_id AS query_id, r.tile_id, 1 AS n FROM qhist q JOIN rhist r USING (word_id))")
    return S.with_(*parts, S.RANKS, _size_rows(sizes)) + f"SELECT size, CAST(sum(n) AS BIGINT) AS work FROM hits m {_MEMBER} GROUP BY size"


@query("q_w2_cost_f", _union_sql([({"method": m}, _cost_sql(m)) for m in ("mih", "bow")]))
def _(spark, sf):
    return _union([_labelled(by_size(spark, sf, m, with_cost=True), method=m) for m in ("mih", "bow")])


@query("q_scaling_slope", f"SELECT method, round(regr_slope(ln(CAST(work AS DOUBLE)), ln(CAST(size AS DOUBLE))), 6) AS slope, count(*) AS points FROM ({_union_sql([({'method': m}, _cost_sql(m)) for m in ('mih', 'bow')])}) WHERE work > 0 GROUP BY method")
def _(spark, sf):
    rows = _union([_labelled(by_size(spark, sf, m, with_cost=True), method=m) for m in ("mih", "bow")])
    return measures.scaling(rows, "size", "work", ("method",))


@query("q_scaling_lag", f"SELECT method, size, mean_accuracy, round(mean_accuracy - lag(mean_accuracy) OVER (PARTITION BY method ORDER BY size), 6) AS delta FROM ({_union_sql([({'method': m}, _acc_by_size_sql(m)) for m in ('mih', 'bow')])})")
def _(spark, sf):
    rows = _union([_labelled(accuracy_by_size(spark, sf, m), method=m) for m in ("mih", "bow")])
    return measures.deltas(rows, "size", "mean_accuracy", "method")


_W5 = [({"method": m, "descriptors": n}, _acc_by_size_sql(m, sizes=(64,), per_tile=n)) for m in ("mih", "bow") for n in (1, 2, 5)]


@query("q_w5_acc_f", _union_sql(_W5))
def _(spark, sf):
    return _union([_labelled(accuracy_by_size(spark, sf, m, sizes=(64,), per_tile=n), method=m, descriptors=n) for m in ("mih", "bow") for n in (1, 2, 5)])


@query("q_w6_cost_f", _union_sql([({"method": m, "descriptors": n}, _cost_sql(m, (64,), n)) for m in ("mih", "bow") for n in (1, 2, 5)]))
def _(spark, sf):
    return _union([_labelled(by_size(spark, sf, m, sizes=(64,), per_tile=n, with_cost=True), method=m, descriptors=n) for m in ("mih", "bow") for n in (1, 2, 5)])


@query("q_w13_noise", _union_sql([({"method": m, "sigma": s}, _acc_by_size_sql(m, sizes=(64,), sigma=s)) for m in ("mih", "bow") for s in (0, 200, 500, 1000)]))
def _(spark, sf):
    return _union([_labelled(accuracy_by_size(spark, sf, m, sizes=(64,), sigma=s), method=m, sigma=s) for m in ("mih", "bow") for s in (0, 200, 500, 1000)])


@query("q_w14_bits", _union_sql([({"bits": b}, _acc_by_size_sql("mih", sizes=(64,), per_tile=2, bits=b, r=b * 10 // 64)) for b in (16, 32, 64)]))
def _(spark, sf):
    return _union([_labelled(accuracy_by_size(spark, sf, "mih", sizes=(64,), per_tile=2, bits=b, r=b * 10 // 64), bits=b) for b in (16, 32, 64)])


@query("q_w14_k", _union_sql([({"k": k}, _acc_by_size_sql("bow", sizes=(64,), k=k)) for k in (8, 16, 32)]))
def _(spark, sf):
    return _union([_labelled(accuracy_by_size(spark, sf, "bow", sizes=(64,), k=k), k=k) for k in (8, 16, 32)])


@query("q_w14_radius", _union_sql([({"r": r}, _acc_by_size_sql("mih", sizes=(64,), per_tile=1, r=r)) for r in (4, 8, 12)]))
def _(spark, sf):
    return _union([_labelled(accuracy_by_size(spark, sf, "mih", sizes=(64,), per_tile=1, r=r), r=r) for r in (4, 8, 12)])


@query("q_image_order", S.with_(S.RANKS.replace("range(64) t(id)", "(SELECT DISTINCT (vec_id // 5) % 64 AS id FROM embeddings)")) + "SELECT image_id, image_rank FROM ranks")
def _(spark, sf):
    """The images that the given vectors lie in."""
    return carriers.image_rank(spark, carriers.vectors(spark, sf).select("image_id").distinct())


@query("q_feature_counts", S.with_(S.COMPS) + "SELECT tile_id, count(DISTINCT feature_id) AS features FROM comps GROUP BY tile_id")
def _(spark, sf):
    return measures.feature_counts(carriers.vectors(spark, sf), "tile_id")


@query("q_sample_share", f"SELECT count(*) AS features, count(*) FILTER (WHERE {S.md5_int("'sample:' || vec_id")} % 4 = 0) AS sampled FROM embeddings")
def _(spark, sf):
    v = carriers.vectors(spark, sf)
    return v.agg(F.count("*").alias("features"), F.count_if(md5_int(F.concat(F.lit("sample:"), F.col("feature_id").cast("string"))) % 4 == 0).alias("sampled"))
