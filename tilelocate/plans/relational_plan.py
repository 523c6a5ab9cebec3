"""The relational operators around the methods: scans, filters, joins, aggregates, windows, sets, functions, streams."""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import udfs
from ..operators import measures, mih, vote
from ..sources import carriers, patches
from ..sources.tables import load
from ..streaming import locate
from . import sql as S
from .registry import query
from .vector_plan import ASKED, BASE, STD, as_queries, codes_of, std_matches

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
_RESULTS = """results AS MATERIALIZED (SELECT user_id % 4 AS run, event_type AS config, CASE WHEN event_id % 2 = 0 THEN 64 ELSE 128 END AS tile, CASE WHEN value >= 50 THEN 1 ELSE 0 END AS ok, value AS ms FROM events)"""


def results(spark, sf):
    """Events as answered queries: run, config, tile, ok, ms."""
    e = load(spark, sf, "events")
    return e.select((F.col("user_id") % 4).alias("run"), F.col("event_type").alias("config"), F.when(F.col("event_id") % 2 == 0, 64).otherwise(128).alias("tile"), (F.col("value") >= 50).cast("int").alias("ok"), F.col("value").alias("ms"))


@query("q_scan_counts", " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in TABLES))
def _(spark, sf):
    out = None
    for t in TABLES:
        one = load(spark, sf, t).agg(F.lit(t).alias("name"), F.count("*").alias("n"))
        out = one if out is None else out.union(one)
    return out


@query("q_patch_source")
def _(spark, sf):
    """Patches of the images that the given vectors make."""
    patches.register(spark)
    return spark.read.format("patches").option("images", carriers.raster_images(spark, sf)).option("width", 320).option("height", 320).option("size", 64).load()


@query("q_reference_quality_filter", "SELECT d.lang, count(*) AS n FROM documents d WHERE d.lang IN ('en', 'de') AND d.n_chars BETWEEN 200 AND 5000 AND d.source LIKE 'src1%' AND EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND l.quality IS NOT DISTINCT FROM 1) GROUP BY d.lang")
def _(spark, sf):
    good = load(spark, sf, "labels").where(F.col("quality").eqNullSafe(1)).select("doc_id")
    d = load(spark, sf, "documents").where(F.col("lang").isin("en", "de") & F.col("n_chars").between(200, 5000) & F.col("source").like("src1%"))
    return d.join(good, "doc_id", "left_semi").groupBy("lang").agg(F.count("*").alias("n"))


@query("q_join_broadcast", "SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def _(spark, sf):
    n, r = load(spark, sf, "nation"), load(spark, sf, "region")  # 25 and 5 rows
    return load(spark, sf, "customer").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).select("c_custkey", "n_name", "r_name")


@query("q_join_outer", "SELECT COALESCE(a.k, b.k) AS k, a.customers, b.suppliers FROM (SELECT c_nationkey AS k, count(*) AS customers FROM customer WHERE c_nationkey < 15 GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS suppliers FROM supplier WHERE s_nationkey > 9 GROUP BY 1) b ON a.k = b.k")
def _(spark, sf):
    a = load(spark, sf, "customer").where("c_nationkey < 15").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("customers"))
    b = load(spark, sf, "supplier").where("s_nationkey > 9").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("suppliers"))
    return a.join(b, "k", "full")


_TIMED = "e AS (SELECT event_id, user_id, ts FROM events), o AS (SELECT o_custkey, o_orderdate FROM orders)"


@query("q_asof_capture", f"WITH {_TIMED} SELECT event_id, (SELECT max(o_orderdate) FROM o WHERE o_custkey = user_id AND o_orderdate <= ts) AS captured FROM e")
def _(spark, sf):
    e = load(spark, sf, "events").select("event_id", F.col("user_id").alias("k"), "ts", F.lit(None).cast("timestamp").alias("captured"), F.lit(1).alias("side"))
    o = load(spark, sf, "orders").select(F.lit(None).cast("long").alias("event_id"), F.col("o_custkey").alias("k"), F.col("o_orderdate").cast(dict(e.dtypes)["ts"]).alias("ts"), F.col("o_orderdate").cast("timestamp").alias("captured"), F.lit(0).alias("side"))
    w = Window.partitionBy("k").orderBy("ts", "side").rowsBetween(Window.unboundedPreceding, 0)
    both = e.unionByName(o).withColumn("captured", F.last("captured", ignorenulls=True).over(w))
    return both.where("side = 1").select("event_id", F.col("captured").cast(dict(load(spark, sf, "orders").dtypes)["o_orderdate"]).alias("captured"))


@query("q_lateral_topn", "SELECT n_nationkey, c_custkey, r AS rank FROM (SELECT n_nationkey, c_custkey, row_number() OVER (PARTITION BY n_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM nation JOIN customer ON c_nationkey = n_nationkey) WHERE r <= 2")
def _(spark, sf):
    load(spark, sf, "nation").createOrReplaceTempView("tl_nation")
    load(spark, sf, "customer").createOrReplaceTempView("tl_customer")
    return spark.sql("""SELECT n_nationkey, c.c_custkey, row_number() OVER (PARTITION BY n_nationkey ORDER BY c.c_acctbal DESC, c.c_custkey) AS rank FROM tl_nation,
        LATERAL (SELECT c_custkey, c_acctbal FROM tl_customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) c""")


@query("q_ordered_words", "SELECT conv_id, string_agg(role, '>' ORDER BY turn, role) AS roles FROM conversations GROUP BY conv_id")
def _(spark, sf):
    turns = F.array_sort(F.collect_list(F.struct("turn", "role")))
    return load(spark, sf, "conversations").groupBy("conv_id").agg(F.array_join(F.transform(turns, lambda x: x["role"]), ">").alias("roles"))


@query("q_distinct_words", "SELECT count(DISTINCT source) AS sources, count(DISTINCT lang) AS langs, count(DISTINCT (lang, source)) AS both FROM documents")
def _(spark, sf):
    return load(spark, sf, "documents").agg(F.countDistinct("source").alias("sources"), F.countDistinct("lang").alias("langs"), F.countDistinct("lang", "source").alias("both"))


@query("q_approx_words")
def _(spark, sf):
    return carriers.tokens(load(spark, sf, "documents")).groupBy("lang").agg(F.approx_count_distinct("token", 0.02).alias("words"))


_ACC = "count(*) AS n, round(avg(ok), 6) AS accuracy"


def _acc(g):
    return g.agg(F.count("*").alias("n"), F.round(F.avg("ok"), 6).alias("accuracy"))


@query("q_acc_rollup", S.with_(_RESULTS) + f"SELECT config, tile, {_ACC} FROM results GROUP BY ROLLUP (config, tile)")
def _(spark, sf):
    return _acc(results(spark, sf).rollup("config", "tile"))


@query("q_acc_cube", S.with_(_RESULTS) + f"SELECT config, tile, {_ACC} FROM results GROUP BY CUBE (config, tile)")
def _(spark, sf):
    return _acc(results(spark, sf).cube("config", "tile"))


@query("q_acc_gsets", S.with_(_RESULTS) + f"SELECT run, config, tile, {_ACC} FROM results GROUP BY GROUPING SETS ((run, config), (tile), ())")
def _(spark, sf):
    results(spark, sf).createOrReplaceTempView("tl_results")
    return spark.sql("SELECT run, config, tile, count(*) AS n, round(avg(ok), 6) AS accuracy FROM tl_results GROUP BY GROUPING SETS ((run, config), (tile), ())")


@query("q_acc_pivot", S.with_(_RESULTS) + "SELECT config, round(avg(ok) FILTER (WHERE tile = 64), 6) AS t64, round(avg(ok) FILTER (WHERE tile = 128), 6) AS t128 FROM results GROUP BY config")
def _(spark, sf):
    p = results(spark, sf).groupBy("config").pivot("tile", [64, 128]).agg(F.avg("ok"))
    return p.select("config", F.round("64", 6).alias("t64"), F.round("128", 6).alias("t128"))


@query("q_response_stats", S.with_(_RESULTS) + "SELECT config, count(*) AS queries, round(avg(ms), 6) AS mean_ms, round(stddev_samp(ms), 6) AS sd_ms, round(quantile_cont(ms, 0.5), 6) AS p50_ms, round(quantile_cont(ms, 0.99), 6) AS p99_ms, round(max(ms), 6) AS max_ms FROM results GROUP BY config")
def _(spark, sf):
    return measures.response_stats(results(spark, sf), "config", "ms")


@query("q_correlation", "SELECT round(corr(l_quantity, l_extendedprice), 6) AS corr, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope FROM lineitem")
def _(spark, sf):
    return load(spark, sf, "lineitem").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("corr"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"))


@query("q_bit_aggregates", S.with_(S.COMPS, S.planes(), S.codes()) + "SELECT tile_id, CAST(bit_or(c) AS INTEGER) AS any_bit, CAST(bit_and(c) AS INTEGER) AS all_bits, CAST(bit_xor(c) AS INTEGER) AS parity FROM codes_chunks WHERE k = 0 GROUP BY tile_id")
def _(spark, sf):
    c = codes_of(spark, sf).select("tile_id", F.col("code")[0].alias("c"))
    return c.groupBy("tile_id").agg(F.bit_or("c").alias("any_bit"), F.bit_and("c").alias("all_bits"), F.bit_xor("c").alias("parity"))


@query("q_heavy_buckets", S.with_(S.COMPS, S.planes(), S.codes()) + "SELECT CAST(k AS INTEGER) AS chunk_no, c AS bucket, count(*) AS n FROM codes_chunks GROUP BY k, c ORDER BY n DESC, chunk_no, bucket LIMIT 10")
def _(spark, sf):
    return mih.build(codes_of(spark, sf)).groupBy("chunk_no", "bucket").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "chunk_no", "bucket").limit(10)


@query("q_approx_heavy")
def _(spark, sf):
    top = F.expr("approx_top_k(token, 10, 20000)")
    return carriers.tokens(load(spark, sf, "documents")).groupBy("lang").agg(top.alias("t")).select("lang", F.explode("t").alias("t")).select("lang", "t.*")


_VOTES = (*STD, S.VOTES)


@query("q_rank_functions", S.with_(*_VOTES) + "SELECT query_id, tile_id, row_number() OVER w AS rn, rank() OVER w2 AS rk, dense_rank() OVER w2 AS dr, round(percent_rank() OVER w2, 6) AS pr, ntile(3) OVER w AS nt FROM votes WINDOW w AS (PARTITION BY query_id ORDER BY votes DESC, tile_id), w2 AS (PARTITION BY query_id ORDER BY votes DESC)")
def _(spark, sf):
    v = vote.tally(std_matches(spark, sf))
    w, w2 = Window.partitionBy("query_id").orderBy(F.desc("votes"), "tile_id"), Window.partitionBy("query_id").orderBy(F.desc("votes"))
    return v.select("query_id", "tile_id", F.row_number().over(w).alias("rn"), F.rank().over(w2).alias("rk"), F.dense_rank().over(w2).alias("dr"), F.round(F.percent_rank().over(w2), 6).alias("pr"), F.ntile(3).over(w).alias("nt"))


@query("q_value_functions", "SELECT event_id, first_value(value) OVER w AS first_ms, last_value(value) OVER w AS last_ms, nth_value(value, 2) OVER w AS second_ms FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return load(spark, sf, "events").select("event_id", F.first("value").over(w).alias("first_ms"), F.last("value").over(w).alias("last_ms"), F.nth_value("value", 2).over(w).alias("second_ms"))


@query("q_frame_rows", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 6) AS moving_ms FROM events")
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-4, 0)
    return load(spark, sf, "events").select("event_id", F.round(F.avg("value").over(w), 6).alias("moving_ms"))


@query("q_frame_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS last_hour FROM events")
def _(spark, sf):
    e = load(spark, sf, "events").withColumn("_s", F.unix_timestamp("ts") if dict(load(spark, sf, "events").dtypes)["ts"] == "timestamp" else F.expr("unix_seconds(cast(ts as timestamp))"))
    w = Window.partitionBy("user_id").orderBy("_s").rangeBetween(-3600, 0)
    return e.select("event_id", F.count("*").over(w).alias("last_hour"))


@query("q_cumulative", "SELECT event_id, sum(CASE WHEN event_type = 'purchase' THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)::BIGINT AS so_far FROM events")
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return load(spark, sf, "events").select("event_id", F.sum(F.when(F.col("event_type") == "purchase", 1).otherwise(0)).over(w).alias("so_far"))


@query("q_topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def _(spark, sf):
    return load(spark, sf, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@query("q_limit_offset", "SELECT p_partkey, p_name FROM part ORDER BY p_partkey LIMIT 10 OFFSET 15")
def _(spark, sf):
    return load(spark, sf, "part").select("p_partkey", "p_name").orderBy("p_partkey").offset(15).limit(10)


_EVEN, _ODD = "SELECT DISTINCT user_id FROM events WHERE event_type = 'purchase'", "SELECT DISTINCT user_id FROM events WHERE value > 90"


def _sides(spark, sf):
    e = load(spark, sf, "events")
    return e.where("event_type = 'purchase'").select("user_id"), e.where("value > 90").select("user_id")


@query("q_set_intersect", f"{_EVEN} INTERSECT {_ODD}")
def _(spark, sf):
    a, b = _sides(spark, sf)
    return a.intersect(b)


@query("q_set_except", f"{_EVEN} EXCEPT {_ODD}")
def _(spark, sf):
    a, b = _sides(spark, sf)
    return a.subtract(b)


@query("q_set_except_all", "SELECT user_id FROM events WHERE event_type = 'purchase' EXCEPT ALL SELECT user_id FROM events WHERE value > 90")
def _(spark, sf):
    a, b = _sides(spark, sf)
    return a.exceptAll(b)


@query("q_set_union", "SELECT c_custkey AS id, c_nationkey AS nation, c_mktsegment AS segment FROM customer UNION ALL SELECT s_suppkey, s_nationkey, NULL FROM supplier")
def _(spark, sf):
    a = load(spark, sf, "customer").select(F.col("c_custkey").alias("id"), F.col("c_nationkey").alias("nation"), F.col("c_mktsegment").alias("segment"))
    b = load(spark, sf, "supplier").select(F.col("s_suppkey").alias("id"), F.col("s_nationkey").alias("nation"))
    return a.unionByName(b, allowMissingColumns=True)


@query("q_date_parts", "SELECT CAST(date_trunc('day', ts) AS DATE) AS day, CAST(hour(ts) AS INTEGER) AS hour, count(*) AS n, CAST(min(datediff('day', DATE '2024-01-01', CAST(ts AS DATE))) AS INTEGER) AS days FROM events GROUP BY 1, 2")
def _(spark, sf):
    e = load(spark, sf, "events")
    return e.groupBy(F.to_date(F.date_trunc("day", "ts")).alias("day"), F.hour("ts").alias("hour")).agg(F.count("*").alias("n"), F.min(F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date"))).alias("days"))


@query("q_math", "SELECT l_orderkey, l_linenumber, round(sqrt(l_quantity), 6) AS root, round(ln(l_extendedprice), 6) AS log, round(pow(l_discount, 2), 6) AS square, CAST(sign(l_tax - 0.04) AS INTEGER) AS side, CAST(l_partkey % 7 AS BIGINT) AS rest, bit_count(l_partkey) AS bits, xor(l_partkey, l_suppkey) AS mixed FROM lineitem")
def _(spark, sf):
    li = load(spark, sf, "lineitem")
    return li.select("l_orderkey", "l_linenumber", F.round(F.sqrt("l_quantity"), 6).alias("root"), F.round(F.log("l_extendedprice"), 6).alias("log"), F.round(F.pow("l_discount", F.lit(2)), 6).alias("square"), F.signum(F.col("l_tax") - 0.04).cast("int").alias("side"), F.pmod("l_partkey", F.lit(7)).cast("long").alias("rest"), F.bit_count("l_partkey").alias("bits"), F.col("l_partkey").bitwiseXOR(F.col("l_suppkey")).alias("mixed"))


@query("q_array_dot", S.with_(S.COMPS) + "SELECT feature_id, CAST(sum(v * v) AS BIGINT) AS norm2, CAST(max(v) AS BIGINT) AS top, CAST(sum(CASE WHEN d < 4 THEN v ELSE 0 END) AS BIGINT) AS head FROM comps GROUP BY feature_id")
def _(spark, sf):
    v = carriers.vectors(spark, sf)
    add = lambda c: F.aggregate(c, F.lit(0).cast("long"), lambda s, x: s + x)
    return v.select("feature_id", add(F.zip_with("qvec", "qvec", lambda a, b: a * b)).alias("norm2"), F.array_max("qvec").alias("top"), add(F.slice("qvec", 1, 4)).alias("head"))


@query("q_map_view", "SELECT user_id, CAST(COALESCE(sum(CASE WHEN event_type = 'purchase' THEN 1 END), 0) AS BIGINT) AS purchases, count(DISTINCT event_type) AS types FROM events GROUP BY user_id")
def _(spark, sf):
    n = load(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = n.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.try_element_at("m", F.lit("purchase")), F.lit(0).cast("long")).alias("purchases"), F.size(F.map_keys("m")).cast("long").alias("types"))


@query("q_json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def _(spark, sf):
    return load(spark, sf, "events").select("event_id", F.from_json("props", T.StructType([T.StructField("k", T.LongType())]))["k"].alias("k"))


@query("q_struct_update", "SELECT n_nationkey, n_name || '!' AS name, n_regionkey + 1 AS region FROM nation")
def _(spark, sf):
    s = F.struct(F.col("n_name").alias("name"), F.col("n_regionkey").alias("region"))
    s = s.withField("name", F.concat(s["name"], F.lit("!"))).withField("region", s["region"] + 1)
    return load(spark, sf, "nation").select("n_nationkey", s.alias("s")).select("n_nationkey", "s.*")


# Python functions
@query("q_udaf_medoid")
def _(spark, sf):
    return carriers.vectors(spark, sf).groupBy("image_id").agg(udfs.medoid("feature_id", "qvec").alias("medoid"))


@query("q_udtf_masks", S.with_(*BASE) + "SELECT feature_id, CAST(m AS INTEGER) AS mask, CAST(xor(c0, m) AS INTEGER) AS bucket FROM codes, range(65536) t(m) WHERE feature_id % 20 = 0 AND bit_count(m) <= 2")
def _(spark, sf):
    """The buckets that the asked features probe in the first sub-index."""
    udfs.register(spark)
    codes_of(spark, sf).createOrReplaceTempView("tl_codes")
    return spark.sql("SELECT feature_id, mask, code[0] ^ mask AS bucket FROM tl_codes, LATERAL tl_masks(2, 16) WHERE feature_id % 20 = 0")


@query("q_sql_surface", S.with_(S.COMPS, S.planes(), S.codes()) + f"SELECT a.feature_id AS a, b.feature_id AS b, CAST({S.hd()} AS INTEGER) AS hd FROM codes a, codes b WHERE a.feature_id % 20 = 0 AND a.feature_id <> b.feature_id")
def _(spark, sf):
    udfs.register(spark)
    codes_of(spark, sf).createOrReplaceTempView("tl_codes")
    return spark.sql("SELECT a.feature_id AS a, b.feature_id AS b, tl_hamming(a.code, b.code) AS hd FROM tl_codes a JOIN tl_codes b ON a.feature_id <> b.feature_id WHERE a.feature_id % 20 = 0")


# streams
@query("q_win_tumbling", "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, event_type, count(*) AS n, round(avg(value), 6) AS mean_ms FROM events GROUP BY 1, 2")
def _(spark, sf):
    w = load(spark, sf, "events").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.avg("value"), 6).alias("mean_ms"))
    return w.select(F.col("w.start").cast(dict(load(spark, sf, "events").dtypes)["ts"]).alias("start"), "event_type", "n", "mean_ms")


@query("q_win_sliding", "SELECT b + INTERVAL 1 HOUR * o AS start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts) - INTERVAL 1 HOUR AS b FROM events), (SELECT unnest([0, 1]) AS o) GROUP BY 1")
def _(spark, sf):
    w = load(spark, sf, "events").groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return w.select(F.col("w.start").cast(dict(load(spark, sf, "events").dtypes)["ts"]).alias("start"), "n")


@query("q_win_session", "SELECT user_id, s AS session, count(*) AS n FROM (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)::BIGINT AS s FROM (SELECT *, CASE WHEN lag(ts) OVER w IS NULL OR ts >= lag(ts) OVER w + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id))) GROUP BY 1, 2")
def _(spark, sf):
    s = load(spark, sf, "events").groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("n"))
    return s.select("user_id", F.row_number().over(Window.partitionBy("user_id").orderBy("w.start")).cast("long").alias("session"), "n")


_ASK = S.with_(*STD, S.VOTES, S.top("votes"))


@query("q_stream_locate", _ASK + "SELECT event_id, b.tile_id FROM (SELECT event_id, event_id % (SELECT count(DISTINCT tile_id) FROM codes) AS query_id FROM events) JOIN best b USING (query_id)")
def _(spark, sf):
    return locate.replay(spark, sf)


@query("q_stream_votes", "SELECT user_id, tile_id, votes FROM (SELECT user_id, event_id % 7 AS tile_id, count(*) AS votes FROM events GROUP BY 1, 2) WHERE votes >= 3 QUALIFY row_number() OVER (PARTITION BY user_id ORDER BY votes DESC, tile_id) = 1")
def _(spark, sf):
    return locate.replay_votes(spark, sf)


@query("q_stream_late", "SELECT time_bucket(INTERVAL 10 MINUTE, ts) AS start, count(*) AS n, round(avg(value), 6) AS mean_ms FROM events WHERE time_bucket(INTERVAL 10 MINUTE, ts) + INTERVAL 10 MINUTE <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR GROUP BY 1")
def _(spark, sf):
    """Windows that a watermark of an hour has closed when the log ends."""
    return locate.replay_windows(spark, sf)


_BALL = "(" + " + ".join(f"CASE WHEN {n} <= r // m THEN c{n} ELSE 0 END" for n in range(4)) + ")"


@query("q_probe_counts", f"SELECT r, m, CAST(m * {_BALL} * (SELECT count(*) FROM embeddings WHERE vec_id % 20 = 0) AS BIGINT) AS probes FROM (VALUES (8, 4), (10, 4), (12, 4), (3, 4), (6, 2)) t(r, m), (SELECT {', '.join(f'count(*) FILTER (WHERE bit_count(w) = {n}) AS c{n}' for n in range(4))} FROM range(65536) s(w))")
def _(spark, sf):
    """Probes of the asked features by radius and chunks: for each, the sum over chunks of the ball's size."""
    code = as_queries(codes_of(spark, sf)).where(ASKED)
    rows = [mih.probes(code, r, m).agg(F.lit(r).alias("r"), F.lit(m).alias("m"), F.count("*").alias("probes")) for r, m in ((8, 4), (10, 4), (12, 4), (3, 4), (6, 2))]
    return functools.reduce(DataFrame.unionAll, rows)
