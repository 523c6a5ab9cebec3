"""Queries on regions: moments, invariants, shape features, and the shape experiments on events and line items."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.ints import md5_int
from ..operators import binary, bow, mih, moments, vocab
from ..sources import carriers
from ..sources.tables import materialize
from . import sql as S
from .registry import query

EVENTS = "px AS MATERIALIZED (SELECT DISTINCT user_id AS region_id, CAST(hour(ts) AS BIGINT) AS x, CAST(day(ts) AS BIGINT) AS y, CAST(1 AS BIGINT) AS w FROM events)"
VALUES = "px AS MATERIALIZED (SELECT user_id AS region_id, CAST(hour(ts) AS BIGINT) AS x, CAST(day(ts) AS BIGINT) AS y, CAST(sum(CAST(floor(value * 100 + 0.5) AS BIGINT)) AS BIGINT) AS w FROM events GROUP BY ALL)"
PARTS = "px AS MATERIALIZED (SELECT DISTINCT l_partkey AS region_id, CAST(l_quantity AS BIGINT) AS x, CAST(floor(l_discount * 100 + 0.5) AS BIGINT) AS y, CAST(1 AS BIGINT) AS w FROM lineitem)"


def _power(c, n):
    return "".join(f" * {c}" for _ in range(n))


RAW = "raw AS MATERIALIZED (SELECT region_id, " + ", ".join(f"CAST(sum(w{_power('x', j)}{_power('y', i)}) AS BIGINT) AS m{j}{i}" for j, i in moments.ORDERS) + " FROM px GROUP BY region_id)"
CENTRAL = """d AS (SELECT region_id, """ + ", ".join(f"CAST(m{j}{i} AS DOUBLE) AS m{j}{i}" for j, i in moments.ORDERS) + """, CAST(m10 AS DOUBLE) / m00 AS xb, CAST(m01 AS DOUBLE) / m00 AS yb FROM raw WHERE m00 <> 0),
mu AS MATERIALIZED (SELECT region_id, m00, xb, yb, m20 - xb * m10 AS mu20, m02 - yb * m01 AS mu02, m11 - xb * m01 AS mu11, m30 - 3 * xb * m20 + 2 * xb * xb * m10 AS mu30,
 m03 - 3 * yb * m02 + 2 * yb * yb * m01 AS mu03, m21 - 2 * xb * m11 - yb * m20 + 2 * xb * xb * m01 AS mu21, m12 - 2 * yb * m11 - xb * m02 + 2 * yb * yb * m10 AS mu12 FROM d)"""
ETA = "eta AS MATERIALIZED (SELECT region_id, " + ", ".join(f"mu{e[3:]} / pow(m00, {(int(e[3]) + int(e[4])) / 2 + 1}) AS {e}" for e in moments.ETA) + " FROM mu)"


def _invariants(printed=False):
    i4 = "c * a * (a * a - 3 * b * b) + 3 * (eta21 - eta03) * b * (3 * (eta30 - eta12) * (eta30 - eta12) - b * b)" if printed else "c * a * (a * a - 3 * b * b) + e * b * (3 * a * a - b * b)"
    return f"""ab AS (SELECT *, eta30 + eta12 AS a, eta21 + eta03 AS b, eta30 - 3 * eta12 AS c, 3 * eta21 - eta03 AS e, eta20 - eta02 AS p, eta11 AS q FROM eta),
inv AS MATERIALIZED (SELECT region_id, {", ".join(moments.ETA)}, eta20 + eta02 AS i0, p * p + 4 * q * q AS i1, c * c + e * e AS i2, a * a + b * b AS i3, {i4} AS i4, p * (a * a - b * b) + 4 * q * a * b AS i5, e * a * (a * a - 3 * b * b) - c * b * (3 * a * a - b * b) AS i6 FROM ab)"""


NAMES = (*moments.ETA, *moments.INVARIANTS)
ZSCORE = "stats AS (SELECT " + ", ".join(f"avg({n}) AS {n}_m, stddev_pop({n}) AS {n}_s" for n in NAMES) + " FROM inv),\nshape AS MATERIALIZED (SELECT region_id, " + ", ".join(f"CASE WHEN {n}_s > 0 THEN ({n} - {n}_m) / {n}_s ELSE 0.0 END AS {n}" for n in NAMES) + " FROM inv, stats)"


def _rounded(names, digits):
    return ", ".join(f"round({n}, {digits}) + 0.0 AS {n}" for n in names)


def _round(df, names, digits, key="region_id"):
    return df.select(key, *((F.round(n, digits) + 0.0).alias(n) for n in names))


_RAW_COLUMNS = "region_id, " + ", ".join(f"m{j}{i}" for j, i in moments.ORDERS)


@query("q_raw_moments_events", S.with_(EVENTS, RAW) + f"SELECT {_RAW_COLUMNS} FROM raw")
def _(spark, sf):
    return moments.raw_moments(carriers.event_regions(spark, sf))


@query("q_raw_moments_weighted", S.with_(VALUES, RAW) + f"SELECT {_RAW_COLUMNS} FROM raw")
def _(spark, sf):
    return moments.raw_moments(carriers.event_regions(spark, sf, "value"))


@query("q_raw_moments_lineitem", S.with_(PARTS, RAW) + f"SELECT {_RAW_COLUMNS} FROM raw")
def _(spark, sf):
    return moments.raw_moments(carriers.part_regions(spark, sf))


_ORIGIN = "px AS MATERIALIZED (SELECT region_id, x - min(x) OVER (PARTITION BY region_id) AS x, y - min(y) OVER (PARTITION BY region_id) AS y, w FROM px0)"


@query("q_raw_moments_origin", S.with_(EVENTS.replace("px AS", "px0 AS"), _ORIGIN, RAW) + f"SELECT {_RAW_COLUMNS} FROM raw")
def _(spark, sf):
    return moments.raw_moments(moments.to_origin(carriers.event_regions(spark, sf)))


_MU = ("xb", "yb", "mu20", "mu02", "mu11", "mu30", "mu03", "mu21", "mu12")


@query("q_central_moments", S.with_(EVENTS, RAW, CENTRAL) + f"SELECT region_id, {_rounded(_MU, 3)} FROM mu")
def _(spark, sf):
    return _round(moments.central_moments(moments.raw_moments(carriers.event_regions(spark, sf))), _MU, 3)


@query("q_central_two_pass", S.with_(EVENTS, RAW, CENTRAL) + f"SELECT region_id, {_rounded(_MU[2:], 3)} FROM mu")
def _(spark, sf):
    return _round(moments.central_two_pass(carriers.event_regions(spark, sf)), _MU[2:], 3)


@query("q_norm_moments", S.with_(EVENTS, RAW, CENTRAL, ETA) + f"SELECT region_id, {_rounded(moments.ETA, 9)} FROM eta")
def _(spark, sf):
    eta = moments.normalized_moments(moments.central_moments(moments.raw_moments(carriers.event_regions(spark, sf))))
    return _round(eta, moments.ETA, 9)


def eta_of(spark, sf):
    return moments.normalized_moments(moments.central_moments(moments.raw_moments(carriers.event_regions(spark, sf))))


@query("q_invariants", S.with_(EVENTS, RAW, CENTRAL, ETA, _invariants()) + f"SELECT region_id, {_rounded(moments.INVARIANTS, 9)} FROM inv")
def _(spark, sf):
    return _round(moments.rotation_invariants(eta_of(spark, sf)), moments.INVARIANTS, 9)


@query("q_invariants_as_printed", S.with_(EVENTS, RAW, CENTRAL, ETA, _invariants(True)) + f"SELECT region_id, {_rounded(moments.INVARIANTS, 9)} FROM inv")
def _(spark, sf):
    return _round(moments.rotation_invariants(eta_of(spark, sf), variant="as_printed"), moments.INVARIANTS, 9)


_SHAPE = (RAW, CENTRAL, ETA, _invariants(), ZSCORE)


@query("q_shape_features", S.with_(EVENTS, *_SHAPE) + f"SELECT region_id, {_rounded(NAMES, 5)} FROM shape")
def _(spark, sf):
    return _round(moments.shape_features(carriers.event_regions(spark, sf)), NAMES, 5)


@query("q_shape_features_plain", S.with_(PARTS, RAW, CENTRAL, ETA, _invariants()) + "SELECT region_id, " + ", ".join(f"round({n} + 3e-8, 4) + 0.0 AS {n}" for n in NAMES) + " FROM inv")
def _(spark, sf):
    f = moments.shape_features(carriers.part_regions(spark, sf), scaling="none")  # values on a lattice: keep off ties
    return f.select("region_id", *((F.round(F.col(n) + 3e-8, 4) + 0.0).alias(n) for n in NAMES))


@query("q_shape_features_log", S.with_(EVENTS, RAW, CENTRAL, ETA, _invariants()) + "SELECT region_id, " + ", ".join(f"round(sign(round({n}, 9)) * log10(1 + abs(round({n}, 9)) * 1e9), 3) + 0.0 AS {n}" for n in NAMES) + " FROM inv")
def _(spark, sf):
    f = moments.shape_features(carriers.event_regions(spark, sf), scaling="none")
    return f.select("region_id", *((F.round(F.signum(F.round(n, 9)) * F.log10(1 + F.abs(F.round(n, 9)) * 1e9), 3) + 0.0).alias(n) for n in NAMES))


# shape experiments: a region is a tile; a query is a region with a share of its cells left, chosen by digest
SHARES = (50, 75, 90, 100)
RADIUS, WORDS = 10, 16
_DRAW = S.md5_int("'cell:' || region_id || ':' || x || ':' || y")


def cell_draw():
    return md5_int(F.concat(F.lit("cell:"), F.col("region_id").cast("string"), F.lit(":"), F.col("x").cast("string"), F.lit(":"), F.col("y").cast("string")))


FIXED = dict(zip(NAMES, (0.02, 0.01, 0.02, 0.005, 0.02, 0.005, 0.01, 0.04, 0.02, 0.01, 0.01, 0.001, 0.001, 0.001), strict=True))
MIDDLE = dict.fromkeys(NAMES, 0.0) | {"eta20": 0.6, "eta02": 0.8, "i0": 1.4}


def scaled(px):
    """Fourteen values in whole numbers: fixed middles and scales, the same for reference and query. Written out, since
    filters pushed through the nested polynomials would repeat them many times over."""
    f = moments.shape_features(px, scaling="none")
    return materialize(f.select(F.col("region_id").alias("feature_id"), F.col("region_id").alias("tile_id"), F.array(*(F.floor((F.round(n, 8) - MIDDLE[n]) / FIXED[n] * 100 + 0.5).cast("long") for n in NAMES)).alias("qvec")), "shapes")


def _scaled_sql(source, name):
    return f"""{name}_wide AS (SELECT region_id, {", ".join(f"CAST(floor((round({n}, 8) - {MIDDLE[n]}) / {FIXED[n]} * 100 + 0.5) AS BIGINT) AS {n}" for n in NAMES)} FROM {source}),
{name} AS MATERIALIZED (SELECT region_id AS feature_id, region_id AS tile_id, 0 AS image_id, unnest(range(14)) AS d, unnest([{", ".join(NAMES)}]) AS v FROM {name}_wide)"""


def _again(part, share):
    """The same steps for the query: cells thinned, every name with a suffix."""
    text = ",\n".join((f"px AS MATERIALIZED (SELECT * FROM px0 WHERE {_DRAW} % 100 < {share})", *_SHAPE[:-1]))
    for n in ("raw", "mu", "eta", "inv", "px", "d", "ab"):
        import re

        text = re.sub(rf"\b{n}\b(?= AS| WHERE|\)| GROUP|$|,|\n)(?!\.)", f"{n}_{part}", text) if n != "d" else re.sub(r"(^|\n)d AS", rf"\1d_{part} AS", text).replace("FROM d)", f"FROM d_{part})")
    return text


def _shape_base():
    return (EVENTS.replace("px AS", "px0 AS"), "px AS (SELECT * FROM px0)", RAW, CENTRAL, ETA, _invariants(), _scaled_sql("inv", "comps"), S.planes(64, 14), S.codes())


def _thin(spark, sf, share):
    return carriers.event_regions(spark, sf).where(cell_draw() % 100 < share)


def shape_codes(px):
    return binary.binarize(scaled(px), binary.plane_matrix(14, 64)).drop("qvec")


def shape_model(spark, sf):
    """Cells and features of the regions, and the vocabulary trained on the features."""
    cells = materialize(carriers.event_regions(spark, sf), "cells")
    ref = scaled(cells)
    return cells, ref, vocab.train_int(ref, WORDS)


def thinned(model, shares):
    """The features of a query for each share of cells: those of the regions where all are left."""
    cells, ref, _ = model
    return {s: scaled(cells.where(cell_draw() % 100 < s)) if s < 100 else ref for s in shares}


def shape_answers(asked, method, sizes, model):
    """size (regions are dealt to 64 images), query region, answer. Regions with equal codes, or equal histograms, are
    searched once, and no row is made for a pair of regions."""
    _, ref, words = model
    size = F.broadcast(ref.sparkSession.createDataFrame([(s,) for s in sizes], "size long"))
    dealt = lambda df, region: df.join(size, F.col(region) % 64 < F.col("size"))
    if method == "mih":
        codes = lambda df: binary.binarize(df, binary.plane_matrix(14, 64)).select("feature_id", "tile_id", "code")
        q = dealt(codes(asked), "tile_id").select("size", F.col("tile_id").alias("query_id"), F.col("feature_id").alias("qfeature"), F.col("code").alias("qcode"))
        index = mih.build(dealt(codes(ref), "tile_id"), extra=["size"])
        found = mih.search_knn(q, index, 1, RADIUS, key="query_id", within="size")
        return found.select("size", F.col("query_id").alias("query_region"), "tile_id")
    held, own = (bow.alike(bow.histograms(vocab.assign(df, words))) for df in (ref, asked))
    rh, qh = materialize(held, "histograms"), materialize(own, "histograms")
    once = lambda h: h.where(F.col("tile_id") == F.col("same"))
    pairs = bow.scores(once(qh).withColumnRenamed("tile_id", "query_id"), once(rh))
    first = dealt(rh.select("tile_id", "same").distinct(), "tile_id").groupBy("size", "same").agg(F.min("tile_id").alias("answer"))
    near = pairs.withColumnRenamed("tile_id", "same").join(first, "same").groupBy("size", "query_id").agg(F.min(F.struct("dist", "answer")).alias("_b"))
    each = dealt(qh.select(F.col("tile_id").alias("query_region"), F.col("same").alias("query_id")).distinct(), "query_region")
    return each.join(near, ["size", "query_id"]).select("size", "query_region", F.col("_b.answer").alias("tile_id"))


def shape_accuracy(asked, method, sizes, model):
    top = shape_answers(asked, method, sizes, model)
    size = F.broadcast(asked.sparkSession.createDataFrame([(s,) for s in sizes], "size long"))
    regions = model[0].select("region_id").distinct().join(size, F.col("region_id") % 64 < F.col("size"))
    each = regions.join(top.withColumnRenamed("query_region", "region_id"), ["size", "region_id"], "left")
    return each.groupBy("size").agg(F.count("*").alias("queries"), F.round(F.avg(F.when(F.col("tile_id") == F.col("region_id"), 1.0).otherwise(0.0)), 6).alias("accuracy"))


def shape_experiment(spark, sf, runs, sizes):
    """method, share, size, queries, accuracy of each run (method, share): features are made once for all of them."""
    model = shape_model(spark, sf)
    asked = thinned(model, dict.fromkeys(s for _, s in runs))
    return _frames([_tag(shape_accuracy(asked[s], m, sizes, model), method=m, share=s) for m, s in runs])


def _shape_sql(share, method, sizes=(1, 2, 4, 8, 16, 32, 64)):
    q = (_again("q", share), _scaled_sql("inv_q", "qcomps"))
    if method == "mih":
        parts = (*_shape_base(), *q, S.codes("qcomps", "qcodes"), f"pairs AS MATERIALIZED (SELECT a.tile_id AS query_id, b.tile_id, 64 - {S.hd()} AS score FROM qcodes a, codes b WHERE {S.hd()} <= {RADIUS})")
    else:
        parts = (*_shape_base()[:-2], *q, S.lloyd(WORDS), S.assign("words3", "comps", "ra"), S.hist("ra", "rhist"), S.assign("words3", "qcomps", "qa"), S.hist("qa", "qhist"), S.bow_scores(), "pairs AS (SELECT query_id, tile_id, -dist AS score FROM scores)")
    rows = ", ".join(map(str, sizes))
    return S.with_(*parts, f"sizes AS (SELECT unnest([{rows}]) AS size)") + """SELECT s.size, count(*) AS queries, round(avg(CASE WHEN b.tile_id = r.region_id THEN 1.0 ELSE 0.0 END), 6) AS accuracy
 FROM (SELECT DISTINCT region_id FROM px0) r JOIN sizes s ON r.region_id % 64 < s.size LEFT JOIN (SELECT size, query_id, tile_id FROM pairs, sizes WHERE query_id % 64 < size AND tile_id % 64 < size QUALIFY row_number() OVER (PARTITION BY size, query_id ORDER BY score DESC, tile_id) = 1) b ON b.size = s.size AND b.query_id = r.region_id GROUP BY s.size"""


def _join(parts):
    return " UNION ALL ".join(f"SELECT {', '.join(f'{v!r} AS {k}' if isinstance(v, str) else f'CAST({v} AS INTEGER) AS {k}' for k, v in names.items())}, * FROM ({text})" for names, text in parts)


def _frames(frames):
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def _tag(df, **values):
    return df.select(*(F.lit(v).alias(k) for k, v in values.items()), "*")


_W3 = [("mih", 100), ("mih", 90), ("bow", 100), ("bow", 90)]


@query("q_w3_shape_p", _join([({"method": m, "share": s}, _shape_sql(s, m)) for m, s in _W3]))
def _(spark, sf):
    return shape_experiment(spark, sf, _W3, (1, 2, 4, 8, 16, 32, 64))


@query("q_w7_shape_p", _join([({"method": m, "share": s}, _shape_sql(s, m, (64,))) for m in ("mih", "bow") for s in SHARES]))
def _(spark, sf):
    return shape_experiment(spark, sf, [(m, s) for m in ("mih", "bow") for s in SHARES], (64,))


def _shape_cost(spark, sf, share, sizes):
    q = shape_codes(_thin(spark, sf, share)).select(F.col("tile_id").alias("query_id"), F.col("feature_id").alias("qfeature"), F.col("code").alias("qcode"))
    c = mih.candidates(q, mih.build(shape_codes(carriers.event_regions(spark, sf))), RADIUS)
    size = F.broadcast(spark.createDataFrame([(s,) for s in sizes], "size long"))
    inside = c.crossJoin(size).where((F.col("query_id") % 64 < F.col("size")) & (F.col("tile_id") % 64 < F.col("size")))
    return inside.groupBy("size").agg(F.count("*").alias("candidates"), F.count_if(mih.emit_once(F.col("qcode"), F.col("code"), RADIUS, 4)).alias("distinct_pairs"))


def _shape_cost_sql(share, sizes):
    near = " + ".join(f"CASE WHEN bit_count(xor(a.c{k}, b.c{k})) <= 2 THEN 1 ELSE 0 END" for k in range(4))
    rows = ", ".join(map(str, sizes))
    return S.with_(*_shape_base(), _again("q", share), _scaled_sql("inv_q", "qcomps"), S.codes("qcomps", "qcodes"), f"sizes AS (SELECT unnest([{rows}]) AS size)", f"hits AS MATERIALIZED (SELECT a.tile_id AS query_id, b.tile_id, {near} AS n FROM qcodes a, codes b)") + "SELECT size, CAST(sum(n) AS BIGINT) AS candidates, count(*) AS distinct_pairs FROM hits, sizes WHERE n > 0 AND query_id % 64 < size AND tile_id % 64 < size GROUP BY size"


@query("q_w4_cost_p", _shape_cost_sql(100, (1, 2, 4, 8, 16, 32, 64)))
def _(spark, sf):
    return _shape_cost(spark, sf, 100, (1, 2, 4, 8, 16, 32, 64))


@query("q_w8_cost_p", _join([({"share": s}, _shape_cost_sql(s, (64,))) for s in SHARES]))
def _(spark, sf):
    return _frames([_tag(_shape_cost(spark, sf, s, (64,)), share=s) for s in SHARES])


@query("q_shape_codes", S.with_(*_shape_base()) + "SELECT feature_id, CAST(k AS INTEGER) AS chunk_no, c AS bucket FROM codes_chunks")
def _(spark, sf):
    return shape_codes(carriers.event_regions(spark, sf)).select("feature_id", F.posexplode("code").alias("chunk_no", "bucket"))
