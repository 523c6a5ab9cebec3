"""The four ways to locate a patch: keypoints or region shapes, by word histograms or by sign hashing and votes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import materialize, written_index
from . import binary, bow, keypoint, mih, moments, region, vocab, vote


@dataclass(frozen=True)
class LocatorConfig:
    """feature: keypoint or shape; method: bow or mih. The radius depends on the feature, since the spread of codes does."""

    feature: str = "keypoint"
    method: str = "mih"
    k: int = 128
    metric: str = "l1"
    bits: int = 64
    chunks: int = 4
    radius: int | None = None
    unit: str = "query_feature"
    mode: str = "plain"  # cascade: votes only among the tiles that word histograms put first
    shortlist: int = 20
    lookup: str = "exact"  # of words: exact or approx
    span: int = 1  # 16-bit words in a chunk; mih.span_for gives it for a number of features
    centered: bool = True

    @property
    def r(self) -> int:
        return self.radius if self.radius is not None else {"keypoint": 6, "shape": 2}[self.feature]


def features(tiles: DataFrame, kind: str, **options) -> DataFrame:
    """tiles (id, image_id, width, height, pixels) -> feature_id, tile_id, qvec in whole numbers. Tiles are dealt anew: a
    few megabytes of pixels, which Spark reads in one task, are minutes of work."""
    tiles = tiles.repartition(4 * tiles.sparkSession.sparkContext.defaultParallelism, "id")
    if kind == "keypoint":
        found = keypoint.extract(tiles, **options)
        return found.select("feature_id", "tile_id", F.transform("vec", lambda x: F.floor(x * 1000 + 0.5).cast("long")).alias("qvec"))
    # written out: filters pushed through the nested polynomials would repeat them many times over
    shape = materialize(moments.as_vector(moments.shape_features(region.raw_moments(tiles, **options), scaling="log", summed=True)), "shapes")
    return shape.select(F.col("region_id").alias("feature_id"), F.expr(f"region_id div {region.PER_TILE}").alias("tile_id"), "qvec")


class Locator:
    """fit(reference features) then locate(query features); features: (feature_id, tile_id, qvec). The index of codes is
    written partitioned by chunk and sorted by bucket. A reference without features answers nothing."""

    def __init__(self, config: LocatorConfig):
        self.config = config

    def fit(self, reference: DataFrame) -> Locator:
        c = self.config
        self.reference = materialize(reference, "features")
        self.empty = self.reference.isEmpty()
        if self.empty:
            return self
        if c.method == "bow" or c.mode == "cascade":
            self.words = vocab.train_int(self.reference, c.k)
            self.hist = materialize(bow.histograms(vocab.assign(self.reference, self.words, c.lookup)), "histograms")
        if c.method == "mih":
            d = len(self.reference.head()["qvec"])
            self.center = [int(v) for v in self.reference.select(*(F.avg(F.col("qvec")[j]) for j in range(d))).head()] if c.centered else None
            self.planes = binary.plane_matrix(d, c.bits)
            self.index = written_index(mih.build(binary.binarize(self.reference, self.planes, center=self.center), c.chunks, span=c.span))
        return self

    def by_histogram(self, query: DataFrame, n: int, tiles: DataFrame | None = None) -> DataFrame:
        """query_id, tile_id, dist, rank by word histograms; tiles (tile_id): only among these."""
        hist = bow.histograms(vocab.assign(query.withColumnRenamed("tile_id", "query_id"), self.words, self.config.lookup), "query_id")
        held = self.hist if tiles is None else self.hist.join(tiles, "tile_id", "left_semi")
        return bow.search(hist, held, n, self.config.metric)

    def codes(self, query: DataFrame) -> DataFrame:
        found = binary.binarize(query, self.planes, center=self.center)
        return found.select(F.col("tile_id").alias("query_id"), F.col("feature_id").alias("qfeature"), F.col("code").alias("qcode"))

    def votes(self, query: DataFrame) -> DataFrame:
        """query_id, tile_id, votes by the index."""
        c = self.config
        if c.feature == "shape":  # fourteen values that hang together: features share codes
            return mih.votes_by_code(self.codes(query), self.index, c.r, c.chunks, c.span, c.unit)
        return vote.tally(mih.search_radius(self.codes(query), self.index, c.r, c.chunks, span=c.span, small=mih.few(query, c.r, c.chunks, c.span)), c.unit)

    def work(self, query: DataFrame) -> DataFrame:
        """query_id, work: hits of probes in buckets (mih), or histogram rows that share a word (bow)."""
        c = self.config
        if c.method == "mih":
            return mih.hits(self.codes(query), self.index, c.r, c.chunks, c.span)
        hist = bow.histograms(vocab.assign(query.withColumnRenamed("tile_id", "query_id"), self.words, c.lookup), "query_id")
        tiles = self.hist.groupBy("word_id").agg(F.count("*").alias("_n"))  # a row for each word
        return hist.join(F.broadcast(tiles), "word_id").groupBy("query_id").agg(F.sum("_n").alias("work"))

    def locate(self, query: DataFrame, n: int = 1) -> DataFrame:
        """query (feature_id, tile_id as the query's id, qvec) -> query_id, tile_id, rank. cascade: votes among the tiles
        that word histograms put first; where none of those has a vote, among all."""
        c = self.config
        if self.empty:
            return query.select(F.col("tile_id").alias("query_id"), "tile_id", F.lit(1).alias("rank")).where(F.lit(False))
        if c.method == "bow":
            return self.by_histogram(query, n).select("query_id", "tile_id", "rank")
        votes = self.votes(query)
        if c.mode == "cascade":
            votes = materialize(votes, "votes")
            short = votes.join(self.by_histogram(query, c.shortlist).select("query_id", "tile_id"), ["query_id", "tile_id"], "left_semi")
            short = materialize(short, "shortlisted")
            votes = short.unionByName(votes.join(short.select("query_id").distinct(), "query_id", "left_anti"))
        return vote.rank_top(votes, n).select("query_id", "tile_id", "rank")


def to_location(hits: DataFrame, images: int, nation: DataFrame, region_: DataFrame) -> DataFrame:
    """An approximate place for each answer: image, nation and region; unanswered queries keep nulls. hits: query_id,
    tile_id, image_id."""
    n = nation.select(F.col("n_nationkey").cast("long").alias("_n"), "n_name", "n_regionkey")
    r = region_.select("r_regionkey", "r_name")
    out = hits.withColumn("_n", F.col("image_id") % 25).join(F.broadcast(n), "_n", "left").join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"), "left")
    return out.select("query_id", "tile_id", "image_id", F.col("n_name").alias("nation"), F.col("r_name").alias("region"))
