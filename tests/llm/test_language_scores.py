"""Language scores against naive Bayes written out text by text."""

import math
from collections import Counter

from pyspark.sql import functions as F
from tilelocate.llm import language
from tilelocate.llm.common import table

TOP = 1 << 64


def _bucket(gram, buckets):
    h = 0
    for c in gram:
        h = (h + ord(c) + 1) * 0x9E3779B97F4A7C15 % TOP
        h ^= h >> 29
    return (h >> 7) % buckets


def _grams(text, buckets):
    t = text.lower()
    return [_bucket(t[k : k + n], buckets) for n in language.ORDERS for k in range(len(t) - n + 1)]


def _model(rows, buckets, smoothing=0.5):
    counts = {}
    for text, lang in rows:
        if text is not None and lang is not None:
            counts.setdefault(lang, Counter()).update(_grams(text, buckets))
    return {lang: (c, sum(c.values()) + smoothing * buckets) for lang, c in sorted(counts.items())}


def _predict(model, text, buckets, smoothing=0.5):
    if text is None or not any(c.isalpha() for c in text):
        return "und", 0.0
    grams = _grams(text, buckets)
    sums = {lang: math.fsum(math.log((c[g] + smoothing) / total) for g in grams) for lang, (c, total) in model.items()}
    best = max(sums.values())
    return min(lang for lang, s in sums.items() if s == best), 1 / math.fsum(math.exp(s - best) for s in sums.values())


def test_predictions_equal_brute_force(spark, sf):
    docs = table(spark, sf, "documents").select("doc_id", F.substring("text", 1, 400).alias("text"), "lang")
    extra = [(9001, "日本語 text", "ja"), (9002, None, "en"), (9003, "x", None), (9004, "a\0b", "fr"), (9005, "", "en"), (9006, "1 2", "de")]
    docs = docs.union(spark.createDataFrame(extra, "doc_id long, text string, lang string"))
    rows, buckets = docs.collect(), 512
    want = _model([(r["text"], r["lang"]) for r in rows if r["doc_id"] % 5], buckets)
    model = language.fit(docs.where("doc_id % 5 <> 0"), F.col("text"), F.col("lang"), buckets)
    assert model[0] == list(want)
    for r in language.predict(docs, model).join(docs.select("doc_id", F.col("text").alias("t")), "doc_id").collect():
        lang, score = _predict(want, r["t"], buckets)
        assert r["lang_pred"] == lang and abs(r["score"] - score) < 1e-6, r


def test_ties_go_to_the_smallest_label(spark):
    rows = [(1, "abc abc", "zz"), (2, "abc abc", "aa"), (3, "abc", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    out = language.predict(df, language.fit(df, F.col("text"), F.col("lang"))).collect()
    assert all(r["lang_pred"] == "aa" and r["score"] == 0.5 for r in out)
