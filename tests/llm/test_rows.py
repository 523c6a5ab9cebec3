"""Stages decide on rows, not on ids: null and repeated ids."""

import random

import corpus_pipeline
from tilelocate.llm import quality
from tilelocate.llm.common import table

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def _frame(spark, rows):
    return spark.createDataFrame([(i, t, lang, "s", len(t)) for i, t, lang in rows], SCHEMA)


def test_quality_rules_on_null_and_repeated_ids(spark, sf):
    docs = table(spark, sf, "documents")
    kept = {r["doc_id"] for r in quality.judge(docs).where("kept").collect()}
    clean = [(r["doc_id"], r["text"], r["lang"]) for r in docs.orderBy("doc_id").collect() if r["doc_id"] in kept]
    junk = "# * $ " * 60
    rows = [(None, t, lang) for _, t, lang in clean[:5]] + clean[5:] + [(None, junk, "en"), (clean[5][0], junk, "en")]
    got = corpus_pipeline.quality_rules(spark, _frame(spark, rows), sf).collect()
    assert sorted((r["doc_id"] or -1, r["text"]) for r in got) == sorted((i or -1, t) for i, t, _ in rows if t != junk)


def test_near_dedup_on_null_and_repeated_ids(spark, sf):
    r = random.Random(5)
    a, b, c, d, e = (" ".join("".join(r.choice("abcdefgh") for _ in range(6)) for _ in range(80)) for _ in range(5))
    rows = [(1, a), (1, a), (None, b), (None, b + " end"), (2, c), (3, c + " end"), (3, d), (None, d), (None, e), (4, e), (5, ""), (5, "")]
    got = corpus_pipeline.minhash_near_dedup(spark, _frame(spark, [(i, t, "en") for i, t in rows]), sf).collect()
    found = sorted((x["doc_id"] or 0, x["text"]) for x in got)
    assert found[0] in ((0, b), (0, b + " end"))
    assert found[1:] == sorted([(1, a), (2, c), (3, d), (4, e), (5, ""), (5, "")])
