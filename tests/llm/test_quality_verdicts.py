"""What the quality rules reject and what they leave alone."""

import random

from tilelocate.llm import quality, queries
from tilelocate.llm.common import table

SF = "/root/testdata/sf0.01"


def test_labelled_junk_goes_and_good_documents_stay(spark):
    got = queries.op7_quality_rules(spark, SF).join(table(spark, SF, "labels"), "doc_id").collect()
    share = lambda q: sum(r["kept"] for r in got if r["quality"] == q) / sum(r["quality"] == q for r in got)
    assert share(1) >= 0.95
    assert share(0) <= 0.3


def test_classes_are_a_partition(spark):
    texts = ["Été à 5 $ !\n", "日本 x\x00\x7f", "", None, "a" * 30 + "ß#é*"]
    rows = quality.measures(spark.createDataFrame([(i, t, "en") for i, t in enumerate(texts)], "doc_id long, text string, lang string")).collect()
    by = {r["doc_id"]: dict(zip(quality.CLASSES, r["classes"], strict=True)) for r in rows}
    for i, t in enumerate(texts):
        assert sum(by[i].values()) == len(t or "") and min(by[i].values()) >= 0
    assert by[0] == {"space": 5, "digit": 1, "upper": 0, "punctuation": 1, "symbol": 1, "wide": 3, "rest": 1}
    assert by[4]["wide"] == 2 and by[4]["symbol"] == 2


def test_words_of_other_languages_do_not_count_against_them(spark):
    r = random.Random(1)
    english = quality.COMMON[0].split()
    own = ["".join(r.choice("aeioukltn") for _ in range(6)) for _ in range(60)]
    make = lambda words: " ".join(r.choice(words) for _ in range(120)) + "."
    rows = [(i, make(english + own[:20]), "en") for i in range(20)] + [(100 + i, make(own), "xx") for i in range(20)]
    junk = [(200, make(own), "en"), (201, make(own), None)]
    df = spark.createDataFrame(rows + junk, "doc_id long, text string, lang string")
    kept = {x["doc_id"]: x["kept"] for x in quality.judge(df).collect()}
    assert all(kept[100 + i] for i in range(20)), "a language whose words aren't listed"
    assert not kept[200] and kept[201]  # without a language no reference may lack the words
    assert not quality.judge(df.where("lang is null or lang = 'en'")).where("doc_id = 201").head()["kept"]
