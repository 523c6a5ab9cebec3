"""The count table of n-grams and scoring over many blocks."""

import re
from collections import Counter

from pyspark.sql import functions as F
from tilelocate.llm import lm
from tilelocate.llm.common import table

WORDS = re.compile("[^\x20\x09-\x0d]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def test_count_table_holds_every_ngram(spark, sf):
    docs = table(spark, sf, "documents")
    whole = Counter()
    for r in docs.collect():
        w = WORDS.findall((r["text"] or "").translate(LOWER))
        for n in range(3):
            whole.update(tuple(w[k : k + n + 1]) for k in range(len(w) - n))
        whole[()] += len(w)
    got = [r["n"] for r in lm.count_table(docs).collect()]
    assert sorted(got) == sorted(whole.values())


def test_blocks_do_not_change_scores(spark, sf, monkeypatch):
    docs = table(spark, sf, "documents").select("doc_id", "text").union(spark.createDataFrame([(None, "a b c"), (None, None), (7, "")], "doc_id long, text string"))
    rounded = lambda d: sorted(((r[0] is None, r[0], r[1], r[2]) for r in d.select("doc_id", "n_tokens", F.round("log_score", 6)).collect()), key=str)
    want = rounded(lm.score(docs))
    assert len(want) == docs.count()
    monkeypatch.setattr(lm, "BLOCK_BYTES", 1 << 14)
    monkeypatch.setattr(lm, "PART_BYTES", 1 << 12)
    monkeypatch.setattr(lm, "TASK_BYTES", 1 << 16)
    assert rounded(lm.score(docs)) == want
