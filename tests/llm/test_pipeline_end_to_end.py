"""run() against each stage written out in Python, on the whole small table."""

import zlib
from collections import Counter, defaultdict

import corpus_pipeline
import duckdb
import numpy as np
from tilelocate import _tokenizer_assets
import pytest
from test_texts import exact_components, sets_of
from tilelocate.llm import packing, queries, secrets
from tilelocate.llm.common import table


def _cut(rows):
    """Texts without the bytes of 100-byte strings that start earlier, in the order of ids."""
    seen, out = set(), {}
    for i, t in sorted(rows):
        b, gone = t.encode(), set()
        for s in range(len(b) - 99):
            w = b[s : s + 100]
            if w in seen:
                gone.update(range(s, s + 100))
            seen.add(w)
        out[i] = bytes(x for k, x in enumerate(b) if k not in gone).decode("utf-8", "ignore")
    return out


@pytest.fixture(scope="module")
def stages(spark, sf):
    """What each stage should hand on: {doc_id: text}."""
    docs = {r["doc_id"]: r["text"] for r in table(spark, sf, "documents").collect()}
    c = duckdb.connect()
    c.execute(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
    good = {r[0] for r in c.execute(f"SELECT doc_id FROM ({queries.ORACLES['op7_quality_rules']}) WHERE kept").fetchall()}
    first = {i: docs[i] for i in docs if i in good}
    groups = exact_components(sets_of(first.items()))
    second = {i: t for i, t in first.items() if groups[i][1] == i}
    third = _cut(second.items())
    found = secrets.scan(spark.createDataFrame(list(third.items()), "doc_id long, text string")).where("is_secret").collect()
    by = defaultdict(set)
    for r in found:
        by[r["doc_id"]].add(r["candidate"])
    fourth = {}
    for i, t in third.items():
        for s in sorted(by[i], key=len, reverse=True):
            t = t.replace(s, "[secret]")
        fourth[i] = t
    return first, second, third, fourth


def test_run_equals_its_stages(spark, sf, stages):
    tok = packing.tokenizer(_tokenizer_assets.path("word_bpe_49k.json"))
    rows = corpus_pipeline.run(spark, sf).collect()
    want = Counter()
    for i, t in stages[-1].items():
        ids = [*tok.encode(t, add_special_tokens=False).ids, 0]
        for n, a in enumerate(range(0, len(ids), 2048)):
            cut = ids[a : a + 2048]
            want[(i, n, a, len(cut), zlib.crc32(np.array(cut, "<u4").tobytes()))] += 1
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows) == want
    held = defaultdict(list)
    for r in rows:
        held[r["sequence_id"]].append((r["offset"], r["length"]))
    for spans in held.values():
        at = 0
        for o, n in sorted(spans):
            assert o == at
            at += n
        assert at <= 2048


def test_each_stage_has_work_and_keeps_clean_documents(stages, sf):
    first, second, third, fourth = stages
    total = duckdb.sql(f"SELECT count(*) FROM '{sf}/documents.parquet'").fetchall()[0][0]
    assert total > len(first) > len(second) and len(first) > total / 2
    assert any(third[i] != second[i] for i in second)
    assert sum("[secret]" in t for t in fourth.values()) < len(fourth) / 10
