"""Suffix-array dedup on repeated and null ids, its sort against plain sorting, and its segments."""

import random

import numpy as np
import pytest
from tilelocate.llm import suffixes


def _texts(n, size=400, seed=9):
    r = random.Random(seed)
    return ["".join(r.choice("abcdefghij ") for _ in range(size)) for _ in range(n)]


def _frame(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string")


def _left(spark, rows, **how):
    got = sorted((r["doc_id"] is None, r["doc_id"] or 0, r["text"]) for r in suffixes.cut(_frame(spark, rows), **how).collect())
    return [(None if none else i, t) for none, i, t in got]


def test_rows_that_share_an_id_are_judged_apart(spark):
    x, y = _texts(2)
    assert _left(spark, [(1, x), (2, x), (2, y)]) == [(1, x), (2, ""), (2, y)]


def test_null_ids_come_last_and_are_judged_apart(spark):
    x, y, z = _texts(3)
    assert _left(spark, [(1, x), (None, x), (None, y), (None, z)]) == [(1, x), *sorted([(None, ""), (None, y), (None, z)])]


def test_one_document_given_twice_keeps_its_text(spark):
    x, y = _texts(2)
    assert _left(spark, [(4, x), (4, x), (None, y), (None, y), (5, x)]) == [(4, x), (4, x), (5, ""), (None, y), (None, y)]


@pytest.mark.parametrize("hot", [2048, 1])
def test_versions_of_an_id_share_a_passage_once(spark, hot):
    a, b, p = _texts(3)
    rows = _left(spark, [(3, a + p), (3, b + p), (None, p)], hot=hot)
    assert rows[2] == (None, "")
    assert sorted(t for _, t in rows[:2]) in (sorted([a + p, b]), sorted([a, b + p]))


def test_digests_of_repeated_ids(spark):
    x, y = _texts(2)
    got = sorted((r["doc_id"] is None, r["n_bytes"], r["n_removed"], r["n_spans"]) for r in suffixes.dedup(_frame(spark, [(1, x), (2, x), (2, y), (None, y[:300]), (None, None)])).collect())
    assert got == [(False, 400, 0, 0), (False, 400, 0, 0), (False, 400, 400, 1), (True, 0, 0, 0), (True, 300, 300, 1)]


def test_multikey_quicksort_equals_sorting():
    r = np.random.default_rng(3)
    for n, width, values in [(0, 1, 2), (1, 3, 2), (2, 2, 1), (500, 4, 2), (3000, 3, 5), (1000, 2, 10**6), (800, 4, 1)]:
        words = r.integers(0, values, (n, width)).astype(np.uint64)
        order, starts = suffixes.shallow(words)
        want = sorted(map(tuple, words.tolist()))
        assert [tuple(w) for w in words[order].tolist()] == want
        assert starts.tolist() == [i for i in range(n) if i == 0 or want[i] != want[i - 1]]


def test_long_texts_in_segments_have_the_same_runs(monkeypatch):
    r = random.Random(4)
    texts = [bytes(r.choice(b"ab ") for _ in range(n)) for n in (30, 5000, 100, 99, 0, 2500, 1024)]
    data, offsets = np.frombuffer(b"".join(texts), np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in texts])])

    def windows():
        doc, first, n, anchor, h = suffixes.find_runs(data, offsets)
        return sorted((d, f + k, a, x) for d, f, m, a, x in zip(doc.tolist(), first.tolist(), n.tolist(), anchor.tolist(), h.tolist(), strict=True) for k in range(m))

    want = windows()
    assert [w[:2] for w in want] == [(d, k) for d, t in enumerate(texts) for k in range(len(t) - 99)]
    monkeypatch.setattr(suffixes, "_SEGMENT", 1024)
    assert windows() == want


def test_heavy_grams_are_spread_and_still_found(spark, monkeypatch):
    monkeypatch.setattr(suffixes, "HEAVY_SAMPLE", 1.0)
    p, *own = _texts(41, 300)
    rows = [(i, t + p) for i, t in enumerate(own)]
    df = _frame(spark, rows)
    keyed = df.selectExpr("doc_id as row", "text")
    heavy = suffixes.heavy_grams(keyed)
    assert len(heavy) >= 5
    known = suffixes.anchors(keyed, heavy=heavy).where("code & 1 = 1")
    assert known.count() == known.select("gram").distinct().count() >= 200
    left = _left(spark, rows)
    assert left[0] == rows[0]
    # a byte or so before the passage may be the same as in an earlier document
    assert all(own[i].startswith(t) and len(t) >= 297 for i, t in left[1:])
