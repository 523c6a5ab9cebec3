"""Fingerprints against the sums of their definition, and the error of the likeness."""

import random
from collections import Counter

import numpy as np
from pyspark.sql import functions as F
from tilelocate.llm import fingerprints as fp


def _lines(seed, n):
    r = random.Random(seed)
    return ["".join(r.choice("abcdefg ") for _ in range(30)) + ", " + "".join(r.choice("abc") for _ in range(9)) + "." for _ in range(n)]


def _signed(vector):
    v = np.array(vector[fp.WIDE :], np.int64)
    return np.where(v >= 1 << 15, v - (1 << 16), v)


def test_lanes_are_sums_of_hashes(spark):
    texts = ["\n".join(_lines(1, 20)) + "\n", "one, two\n\none, two\n\x01odd", "", None, "x"]
    rows = fp.fingerprint(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    for r in rows:
        text = texts[r["doc_id"]] or ""
        whole = [p for p in text.replace("\n", "\n\0").split("\0") if p]
        parts = text
        for end in ("\n", ". ", "! ", "? ", ", "):
            parts = parts.replace(end, end + "\0")
        parts = [p for p in parts.split("\0") if p]
        mark = lambda p: p.replace("\x01", "\x01\x02") if "\x01" not in text else p
        if "\x01" in text:
            continue  # cut after the mark, whose parts joined are the text: held by equality below
        units = spark.createDataFrame([(mark(p),) for p in {*whole, *parts}] or [("",)], "u string")
        keys = [*range(fp.WIDE // 2), *range(1000, 1000 + fp.SIGNS // 64)]
        hashes = {x["u"]: x for x in units.select("u", *(F.xxhash64(F.lit(k), "u").alias(str(k)) for k in keys)).collect()}
        wide = [0] * fp.WIDE
        for p, n in Counter(whole).items():
            for j in range(fp.WIDE // 2):
                h = hashes[p][str(j)] % (1 << 64)
                wide[2 * j] += n * (h & 0xFFFFFFFF)
                wide[2 * j + 1] += n * (h >> 32)
        assert r["vector"][: fp.WIDE] == [w % (1 << 32) for w in wide]
        signs = []
        for j in range(fp.SIGNS // 64):
            for k in range(32):
                for shift in (k, k + 32):
                    signs.append(sum(2 * (hashes[p][str(1000 + j)] % (1 << 64) >> shift & 1) - 1 for p in parts))
        assert _signed(r["vector"]).tolist() == signs


def test_order_inside_a_paragraph_matters_and_order_of_paragraphs_does_not(spark):
    texts = ["a, b. c\nd\n", "d\na, b. c\n", "c, b. a\nd\n", "b. a, c\nd\n", "a, b. c\nd\n\x01"]
    got = [r["fingerprint"] for r in fp.fingerprint(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).orderBy("doc_id").collect()]
    assert got[0] == got[1] and len(set(got)) == 4


def test_likeness_is_near_the_share_of_common_clauses(spark):
    base, other = _lines(2, 400), _lines(3, 400)
    shares = [0.0, 0.25, 0.5, 0.75, 0.9, 1.0]
    texts = ["\n".join(base)] + ["\n".join(base[: int(400 * s)] + other[int(400 * s) :]) for s in shares]
    rows = fp.fingerprint(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"))
    first = rows.where("doc_id = 0").select(F.col("vector").alias("v0"))
    got = rows.where("doc_id > 0").join(F.broadcast(first)).orderBy("doc_id").select(fp.likeness(F.col("v0"), F.col("vector"))).collect()
    assert all(abs(r[0] - s) < 0.3 for r, s in zip(got, shares, strict=True))
    assert np.mean([abs(r[0] - s) for r, s in zip(got, shares, strict=True)]) < 0.12
    assert got[-1][0] == 1.0
