"""Every operator and stage on nulls, empty and long texts, repeats, no rows, and columns with clashing names."""

import random

import corpus_pipeline
from tilelocate import _tokenizer_assets
import pytest
from tilelocate.llm import bpe, fingerprints, language, lm, neardup, packing, quality, secrets, suffixes, urls

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
EXTRA = ", _row long, h1 string, block int, family string, token string, start int, length int, part int, run int, bucket int, _n int, body string, keys string, label int, _id long, n int, count int, candidate string, score double, kept boolean, gram long, codes string"
WORD = _tokenizer_assets.path("word_bpe_49k.json")
RANKS = (_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def _text(seed, n):
    r = random.Random(seed)
    return " ".join("".join(r.choice("abcdefgh") for _ in range(r.randint(2, 7))) for _ in range(n))


def _rows():
    long = _text(1, 30_000)
    texts = [None, "", " \n\t ", "a", _text(2, 60), _text(2, 60), long, long + " end", "x" * 5000, "Ünïcode ñandú. Été, où? " * 20, 'the token = "f33e61083db5dbdf4bd2369d2f80176e57f7fda2" here', "\x01\x02 odd \x01", "é" * 150]
    rows = [(i, t, "en" if i % 3 else None, "s", None if t is None else len(t)) for i, t in enumerate(texts)]
    return rows + [(4, texts[4], "en", "s", 1), (4, texts[4], "en", "s", 1), (None, texts[5], None, None, None), (None, None, None, None, None), (5, "another text of a repeated id", "fr", "s", 2)]


OPERATORS = {
    "fingerprints": fingerprints.edited_and_next,
    "fingerprint": fingerprints.fingerprint,
    "secrets": secrets.scan,
    "redact": secrets.redact,
    "suffixes": suffixes.dedup,
    "cut": suffixes.cut,
    "lm": lm.score,
    "neardup": neardup.classify,
    "quality": quality.judge,
    "bpe": lambda d: bpe.roundtrip(d, *RANKS),
    "packing": lambda d: packing.pack_documents(d, WORD),
    "language": lambda d: language.predict(d.select("doc_id", "text"), language.fit(d, d["text"], d["lang"])),
}
PER_FINDING = {"secrets", "packing"}


@pytest.mark.parametrize("name", OPERATORS)
@pytest.mark.parametrize("kind", ["plain", "extra", "none"])
def test_operator(spark, name, kind):
    rows = [] if kind == "none" else _rows()
    df = spark.createDataFrame(rows, SCHEMA)
    if kind == "extra":
        names = [c.split() for c in EXTRA.strip(", ").split(", ")]
        df = df.selectExpr("*", *(f"cast(null as {t}) as {c}" for c, t in names))
    out = OPERATORS[name](df).collect()
    if name not in PER_FINDING:
        assert len(out) == len(rows)
    elif not rows:
        assert not out


@pytest.mark.parametrize("name, stage", corpus_pipeline.STAGES)
@pytest.mark.parametrize("empty", [False, True])
def test_stage(spark, sf, name, stage, empty):
    rows = [] if empty else _rows()
    df = spark.createDataFrame(rows, SCHEMA).selectExpr("*", "1 as _row", "'x' as h1", "2 as part")
    out = stage(spark, df, sf)
    if name != "best_fit_packing":
        assert out.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    got = out.collect()
    assert len(got) <= len(rows) or name == "best_fit_packing"
    if name in ("suffix_array_dedup", "secret_scans"):
        assert len(got) == len(rows)


def test_urls(spark):
    rows = [(1, None, None), (2, "no scheme", "<p>"), (3, "", ""), (3, "", ""), (None, "http://X.example.com/en/1", None), (4, "://", None)]
    out = urls.judge(spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 as host", "2 as rule", "3 as component")).collect()
    assert len(out) == len(rows)
    assert sorted(r["host"] for r in out) == ["", "", "", "", "", "x.example.com"]
    assert not urls.judge(spark.createDataFrame([], "page_id long, url string, html string")).collect()
