"""Candidates are whole runs, however long."""

import hashlib

from tilelocate.llm import secrets


def _frame(spark, texts):
    return spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")


def _letters(n, digits="0123456789"):
    raw = "".join(hashlib.sha256(str(i).encode()).hexdigest() for i in range(n // 32 + 1))
    return "".join(c.upper() if i % 3 == 0 else c for i, c in enumerate(raw) if digits or not c.isdigit())[:n]


def test_long_values_are_one_candidate(spark):
    web = f"eyJ{_letters(60)}.{_letters(240)}.{_letters(70)}"
    key = _letters(1500)
    late = _letters(300, "") + _letters(60)
    texts = [f'token = "{web}" and', f"secret: {key} end", f"see {late} there"]
    values = [web, key, late]
    found = {(r["doc_id"], r["candidate"]): r["is_secret"] for r in secrets.scan(_frame(spark, texts)).collect()}
    assert set(found) == set(enumerate(values))
    assert found[0, web] and found[1, key]
    out = {r["doc_id"]: r["text"] for r in secrets.redact(_frame(spark, texts)).collect()}
    assert out[0] == 'token = "[secret]" and' and out[1] == "secret: [secret] end"
