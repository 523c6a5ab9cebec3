"""The forest on findings that its training rules don't make, candidates against a plain scanner, rows that share ids."""

import random
import re
import string

from tilelocate.llm import secrets
from tilelocate.llm.common import table


def _frame(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string")


def _held_out(n=240):
    """(text, value, is secret): other names, other shapes, other surroundings than labelled_findings has."""
    r = random.Random(11)
    any_of = lambda chars, n: "".join(r.choice(chars) for _ in range(n))
    mixed, hexed = string.ascii_letters + string.digits, "0123456789abcdef"
    out = []
    for k in range(n):
        yes = [
            (f'export DB_PASSWORD="{{}}" # on {k}', any_of(mixed, r.randint(18, 30)) + "7"),
            ('curl -H "X-Auth-Token: {}" https', any_of(mixed, 32) + "4"),
            ("client_secret={}&grant", any_of(hexed, 48) + "e1"),
            ('{{"apiKey": "{}", "on": 1}}', any_of(mixed, 28) + "2"),
        ]
        no = [
            ("fetched from /srv/www/{} today", f"shop-product-list-{any_of(string.digits, 4)}"),
            ("the commit {} fixed it", any_of(hexed, 39) + "3"),
            ("call {} before noon", f"00{any_of(string.digits, 3)}-{any_of(string.digits, 4)}-{any_of(string.digits, 6)}"),
            ("see {} for more", f"user_profile_default_image_{any_of(string.digits, 2)}"),
        ]
        template, value = r.choice(yes if k % 2 else no)
        out.append((template.format(value), value, bool(k % 2)))
    return out


def test_held_out_precision_and_recall(spark):
    cases = _held_out()
    found = secrets.scan(_frame(spark, [(i, t) for i, (t, _, _) in enumerate(cases)])).where("is_secret").collect()
    said = {r["doc_id"] for r in found}
    hit = sum(cases[i][2] for i in said)
    assert hit / sum(yes for _, _, yes in cases) >= 0.9  # recall
    assert hit / len(said) >= 0.9  # precision


def test_candidates_equal_a_plain_scanner(spark, sf):
    """The same pattern by Python's own engine, text by text."""
    pattern = re.compile(secrets.PATTERN, re.ASCII)
    docs = table(spark, sf, "documents").select("doc_id", "text")
    want = []
    for r in docs.collect():
        for m in pattern.finditer(r["text"] or ""):
            k = 2 if m[2] is not None else 3
            want.append((r["doc_id"], m.start(k), m[k]))
    got = [(r["doc_id"], r["start"], r["candidate"]) for r in secrets.candidates(docs).collect()]
    assert want and sorted(got) == sorted(want)


def test_redaction_by_row(spark):
    a, b = 'token = "f33e61083db5dbdf4bd2369d2f80176e57f7fda2" and', "password: Xk29fkQmz81LsPq7"
    plain = "the hash f33e61083db5dbdf4bd2369d2f80176e57f7fda2 is a commit digest"
    rows = [(None, a), (None, b), (1, a), (1, "nothing"), (1, plain), (2, ""), (2, None), (None, None)]
    got = sorted((r["doc_id"] or 0, r["text"] or "") for r in secrets.redact(_frame(spark, rows)).collect())
    hidden = 'token = "[secret]" and'
    assert got == sorted([(0, hidden), (0, "password: [secret]"), (1, hidden), (1, "nothing"), (1, plain), (2, ""), (2, ""), (0, "")])
