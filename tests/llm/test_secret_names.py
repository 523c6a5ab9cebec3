"""Candidates under compound names, with short values, and in texts without digits."""

from tilelocate.llm import secrets


def test_compound_names_and_short_values(spark):
    rows = [
        ("DB_PASSWORD=hunter2xyz", ["hunter2xyz"]),
        ("client_secret: abcdefgh", ["abcdefgh"]),
        ('secret_key = "q!w#e$r%t&"', ["q!w#e$r%t&"]),
        ("clientSecret: correcthorse and dbPasswordProd='batterystaple'", ["correcthorse", "batterystaple"]),
        ("config2/production/app/db_password=hunter2xyz", ["hunter2xyz"]),
        ("http://x.example.com/?access_token=abcdefghij", ["abcdefghij"]),
        ("my-auth-token-2: zyxwvuts", ["zyxwvuts"]),
        ("-----BEGIN RSA PRIVATE KEY-----\nabc", ["-----BEGIN RSA PRIVATE KEY-----"]),
        ("bearer eyJabcdefghijkl.abcdefghijklm.abc", ["eyJabcdefghijkl.abcdefghijklm.abc"]),
        ("no token here and no password either", []),
        ("token" * 40_000, []),
        ("password" * 20_000 + "/=abcdefghij", []),
    ]
    df = spark.createDataFrame([(i, t) for i, (t, _) in enumerate(rows)], "doc_id long, text string")
    got = {}
    for r in secrets.candidates(df).orderBy("doc_id", "start").collect():
        got.setdefault(r["doc_id"], []).append(r["candidate"])
        assert rows[r["doc_id"]][0][r["start"] :].startswith(r["candidate"])
    assert got == {i: c for i, (_, c) in enumerate(rows) if c}
    secret = {r["candidate"] for r in secrets.scan(df).where("is_secret").collect()}
    assert secret >= {"hunter2xyz", "abcdefgh", "q!w#e$r%t&", "-----BEGIN RSA PRIVATE KEY-----"}


def test_ordinary_words_are_no_names(spark):
    texts = ["author: Benjamin Franklin", "La secretaria: conocimiento", "the authority = government of", "Tokenizer: wordpiece"]
    assert not secrets.candidates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    named = ["author_token: abcdefgh", "authorization=abcdefgh", "secretArn: abcdefgh", "secretkey: abcdefgh"]
    assert len(secrets.candidates(spark.createDataFrame(list(enumerate(named)), "doc_id long, text string")).collect()) == len(named)
