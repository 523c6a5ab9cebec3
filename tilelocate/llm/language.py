"""Language identification: multinomial naive Bayes over hashed character n-grams.

``fit`` counts n-grams of every labelled text by (label, bucket); counts meet in a shuffle after each task has summed
its own, so the driver gets at most labels * buckets numbers. ``predict`` scores batches in numpy against the matrix
of log-probabilities, sent to the workers once (8 * labels * buckets bytes; ``MAX_LABELS`` bounds it).

Null text or a text without a letter: lang_pred ``und``, score 0. Texts are lower-cased; n-grams never cross rows. No
labelled text at all: every row is ``und``. Ties go to the smallest label. Other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BUCKETS = 1 << 14
ORDERS = (1, 2, 3)
MAX_LABELS = 500
HAS_LETTER = r"\p{L}"


def _grams(texts: list[str], buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """Bucket of every n-gram of the texts and the row that it belongs to, in order of n, then of place."""
    pad = "\0" * max(ORDERS)
    points = np.frombuffer((pad + pad.join(t.lower() for t in texts) + pad).encode("utf-32-le", "replace"), "<u4").astype(np.uint64)
    row = np.repeat(np.arange(len(texts)), [len(t.lower()) for t in texts])
    inside = np.flatnonzero(points)
    if len(inside) != len(row):  # a text holds the padding character itself
        inside = np.concatenate([np.arange(len(t.lower())) for t in texts] or [np.zeros(0, np.int64)]).astype(np.int64)
        starts = np.cumsum([len(pad)] + [len(t.lower()) + len(pad) for t in texts[:-1]])
        inside = inside + np.repeat(starts, [len(t.lower()) for t in texts]) if len(inside) else inside
    out, rows, h, ok = [], [], np.zeros(len(inside), np.uint64), np.ones(len(inside), bool)
    for k in range(max(ORDERS)):
        at = points[inside + k] if len(inside) else h
        same = np.ones(len(inside), bool)
        if k:
            same[max(len(inside) - k, 0) :] = False
            same[: len(inside) - k] &= row[k:] == row[: len(inside) - k] if len(inside) > k else same[: len(inside) - k]
        ok = ok & same
        h = (h + at + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
        h = h ^ (h >> np.uint64(29))
        if k + 1 in ORDERS:
            out.append((h[ok] >> np.uint64(7)) % np.uint64(buckets))
            rows.append(row[ok])
    return np.concatenate(out).astype(np.int64), np.concatenate(rows)


def _slices(texts: list, size: int = 500_000):
    lo = 0
    while lo < len(texts):
        hi, n = lo, 0
        while hi < len(texts) and (hi == lo or n < size):
            n += len(texts[hi] or "")
            hi += 1
        yield lo, hi
        lo = hi


def fit(docs: DataFrame, text: Column, label: Column, buckets: int = BUCKETS, smoothing: float = 0.5) -> tuple[list[str], np.ndarray]:
    """Labels in order and a buckets x labels matrix of log-probabilities; rows with a null text or label don't count."""

    def count(batches):
        sums: dict[str, np.ndarray] = {}
        for pdf in batches:
            for lang, own in pdf.groupby("label")["text"]:
                texts = own.tolist()
                total = sums.setdefault(lang, np.zeros(buckets, np.int64))
                for lo, hi in _slices(texts):
                    total += np.bincount(_grams(texts[lo:hi], buckets)[0], minlength=buckets)
        for lang, total in sums.items():
            at = np.flatnonzero(total)
            yield pd.DataFrame({"label": lang, "bucket": at.astype(np.int32), "n": total[at]})

    rows = docs.select(text.alias("text"), label.alias("label")).dropna().mapInPandas(count, "label string, bucket int, n long")
    found = rows.groupBy("label", "bucket").agg(F.sum("n").alias("n")).toPandas()
    labels = sorted(found["label"].unique())
    if len(labels) > MAX_LABELS:
        raise ValueError(f"{len(labels)} labels; the matrix is bounded to {MAX_LABELS}")
    counts = np.full((buckets, len(labels)), smoothing)
    counts[found["bucket"].to_numpy(int), np.searchsorted(labels, found["label"].to_numpy(object)) if labels else []] += found["n"].to_numpy(float)
    return labels, np.log(counts / counts.sum(axis=0, keepdims=True))


def predict(docs: DataFrame, model: tuple[list[str], np.ndarray], text: str = "text") -> DataFrame:
    """All columns but the text, with lang_pred string and score double, the posterior probability under equal priors."""
    labels, matrix = model
    buckets = matrix.shape[0]
    shared = docs.sparkSession.sparkContext.broadcast(matrix)
    keep = [c for c in docs.columns if c != text]
    lettered = docs.withColumn("_letter", F.coalesce(F.col(text).rlike(HAS_LETTER), F.lit(False)))

    def score(batches):
        logs = shared.value
        for pdf in batches:
            best, sure = np.zeros(len(pdf), int), np.zeros(len(pdf))
            texts = [t if t is not None and ok else "" for t, ok in zip(pdf[text], pdf["_letter"], strict=True)]
            if labels:
                for lo, hi in _slices(texts):
                    grams, row = _grams(texts[lo:hi], buckets)
                    sums = np.stack([np.bincount(row, logs[grams, k], minlength=hi - lo) for k in range(len(labels))], axis=1)
                    sums -= sums.max(axis=1, keepdims=True)
                    odds = np.exp(sums)
                    best[lo:hi], sure[lo:hi] = sums.argmax(axis=1), odds.max(axis=1) / odds.sum(axis=1)
            known = pdf["_letter"].to_numpy(bool) & bool(labels)
            out = pdf[keep].copy()
            out["lang_pred"] = np.where(known, np.array([*labels, "und"], object)[best], "und")
            out["score"] = np.where(known, sure, 0.0)
            yield out

    schema = ", ".join([*(f"`{c}` {t}" for c, t in docs.select(*keep).dtypes), "lang_pred string", "score double"])
    return lettered.mapInPandas(score, schema)


def held_out(doc_id: Column, folds: int = 5) -> Column:
    """Whether crc32 of the id as text falls in fold 0; a null id counts as the empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % folds == 0
