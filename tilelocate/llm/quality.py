"""Quality rules: base counts and distribution divergence, in DataFrame operations only.

A document's histograms of character classes, of symbols against all else, and of common words are compared with each
language's reference by Jensen-Shannon distance (base 2, 0 to 1); the nearest language counts. A reference is the sum
over all documents labelled with the language that the base rules pass and that have at most one symbol in a hundred
characters. The distances decide only above minimum lengths, and the one of words only where the listed words make up
``MIN_COMMON_PERCENT`` of the words of the reference of the document's language: of all references where it has none. One pass over the texts makes a row of counts for each document; one
shuffle carries those, not the texts.

Null or empty text: no words, all counts 0, base_failed. Null lang: judged, but adds to no reference. Repeated rows
and null doc_ids each give a row. No labelled document: the base rules alone decide. Only doc_id, text and lang are
read, whatever other columns there are.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialize

WINDOW = 8
MIN_WORDS = 20
MAX_REPEAT_PERCENT = 30
#: Below these the distances don't decide.
GUARD_CHARS, GUARD_WORDS = 200, 40
MAX_CHAR_DISTANCE, MAX_SYMBOL_DISTANCE, MAX_WORD_DISTANCE = 0.32, 0.15, 0.80
MAX_SYMBOL_PERCENT = 1  # in texts that references are made of
MIN_COMMON_PERCENT = 5
#: With more values of lang, those with the most words have references.
MAX_LANGUAGES = 500
#: Frequent function words of four languages.
COMMON = (
    "the of and to in that is for with as was on are by it",
    "de la le et les des en un une du que est pour qui dans",
    "der die und den von zu das mit sich ist des im dem nicht ein",
    "el los del las por con una su para al lo como más pero se",
)
WORDS = tuple(dict.fromkeys(" ".join(COMMON).split()))
CLASSES = ("space", "digit", "upper", "punctuation", "symbol", "wide", "rest")


def word_array(text: Column) -> Column:
    """Maximal runs of characters other than space and x09-x0D."""
    return F.array_remove(F.split(text, r"[\x20\x09-\x0D]+"), "")


def repeat_words(df: DataFrame, words: str, out: str) -> DataFrame:
    """Adds the number of words that lie in windows of WINDOW found twice or more in the same array.

    Hashes are of 2, 4, then 8 words. Only where some of 4 words repeats are those of 8 made, and only where some of
    those repeats are they sorted; the positions of repeated ones then cover words."""
    pair = lambda a, step: F.zip_with(F.slice(a, 1, F.size(a) - step), F.slice(a, step + 1, F.size(a) - step), lambda x, y: F.xxhash64(x, y))
    twice = lambda a: F.size(F.array_distinct(a)) < F.size(a)
    df = df.withColumn("_w2", F.when(F.size(words) > WINDOW, F.transform(words, lambda w, i: F.xxhash64(w, F.get(words, i + 1)))))
    df = df.withColumn("_w4", F.when(F.col("_w2").isNotNull(), F.slice(pair(F.col("_w2"), 2), 1, F.size("_w2") - 3)))
    df = df.withColumn("_w8", F.when(twice("_w4"), pair(F.col("_w4"), 4)))
    df = df.withColumn("_z", F.when(twice("_w8"), F.sort_array(F.transform("_w8", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    z = F.col("_z")
    same = lambda x, k: F.coalesce(F.get(z, k)["h"] == x["h"], F.lit(False))
    df = df.withColumn("_p", F.when(z.isNotNull(), F.sort_array(F.transform(F.filter(z, lambda x, k: same(x, k - 1) | same(x, k + 1)), lambda x: x["i"]))))
    p = F.col("_p")
    steps = F.zip_with(F.slice(p, 2, F.size(p) - 1), F.slice(p, 1, F.size(p) - 1), lambda b, a: F.least(b - a, F.lit(WINDOW)).cast("long"))
    covered = F.aggregate(steps, F.lit(WINDOW).cast("long"), lambda s, x: s + x)
    return df.withColumn(out, F.when(p.isNotNull(), covered).otherwise(F.lit(0).cast("long"))).drop("_w2", "_w4", "_w8", "_z", "_p")


def measures(docs: DataFrame) -> DataFrame:
    """A row for each row of docs: doc_id, lang, base counts, n_chars, an array of class counts, one of common words."""
    text = F.coalesce(F.col("text"), F.lit(""))
    df = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("lang").alias("lang"), text.alias("text")).withColumn("_row", F.monotonically_increasing_id())
    df = df.withColumn("_words", word_array(F.col("text")))
    lines = F.filter(F.split("text", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    # what is neither a small letter nor white space, a few hundredths of a text, is all that the other classes need
    df = df.withColumn("_lines", lines).withColumn("_odd", F.regexp_replace("text", r"[a-z\x20\x09-\x0D]+", "")).withColumns({
        "n_words": F.size("_words").cast("long"),
        "word_chars": F.length(F.array_join("_words", "")).cast("long"),
        "n_chars": F.length("text").cast("long"),
        "n_symbols": F.regexp_count("_odd", F.lit(r"[#*$%&|<>]")).cast("long"),
        "n_dup_lines": (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long"),
        "_digit": F.regexp_count("_odd", F.lit("[0-9]")).cast("long"),
        "_upper": F.regexp_count("_odd", F.lit("[A-Z]")).cast("long"),
        "_punct": F.regexp_count("_odd", F.lit("[.,;:!?()'\"-]")).cast("long"),
        "_wide": F.regexp_count("_odd", F.lit(r"[^\x00-\x7F]")).cast("long"),
    })
    df = repeat_words(df, "_words", "n_repeat_words")
    base = ["_row", "doc_id", "lang", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_chars", "_digit", "_upper", "_punct", "_wide"]
    known = df.sparkSession.createDataFrame([(w, i) for i, w in enumerate(WORDS)], "_w string, _k int")
    listed = F.filter(F.transform("_words", lambda w: F.lower(F.rtrim(w, F.lit(".,")))), lambda w: w.isin(*WORDS))
    said = df.select(*base, F.explode_outer(listed).alias("_w")).join(F.broadcast(known), "_w", "left")
    counts = said.groupBy(*base).agg(*(F.count_if(F.col("_k") == i).alias(f"_c{i}") for i in range(len(WORDS))))
    space = F.col("n_chars") - F.col("word_chars")
    others = [space, *(F.col(c) for c in ("_digit", "_upper", "_punct", "n_symbols", "_wide"))]
    rest = F.col("n_chars")
    for c in others:
        rest = rest - c
    common = F.array(*(F.col(f"_c{i}") for i in range(len(WORDS))))
    own = ["doc_id", "lang", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_chars"]
    return counts.select(*own, F.array(*others, rest).alias("classes"), common.alias("common"))


def base_failed() -> Column:
    return (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))


@dataclass(frozen=True)
class Reference:
    """One language's shares of classes, common words and symbols, and whether the listed words are common in it."""

    classes: list[float]
    common: list[float]
    symbols: list[float]
    listed: bool


def references(measured: DataFrame) -> dict[str, Reference]:
    """References by language, of which a row comes to the driver."""
    sums = [F.sum(F.col("classes")[i]).alias(f"a{i}") for i in range(len(CLASSES))] + [F.sum(F.col("common")[i]).alias(f"b{i}") for i in range(len(WORDS))]
    clean = ~base_failed() & (100 * F.col("n_symbols") <= MAX_SYMBOL_PERCENT * F.col("n_chars"))
    rows = measured.where(F.col("lang").isNotNull() & clean).groupBy("lang").agg(*sums, F.sum("n_words").alias("words"))
    rows = rows.orderBy(F.desc("words"), "lang").limit(MAX_LANGUAGES).collect()

    def shares(v):
        return [x / max(sum(v), 1) for x in v]

    out = {}
    for r in sorted(rows, key=lambda r: r["lang"]):
        classes = [r[f"a{i}"] for i in range(len(CLASSES))]
        common = [r[f"b{i}"] for i in range(len(WORDS))]
        symbols = classes[CLASSES.index("symbol")]
        out[r["lang"]] = Reference(shares(classes), shares(common), shares([symbols, sum(classes) - symbols]), 100 * sum(common) >= MIN_COMMON_PERCENT * r["words"])
    return out


def js_distance(counts: str, total: str, reference: list[float]) -> Column:
    """Square root of the Jensen-Shannon divergence in bits between an array of counts, whose sum is the column total,
    and shares; null without counts."""
    ref = F.array(*(F.lit(float(x)) for x in reference))

    def part(n, q):
        p = n / F.col(total)
        m = (p + q) / 2
        return F.when(p > 0, p * F.log2(p / m)).otherwise(0.0) + F.when(q > 0, q * F.log2(q / m)).otherwise(0.0)

    return F.when(F.col(total) > 0, F.sqrt(F.greatest(F.lit(0.0), F.aggregate(F.zip_with(F.col(counts), ref, part), F.lit(0.0), lambda s, x: s + x) / 2)))


def judge(docs: DataFrame, max_char: float = MAX_CHAR_DISTANCE, max_symbol: float = MAX_SYMBOL_DISTANCE, max_word: float = MAX_WORD_DISTANCE) -> DataFrame:
    """doc_id, base counts, base_failed, kept and the distances for each row of docs."""
    total = lambda c: F.aggregate(F.col(c), F.lit(0).cast("long"), lambda s, x: s + x)
    measured = measures(docs).withColumns({"classes_total": total("classes"), "common_total": total("common")})
    measured = measured.withColumn("symbols", F.array("n_symbols", F.col("classes_total") - F.col("n_symbols"))).withColumn("symbols_total", F.col("classes_total"))
    rows = materialize(measured, "quality")
    refs = references(rows)
    null = F.lit(None).cast("double")

    def nearest(which, counts):
        each = [js_distance(counts, f"{counts}_total", getattr(r, which)) for r in refs.values()]
        return F.least(*each) if len(each) > 1 else each[0] if each else null

    out = rows.withColumn("char_distance", nearest("classes", "classes"))
    out = out.withColumn("symbol_distance", nearest("symbols", "symbols")).withColumn("word_distance", nearest("common", "common"))
    out = out.withColumn("base_failed", base_failed())
    over = lambda c, most: F.coalesce(c, F.lit(0.0)) > most
    odd_chars = (F.col("n_chars") >= GUARD_CHARS) & (over("char_distance", max_char) | over("symbol_distance", max_symbol))
    decides = F.lit(bool(refs) and all(r.listed for r in refs.values()))
    for lang, r in refs.items():
        decides = F.when(F.col("lang") == lang, r.listed).otherwise(decides)
    odd_words = decides & (F.col("n_words") >= GUARD_WORDS) & (F.coalesce("word_distance", F.lit(1.0)) > max_word)
    verdict = (~F.col("base_failed") & ~odd_chars & ~odd_words).alias("kept")
    distances = [F.round(c, 6).alias(c) for c in ("char_distance", "symbol_distance", "word_distance")]
    base = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"]
    return out.select(*base, verdict, *distances, "n_chars", "lang")
