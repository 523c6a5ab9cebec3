"""Secret scans: candidate strings and a random forest that takes out false positives, in DataFrame operations only.

Candidates: values of 8 characters or more assigned to a name with a word such as token in it, strings of known shapes,
and long strings that mix letters and digits, each as long as it runs. A word inside an ordinary one (author, secretary,
tokenizer) is none. Features: length, character transitions, share of digits and of distinct characters, dictionary
coverage (share of characters in words of ``DICTIONARY``), path and address shapes, neighbouring words. The forest is Spark ML's, fitted on labelled findings;
``labelled_findings`` makes a fixed set of ``TRAINING_ROWS`` by rule, ``fit`` takes any other. Only texts with a digit,
=, :, the head of a private key or of a web token are searched: no others have a candidate.

Null or empty text: no findings. Rows that repeat each give their findings. A finding's start counts code points from
0. Only doc_id and text are read.
"""

from __future__ import annotations

from pyspark.ml.classification import RandomForestClassificationModel, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

TRAINING_ROWS = 4000
CONTEXT = 48
_KEYWORD = r"(?:password|passwd|pwd|secret|token|api[_\-]?key|access[_\-]?key|auth)"
_ORDINARY = r"(?:author(?!i[sz])|authentic(?!at)|secret(?:ar[yi]|ion|ly|ive)|tokeni[sz](?:e|ing|ation))"
_CHARS = r"[A-Za-z0-9+/_\-]"
_IS = r"[\"']?\s{0,3}[:=]"
#: A name with a keyword anywhere in its last part after / or +. That the run ends in an assignment is seen first, once a run.
_ASSIGNED = rf"(?i:(?<!{_CHARS})(?={_CHARS}*+{_IS})(?:(?>{_CHARS}*[/+]))?+[\w\-]*?(?!{_ORDINARY}){_KEYWORD}[\w\-]*+{_IS}\s{{0,3}}[\"']?)"
PATTERN = (
    rf"({_ASSIGNED})([^\s\"'<>]{{8,}})"
    r"|(-----BEGIN [A-Z ]{0,20}PRIVATE KEY-----|\beyJ[\w\-]{10,}\.[\w\-]{10,}\.[\w\-]*"
    rf"|(?<!{_CHARS})(?=[A-Za-z+/_\-]*+[0-9]){_CHARS}{{16,}}={{0,2}})"
)
FEATURES = ("length", "transitions", "digits", "distinct", "hex", "dictionary", "path", "address", "keyword", "assigned", "quoted", "benign")
#: Frequent words of prose and of names in code and addresses, in alphabetical order.
DICTIONARY = (
    "access account action active address after archive article asset author back base before block blog body book build "
    "cache card change chapter check client close code comment common config contact content context cookie copy count "
    "create custom data database date default delete description detail directory document domain download email entry error "
    "event example export feature file filter first folder font form format forum frame from full game general group header "
    "help history home host hotel html icon image import index info input item language large last latest layout left level "
    "library license link list load location login mail main master media member memory menu message model module month more "
    "music name native network news next note number object offer online open option order page paper parent part path "
    "payment photo plan point policy preview price print private product profile project public query random record region "
    "report request resource result review root scale search section select server service session setting share simple site "
    "small social source style support system table template test text that the theme thread time title type unit update "
    "upload user value version video view web with word world"
).split()
_DICTIONARY = "(?i)(?:" + "|".join(sorted((w for w in DICTIONARY if len(w) > 2), key=len, reverse=True)) + ")"


def candidates(docs: DataFrame) -> DataFrame:
    """doc_id, start, candidate, before, after: one row for each candidate with up to CONTEXT characters around it."""
    text = F.translate(F.coalesce("text", F.lit("")), "\x01\x02", "  ")
    df = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text")).where(F.col("text").rlike("[0-9=:]|-----BEGIN |eyJ"))
    marked = F.regexp_replace("text", F.lit(PATTERN), F.lit("$1\x01$2$3\x02"))
    df = df.select("doc_id", marked.alias("m")).where(F.contains("m", F.lit("\x01"))).withColumn("_row", F.monotonically_increasing_id())
    part = F.col("p")
    cut = F.transform(F.split("m", "[\x01\x02]"), lambda p, i: F.struct(F.length(p).alias("n"), F.when(i % 2 == 1, p).alias("c"), F.left(p, F.lit(CONTEXT)).alias("l"), F.right(p, F.lit(CONTEXT)).alias("r")))
    rows = df.select("_row", "doc_id", F.posexplode(cut).alias("i", "p")).select("_row", "doc_id", "i", part["n"].alias("n"), part["c"].alias("candidate"), part["l"].alias("l"), part["r"].alias("r"))
    order = Window.partitionBy("_row").orderBy("i")
    rows = rows.select("doc_id", (F.sum("n").over(order) - F.col("n")).alias("start"), "candidate", F.lag("r").over(order).alias("before"), F.lead("l").over(order).alias("after"))
    return rows.where("candidate is not null")


def with_features(found: DataFrame) -> DataFrame:
    """Adds FEATURES as doubles to rows with candidate, before, after."""
    c, before, after = F.col("candidate"), F.coalesce("before", F.lit("")), F.coalesce("after", F.lit(""))
    n = F.greatest(F.length(c), F.lit(1))
    flag = lambda x: x.cast("double")
    return found.withColumns({
        "length": F.length(c).cast("double"),
        "transitions": F.regexp_count(c, F.lit(r"[A-Z](?![A-Z])|[a-z](?![a-z])|[0-9](?![0-9])")) / n,
        "digits": F.regexp_count(c, F.lit("[0-9]")) / n,
        "distinct": F.size(F.array_distinct(F.split(c, ""))) / n,
        "hex": flag(c.rlike(r"^[0-9a-fA-F]+$") & c.rlike("[a-fA-F]")),
        "dictionary": (n - F.length(F.regexp_replace(c, _DICTIONARY, ""))) / n,
        "path": flag(c.rlike(r"/.*/|\.[a-z]{2,4}$") | before.rlike(r"[/\\.]$|https?:\S*$")),
        "address": flag(c.rlike(r"^[0-9.\-:/]+$|@") | after.rlike(r"^[@.][a-z0-9]")),
        "keyword": flag(before.rlike(rf"(?i){_KEYWORD}.{{0,24}}$")),
        "assigned": flag(before.rlike(r"[=:]\s{0,3}[\"']?$")),
        "quoted": flag(before.rlike(r"[\"']$") & after.rlike(r"^[\"']")),
        "benign": flag(F.concat_ws(" ", before, c, after).rlike(r"(?i)example|sample|placeholder|dummy|changeme|commit|sha\d*\b|uuid|checksum|xxxx")),
    })


def labelled_findings(spark: SparkSession, n: int = TRAINING_ROWS) -> DataFrame:
    """candidate, before, after, label: findings made by rule from hashes of row numbers, half of them secrets."""
    h = lambda k: F.sha2(F.concat(F.lit(f"{k}:"), F.col("id").cast("string")), 256)
    mixed = F.translate(F.base64(F.unhex(h(2))), "+/=", "xY7")
    num = F.translate(h(3), "abcdef", "012345")
    pick = lambda values: F.element_at(F.array(*map(F.lit, values)), (F.col("id") / 16 % len(values)).cast("int") + 1)
    words = pick(["index-of-the-main-page", "default_image_version", "user/data/content", "selection-of-news", "the_update_of_files"])
    size = F.col("id") % 25 + 16
    kinds = [  # (candidate, before, after, label)
        (F.left(h(1), size + 8), F.concat(pick(["token", "secret", "api_key"]), F.lit(' = "')), F.lit('" en la'), 1),
        (F.left(mixed, size), F.concat(pick(["token", "password", "api-key", "auth"]), F.lit(": ")), F.lit("\nand"), 1),
        (F.concat(F.lit("AKIA"), F.upper(F.left(mixed, F.lit(16)))), pick([" key ", "access_key=", "aws "]), F.lit(" of"), 1),
        (F.concat(pick(["ghp_", "sk-", "xoxb-"]), F.left(mixed, F.lit(36))), pick([" ", "=", '"', "use "]), pick([" ", '"']), 1),
        (F.left(mixed, size + 6), pick(['secret="', "password='", 'token = "']), pick(['"', "'"]), 1),
        (F.lit("-----BEGIN RSA PRIVATE KEY-----"), F.lit("\n"), F.lit("\nMIIE"), 1),
        (F.concat(F.lit("eyJ"), F.left(mixed, F.lit(30)), F.lit("."), F.left(h(4), F.lit(30)), F.lit("."), F.left(h(5), F.lit(20))), pick(["Bearer ", "token: "]), F.lit(" "), 1),
        (F.left(h(6), F.lit(40)), F.concat(pick(["token", "token", "auth"]), F.lit(' = "')), pick(['"### ', '" ', '". ']), 1),
        (F.left(num, F.lit(16)), pick([" card ", " ", "de "]), pick([" ", "$$$ ", "."]), 0),
        (F.concat(words, F.left(num, F.lit(3))), pick([" ", "/", "http://www.example.com/"]), pick([".html", " ", "/"]), 0),
        (F.concat(pick(["/", "/var/", "a/", "/user/local/"]), words, F.left(num, size % 5 + 1)), pick([" ", '"', "in "]), pick([" ", ".", ".png"]), 0),
        (F.concat(F.left(h(1), F.lit(8)), F.lit("-"), F.substring(h(1), 9, 4), F.lit("-"), F.substring(h(1), 13, 4), F.lit("-"), F.substring(h(1), 17, 12)), pick(["uuid ", "id: ", "uuid="]), F.lit(" "), 0),
        (F.left(h(2), F.lit(40)), pick(["commit ", "sha1 ", "checksum: "]), F.lit("\n"), 0),
        (F.concat(F.lit("mail"), F.left(num, F.lit(14))), pick(["the ", "a."]), pick(["@mail2.example.com", ".example.org"]), 0),
        (F.concat(F.lit("the_"), words, F.left(num, F.lit(2))), pick(["token: ", "password = ", " "]), F.lit(" is"), 0),
        (F.concat(F.lit("xxxxxxxxxxxx"), F.left(num, F.lit(4))), pick(["token=", "password: ", "key "]), F.lit(" "), 0),
        (F.concat(F.left(num, F.lit(4)), F.lit("-"), F.substring(num, 5, 2), F.lit("-"), F.substring(num, 7, 12)), pick([" on ", "tel: ", " "]), F.lit(" "), 0),
    ]
    row = F.col("id") % len(kinds)
    made = F.element_at(F.array(*(F.struct(c.alias("candidate"), b.alias("before"), a.alias("after"), F.lit(y).cast("double").alias("label")) for c, b, a, y in kinds)), row.cast("int") + 1)
    return spark.range(0, n, 1, 4).select(made.alias("m")).select("m.*")


def fit(labelled: DataFrame, trees: int = 20, depth: int = 6, seed: int = 7) -> RandomForestClassificationModel:
    """A forest on findings with candidate, before, after and label (1: secret); rows with a null label don't count."""
    vectors = VectorAssembler(inputCols=list(FEATURES), outputCol="features").transform(with_features(labelled.where("label is not null")))
    return RandomForestClassifier(numTrees=trees, maxDepth=depth, seed=seed).fit(vectors.select("features", "label"))


def scan(docs: DataFrame, model: RandomForestClassificationModel | None = None, threshold: float = 0.5) -> DataFrame:
    """doc_id, start, length, candidate, score, is_secret of every candidate."""
    model = model or fit(labelled_findings(docs.sparkSession))
    vectors = VectorAssembler(inputCols=list(FEATURES), outputCol="features").transform(with_features(candidates(docs)))
    score = vector_to_array(F.col("probability"))[1]
    scored = model.transform(vectors).withColumn("score", score)
    return scored.select("doc_id", "start", F.length("candidate").cast("long").alias("length"), "candidate", F.round("score", 6).alias("score"), (F.col("score") > threshold).alias("is_secret"))


def redact(docs: DataFrame, model: RandomForestClassificationModel | None = None, mark: str = "[secret]") -> DataFrame:
    """docs with every secret of a text replaced by mark; all other columns and rows as they are. Findings belong to a
    row with its text, not to its doc_id, which may be null or repeat. Texts too short for a candidate are spread."""
    own, alone = F.xxhash64(docs["doc_id"], docs["text"]), F.xxhash64(F.lit("short"), F.monotonically_increasing_id())
    key = F.when(F.length(docs["text"]) >= 8, own).otherwise(alone)
    keyed = docs.select(key.alias("k"), docs["text"].alias("t"), F.struct(*(docs[c] for c in docs.columns)).alias("r"))
    found = scan(keyed.select(F.col("k").alias("doc_id"), F.col("t").alias("text")), model).where("is_secret")
    found = found.groupBy(F.col("doc_id").alias("k")).agg(F.collect_set("candidate").alias("s"))
    by_length = lambda a, b: F.when(F.length(a) > F.length(b), -1).when(F.length(a) < F.length(b), 1).otherwise(0)
    joined = keyed.join(found.select("k", F.array_sort("s", by_length).alias("s")), "k", "left")
    hidden = F.aggregate("s", F.col("t"), lambda t, x: F.replace(t, x, F.lit(mark)))
    text = F.when(F.col("s").isNotNull(), hidden).otherwise(F.col("t"))
    return joined.select(*(text.alias(c) if c == "text" else F.col("r")[c].alias(c) for c in docs.columns))


def as_findings(found: DataFrame) -> DataFrame:
    """Findings without the secret itself: its digest instead."""
    return found.select("doc_id", "start", "length", F.sha2(F.col("candidate").cast("binary"), 256).alias("candidate_sha256"), "score", "is_secret")
