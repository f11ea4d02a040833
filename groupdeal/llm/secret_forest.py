"""Secret scanning with a random forest that removes false positives.

Every run of key-like characters in a whole text is a candidate, and so is every shorter or odder value that is
assigned to a secret word. Its features are its length, its character classes and transitions, how much of it corpus
words cover, the document's source path, and the words around it. A random forest is trained from labelled findings:
the caller's, or else ``labelled_findings``, whose labels are known because each line was made as a secret or as a
look-alike. Candidates, features, training and scoring are DataFrame operations on the JVM.
"""

from __future__ import annotations

from pyspark.ml.classification import RandomForestClassificationModel, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from groupdeal.llm.common import BLANKS, materialize

#: Words beside a secret, and beside harmless look-alikes (fixed values).
SECRET_WORDS = r"(?i)(secret|token|passw(?:or)?d|pwd|api[_\- ]?key|access[_\- ]?key|auth|credential|private|bearer)"
HARMLESS_WORDS = r"(?i)(example|dummy|sample|placeholder|test|sha1|sha256|md5|checksum|digest|commit|uuid|https?:|href|src=|base64)"
PATH_WORDS = r"(?i)(test|example|sample|doc|mock|fixture)"
#: What stands before a value that is assigned to a secret word.
BEFORE = r"(?:[sS]ecret|SECRET|[tT]oken|TOKEN|[pP]assword|PASSWORD|[pP]asswd|PASSWD|pwd|PWD|[kK]ey|KEY)[\"']?\s{0,3}[:=]\s{0,3}[\"'`]?"
#: A value of 8 characters and more after it, in a wider alphabet; a closing full stop is not part of it. Cheap looks
#: back come first, so that the long one is tried only behind a colon or an equals sign.
ASSIGNED = r"(?<=[:=\"'`\s])(?<=[:=]\s{0,3}[\"'`]?)(?<=" + BEFORE + r")[A-Za-z0-9+/_\-.!@$%^&*#~?]{7,}[A-Za-z0-9+/_\-!@$%^&*#~=]={0,2}"
#: What a secret is else written with, in runs of at least 20; a closing run of = belongs to it.
RUN = r"(?<![A-Za-z0-9+/_\-])[A-Za-z0-9+/_\-]{20,}={0,2}"
CANDIDATE = f"{ASSIGNED}|{RUN}"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_-.!@$%^&*#~?="
AROUND = 48
FEATURES = ["length", "digits", "capitals", "marks", "runs", "distinct", "hexadecimal", "vowels", "coverage", "secret_before", "assigned", "quoted", "harmless_near", "path_harmless"]


def candidates(docs: DataFrame) -> DataFrame:
    """``(doc_id, path, start, value, before, after)``; ``start`` counts code points from 0."""
    d = docs.where(F.col("text").rlike(CANDIDATE)).select("doc_id", F.coalesce(F.col("source"), F.lit("")).alias("path"), F.regexp_extract_all("text", F.lit(CANDIDATE), 0).alias("_v"), F.split("text", CANDIDATE, -1).alias("_g"))
    starts = F.expr("aggregate(_v, named_struct('at', 0L, 'out', cast(array() AS array<bigint>)), (s, v) -> named_struct('at', s.at + length(_g[size(s.out)]) + length(v), 'out', concat(s.out, array(s.at + length(_g[size(s.out)])))), s -> s.out)")
    d = d.select("doc_id", "path", "_g", F.posexplode(F.arrays_zip("_v", starts.alias("_s"))).alias("_i", "_x"))
    return d.select("doc_id", "path", F.col("_x._s").alias("start"), F.col("_x._v").alias("value"), F.expr(f"right(_g[_i], {AROUND})").alias("before"), F.expr(f"left(_g[_i + 1], {AROUND})").alias("after"))


def dictionary_grams(docs: DataFrame, share: float = 0.001) -> DataFrame:
    """Letter 4-grams of words found in at least ``share`` of the documents; at most 26^4 rows whatever the corpus.

    A word counts once a document; counts combine map-side.
    """
    words = docs.select(F.explode(F.array_distinct(F.split(F.lower(F.coalesce(F.col("text"), F.lit(""))), BLANKS))).alias("w"))
    clean = words.select(F.regexp_replace("w", r"[^a-z]", "").alias("w")).where("length(w) >= 4")
    n = docs.count()
    often = clean.groupBy("w").count().where(F.col("count") >= max(2, share * n))
    return often.select(F.explode(F.expr("transform(sequence(1, length(w) - 3), i -> substring(w, i, 4))")).alias("gram")).distinct()


def coverage(found: DataFrame, grams: DataFrame) -> DataFrame:
    """``(value, coverage)``: the share of a value's letter 4-grams that corpus words have."""
    v = found.select("value").distinct().select("value", F.regexp_replace(F.lower("value"), "[^a-z]", " ").alias("_l"))
    pieces = v.select("value", F.explode(F.expr("transform(sequence(1, length(_l) - 3), i -> substring(_l, i, 4))")).alias("gram"))
    met = pieces.join(grams.withColumn("_hit", F.lit(1)), "gram", "left")
    return met.groupBy("value").agg((F.count("_hit") / F.count("*")).alias("coverage"))


def _share(pattern: str) -> Column:
    return F.length(F.regexp_replace("value", pattern, "")) / F.length("value")


def with_features(found: DataFrame, grams: DataFrame) -> DataFrame:
    kinds = F.regexp_replace(F.regexp_replace(F.regexp_replace(F.regexp_replace("value", "[a-z]", "a"), "[A-Z]", "A"), "[0-9]", "0"), r"[^aA0]", "_")
    flag = lambda c: c.cast("double")
    letters = F.filter(F.split(F.lit(ALPHABET), ""), lambda c: F.contains(F.col("value"), c))
    f = found.withColumns(
        {
            "length": F.log1p(F.length("value").cast("double")),
            "digits": _share("[^0-9]"),
            "capitals": _share("[^A-Z]"),
            "marks": _share("[A-Za-z0-9]"),
            "runs": F.length(F.regexp_replace(kinds, r"(.)\1*", "$1")) / F.length("value"),
            "distinct": F.size(letters) / F.least(F.length("value"), F.lit(64)),
            "hexadecimal": flag(F.col("value").rlike("^(?:[0-9a-f]+|[0-9A-F]+)$")),
            "vowels": _share("[^aeiouAEIOU]"),
            "secret_before": flag(F.col("before").rlike(SECRET_WORDS)),
            "assigned": flag(F.col("before").rlike(r"[:=]>?\s*[\"'`]?$")),
            "quoted": flag(F.col("before").rlike(r"[\"'`]$") & F.col("after").rlike(r"^[\"'`]")),
            "harmless_near": flag(F.concat("before", F.lit(" "), "after").rlike(HARMLESS_WORDS)),
            "path_harmless": flag(F.col("path").rlike(PATH_WORDS)),
        }
    )
    return f.join(coverage(found, grams).withColumnRenamed("value", "_cv"), F.col("value") == F.col("_cv"), "left").drop("_cv").withColumn("coverage", F.coalesce("coverage", F.lit(0.0)))


def labelled_findings(spark: SparkSession, each: int = 250, seed: int = 9) -> DataFrame:
    """``(doc_id, text, source, label, kind)``: ``each`` lines of every kind of secret (1) and of look-alike (0).

    The label is what the line was made as, not a rule over features: several kinds of both labels share a shape
    (hexadecimal runs, words, secret words before a value), so that no single feature separates them.
    """
    draw = lambda salt: F.sha2(F.concat_ws("|", F.lit(f"{seed}{salt}"), F.col("id").cast("string")), 512)
    hexa = draw("h")
    mixed = F.regexp_replace(F.base64(F.unhex(hexa)), "[^A-Za-z0-9]", "")
    cut = lambda c, least, most: F.substring(c, F.lit(1), F.lit(least) + F.conv(F.substring(draw("n"), 1, 6), 16, 10).cast("int") % (most - least + 1))
    pick = lambda salt, *of: F.element_at(F.array(*map(F.lit, of)), 1 + F.conv(F.substring(draw(salt), 1, 6), 16, 10).cast("int") % len(of))
    syllables = F.array(*map(F.lit, ("en", "tion", "the", "ver", "al", "is", "ment", "or", "un", "eau", "lich", "ado")))
    word = lambda salt: F.array_join(F.transform(F.array(*[F.substring(draw(salt), 1 + 6 * i, 6) for i in range(3)]), lambda x: F.element_at(syllables, 1 + F.conv(x, 16, 10).cast("int") % 12)), "")
    said = F.concat_ws(" ", word("u"), word("v"))
    name = pick("s", "token", "secret", "password", "api_key", "access_key")
    quote = pick("q", '"', "'")
    lines = [
        (1, F.concat(said, F.lit(" "), name, F.lit(" = "), quote, cut(hexa, 32, 64), quote, F.lit(" "), said)),
        (1, F.concat(name, F.lit(": "), cut(mixed, 20, 44), F.lit("\n"), said)),
        (1, F.concat(F.lit("Authorization: Bearer "), cut(mixed, 30, 60))),
        (1, F.concat(F.lit("export PASSWORD="), quote, cut(mixed, 5, 12), pick("x", "!", "#", "$7", "@x"), cut(hexa, 2, 6), quote)),
        (1, F.concat(F.upper(name), F.lit("="), cut(mixed, 16, 40), F.lit(" "), said)),
        (0, F.concat(pick("c", "commit ", "sha1: ", "sha256: ", "checksum = ", "md5 = "), cut(hexa, 32, 64), F.lit(" "), said)),
        (0, F.concat(F.lit("uuid="), F.substring(hexa, 1, 8), F.lit("-"), F.substring(hexa, 9, 4), F.lit("-4"), F.substring(hexa, 13, 3), F.lit("-"), F.substring(hexa, 16, 4), F.lit("-"), F.substring(hexa, 20, 12))),
        (0, F.concat(said, F.lit(" "), word("a"), word("b"), word("c"), word("d"), F.lit(" "), said)),
        (0, F.concat(F.lit("see https://"), word("a"), F.lit(".org/"), word("b"), F.lit("/"), word("c"), F.lit("-"), word("d"))),
        (0, F.concat(name, F.lit(" = "), quote, pick("p", "your", "example", "my", "insert"), F.lit("-"), word("a"), F.lit("-"), word("b"), quote)),
        (0, F.concat(name, F.lit(" = "), word("a"), F.lit("_"), word("b"), F.lit("_"), word("c"), F.lit("."), word("d"))),
        (0, F.concat(F.lit("src=data:image/png;base64,"), mixed, mixed)),
        (0, F.concat(F.lit("the secret of "), word("a"), word("b"), word("c"), word("d"), F.lit(" "), said)),
    ]
    kind = (F.col("id") % len(lines)).cast("int")
    text, label = F.lit(None).cast("string"), F.lit(None).cast("double")
    for k, (truth, line) in enumerate(lines):
        text, label = F.when(kind == k, line).otherwise(text), F.when(kind == k, float(truth)).otherwise(label)
    return spark.range(each * len(lines)).select((-1 - F.col("id")).alias("doc_id"), text.alias("text"), pick("w", "web", "code/main", "forum", "").alias("source"), label.alias("label"), kind.alias("kind"))


def fit_forest(labelled: DataFrame, most_training: int = 20_000, trees: int = 24, depth: int = 6, seed: int = 9) -> RandomForestClassificationModel | None:
    """The forest of findings with features and a ``label`` (null: no part in it); None unless both labels occur.

    At most about ``most_training`` findings of each label, drawn by a hash of the value, train it.
    """
    known = labelled.where("label IS NOT NULL")
    sizes = {r["label"]: r["n"] for r in known.groupBy("label").agg(F.count("*").alias("n")).collect()}
    if set(sizes) != {0.0, 1.0}:
        return None
    part = F.pmod(F.xxhash64("value", "doc_id", F.lit(seed)), F.lit(1_000_000)) / 1_000_000
    training = VectorAssembler(inputCols=FEATURES, outputCol="features").transform(known.where(F.when(F.col("label") == 1, part < most_training / sizes[1.0]).otherwise(part < most_training / sizes[0.0])))
    weight = F.when(F.col("label") == 1, 1.0 / min(sizes[1.0], most_training)).otherwise(1.0 / min(sizes[0.0], most_training)) * 1000
    return RandomForestClassifier(numTrees=trees, maxDepth=depth, seed=seed, weightCol="w").fit(training.select("features", "label", weight.alias("w")))


def score(model: RandomForestClassificationModel, features: DataFrame) -> DataFrame:
    """Add ``score``, the forest's share for a secret."""
    return model.transform(VectorAssembler(inputCols=FEATURES, outputCol="features").transform(features)).withColumn("score", vector_to_array("probability")[1])


def features_of_findings(findings: DataFrame, grams: DataFrame) -> DataFrame:
    """Features, label and kind of every candidate in labelled lines, both stored: their expressions are large."""
    findings = materialize(findings, "findings")
    f = with_features(candidates(findings), grams).join(findings.select(F.col("doc_id").alias("_d"), "label", "kind"), F.col("doc_id") == F.col("_d")).drop("_d")
    return materialize(f, "finding-features")


def kept_out_quality(spark: SparkSession, docs: DataFrame, cutoff: float = 0.5, each: int = 250) -> DataFrame:
    """Per kind of labelled line ``kind, label, n, flagged`` over a quarter that took no part in training: what
    precision and recall are counted from."""
    f = features_of_findings(labelled_findings(spark, each), dictionary_grams(docs.select("text")))
    out = F.pmod(F.xxhash64("doc_id"), F.lit(4)) == 0
    scored = score(fit_forest(f.where(~out)), f.where(out))
    return scored.groupBy("kind", "label").agg(F.count("*").alias("n"), F.sum((F.col("score") >= cutoff).cast("int")).alias("flagged"))


def scan_secrets(docs: DataFrame, findings: DataFrame | None = None, cutoff: float = 0.5, most_training: int = 20_000, trees: int = 24, depth: int = 6, seed: int = 9) -> DataFrame:
    """``doc_id, start, length, value, score, is_secret`` of every candidate in every whole text.

    ``findings(doc_id, start, label)`` are labelled findings in these documents (1 secret, 0 false positive; of
    several for one place the largest label holds); without them ``labelled_findings`` train the forest. Only
    training is bounded (``fit_forest``); everything else covers all rows. If only one label occurs, the score is the
    share of context rules met. Null texts hold nothing; a null source is the empty path; repeated rows repeat their
    findings; columns beside doc_id, text and source are not read; an empty table gives an empty result.
    """
    docs = docs.select("doc_id", "text", "source")
    found = materialize(candidates(docs), "candidates")
    grams = materialize(dictionary_grams(docs), "grams")
    f = with_features(found, grams)
    if findings is None:
        f = materialize(f, "secret-features")
        model = fit_forest(features_of_findings(labelled_findings(docs.sparkSession, seed=seed), grams), most_training, trees, depth, seed)
    else:
        known = findings.groupBy(F.col("doc_id").alias("_d"), F.col("start").alias("_s")).agg(F.max("label").cast("double").alias("label"))
        f = materialize(f.join(known, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("start") == F.col("_s")), "left").drop("_d", "_s"), "secret-features")
        model = fit_forest(f, most_training, trees, depth, seed)
    out = ["doc_id", "start", F.length("value").cast("long").alias("length"), "value"]
    if model is None:
        return f.select(*out, ((F.col("secret_before") + F.col("assigned") + F.col("quoted")) / 3).alias("score")).withColumn("is_secret", F.col("score") >= 0.6)
    return score(model, f).select(*out, "score").withColumn("is_secret", F.col("score") >= cutoff)
