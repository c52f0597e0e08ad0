"""Secret scans: candidates by pattern, false positives removed by a random forest.

Candidates are runs of nine or more key characters, and of four or more right after a '='. A forest over their length, character
transitions, dictionary coverage, path and neighbouring words is trained from labelled findings and
compiled to one SQL expression, so scoring runs inside generated code without Python.
"""

from __future__ import annotations

import re

from pyspark.ml.classification import RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# fixed values: what a candidate looks like, words beside secrets and beside harmless look-alikes
KEY = "[A-Za-z0-9+/_-]"
CANDIDATE = rf"(?<!{KEY})(?:{KEY}{{9,}}+|(?<==[\"']?){KEY}{{4,}}+)=*+"
SECRET_WORDS = r"(?i)(token|secret|passw|api.?key|access.?key|auth|bearer|credential|private)"
HARMLESS_WORDS = r"(?i)(sha|md5|hash|digest|checksum|commit|uuid|guid|example|dummy|sample|placeholder|http|version|id=)"
HARMLESS_PATHS = r"(?i)(test|example|fixture|mock|sample|doc)"
DICTIONARY = ["tion", "ment", "ing", "the", "and", "ent", "ion", "er", "th", "on", "an", "re", "en", "in", "st", "es", "or", "ou", "ch", "le", "un", "de", "la", "version", "release", "image", "file", "page", "user", "data", "index", "item"]
FEATURES = ["size", "transitions", "distinct", "digits", "coverage", "path", "near_secret", "near_harmless", "hexadecimal"]
MAX_TRAIN = 20_000


def candidates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path_col: str = "source") -> DataFrame:
    """(id, word, value, path, before, after): each candidate of each whole text with the three words before and two after it.

    Words are separated by white space and numbered from 0; null and empty texts have none. Before and
    after also hold the text of the candidate's own word up to its neighbouring candidates, these
    included, so the name in NAME=value or {"name":"value"} counts. A candidate has no upper bound of
    length and needs no digit; '=' belongs to it at its end only.
    """
    hit = docs.where(F.col(text_col).rlike(CANDIDATE))
    split = F.split(text_col, r"[\x20\x09-\x0D]+")
    rows = hit.select(F.col(id_col).alias("_id"), F.col(path_col).alias("_path"), split.alias("_words"))
    places = F.filter(F.sequence(F.lit(0), F.size("_words") - 1), lambda i: F.element_at("_words", i + 1).rlike(CANDIDATE))
    rows = rows.withColumn("word", F.explode(places))
    at = F.col("word")
    rows = rows.select(
        "_id", "word", "_path",
        F.element_at("_words", at + 1).alias("_word"),
        F.array_join(F.slice("_words", F.greatest(at - 2, F.lit(1)), F.least(at, F.lit(3))), " ").alias("before"),
        F.array_join(F.slice("_words", at + 2, F.lit(2)), " ").alias("after"),
    )
    rows = rows.withColumns({"_values": F.regexp_extract_all("_word", F.lit(CANDIDATE), F.lit(0)), "_gaps": F.split("_word", CANDIDATE, -1)})
    rows = rows.select("*", F.posexplode("_values").alias("_k", "value"))
    k = F.col("_k")
    return rows.select(
        F.col("_id").alias(id_col),
        F.col("word").cast("long").alias("word"),
        "value",
        F.coalesce("_path", F.lit("")).alias("path"),
        F.concat_ws(" ", "before", F.get("_values", k - 1), F.get("_gaps", k)).alias("before"),
        F.concat_ws(" ", F.get("_gaps", k + 1), F.get("_values", k + 1), "after").alias("after"),
    )


def features(found: DataFrame) -> DataFrame:
    """Adds the forest's features to findings (value, path, before, after); null fields count as empty."""
    value = F.coalesce("value", F.lit(""))
    size = F.greatest(F.length(value), F.lit(1)).cast("double")
    kinds = F.translate(F.translate(F.translate(value, "abcdefghijklmnopqrstuvwxyz", "a" * 26), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "A" * 26), "0123456789", "0" * 10)
    runs = F.length(F.regexp_replace(kinds, r"(.)\1+", "$1"))
    uncovered = F.length(F.regexp_replace(F.lower(value), "|".join(sorted(DICTIONARY, key=lambda w: (-len(w), w))), ""))
    flag = lambda c, pattern: F.coalesce(c.rlike(pattern), F.lit(False)).cast("double")
    return found.withColumns({
        "size": size,
        "transitions": (runs - 1) / size,
        "distinct": F.size(F.array_distinct(F.split(value, ""))) / size,
        "digits": F.length(F.regexp_replace(value, "[^0-9]", "")) / size,
        "coverage": 1 - uncovered / size,
        "path": flag(F.col("path"), HARMLESS_PATHS),
        "near_secret": flag(F.concat_ws(" ", "before", "after"), SECRET_WORDS),
        "near_harmless": flag(F.concat_ws(" ", "before", "after"), HARMLESS_WORDS),
        "hexadecimal": flag(value, "^[0-9a-fA-F]+$"),
    }).drop("before", "after")


def labelled_findings(spark: SparkSession, n: int = 2_000) -> DataFrame:
    """Findings with known labels, made by rule: keys beside secret words or names against digests, ids, identifiers and prose."""
    h = lambda tag: F.sha2(F.concat_ws(":", F.lit(tag), F.col("id").cast("string")), 256)
    pick = lambda *options: F.element_at(F.array(*[F.lit(x) for x in options]), (F.pmod(F.xxhash64(F.lit(options[0]), "id"), F.lit(len(options))) + 1).cast("int"))
    kind = F.pmod(F.col("id"), F.lit(12))
    size = (F.pmod(F.xxhash64(F.lit("size"), "id"), F.lit(25)) + 16).cast("int")
    random_key = F.translate(F.base64(F.unhex(h("key"))), "=", "")
    prose = F.concat(pick("thetion", "version", "erandthe", "release", "onthement"), pick("entioner", "imagefile", "andthest", "pagesin", "useritem"), F.pmod("id", F.lit(99)).cast("string"))
    value = (
        F.when(kind == 0, F.substring(h("hex"), F.lit(1), F.greatest(size, F.lit(32))))
        .when(kind == 1, F.substring(random_key, F.lit(1), size))
        .when(kind == 2, F.upper(F.substring(h("hex"), F.lit(1), F.lit(40))))
        .when(kind == 3, F.substring(h("digest"), F.lit(1), F.lit(40)))
        .when(kind == 4, prose)
        .when(kind == 6, F.substring(random_key, F.lit(1), size))
        .when(kind == 7, F.repeat(random_key, (F.pmod("id", F.lit(60)) + 2).cast("int")))  # a whole key or certificate on one line
        .when(kind == 8, F.translate(F.substring(random_key, F.lit(1), size), "0123456789+/", "QwErTyUiOpAs"))
        .when(kind == 9, F.substring(random_key, F.lit(1), (F.pmod("id", F.lit(8)) + 8).cast("int")))
        .when(kind == 10, F.substring(h("digest"), F.lit(1), F.lit(40)))
        .when(kind == 11, pick("repository", "information", "management", "1200", "header", "undefined", "20240101", "access_token=", "understanding", "/usr/local/share", "well-known", "conversation", "true", "application/json"))
        .otherwise(F.concat(F.lit("2024-01-"), F.lpad(F.pmod("id", F.lit(28)).cast("string"), 2, "0"), F.lit("-item-"), F.col("id").cast("string"), F.lit("000000")))
    )
    beside = pick("the token =", "api_key :", "secret =", "password is", "Authorization: Bearer", "access key =")
    named = pick("set API_KEY=", '{"token":"', "export SECRET=", 'use password="', "access_token= ", "&auth=")
    harmless = pick("commit", "sha256 digest", "checksum =", "uuid is")
    harmless_name = pick("sha256=", '{"commit":"', "at ?id=", "checksum=")
    before = F.when(kind <= 2, beside).when(kind == 3, harmless).when(kind.isin(6, 9), named)
    before = before.when(kind.isin(7, 8), F.when(F.pmod(F.xxhash64(F.lit("form"), "id"), F.lit(2)) == 0, beside).otherwise(named)).when(kind == 10, harmless_name)
    before = before.when(kind == 11, pick("as of the", "token of the", "width=", 'class="', "the secret", "password=", "and there", '{"token":"')).otherwise(pick("as of the", "see page", "and there", "token of the"))
    label = (kind <= 2) | kind.between(6, 9)
    rows = spark.range(0, n, 1, 1)
    return rows.select(value.alias("value"), pick("src/app", "conf/prod", "src0", "lib/test").alias("path"), before.alias("before"), pick("and the", "", "of this").alias("after"), label.cast("double").alias("label"))


def train_forest(findings: DataFrame, trees: int = 20, depth: int = 6, max_train: int = MAX_TRAIN, seed: int = 42) -> str:
    """A random forest over labelled findings, as a SQL expression of the share of trees that vote for a secret.

    At most max_train findings are used, in the order of a hash of the value; null labels teach
    nothing. With findings of one label only, or none, every candidate is taken for a secret.
    """
    rows = features(findings.where("label is not null"))
    order = [F.xxhash64("value", "path", "label"), F.col("value")]
    rows = rows.orderBy(*order).limit(max_train).coalesce(1)  # one bounded partition: the same forest each time
    if rows.select("label").distinct().count() < 2:
        return "1.0D"
    vectors = VectorAssembler(inputCols=FEATURES, outputCol="vector").transform(rows)
    model = RandomForestClassifier(featuresCol="vector", labelCol="label", numTrees=trees, maxDepth=depth, seed=seed).fit(vectors)
    return "((" + " + ".join(_tree_sql(t.toDebugString) for t in model.trees) + f") / {trees}.0D)"


def _tree_sql(text: str) -> str:
    """Turns the indented rules of a tree into nested CASE expressions."""
    lines = [x.strip() for x in text.splitlines()[1:] if x.strip()]

    def walk(k: int) -> tuple[str, int]:
        if found := re.match(r"Predict: ([\d.]+)", lines[k]):
            return f"{float(found[1])}D", k + 1
        feature, bound = re.match(r"If \(feature (\d+) <= ([-\d.Ee]+)\)", lines[k]).groups()
        low, k = walk(k + 1)
        high, k = walk(k + 1)  # past the Else line
        return f"CASE WHEN {FEATURES[int(feature)]} <= {float(bound)!r}D THEN {low} ELSE {high} END", k

    return walk(0)[0]


def scan_secrets(docs: DataFrame, findings: DataFrame | None = None, id_col: str = "doc_id", text_col: str = "text", path_col: str = "source", threshold: float = 0.5) -> DataFrame:
    """One row for each candidate: id, word (its number), value, score (0 to 1) and secret, whether the forest keeps it.

    Null and empty texts have no candidates, a null path counts as empty, a null id stays null; repeated
    rows repeat their findings. Whole texts are searched, however long; other columns are ignored, those
    with inner names included. An empty table gives an empty result.
    """
    forest = train_forest(labelled_findings(docs.sparkSession) if findings is None else findings)
    rows = features(candidates(docs, id_col, text_col, path_col)).withColumn("score", F.expr(forest))
    return rows.select(id_col, "word", "value", "score", (F.col("score") >= threshold).alias("secret"))
