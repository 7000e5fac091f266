"""Secret scan: a random forest removes the false positives among secret-like words.

All in DataFrame functions. A text is cut into words; words that look like keys,
or follow an assignment to a name like token or password, are candidates with
their neighbouring words. So are the pieces of a word with quotes, commas,
braces, ?, &, = or : inside, each with the piece before it as its name; a word
of several fields whose piece is a secret is not one as a whole. The forest's features are a candidate's length,
character classes and their transitions, coverage by common words, path shape
and neighbouring words. The trees are fitted on the driver from at most
``max_train`` labelled findings (documented bound) and compiled to a SQL
expression, so scanning a text is one projection without a shuffle.

``labelled_findings`` makes a set of labelled findings by rule; a table of real
ones with the columns ``value, before2, before1, after, label`` can be given.

Null and empty texts have no candidates. The same candidate in several places
counts once per place and is redacted everywhere. Texts of any length are read
whole; other columns are kept as they are. An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from coldom.llm import trees
from coldom.llm.rows import fresh

# Names that secrets are assigned to, words that speak against a secret, and known beginnings.
SECRET_NAMES = "token|secret|passw|pwd|apikey|api_key|api-key|access_key|private_key|credential|auth|bearer|signature"
PUBLIC_NAMES = "commit|sha|md5|checksum|digest|hash|uuid|guid|example|version|page|see|file|path|url|href|src|isbn|card|phone|order|class|import"
BEGINNINGS = "akia|asia|ghp_|gho_|sk_live_|sk-|xox[bp]-|eyj|aiza|glpat-"
COMMON = "the|and|for|that|with|this|from|have|not|are|you|your|here|name|user|file|path|test|data|page|home|index|image|static|local|share|class|main|value|example|sample|placeholder|change|password|token|secret|key|license|version|public|config|tion|ing|able|ment|ness|heit|lich|keit|sch|eau|que|ción|mente"

MARK = "[SECRET]"
# Marks that part the fields of a word, and those of them that a single value hardly holds.
PARTS = r"\"'`,;{}?&=:|<>()\[\]"
FIELDS = r"[\"'`,;{}?&|<>()\[\]]"


def candidate_value(word: Column) -> Column:
    """The word without quotes, brackets and trailing marks, and after the last assignment sign in it."""
    bare = F.regexp_replace(F.regexp_replace(word, r"^[\"'`(\[{<]+", ""), r"[\"'`)\]}>,.;:!?#*%&$|]+$", "")
    return F.regexp_replace(F.regexp_replace(bare, r"^[A-Za-z_][A-Za-z0-9_.-]{0,40}[=:](?![=/])", ""), r"^[\"'`]+", "")


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def looks_secret(word: Column, before1: Column) -> Column:
    """Cheapest test first: length, then a digit or an assignment, then the shape of the bare value."""
    assigned = before1.rlike(r"[=:]$") | word.rlike(r"^[A-Za-z_][A-Za-z0-9_.-]{0,40}[=:][\"'`]?[^=/]")
    value = candidate_value(word)
    shaped = F.when(assigned, F.length(value) >= 8).otherwise(value.rlike(r"^(?=.*[0-9])(?=.*[A-Za-z]).{16,}$"))
    return (F.length(word) >= 8) & (word.rlike(r"[0-9=:]") | before1.rlike(r"[=:]$")) & shaped


def pieces(word: Column) -> Column:
    """The fields of a word, with a sign of its own for each assignment between them."""
    assigned = F.regexp_replace(word, r"[\"'`]*[=:](?!//)[\"'`]*", " = ")
    return F.filter(F.split(F.regexp_replace(assigned, FIELDS, " "), " "), lambda w: w != "")


def candidates(text: Column) -> Column:
    """Array of ``value, before2, before1, after, word`` of the candidates of a text: words in order, then pieces in order."""

    def at(words: Column, i: Column) -> Column:
        return F.coalesce(F.get(words, i), F.lit(""))

    def find(words: Column) -> Column:
        def look(w: Column, i: Column) -> Column:
            found = F.struct(candidate_value(w).alias("value"), at(words, i - 2).alias("before2"), at(words, i - 1).alias("before1"), at(words, i + 1).alias("after"), w.alias("word"))
            return F.when(looks_secret(w, at(words, i - 1)), found)

        return F.filter(F.transform(words, look), lambda c: c.isNotNull())

    def inside(words: Column) -> Column:
        several = F.filter(words, lambda w: (F.length(w) >= 8) & w.rlike(f"[^{PARTS}][{PARTS}]+[^{PARTS}]"))
        return F.flatten(F.transform(several, lambda w: F.filter(let(pieces(w), find), lambda c: c["value"] != candidate_value(w))))

    return let(F.filter(F.split(text, r"\s+"), lambda w: w != ""), lambda words: F.concat(find(words), inside(words)))


def features(c: Column) -> list[Column]:
    """The forest's inputs for one candidate."""
    value = c["value"]
    low = F.lower(value)
    n = F.greatest(F.length(value), F.lit(1)).cast("double")

    def share(pattern: str, s: Column = value) -> Column:
        return (F.length(value) - F.length(F.regexp_replace(s, pattern, ""))) / n

    changes = F.length(F.regexp_replace(F.regexp_replace(F.regexp_replace(value, r"[a-z]+", "a"), r"[A-Z]+", "A"), r"[0-9]+", "0")) / n
    near = F.lower(F.concat_ws(" ", c["before2"], c["before1"], c["word"]))
    attached = F.lower(F.concat_ws(" ", c["before2"], c["before1"], F.substring_index(F.regexp_replace(c["word"], r"[=:]", "="), "=", 1)))
    flag = lambda x: F.coalesce(x, F.lit(False)).cast("double")
    return [
        n,
        share(r"[0-9]"),
        share(r"[A-Z]"),
        share(r"[a-z]"),
        share(r"[^A-Za-z0-9]"),
        changes,
        F.size(F.array_distinct(F.split(value, ""))) / n,
        share(r"[aeiouäöüéèêóí]", low),
        share(f"({COMMON})", low),
        share(r"[/\\]"),
        share(r"[._-]"),
        share(r"x{3,}|\*{3,}|\.{3,}", low),
        flag(low.rlike(r"^[0-9a-f]+$")),
        flag(low.rlike(r"^[0-9a-f]{8}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{12}$")),
        flag(low.rlike(r"^(https?:|www\.|/|\./|~/)")),
        flag(value.contains("@")),
        flag(value.rlike(r"^[0-9.,:/-]+$")),
        flag(low.rlike(f"^({BEGINNINGS})")),
        flag(attached.rlike(f"({SECRET_NAMES})")),
        flag(near.rlike(f"(^|[^a-z])({PUBLIC_NAMES})")),
        flag(c["before1"].rlike(r"[=:]$") | c["word"].rlike(r"^[A-Za-z_][A-Za-z0-9_.-]*[=:]")),
        flag(c["word"].rlike(r"[\"'`]")),
        F.length(c["after"]).cast("double"),
    ]


def labelled_findings(spark: SparkSession, n: int = 6000) -> DataFrame:
    """Findings with known answers, made by rule from hashes of a running number."""
    hexes = F.sha2(F.concat(F.lit("a"), F.col("id").cast("string")), 256)
    mix = F.regexp_replace(F.base64(F.unhex(F.sha2(F.concat(F.lit("b"), F.col("id").cast("string")), 256))), "[=]", "")
    plain = F.regexp_replace(mix, "[+/]", "Q")
    pick = lambda words, salt: F.element_at(F.array(*[F.lit(w) for w in words]), (F.pmod(F.xxhash64("id", F.lit(salt)), F.lit(len(words))) + 1).cast("int"))
    common = ["thing", "the", "sample", "value", "heating", "another", "station", "image", "user", "local", "share", "config", "statement", "erheit", "mentelle", "thation"]
    words = [pick(common, s) for s in range(6)]
    text = ["of", "the", "and", "was", "der", "que", "en", "thing,", "erly.", "et"]
    name = pick(["token", "secret", "password", "api_key", "access_key", "auth", "TOKEN", "apikey", "PASSWORD", "credential"], 10)
    public = pick(["commit", "sha256", "md5", "checksum", "revision", "hash", "digest", "etag", "uuid", "file"], 11)
    b2, b1, after = pick(text, 20), pick(text, 21), pick(text, 22)
    quoted = lambda v: F.concat(F.lit('"'), v, F.lit('"'))
    digits = F.lpad(F.abs(F.xxhash64("id", F.lit(5))).cast("string"), 19, "4")
    url = F.concat(F.lit("https://www."), words[0], F.lit(".example.com/"), words[1], F.lit("/"), words[2], F.lit("?id="), F.substring(digits, 1, 6))
    noise = pick(['"', '"###', '"!!', '"***', '",', '".'], 30)
    kinds = [
        (1, quoted(F.substring(hexes, 1, 40)), name, F.lit("=")),
        (1, F.concat(F.lit('"'), F.substring(hexes, 3, 40), noise), name, F.lit("=")),
        (1, F.concat(F.lit('"'), F.upper(F.substring(hexes, 5, 40)), noise), F.upper(name), F.lit("=")),
        (1, quoted(F.substring(hexes, 7, 32)), name, F.lit(":")),
        (1, F.concat(name, F.lit("="), F.substring(plain, 1, 32)), b2, b1),
        (1, F.concat(name, F.lit(":"), F.substring(mix, 1, 40)), b2, b1),
        (1, quoted(F.substring(mix, 1, 24)), name, F.lit("=")),
        (1, F.concat(F.lit("AKIA"), F.upper(F.substring(plain, 1, 16))), b2, b1),
        (1, F.concat(F.lit("ghp_"), F.substring(plain, 1, 36)), b2, b1),
        (1, F.concat(F.lit("eyJ"), F.substring(plain, 1, 30), F.lit("."), F.substring(plain, 4, 30), F.lit("."), F.substring(plain, 7, 30)), b2, F.lit("Bearer")),
        (1, quoted(F.concat(F.substring(plain, 1, 8), F.lit("!"), F.substring(digits, 1, 4))), name, F.lit("=")),
        (0, F.concat_ws("/", F.lit("/usr"), words[0], words[1], words[2], F.concat(words[3], F.lit("2.html"))), b2, b1),
        (0, url, b2, b1),
        (0, F.substring(hexes, 1, 40), b2, public),
        (0, quoted(F.substring(hexes, 1, 32)), public, F.lit(":")),
        (0, F.concat_ws("-", F.substring(hexes, 1, 8), F.substring(hexes, 9, 4), F.substring(hexes, 13, 4), F.substring(hexes, 17, 4), F.substring(hexes, 21, 12)), b2, F.lit("id")),
        (0, F.concat(F.concat_ws("_", words[0], words[1], words[2]), F.substring(digits, 1, 2)), b2, b1),
        (0, quoted(F.concat_ws("_", F.lit("your"), words[0], F.lit("here"))), name, F.lit("=")),
        (0, quoted(F.lit("xxxxxxxxxxxxxxxx")), name, F.lit("=")),
        (0, quoted(F.concat(words[0], words[1], words[2])), pick(common, 12), F.lit("=")),
        (0, F.concat(digits, F.lit("")), b2, b1),
        (0, F.concat(words[0], F.lit("."), F.substring(digits, 1, 2), F.lit("@mail"), F.substring(digits, 2, 1), F.lit(".example.com")), b2, b1),
        (0, F.concat(words[0], words[1], words[2], F.substring(digits, 1, 1)), b2, b1),
        (0, F.concat(F.substring(digits, 1, 4), F.lit("-"), F.substring(digits, 5, 2), F.lit("-"), F.substring(digits, 7, 2), F.lit("T10:20:30Z")), b2, b1),
    ]
    rows = spark.range(n).withColumn("kind", F.pmod(F.xxhash64("id"), F.lit(len(kinds))))
    whole = F.lit(None)
    for k in reversed(range(len(kinds))):
        label, word, two, one = kinds[k]
        whole = F.when(F.col("kind") == k, F.struct(word.alias("word"), two.alias("before2"), one.alias("before1"), F.lit(label).alias("label"))).otherwise(whole)
    return rows.select(whole.alias("f"), after.alias("after")).select("f.*", "after").select(candidate_value(F.col("word")).alias("value"), "before2", "before1", "after", "word", "label")


def fit(findings: DataFrame, max_train: int = 20_000) -> trees.Forest:
    """A forest from labelled findings; without any, everything scores 0."""
    one = F.struct(*[F.coalesce(F.col(c), F.lit("")).alias(c) for c in ("value", "before2", "before1", "after", "word")])
    rows = findings.where(F.col("label").isNotNull()).select(one.alias("c"), "label")
    rows = rows.select(F.array(*features(F.col("c"))).alias("x"), F.col("label").cast("double").alias("y"), F.xxhash64("c").alias("h"))
    got = rows.orderBy("h").limit(max_train).collect()
    if not got:
        return trees.Forest(np.zeros((0, 1), np.int64), np.zeros((0, 1)), np.zeros((0, 2)), 0.0)
    return trees.bag(np.array([r.x for r in got], float), np.array([r.y for r in got], float))


def forest_score(x: Column, forest: trees.Forest) -> Column:
    """The forest as nested conditions over the feature array ``x``."""
    inner = forest.feature.shape[1] if len(forest.leaf) else 0

    def branch(t: int, node: int) -> Column:
        if node >= inner:
            return F.lit(float(forest.leaf[t, node - inner]))
        if not np.isfinite(forest.threshold[t, node]):
            return branch(t, 2 * node + 1)
        left, right = branch(t, 2 * node + 1), branch(t, 2 * node + 2)
        return F.when(x[int(forest.feature[t, node])] > float(forest.threshold[t, node]), right).otherwise(left)

    total = F.lit(forest.base)
    for t in range(len(forest.leaf)):
        total = total + branch(t, 0)
    return total


def scored_candidates(text: Column, forest: trees.Forest) -> Column:
    """Candidates of a text with their features' score."""
    score = lambda c: let(F.array(*features(c)), lambda x: forest_score(x, forest))
    return F.transform(candidates(text), lambda c: F.struct(c["value"].alias("value"), score(c).alias("score")))


def chosen(scored: Column, threshold: float) -> Column:
    """The candidates that are secrets, without words of several fields around one that is."""

    def outer(some: Column) -> Column:
        within = lambda c: F.exists(some, lambda d: (F.length(d["value"]) < F.length(c["value"])) & c["value"].contains(d["value"]))
        return F.filter(some, lambda c: ~(c["value"].rlike(FIELDS) & within(c)))

    return let(F.filter(scored, lambda c: c["score"] >= threshold), outer)


def scan(docs: DataFrame, forest: trees.Forest, threshold: float = 0.5, text_col: str = "text", candidates_to: str = "secret_candidates", secrets_to: str = "secrets") -> DataFrame:
    """``docs`` with two more columns, arrays of value and score; the names must be new."""
    if {candidates_to, secrets_to} & set(docs.columns):
        raise ValueError(f"{candidates_to} or {secrets_to} is a column already")
    found = docs.withColumn(candidates_to, scored_candidates(F.coalesce(F.col(text_col), F.lit("")), forest))
    return found.withColumn(secrets_to, chosen(F.col(candidates_to), threshold))


def redacted(text: Column, secrets: Column) -> Column:
    """The text with every secret replaced; longer secrets first, so that none leaves a rest of another."""
    values = F.array_distinct(F.transform(secrets, lambda c: c["value"]))
    longest_first = F.array_sort(values, lambda a, b: F.coalesce(F.nullif(F.length(b) - F.length(a), F.lit(0)), F.when(a < b, -1).when(a > b, 1).otherwise(0)))
    return F.aggregate(longest_first, text, lambda t, v: F.replace(t, v, F.lit(MARK)))


def scan_report(docs: DataFrame, findings: DataFrame | None = None) -> DataFrame:
    """``doc_id, n_candidates, n_secrets, secrets, best_score, redacted_sha256`` for each row of ``docs``."""
    forest = fit(labelled_findings(docs.sparkSession) if findings is None else findings)
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    found = scan(rows, forest)
    return found.select(
        "doc_id",
        F.size("secret_candidates").alias("n_candidates"),
        F.size("secrets").alias("n_secrets"),
        F.transform("secrets", lambda c: c["value"]).alias("secrets"),
        F.coalesce(F.round(F.array_max(F.transform("secret_candidates", lambda c: c["score"])), 6), F.lit(0.0)).alias("best_score"),
        F.sha2(redacted(F.col("text"), F.col("secrets")), 256).alias("redacted_sha256"),
    )


def without_secrets(docs: DataFrame, findings: DataFrame | None = None) -> DataFrame:
    """The columns of ``docs`` with secrets replaced in ``text`` (null stays null) and ``n_chars`` counted anew."""
    forest = fit(labelled_findings(docs.sparkSession) if findings is None else findings)
    seen, some = fresh(docs, "secret_candidates"), fresh(docs, "secrets")
    found = scan(docs, forest, candidates_to=seen, secrets_to=some)
    found = found.withColumn("text", F.when(F.size(some) > 0, redacted(F.col("text"), F.col(some))).otherwise(F.col("text")))
    if "n_chars" in docs.columns:
        found = found.withColumn("n_chars", F.when(F.size(some) > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return found.select(*[F.col(f"`{c}`") for c in docs.columns])
