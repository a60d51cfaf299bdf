"""Secret scans: candidate strings, and a random forest that removes false positives.

Candidates are whole runs of token characters that hold a digit, are long, or stand after ':' or '='.  Each
is described by its length, its changes of character class, how much of it
dictionary words and common letter pairs cover, whether it stands in a path, and the
words before it.  A forest trained on labelled findings decides.  Findings are labelled by how
they were made: `labelled_findings` writes secrets and look-alikes by rule, and a
table of one's own findings can take its place.  Half of the words in its look-alikes are put together from syllables, so that
the share that DICTIONARY covers does not give them away; a list of findings that it did not write is in the tests.

Everything here is DataFrame expressions and JVM estimators; no Python runs on executors.
"""

from __future__ import annotations

from pyspark.ml.classification import RandomForestClassificationModel, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tristream.llm.common import cut

CONTEXT, SHORTEST, HEAD = 48, 8, 64
THRESHOLD = 0.5
TREES, DEPTH, FINDINGS = 40, 7, 6_000
OPEN, CLOSE, MASK = "\x02", "\x03", "[SECRET]"
#: A run of token characters with a digit in it, of 24 at least, or of 8 after ':' or '='; '=' only pads its end, so NAME=value is two runs.
CANDIDATE = r"(?<![A-Za-z0-9+/_-])(?:[A-Za-z+/_-]*+[0-9][A-Za-z0-9+/_-]*+|[A-Za-z+/_-]{24,}+|(?<=[:=][\"' ]{0,3})[A-Za-z+/_-]{8,}+)(?:={1,2}(?![A-Za-z0-9+/_=-]))?+"
#: Words and letter pairs that are frequent in text and identifiers, and cues beside a candidate.
DICTIONARY = (
    "the|and|for|that|this|with|from|have|not|are|was|you|all|can|get|set|new|old|key|your|api|here|test|example|sample|demo|dummy|"
    "place|holder|token|secret|password|change|user|name|file|data|image|img|static|assets|index|page|build|version|release|"
    "main|master|config|default|value|number|order|item|list|type|date|time|size|color|width|height|left|right|content|"
    "class|function|return|public|private|model|table|column|request|response|client|server|service|system|module|"
    "einer|der|die|und|das|nicht|les|des|pour|que|los|las|una|con|tion|ing|ment|keit|lich|eaux|ciones|cion"
)
PAIRS = "th|he|in|er|an|re|on|at|en|nd|ti|es|or|te|of|ed|is|it|al|ar|st|to|nt|ng|se|ha|as|ou|io|le|ve|co|me|de|hi|ri|ro|ic|ne|ea|ra|ce|li|ch|ll|be|ma|si|om|ur"
KEYWORD = r"(?i)(secret|token|passw|pwd|api[_ -]?key|access[_ -]?key|credential|auth|private|bearer)"
INNOCENT = r"(?i)(sha-?\d*|md5|commit|checksum|digest|uuid|guid|revision|integrity|etag|isbn|order|invoice|card|phone|account|id)\W*$"
PREFIX = r"^(AKIA|ASIA|ghp_|gho_|ghs_|xox[abprs]-|sk_live_|rk_live_|AIza|glpat-|eyJ|npm_|SG)"
SHAPES = r"^([0-9]+|[0-9a-f]{8}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{12}|[0-9]{4}-[0-9]{2}-[0-9]{2}.*)$"
FEATURES = (
    "f_length", "f_changes", "f_digits", "f_upper", "f_hex", "f_distinct", "f_entropy", "f_dictionary", "f_pairs", "f_vowels",
    "f_slashes", "f_in_path", "f_keyword", "f_assigned", "f_innocent", "f_placeholder", "f_repeats", "f_prefix", "f_shape",
)


def _share(pattern: str, of: str = "candidate"):
    return 1 - F.length(F.regexp_replace(F.col(of), pattern, "")) / F.col("f_length")


def with_features(found: DataFrame) -> DataFrame:
    """Add FEATURES to (candidate, before); a null `before` counts as empty."""
    before = F.coalesce(F.col("before"), F.lit(""))
    flag = lambda c: c.cast("double")
    df = found.withColumn("f_length", F.length("candidate").cast("double")).withColumn("_low", F.lower("candidate"))
    df = df.withColumn("_chars", F.split("candidate", ""))
    share = lambda x: F.size(F.filter("_chars", lambda c: c == x)) / F.col("f_length")
    entropy = F.aggregate(F.array_distinct("_chars"), F.lit(0.0), lambda a, x: a - F.when(share(x) > 0, share(x) * F.log2(share(x))).otherwise(0.0))
    changes = F.regexp_count("candidate", F.lit(r"(?<=[a-z])(?![a-z])|(?<=[A-Z])(?![A-Z])|(?<=[0-9])(?![0-9])"))
    columns = {
        "f_changes": changes / F.col("f_length"),
        "f_digits": _share("[0-9]"),
        "f_upper": _share("[A-Z]"),
        "f_hex": flag(F.col("_low").rlike("^[0-9a-f]+$")),
        "f_distinct": F.size(F.array_distinct(F.slice("_chars", 1, HEAD))) / F.least("f_length", F.lit(float(HEAD))),  # of its head, or it falls with length
        "f_entropy": entropy,
        "f_dictionary": _share(f"({DICTIONARY})", "_low"),
        "f_pairs": F.regexp_count("_low", F.lit(f"(?=({PAIRS}))")) / F.col("f_length"),
        "f_vowels": _share("[aeiou]", "_low"),
        "f_slashes": F.regexp_count("candidate", F.lit("/")) / F.col("f_length"),
        "f_in_path": flag(before.rlike(r"(://\S*|[\w.]/)$") | F.col("candidate").rlike(r"^/|^[A-Za-z]+/[A-Za-z]+/")),
        "f_keyword": flag(before.rlike(KEYWORD)),
        "f_assigned": flag(before.rlike(r"[:=]\s{0,3}[\"']?$")),
        "f_innocent": flag(before.rlike(INNOCENT)),
        "f_placeholder": flag(F.concat(before, F.col("candidate")).rlike(r"(?i)(example|sample|dummy|placeholder|changeme|your[_-]|xxxx|redacted)")),
        "f_repeats": flag(F.col("candidate").rlike(r"(.)\1{3,}") | F.col("_low").rlike("(12345|abcde|qwert)")),
        "f_prefix": flag(F.col("candidate").rlike(PREFIX)),
        "f_shape": flag(F.col("_low").rlike(SHAPES)),
    }
    return df.withColumns(columns).drop("_low", "_chars")


def labelled_findings(spark, n: int = FINDINGS, seed: int = 29) -> DataFrame:
    """(candidate, before, label) of n findings: secrets of many kinds and what is mistaken for them."""
    hexes = lambda salt, k: F.substring(F.concat(*[F.sha2(F.concat_ws(":", F.lit(seed), F.lit(f"{salt}{i}"), F.col("id")), 256) for i in range(2)]), 1, k)
    raw = lambda salt, k: F.substring(F.regexp_replace(F.base64(F.unhex(F.sha2(F.concat_ws(":", F.lit(seed), F.lit(salt), F.col("id")), 512))), r"[+/=\s]", ""), 1, k)
    pick = lambda salt, k: F.pmod(F.xxhash64(F.lit(seed), F.lit(salt), F.col("id")), F.lit(k))
    one_of = lambda salt, xs: F.element_at(F.array(*map(F.lit, xs)), (pick(salt, len(xs)) + 1).cast("int"))
    words, syllables = DICTIONARY.split("|")[:90], "ka lo mi ter san vo rel pin dor ga nu bel tis mar que zen lin fo rad hu wo sty ek pra".split()
    spoken = lambda salt: F.concat(*[one_of(f"{salt}{i}", syllables) for i in range(3)])
    made = {s: F.when(pick(f"{s}?", 2) == 0, one_of(s, words)).otherwise(spoken(s)).alias(s) for s in ("w1", "w2", "w3", "w5")}
    base = cut(spark.range(n, numPartitions=1).select("id", *made.values()))
    word = F.col
    letters = lambda salt, k: F.substring(F.regexp_replace(F.base64(F.unhex(F.sha2(F.concat_ws(":", F.lit(seed), F.lit(salt), F.col("id")), 512))), "[^A-Za-z]", ""), 1, k)
    digits = lambda salt, k: F.substring(F.regexp_replace(hexes(salt, 128), "[a-f]", ""), 1, k)
    cue = F.concat(
        one_of("c0", ["of the ", "in that ", "", "export ", "  ", "set ", "und die ", "de la "]),
        one_of("c1", ["token", "api_key", "secret", "password", "access_key", "AUTH_TOKEN", "client_secret", "private_key"]),
        one_of("c2", [" = \"", "=", ": ", ":\"", " = '", "\": \""]),
    )
    pass_cue = F.concat(one_of("c4", ["", "DB_", "admin ", "my "]), one_of("c5", ["password", "passwd", "PASSWORD", "pwd", "secret"]), one_of("c2", [" = \"", "=", ": ", ":\"", " = '", "\": \""]))
    field = F.concat(one_of("c6", ["name", "title", "type", "mode", "status", "note", "class", "label", "Summary", "topic", "group", "format"]), one_of("c7", [": ", "=", " = \"", ": \"", " : "]))
    plain = one_of("c3", ["and the ", "on with ", "was of ", "see ", "le la ", "die und ", "- ", ""])
    some_hex = F.when(pick("h", 3) == 0, hexes("h", 32)).when(pick("h", 3) == 1, hexes("h", 40)).otherwise(hexes("h", 64))
    named = F.concat_ws("_", word("w1"), word("w2"), word("w3"), one_of("w4", ["1", "2", "v2", "2024", "01", "x86"]))
    camel = F.concat(word("w1"), F.initcap(word("w2")), F.initcap(word("w3")), F.initcap(word("w5")), one_of("w4", ["1", "2", "64", "3d", ""]))
    uuid = F.concat_ws("-", hexes("u", 8), hexes("v", 4), hexes("w", 4), hexes("x", 4), hexes("y", 12))
    cases = [
        (some_hex, cue, 1), (raw("r", 40), cue, 1), (raw("r", 24), cue, 1), (F.concat(raw("r", 43), F.lit("=")), cue, 1),
        (F.concat(F.lit("AKIA"), F.upper(raw("r", 16))), F.when(pick("q", 2) == 0, cue).otherwise(plain), 1),
        (F.concat(F.lit("ghp_"), raw("r", 36)), F.when(pick("q", 2) == 0, cue).otherwise(plain), 1),
        (F.concat(F.lit("sk_live_"), raw("r", 24)), F.when(pick("q", 2) == 0, cue).otherwise(plain), 1),
        (F.concat(F.lit("eyJ"), raw("r", 60)), F.when(pick("q", 2) == 0, F.lit("Authorization: Bearer ")).otherwise(cue), 1),
        (some_hex, cue, 1), (raw("r", 32), cue, 1), (letters("l", 12), pass_cue, 1), (F.lower(letters("l", 14)), pass_cue, 1), (raw("r", 10), pass_cue, 1), (raw("r", 16), pass_cue, 1),
        (F.concat(F.initcap(word("w1")), digits("d", 4)), pass_cue, 1),
        (F.concat(word("w1"), word("w2")), field, 0), (F.concat(word("w1"), F.lit("_"), word("w2")), field, 0), (F.concat(F.initcap(word("w1")), F.initcap(word("w2"))), field, 0),
        (F.concat(word("w1"), word("w2")), one_of("n", ["password: ", "token: ", "secret = ", "access key: "]), 0), (F.concat(word("w1"), F.lit("-"), word("w2"), F.lit("-"), word("w3"), F.lit("-"), word("w5")), plain, 0),
        (some_hex, one_of("n", ["commit ", "sha256: ", "md5 ", "checksum = ", "digest: ", "revision ", "etag: "]), 0),
        (uuid, one_of("n", ["uuid: ", "id = ", "request id ", "", "session "]), 0),
        (F.concat(F.lit("/"), word("w1"), F.lit("/"), word("w2"), F.lit("/"), hexes("p", 12)), one_of("n", ["http://site.org", "see ", "src="]), 0),
        (named, F.when(pick("q", 3) == 0, cue).otherwise(plain), 0), (camel, F.when(pick("q", 3) == 0, cue).otherwise(plain), 0),
        (digits("d", 16), one_of("n", ["card ", "and the ", "", "of ", "order ", "phone +"]), 0), (digits("d", 13), plain, 0),
        (F.concat_ws("-", F.lit("2024"), digits("e", 2), digits("f", 2)), plain, 0),
        (F.concat(F.lit("your_"), word("w1"), F.lit("_key_here_1")), cue, 0), (F.concat(F.lit("xxxxxxxxxxxx"), digits("d", 4)), cue, 0),
        (F.concat(word("w1"), word("w2"), word("w3"), word("w5"), digits("d", 2)), plain, 0),
        (F.concat(F.lit("EXAMPLE"), F.upper(raw("r", 9)), F.lit("EXAMPLE1")), cue, 0),
        (F.concat(word("w1"), F.lit("-"), word("w2"), F.lit("-"), digits("d", 8)), plain, 0), (F.repeat(F.lit("-"), 30), plain, 0),
    ]
    kind = F.pmod("id", F.lit(len(cases)))
    pick_case = lambda at: F.coalesce(*[F.when(kind == i, x if at < 2 else F.lit(c[2])) for i, c in enumerate(cases) for x in [c[at]]])
    return base.select(pick_case(0).alias("candidate"), pick_case(1).alias("before"), pick_case(2).cast("double").alias("label"))


def fit_forest(findings: DataFrame, seed: int = 5) -> RandomForestClassificationModel:
    """Forest on labelled findings (candidate, before, label); their number is the caller's bound."""
    table = _vectors(cut(with_features(findings.where("candidate IS NOT NULL AND candidate <> '' AND label IS NOT NULL"))))
    return RandomForestClassifier(featuresCol="f_vector", labelCol="label", numTrees=TREES, maxDepth=DEPTH, seed=seed).fit(table)


def _vectors(df: DataFrame) -> DataFrame:
    return VectorAssembler(inputCols=list(FEATURES), outputCol="f_vector").transform(df)


def candidates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, nth, start, candidate, before) of every whole text.

    Candidates are put between marks and the text is split at these, so that each piece is a
    candidate with what follows it; running lengths give places.  Runs of any length from SHORTEST on are candidates.
    """
    value = F.translate(F.col(text), OPEN + CLOSE, "  ")
    rows = docs.select(F.col(doc_id).alias("doc_id"), _text_key(text).alias("text_key"), value.alias("text")).where(F.col("text").rlike(CANDIDATE))
    marked = F.regexp_replace("text", f"({CANDIDATE})", f"{OPEN}$1{CLOSE}")
    pieces = F.split(marked, OPEN)
    # lengths of the text up to each piece, without marks, from one pass over the pieces
    rows = rows.select("doc_id", "text_key", F.monotonically_increasing_id().alias("row"), pieces.alias("pieces"))
    ends = F.transform("pieces", lambda p, i: F.struct(p.alias("p"), F.when(i > 0, F.length(p) - 1).otherwise(F.length(p)).alias("n")))
    rows = rows.select("doc_id", "text_key", "row", ends.alias("ends"))
    before = F.transform("ends", lambda e, i: F.struct(
        F.substring_index(e["p"], CLOSE, 1).alias("candidate"), e["n"].alias("n"),
        F.when(i > 0, F.right(F.translate(F.element_at("ends", F.greatest(i, F.lit(1)))["p"], CLOSE, ""), F.lit(CONTEXT))).alias("before"),
    ))
    rows = rows.select("doc_id", "text_key", "row", F.posexplode(before).alias("nth", "x"))
    up_to = Window.partitionBy("row").orderBy("nth").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("start", F.coalesce(F.sum("x.n").over(up_to), F.lit(0)))
    return rows.where("nth > 0").select("doc_id", "text_key", "start", F.col("x.candidate").alias("candidate"), F.col("x.before").alias("before")).where(
        F.length("candidate") >= SHORTEST
    )


def _text_key(text: str):
    """Tells rows apart that repeat a doc_id, or have none."""
    return F.xxhash64(F.coalesce(F.col(text), F.lit("")))


def scan(docs: DataFrame, forest: RandomForestClassificationModel | None = None, threshold: float = THRESHOLD, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, text_key, start, secret, score): candidates that the forest takes for secrets; start counts characters from 0.

    Null and empty texts have none; rows that repeat a doc_id with different texts have findings of their own, told apart
    by text_key, a hash of the text; rows equal in both repeat their findings once.
    """
    forest = forest or fit_forest(labelled_findings(docs.sparkSession))
    found = _vectors(with_features(candidates(docs, doc_id, text).distinct()))
    scored = forest.transform(found).withColumn("score", vector_to_array("probability")[1])
    return scored.where(F.col("score") >= threshold).select("doc_id", "text_key", "start", F.col("candidate").alias("secret"), "score")


def _joined(docs: DataFrame, lists: DataFrame, doc_id: str, text: str) -> DataFrame:
    """Rows of `docs` with what was found in them, in columns _found...; lists has _id and _key."""
    side = F.broadcast(lists) if lists.count() <= 100_000 else lists
    return docs.join(side, docs[doc_id].eqNullSafe(F.col("_id")) & (_text_key(text) == F.col("_key")), "left")


def op5_secret_scan(spark, sf_dir: str) -> DataFrame:
    """Every document with its number of secrets, where they start, how long they are, and their hashes."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    found = scan(docs).groupBy(F.col("doc_id").alias("_id"), F.col("text_key").alias("_key")).agg(
        F.sort_array(F.collect_list(F.struct("start", F.length("secret").alias("length"), F.sha2("secret", 256).alias("sha256")))).alias("_found"),
    )
    found = cut(found)
    rows = _joined(docs.select("doc_id", "text"), found, "doc_id", "text")
    return rows.select("doc_id", F.coalesce(F.size("_found"), F.lit(0)).cast("long").alias("n_secrets"), F.coalesce("_found", F.array().cast(found.schema["_found"].dataType)).alias("secrets"))


def redact(docs: DataFrame, found: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Documents with the secrets found in them masked; other columns stay as they were."""
    lists = found.groupBy(F.col("doc_id").alias("_id"), F.col("text_key").alias("_key")).agg(F.sort_array(F.collect_set("secret"), asc=False).alias("_found"))
    joined = _joined(docs, cut(lists), doc_id, text)
    masked = F.aggregate("_found", F.col(text), lambda t, s: F.replace(t, s, F.lit(MASK)))
    return joined.withColumn(text, F.when(F.col("_found").isNull(), F.col(text)).otherwise(masked)).select(*docs.columns)


def stage_secrets(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: every document stays, its secrets masked; n_chars, where there is one, follows the text."""
    out = redact(docs, scan(docs))
    return out.withColumn("n_chars", F.coalesce(F.length("text"), F.lit(0)).cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out
