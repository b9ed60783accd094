"""Operator 3, secret scans with a random forest. DataFrame functions and Spark ML only.

Candidates are heads of private key blocks, values of 6 and more characters assigned
to an announcing word (password, token, key and the like, before ``=`` or ``:``), and
runs of 12 and more key characters with a digit among them, dotted ones included. A
forest, fitted on labelled findings, removes false positives. Its features are
length, character classes and transitions, common letter pairs, coverage by a
dictionary (all words that stand beside candidates twice or more), the path, and the
words beside the candidate.

Where no labelled findings are given, ``made_findings`` writes some: keys, tokens,
passwords and key blocks, and what is often taken for them (numbers, hashes,
identifiers, placeholders, test data), each in its usual setting, labelled by what
was written and not by its features. The forest is fitted on at most
``MAX_LABELLED`` findings, those with the smallest hashes. Everything else covers all
documents and whole texts. Not found: secrets below 12 characters that are not
assigned, runs without a digit that are not assigned, keys split over lines.

Null and empty texts have no candidates; texts of any length are read whole. Null
paths and ids stay null. Repeated rows get equal findings. Other columns are not
read. An empty table gives an empty result. With given findings that lack one of the
labels nothing is removed: every candidate has probability 1.
"""

from __future__ import annotations

from pyspark.ml import PipelineModel
from pyspark.ml.classification import RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nearpattern.llm.common import stage

#: Words that announce a credential, marks of test data in paths, and common letter pairs.
ANNOUNCES = "(?i)pass|pwd|secret|token|key|auth|cred|bearer"
TEST_PATH = "(?i)test|example|sample|mock|fixture"
COMMON_PAIRS = "(?i)th|he|in|er|an|re|on|at|en|nd|ti|es|or|te|ed|is|it|al|ar|st|to|nt|ou|ea|le|de|ch|qu|ei|ie|ge"

BLOCK = r"-----BEGIN [A-Z ]{0,30}PRIVATE KEY-----"
ASSIGNED = r"(?<=[=:][\"' ]{0,3})(?<=(?:password|passwd|pwd|secret|token|apikey|api_key|api-key|credential|PASSWORD|PASSWD|PWD|SECRET|TOKEN|API_KEY|Password|Secret|Token|access_key|ACCESS_KEY)[\"']?\s{0,2}[=:][\"' ]{0,3})[^\s\"'<>,;()]{6,}"
RUN = r"(?<![A-Za-z0-9_+/\-])(?=[A-Za-z_+/\-]*[0-9])[A-Za-z0-9_+/\-]{12,}(?:\.[A-Za-z0-9_+/\-]{12,})*={0,2}"
CANDIDATE = f"{BLOCK}|{ASSIGNED}|{RUN}"
MAX_LABELLED = 20_000
MADE = 4_000
TREES, DEPTH, SEED = 20, 8, 11

CONTEXT = 48


def candidates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path_col: str = "source", *keep: str) -> DataFrame:
    """doc_id, path, nth, value, before and after (up to ``CONTEXT`` characters) of every candidate, and kept columns."""
    body = F.col(f"`{text_col}`")
    found = docs.select(
        F.col(f"`{id_col}`").alias("doc_id"),
        F.col(f"`{path_col}`").cast("string").alias("path"),
        *keep,
        F.regexp_extract_all(body, F.lit(CANDIDATE), F.lit(0)).alias("values"),
        F.split(body, CANDIDATE, -1).alias("gaps"),
    ).where(F.size("values") > 0)
    n = F.size("values")
    zipped = F.arrays_zip(F.col("values").alias("value"), F.slice("gaps", F.lit(1), n).alias("before"), F.slice("gaps", F.lit(2), n).alias("after"))
    rows = found.select("doc_id", "path", *keep, F.posexplode(zipped).alias("nth", "c"))
    return rows.select("doc_id", "path", *keep, "nth", F.col("c")["value"].alias("value"), F.expr(f"right(c['before'], {CONTEXT})").alias("before"), F.substring(F.col("c")["after"], 1, CONTEXT).alias("after"))


def _words(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(r"\p{L}{3,}"), F.lit(0))


def dictionary(found: DataFrame) -> DataFrame:
    """All words that stand beside candidates twice or more."""
    words = found.select(F.explode(F.concat(_words(F.col("before")), _words(F.col("after")))).alias("word"))
    return words.groupBy("word").count().where("count > 1").select("word")


def coverage(found: DataFrame, words: DataFrame) -> DataFrame:
    """value and the share of its words that are in the dictionary, of every different value that has words."""
    parts = found.select("value").distinct().select("value", F.explode(_words(F.col("value"))).alias("word"))
    known = parts.join(words.withColumn("known", F.lit(1)), "word", "left")
    return known.groupBy("value").agg((F.count("known") / F.count("*")).alias("share"))


def _share(value: Column, pattern: str) -> Column:
    return F.regexp_count(value, F.lit(pattern)) / F.length(value)


FEATURES = ("length", "digits", "upper", "lower", "distinct", "turns", "case_turns", "hex", "pairs", "vowels", "covered", "symbols", "dotted", "block", "test_path", "path_bucket", "announced", "assigned", "quoted", "closed", "mailed", "placeholder")


def features(found: DataFrame, words: DataFrame) -> DataFrame:
    """Candidates with their numeric features."""
    v = F.col("value")
    last = F.regexp_extract("before", r"(\S*\s?\S*\s?\S*)$", 1)
    made = {
        "length": F.least(F.length(v), F.lit(200)),
        "digits": _share(v, "[0-9]"),
        "upper": _share(v, "[A-Z]"),
        "lower": _share(v, "[a-z]"),
        "distinct": F.size(F.array_distinct(F.split(v, ""))) / F.length(v),
        "turns": _share(v, "(?<=[0-9])(?=[A-Za-z])|(?<=[A-Za-z])(?=[0-9])"),
        "case_turns": _share(v, "(?<=[a-z])(?=[A-Z])"),
        "hex": v.rlike("^[0-9a-f]+$"),
        "pairs": _share(v, COMMON_PAIRS),
        "vowels": _share(v, "(?i)[aeiou]"),
        "covered": F.col("share"),
        "symbols": _share(v, "[^A-Za-z0-9]"),
        "dotted": v.contains("."),
        "block": v.startswith("-----BEGIN"),
        "test_path": F.col("path").rlike(TEST_PATH),
        "path_bucket": F.pmod(F.crc32(F.coalesce("path", F.lit("")).cast("binary")), F.lit(16)),
        "announced": last.rlike(ANNOUNCES),
        "assigned": F.col("before").rlike("[=:]\\s?[\"']?$"),
        "quoted": F.col("before").rlike("[\"']$"),
        "closed": F.col("after").rlike("^[\"']"),
        "mailed": F.col("after").rlike("^[@.]"),
        "placeholder": v.rlike("(?i)your|change|example|xxx|placeholder|dummy|todo|1234|\\$\\{|\\{\\{|%s"),
    }
    rows = found.join(coverage(found, words), "value", "left")
    return rows.select(*found.columns, *(F.coalesce(made[f].cast("double"), F.lit(0.0)).alias(f) for f in FEATURES))


def made_findings(spark: SparkSession, rows: int = MADE) -> DataFrame:
    """doc_id, source, text and label of made texts with one finding each, all from hashes of the row's number."""

    def h(salt: int) -> Column:
        return F.md5(F.concat_ws("-", F.col("id").cast("string"), F.lit(str(salt))))

    def pick(salt: int, *words: str) -> Column:
        return F.element_at(F.array(*map(F.lit, words)), F.pmod(F.xxhash64("id", F.lit(salt)), F.lit(len(words))).cast("int") + 1)

    def cut(text: Column, low: int, high: int, salt: int) -> Column:
        return F.substring(text, F.lit(1), (F.lit(low) + F.pmod(F.xxhash64("id", F.lit(salt)), F.lit(high - low + 1))).cast("int"))

    prose_words = "the river market stone and lamp of road paper cloud with north glass winter people report which after every song under small house".split()
    def prose(salt: int) -> Column:
        at = F.sequence(F.lit(1), (3 + F.pmod(F.xxhash64("id", F.lit(salt)), F.lit(12))).cast("int"))
        return F.array_join(F.transform(at, lambda i: F.element_at(F.array(*map(F.lit, prose_words)), F.pmod(F.xxhash64("id", F.lit(salt), i), F.lit(len(prose_words))).cast("int") + 1)), " ")

    hexes = F.concat(h(1), h(2))
    numbers = F.translate(hexes, "abcdef", "012345")
    letters = F.regexp_replace(F.base64(F.unhex(hexes)), "[+/=]", "q")
    capitals = F.upper(F.translate(hexes, "0123456", "GHJKLMN"))
    b64 = F.base64(F.unhex(F.concat(hexes, h(3))))
    announce = pick(4, "token", "api_key", "secret", "password", "access_key", "API_KEY", "client_secret", "auth_token")
    sign = pick(5, " = ", "=", ": ", ":", ' = "', '="', "='", '": "')
    closing = F.when(sign.contains('"'), '"').when(sign.contains("'"), "'").otherwise("")
    w = prose_words

    def assigned(value: Column) -> Column:
        return F.concat(announce, sign, value, closing)

    secrets = [
        assigned(cut(hexes, 16, 64, 6)),
        assigned(cut(letters, 16, 40, 6)),
        F.concat(pick(6, "AWS key ", "id ", "", "aws_access_key_id = "), F.lit("AKIA"), F.substring(capitals, 1, 16)),
        F.concat(pick(6, "token ", "", "push with "), F.lit("ghp_"), F.substring(letters, 1, 36)),
        F.concat(pick(6, "password: ", "PASSWORD=", 'password = "'), pick(7, *(x.capitalize() for x in w if len(x) > 3)), pick(8, "!", "@", "#", ".", "$"), F.substring(numbers, 1, 3), pick(9, *w)),
        F.concat(pick(6, "Authorization: Bearer ", "bearer ", 'token: "'), F.lit("eyJ"), F.substring(letters, 1, 17), F.lit("."), F.lit("eyJ"), F.substring(letters, 8, 30), F.lit("."), F.substring(letters, 3, 38)),
        F.concat(F.lit("-----BEGIN "), pick(6, "RSA ", "", "EC ", "OPENSSH "), F.lit("PRIVATE KEY-----\n")),
        F.concat(pick(6, "the key is ", "secret key ", "api key "), cut(hexes, 32, 64, 7)),
        assigned(cut(hexes, 24, 40, 6)),
        F.concat(announce, F.lit(' = "'), F.substring(hexes, 1, 40), F.lit('"')),
    ]
    others = [
        F.concat(pick(6, "card ", "call ", "", "order number "), cut(numbers, 13, 19, 7)),
        F.concat(pick(6, "request ", "id ", "session "), F.substring(hexes, 1, 8), F.lit("-"), F.substring(hexes, 9, 4), F.lit("-"), F.substring(hexes, 13, 4), F.lit("-"), F.substring(hexes, 17, 4), F.lit("-"), F.substring(hexes, 21, 12)),
        F.concat(pick(6, "commit ", "merged ", "sha1 ", "md5 sum "), cut(hexes, 32, 40, 7)),
        F.concat(pick(6, "build-", "release_", "version-", "img_"), F.substring(numbers, 1, 8), pick(7, "-final", "_v2", "-amd64", "")),
        F.concat(F.lit("data:image/png;base64,"), b64),
        F.concat(pick(6, 'password = "', "token: ", "API_KEY="), pick(7, "changeme123", "your-token-here1", "xxxxxxxxxxxx1", "example-secret-1", "placeholder_12345", "${SECRET_VALUE1}")),
        F.concat(pick(6, "checksum ", "digest ", "integrity "), F.substring(hexes, 1, 64)),
        F.concat(F.lit("/usr/lib/python3/"), pick(6, *w), F.lit("/site-packages/"), pick(7, *w)),
        F.concat(pick(6, "get", "set", "load"), pick(7, *(x.capitalize() for x in w)), F.lit("By"), F.substring(numbers, 1, 2), pick(8, *(x.capitalize() for x in w))),
        F.concat(pick(6, "mail ", ""), F.concat(pick(7, *w), F.lit("."), F.lit("from"), F.substring(numbers, 1, 8)), F.lit("@example.com")),
    ]
    kinds = secrets + others
    kind = F.pmod(F.xxhash64("id", F.lit(20)), F.lit(len(kinds))).cast("int")
    finding = F.coalesce(*(F.when(kind == i, x) for i, x in enumerate(kinds)))
    real = kind < len(secrets)
    # Test data looks like a secret and isn't one: its path tells.
    mocked = real & (F.pmod(F.xxhash64("id", F.lit(21)), F.lit(6)) == 0)
    path = F.when(mocked, pick(22, "tests/fixtures/a.json", "src/test/keys.py", "examples/mock.yaml")).otherwise(pick(23, "src/app/config.py", "notes/readme.md", "web", "forum", "src1", "src2", "deploy/env"))
    table = spark.range(rows)
    return table.select(F.col("id").alias("doc_id"), path.alias("source"), F.concat_ws(" ", prose(30), finding, prose(31)).alias("text"), (real & ~mocked).cast("int").alias("label"))


def fit(labelled: DataFrame) -> PipelineModel | None:
    """A forest from features and ``label`` (0 or 1), or None without both labels."""
    sample = labelled.orderBy(F.xxhash64("doc_id", "nth", "value"), "doc_id", "nth").limit(MAX_LABELLED).select(*FEATURES, F.col("label").cast("double").alias("label"))
    sample = stage(sample.coalesce(1), "labelled")
    if sample.select("label").distinct().count() < 2:
        return None
    forest = RandomForestClassifier(labelCol="label", featuresCol="vector", numTrees=TREES, maxDepth=DEPTH, seed=SEED)
    assembler = VectorAssembler(inputCols=list(FEATURES), outputCol="vector")
    return PipelineModel([assembler, forest.fit(assembler.transform(sample))])


def judge(featured: DataFrame, model: PipelineModel | None) -> DataFrame:
    """doc_id, nth, path, value, probability and is_secret of each candidate."""
    if model is None:
        scored = featured.withColumn("probability", F.lit(1.0))
    else:
        scored = model.transform(featured).withColumn("probability", F.round(vector_to_array("probability").getItem(1), 6))
    return scored.select("doc_id", "nth", "path", "value", "probability", (F.col("probability") >= 0.5).alias("is_secret"))


def learnt(findings: DataFrame, path_col: str = "source") -> PipelineModel | None:
    """A forest from labelled texts: doc_id, text, path and label, which holds for every candidate of the text."""
    found = stage(candidates(findings, "doc_id", "text", path_col, "label"), "findings")
    return fit(features(found, dictionary(found)))


def scan(docs: DataFrame, findings: DataFrame | None = None, id_col: str = "doc_id", text_col: str = "text", path_col: str = "source") -> DataFrame:
    """Candidates of all documents, judged by a forest that learns from ``findings``, or from made ones."""
    model = learnt(made_findings(docs.sparkSession) if findings is None else findings, path_col if findings is not None else "source")
    found = stage(candidates(docs, id_col, text_col, path_col), "candidates")
    return judge(features(found, dictionary(found)), model)
