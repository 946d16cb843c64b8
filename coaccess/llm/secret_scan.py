"""Secret scanning with a random forest that drops false positives (operator 6), in DataFrame functions only.

Candidates are long runs of key-like characters and private-key headers in whole texts. Each becomes a row of
numbers: length, transitions between character classes, shares of digits, capitals and distinct characters,
how much of it dictionary words cover, what its path says, and which words stand next to it. A random forest
trained from labelled findings gives the probability that it is a secret.

Labelled findings are a table ``candidate, before, after, path, label``; where a user has none,
``generated_findings`` makes one by rule (all kinds of keys against commits, checksums, identifiers, slugs,
paths, placeholders and long words). The forest learns from all rows of that table.

Offsets are code points, ends exclusive. Defined results: null and empty texts have no candidates; a null path
counts as empty; repeated rows give repeated findings; an empty table gives an empty table; columns of the input
other than id, text and path are not carried, so none can clash.
"""

from __future__ import annotations

from pyspark.ml import Pipeline, PipelineModel
from pyspark.ml.classification import RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from coaccess.llm.common import load

PEM = "-----BEGIN [A-Z ]{0,30}PRIVATE KEY-----"
CANDIDATE = PEM + r"|(?<![A-Za-z0-9+/_\-])[A-Za-z0-9+/_\-]{20,}+={0,2}"
#: Characters of context on either side.
CONTEXT = 48

#: Published shapes of keys, words of names and prose, and words near secrets and near look-alikes.
SHAPES = {
    "private_key": "^-----BEGIN",
    "access_key": "^(AKIA|ASIA|AIza)[A-Za-z0-9_-]{16,}$",
    "service_token": "^(ghp|gho|ghs|glpat|sk|pk|rk|xox[abp])[_-][A-Za-z0-9_-]{16,}$",
    "signed_token": "^eyJ[A-Za-z0-9_-]{10,}",
    "hex": "^[0-9a-f]+$|^[0-9A-F]+$",
}
WORDS = (
    "able about after again all and any app are asset back base big build button cache class client code com config content control copy count "
    "data default delete dev dist doc down edit element end event example false file find first font for form from function get group head home "
    "html http icon image index info input into item java key lang last lib line link list load local log long main make map menu message meta "
    "method model module name nav new next node not null number object one open option order out over page parent part path plugin post print "
    "profile project public query read real release report request resource response result return root save script search second section select "
    "server service session set show site size some sort source spec start state static status string style system table tag target template test "
    "text that the this time title token tool true type under update url use user value version view void web when window with word work write your "
    "ation ment ing ion ent ers ess tion heit keit ung lich schaft ique eur eau mente ado idad"
).split()
NEAR_SECRETS = "key|secret|token|passw|pwd|auth|credential|bearer|private|api"
NEAR_OTHERS = "commit|sha|md5|hash|checksum|digest|uuid|guid|etag|integrity|example|sample|dummy|placeholder|http|href|src|path|file|revision|version"
PATH_OTHERS = "test|spec|example|sample|fixture|mock|doc|lock|dist|vendor|min\\."

FEATURES = [
    "f_length", "f_transitions", "f_digits", "f_capitals", "f_marks", "f_distinct", "f_vowels", "f_dictionary", "f_shape", "f_hex", "f_hex_length",
    "f_slashes", "f_path_other", "f_near_secret", "f_near_other", "f_assigned", "f_quoted", "f_in_url", "f_repeats",
]


def share(c: Column, pattern: str) -> Column:
    return (F.length(c) - F.length(F.regexp_replace(c, pattern, ""))) / F.length(c)


def flag(c: Column, pattern: str) -> Column:
    return c.rlike(pattern).cast("double")


def with_features(found: DataFrame) -> DataFrame:
    """``found`` (candidate, before, after, path) with the forest's inputs."""
    c, before, after, path = (F.coalesce(F.col(x), F.lit("")) for x in ("candidate", "before", "after", "path"))
    shape = "|".join(f"(?:{p})" for k, p in SHAPES.items() if k != "hex")
    borders = "(?<=[a-z])(?=[^a-z])|(?<=[A-Z])(?=[^A-Z])|(?<=[0-9])(?=[^0-9])|(?<=[+/_=-])(?=[^+/_=-])"
    words = "|".join(sorted(WORDS, key=lambda w: (-len(w), w)))
    near = F.lower(F.concat(before, F.lit(" "), F.substring(after, 1, 16)))
    return found.withColumns(
        {
            "f_length": F.length(c).cast("double"),
            "f_transitions": (F.length(F.regexp_replace(c, borders, "#")) - F.length(c)) / F.length(c),
            "f_digits": share(c, "[0-9]"),
            "f_capitals": share(c, "[A-Z]"),
            "f_marks": share(c, "[^A-Za-z0-9]"),
            "f_distinct": F.size(F.array_distinct(F.split(c, ""))) / F.length(c),
            "f_vowels": share(F.lower(c), "[aeiou]"),
            "f_dictionary": share(F.lower(c), words),
            "f_shape": flag(c, shape),
            "f_hex": flag(c, SHAPES["hex"]),
            "f_hex_length": F.when(c.rlike(SHAPES["hex"]) & F.length(c).isin(32, 40, 64), F.length(c)).otherwise(0).cast("double"),
            "f_slashes": share(c, "/"),
            "f_path_other": flag(F.lower(path), PATH_OTHERS),
            "f_near_secret": flag(near, NEAR_SECRETS),
            "f_near_other": flag(near, NEAR_OTHERS),
            "f_assigned": flag(before, "[=:]\\s*[\"'`]?$"),
            "f_quoted": flag(before, "[\"'`]$"),
            "f_in_url": flag(before, "(?:://\\S*|www\\.\\S*|href=\\S*|[./?&]\\w*[./?&=]?)$"),
            "f_repeats": share(c, "(.)\\1{2,}"),
        }
    )


def generated_findings(spark: SparkSession, n: int = 6000) -> DataFrame:
    """``n`` labelled findings made by rule: half are keys of many kinds, half are what scanners mistake for keys."""
    rows = spark.range(0, n, 1, 4).select("id")
    h = lambda salt: F.sha2(F.concat_ws("|", F.lit(salt), F.col("id")), 256)
    number = lambda salt, m: F.pmod(F.xxhash64(F.lit(salt), F.col("id")), F.lit(m)).cast("int")
    b64 = F.regexp_replace(F.base64(F.unhex(h("b"))), "[=+/]", "x")
    pick = lambda salt, options: F.array(*[F.lit(o) for o in options])[number(salt, len(options))]
    word = lambda i: pick(f"w{i}", WORDS)
    keys = [
        F.substring(h("a"), 1, 40), F.substring(h("a"), 1, 32), F.substring(b64, 1, 32), F.substring(b64, 1, 40), h("a"),
        F.concat(F.lit("AKIA"), F.upper(F.substring(b64, 1, 16))), F.concat(F.lit("ghp_"), F.substring(b64, 1, 36)),
        F.concat(F.lit("sk-"), F.substring(b64, 1, 40)), F.concat(F.lit("eyJ"), b64), F.lit("-----BEGIN RSA PRIVATE KEY-----"),
    ]
    joined = lambda mark, k: F.concat_ws(mark, *[word(i) for i in range(k)])
    others = [
        F.substring(h("a"), 1, 40), h("a"), F.substring(h("a"), 1, 32), joined("-", 5), joined("/", 5), joined("_", 5), joined("", 7),
        F.concat_ws("-", F.substring(h("a"), 1, 8), F.substring(h("a"), 9, 4), F.substring(h("a"), 13, 4), F.substring(h("a"), 17, 4), F.substring(h("a"), 21, 12)),
        F.repeat(pick("r", ["x", "X", "0", "-", "_", "ab"]), 24), F.concat(joined("", 5), F.lit("erschverungheit")), F.concat(word(1), F.lit("/"), F.substring(h("a"), 1, 24)),
        F.concat(F.lit("static/"), joined("-", 3), F.lit("/"), F.substring(h("a"), 1, 8)),
    ]
    near_keys = ["token = \"", "api_key: ", "secret=", "password = '", "Authorization: Bearer ", "export API_TOKEN=", "client_secret: \"", "access key ", "AUTH_TOKEN=\"", "private_key = "]
    near_others = ["commit ", "sha256:", "checksum = \"", "see https://www.site.org/", "href=\"/", "the file ", "uuid: ", "and then the ", "integrity=\"", "revision ", "import ", "", "with the word "]
    secret = F.col("id") % 2 == 0
    some_after = pick("after", ["\"", " and the rest", "", "\" for now", "'\n", ".", "\n"])
    return rows.select(
        F.when(secret, F.array(*keys)[number("kind", len(keys))]).otherwise(F.array(*others)[number("kind", len(others))]).alias("candidate"),
        F.concat(F.lit("some text "), F.when(secret, pick("n", near_keys)).otherwise(pick("m", near_others))).alias("before"),
        some_after.alias("after"),
        F.when(secret, pick("p", ["src/app.py", "config.yml", "src0", "main.go", ""])).otherwise(pick("p", ["tests/data.py", "package.lock", "src1", "docs/a.md", "", "dist/app.min.js"])).alias("path"),
        secret.cast("double").alias("label"),
    )


def train(findings: DataFrame, trees: int = 30, depth: int = 8, seed: int = 42) -> PipelineModel:
    """A forest from labelled findings."""
    forest = RandomForestClassifier(featuresCol="_features", labelCol="label", numTrees=trees, maxDepth=depth, seed=seed)
    return Pipeline(stages=[VectorAssembler(inputCols=FEATURES, outputCol="_features"), forest]).fit(with_features(findings).select(*FEATURES, "label"))


def candidates(docs: DataFrame, key: str = "doc_id", text: str = "text", path: str | None = None) -> DataFrame:
    """One row per candidate: ``key, start, end, candidate, before, after, path``.

    Splitting at the candidates gives the pieces between them; running sums of lengths give the offsets.
    """
    row = F.monotonically_increasing_id()
    rows = docs.select(row.alias("_row"), F.col(key).alias(key), F.col(text).alias("_text"), (F.col(path) if path else F.lit("")).alias("path"))
    rows = rows.withColumn("_found", F.regexp_extract_all("_text", F.lit(CANDIDATE), F.lit(0))).where(F.size("_found") > 0)
    rows = rows.withColumn("_between", F.split("_text", CANDIDATE, -1))
    each = rows.select("_row", key, "path", "_between", F.posexplode("_found").alias("_i", "candidate"))
    each = each.select(
        "_row", key, "path", "_i", "candidate", F.length(F.col("_between")[F.col("_i")]).alias("_gap"),
        F.expr(f"right(_between[_i], {CONTEXT})").alias("before"), F.expr(f"left(_between[_i + 1], {CONTEXT})").alias("after"),
    )
    running = Window.partitionBy("_row").orderBy("_i")
    ends = F.sum(F.col("_gap") + F.length("candidate")).over(running)
    each = each.withColumn("end", ends.cast("long"))
    return each.select(key, (F.col("end") - F.length("candidate")).cast("long").alias("start"), "end", "candidate", "before", "after", "path")


def scan(docs: DataFrame, model: PipelineModel, key: str = "doc_id", text: str = "text", path: str | None = None, least: float = 0.5) -> DataFrame:
    """Every candidate of ``docs`` with the forest's ``score`` and whether it counts as a secret."""
    rows = model.transform(with_features(candidates(docs, key, text, path)))
    kind = F.lit("opaque")
    for name, pattern in reversed(SHAPES.items()):
        kind = F.when(F.col("candidate").rlike(pattern), name).otherwise(kind)
    score = vector_to_array("probability")[1]
    return rows.select(key, "start", "end", "candidate", kind.alias("kind"), score.alias("score"), (score >= least).alias("is_secret"))


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text", "source")
    found = scan(docs, train(generated_findings(spark)), path="source")
    return found.withColumn("candidate_sha256", F.sha2("candidate", 256)).drop("candidate")
