"""Stand-ins for the experiments' data sets: (cells, labels) or ratings, from the given tables.

``DUCK`` holds the same tables as DuckDB common table expressions named ``cells`` and ``labels``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coaccess.functions.hashing import duck_int, token_index
from coaccess.session import load


def words_of(text: str):
    """Lower-case ASCII words of a text column."""
    return F.regexp_extract_all(F.lower(F.col(text)), F.lit("[a-z]+"), F.lit(0))


def ngrams(words: str, n: int = 1):
    """Array of the n-grams of a column of words (a column, so that the text is split once)."""
    if n == 1:
        return F.col(words)
    starts = F.when(F.size(words) >= n, F.sequence(F.lit(1), F.size(words) - (n - 1))).otherwise(F.expr("cast(array() as array<int>)"))
    return F.transform(starts, lambda i: F.array_join(F.slice(F.col(words), i, n), " "))


def featurise(docs: DataFrame, key: str, text: str, n: int = 1, counts: bool = False, mode: str = "hash") -> DataFrame:
    """Cells of a text column: hashed indices (default), or a vocabulary ranked by frequency."""
    # dealt by example while it still is one text: the cells are not shuffled, and stay together by example
    dealt = docs.select(F.col(key).alias("ex_id"), F.col(text).alias("_text")).repartition("ex_id")
    each = dealt.select("ex_id", words_of("_text").alias("_words")).select("ex_id", F.explode(ngrams("_words", n)).alias("t"))
    cells = each.groupBy("ex_id", "t").agg(F.count(F.lit(1)).cast("double").alias("val"))
    cells = cells if counts else cells.withColumn("val", F.lit(1.0))
    if mode == "hash":
        return cells.select("ex_id", token_index(F.col("t")).alias("idx"), "val")
    if mode != "vocabulary":
        raise ValueError(f"mode: 'hash' or 'vocabulary', not {mode!r}")
    return cells.join(vocabulary(cells), "t").select("ex_id", "idx", "val")


def vocabulary(cells: DataFrame) -> DataFrame:
    """``t, idx``: tokens ranked by (frequency desc, token), ranks dealt by frequency so that no task sorts them all."""
    from pyspark.sql import Window

    counts = cells.groupBy("t").agg(F.count(F.lit(1)).alias("n"))
    level = counts.groupBy("n").agg(F.count(F.lit(1)).alias("c"))
    before = level.withColumn("before", F.coalesce(F.sum("c").over(Window.orderBy(F.desc("n")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    rank = F.row_number().over(Window.partitionBy("n").orderBy("t"))
    return counts.withColumn("r", rank).join(before, "n").select("t", (F.col("before") + F.col("r")).cast("long").alias("idx"))


def d_text(spark: SparkSession, sf_dir: str, n: int = 1, counts: bool = False) -> tuple[DataFrame, DataFrame]:
    docs = load(spark, sf_dir, "documents")
    labels = docs.select(F.col("doc_id").alias("ex_id"), F.when(F.col("lang") == "en", 1.0).otherwise(-1.0).alias("label"))
    return featurise(docs, "doc_id", "text", n, counts), labels


def d_ngram(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    return d_text(spark, sf_dir, 2)


def d_basket(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    line, orders = load(spark, sf_dir, "lineitem"), load(spark, sf_dir, "orders")
    cells = line.select(F.col("l_orderkey").alias("ex_id"), F.col("l_partkey").alias("idx")).distinct().withColumn("val", F.lit(1.0))
    middle = orders.agg(F.expr("percentile(o_totalprice, 0.5)").alias("m"))
    label = F.when(F.col("o_totalprice") > F.col("m"), 1.0).otherwise(-1.0)
    return cells, orders.crossJoin(F.broadcast(middle)).select(F.col("o_orderkey").alias("ex_id"), label.alias("label"))  # one row


def d_cat(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """One-hot columns; nation implies region, so those always occur together."""
    t = lambda n: load(spark, sf_dir, n)
    rows = t("lineitem").join(t("part"), F.col("l_partkey") == F.col("p_partkey")).join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    rows = rows.join(t("nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    key = (F.col("l_orderkey") * 8 + F.col("l_linenumber")).alias("ex_id")
    columns = {"brand": "p_brand", "type": "p_type", "size": "p_size", "nation": "n_name", "region": "r_name", "flag": "l_returnflag", "status": "l_linestatus"}
    values = F.explode(F.array(*[F.concat(F.lit(f"{k}="), F.col(c).cast("string")) for k, c in columns.items()]))
    cells = rows.select(key, values.alias("t")).select("ex_id", token_index(F.col("t")).alias("idx"), F.lit(1.0).alias("val")).distinct()  # line numbers repeat
    return cells, rows.groupBy(key).agg(F.max(F.when(F.col("l_quantity") > 25, 1.0).otherwise(-1.0)).alias("label"))


def d_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    line, orders = load(spark, sf_dir, "lineitem"), load(spark, sf_dir, "orders")
    rows = line.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return rows.groupBy(F.col("o_custkey").alias("row_id"), F.col("l_partkey").alias("col_id")).agg(F.avg("l_quantity").alias("rating"))


def d_ratings(spark: SparkSession, sf_dir: str) -> DataFrame:
    k = F.get_json_object("props", "$.k").cast("long")
    return load(spark, sf_dir, "events").groupBy(F.col("user_id").alias("row_id"), k.alias("col_id")).agg((F.avg("value") / 50).alias("rating"))


def d_dense(spark: SparkSession, sf_dir: str, positive: int = 0) -> tuple[DataFrame, DataFrame]:
    rows = load(spark, sf_dir, "embeddings")
    cells = rows.select(F.col("vec_id").alias("ex_id"), F.posexplode("embedding").alias("idx", "val"))
    labels = rows.select(F.col("vec_id").alias("ex_id"), F.when(F.col("label") == positive, 1.0).otherwise(-1.0).alias("label"))
    return cells.select("ex_id", F.col("idx").cast("long"), F.col("val").cast("double")).where("val != 0"), labels


def d_stream(events: DataFrame) -> DataFrame:
    """Row form of events, batch or stream: hour, k and user as features, purchase as the label (the type would give it away)."""
    token = F.array(
        F.concat(F.lit("hour="), F.hour("ts").cast("string")),
        F.concat(F.lit("k="), F.get_json_object("props", "$.k")),
        F.concat(F.lit("user="), F.col("user_id").cast("string")),
    )
    feats = F.transform(token, lambda t: F.struct(token_index(t).alias("idx"), F.lit(1.0).alias("val")))
    return events.select(F.col("event_id").alias("ex_id"), F.when(F.col("event_type") == "purchase", 1.0).otherwise(-1.0).alias("label"), feats.alias("feats"), "ts")


WORKLOADS = {"text": d_text, "ngram": d_ngram, "basket": d_basket, "cat": d_cat, "dense": d_dense}
RATING_WORKLOADS = {"matrix": d_matrix, "ratings": d_ratings}

_TEXT = "SELECT DISTINCT doc_id AS ex_id, t FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS t FROM documents) AS q"
_WORDS = "SELECT doc_id, regexp_extract_all(lower(text), '[a-z]+') AS w FROM documents"
_PAIRS = f"SELECT DISTINCT doc_id AS ex_id, w[i] || ' ' || w[i+1] AS t FROM (SELECT doc_id, w, unnest(range(1, len(w))) AS i FROM ({_WORDS}) AS q) AS p"
_TEXT_LABELS = "SELECT doc_id AS ex_id, CASE WHEN lang = 'en' THEN 1.0::DOUBLE ELSE -1.0::DOUBLE END AS label FROM documents"
_IDX = f"SELECT ex_id, {duck_int('t', 15)} AS idx, 1.0::DOUBLE AS val FROM"
_CAT = """SELECT l_orderkey * 8 + l_linenumber AS ex_id, unnest(['brand=' || p_brand, 'type=' || p_type, 'size=' || p_size, 'nation=' || n_name,
 'region=' || r_name, 'flag=' || l_returnflag, 'status=' || l_linestatus]) AS t FROM lineitem JOIN part ON l_partkey = p_partkey
 JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"""
DUCK = {
    "text": f"cells AS MATERIALIZED ({_IDX} ({_TEXT}) AS z), labels AS MATERIALIZED ({_TEXT_LABELS})",
    "ngram": f"cells AS MATERIALIZED ({_IDX} ({_PAIRS}) AS z), labels AS MATERIALIZED ({_TEXT_LABELS})",
    "basket": """cells AS MATERIALIZED (SELECT DISTINCT l_orderkey AS ex_id, l_partkey AS idx, 1.0::DOUBLE AS val FROM lineitem),
 labels AS MATERIALIZED (SELECT o_orderkey AS ex_id, CASE WHEN o_totalprice > (SELECT quantile_cont(o_totalprice, 0.5) FROM orders) THEN 1.0::DOUBLE ELSE -1.0::DOUBLE END AS label FROM orders)""",
    "cat": f"""cells AS MATERIALIZED ({_IDX} (SELECT DISTINCT ex_id, t FROM ({_CAT}) AS y) AS z),
 labels AS MATERIALIZED (SELECT l_orderkey * 8 + l_linenumber AS ex_id, max(CASE WHEN l_quantity > 25 THEN 1.0::DOUBLE ELSE -1.0::DOUBLE END) AS label FROM lineitem GROUP BY 1)""",
}
