"""Line deduplication over overlapping three-line windows (operator 2), in DataFrame functions only.

Each run of three consecutive lines is hashed (96 bits). The first occurrence of each hash, by
(doc_id, position), is found by an aggregation that combines before it shuffles, so a window shared by very
many documents costs one row per task. A window that is not the first of its hash is removed; the lines that
removed windows cover are merged into ranges and cut out, in time linear in the text.

Defined results: a null text stays null and an empty one empty; texts of fewer than three lines have no window
and stay as they are; a window of blank lines never counts as repeated; rows with null ``doc_id`` stay as they
are and are nobody's first occurrence; rows that share a ``doc_id`` are one document, whose windows at equal
positions count as kept when either is; an empty table gives an empty table; other columns pass through and
columns named like an output are replaced.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coaccess.llm.common import load, release, shielded, without

WINDOW = 3
OUTPUTS = ["deduped", "n_lines", "n_removed_lines"]


def windows(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per window: ``_id, _pos, _h1, _h2``."""
    lines = docs.select(F.col(key).alias("_id"), F.split(text, "\n").alias("_lines")).where("_id is not null").where(F.size("_lines") >= WINDOW)
    each = lines.select("_id", "_lines", F.explode(F.expr(f"sequence(0, size(_lines) - {WINDOW})")).alias("_pos"))
    window = each.select("_id", "_pos", F.array_join(F.slice("_lines", F.col("_pos") + 1, WINDOW), "\n").alias("_w"))
    blank = ~F.col("_w").rlike("[^ \\t\\r\\n]")  # a hash of its own place makes it a first occurrence
    own = F.concat_ws("|", F.lit("blank"), F.col("_id"), F.col("_pos"))
    content = F.when(blank, own).otherwise(F.col("_w"))
    return window.select("_id", "_pos", F.xxhash64(content).alias("_h1"), F.hash(content).alias("_h2"))


def first_windows(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per document the sorted positions of windows that occur nowhere earlier: ``_id, _first``."""
    first = windows(docs, key, text).groupBy("_h1", "_h2").agg(F.min(F.struct("_id", "_pos")).alias("_f"))
    return first.groupBy(F.col("_f._id").alias("_id")).agg(F.sort_array(F.collect_list("_f._pos")).alias("_first"))


def dedup_lines(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with ``deduped`` (the text without later occurrences), ``n_lines`` and ``n_removed_lines``."""
    docs = without(docs, OUTPUTS)
    first = first_windows(docs, key, text)
    rows = docs.join(first, F.col(key) == F.col("_id"), "left").withColumn("_lines", F.split(text, "\n"))
    rows = rows.withColumn("_n", F.size("_lines"))
    # between two first windows a < b stand removed ones when b - a > 1; they cover the lines a+1 .. b+1
    rows = rows.withColumn("_bounds", F.expr(f"concat(array(-1), coalesce(_first, cast(array() as array<int>)), array(_n - {WINDOW - 1}))"))
    rows = rows.withColumn(
        "_gaps",
        F.expr(
            f"""case when {key} is null or {text} is null or _n < {WINDOW} then array()
            else filter(zip_with(slice(_bounds, 1, size(_bounds) - 1), slice(_bounds, 2, size(_bounds) - 1),
                                 (a, b) -> named_struct('a', a, 'b', b)), g -> g.b - g.a > 1) end"""
        ),
    )
    rows = rows.withColumn(
        "_runs",
        F.expr(
            f"""zip_with(concat(array(0), transform(_gaps, g -> g.b + {WINDOW - 1})), concat(transform(_gaps, g -> g.a), array(_n - 1)),
                     (s, e) -> named_struct('s', s, 'e', e))"""
        ),
    )
    rows = rows.withColumn("_kept", F.expr("flatten(transform(filter(_runs, r -> r.e >= r.s), r -> slice(_lines, r.s + 1, r.e - r.s + 1)))"))
    changed = F.size("_gaps") > 0
    rows = rows.withColumns(
        {
            "deduped": F.when(changed, F.array_join("_kept", "\n")).otherwise(F.col(text)),
            "n_lines": F.when(F.col(text).isNull(), F.lit(0)).otherwise(F.col("_n")).cast("long"),
            "n_removed_lines": F.when(changed, F.col("_n") - F.size("_kept")).otherwise(F.lit(0)).cast("long"),
        }
    )
    return rows.select(*docs.columns, *OUTPUTS)


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return dedup_lines(docs).select("doc_id", "n_lines", "n_removed_lines", F.md5("deduped").alias("deduped_md5"))


OP2_SQL = """
WITH d AS (SELECT doc_id, text, string_split(text, chr(10)) AS l FROM documents),
w AS (SELECT doc_id, l, unnest(range(0, len(l) - 2)) AS p FROM d WHERE len(l) >= 3),
s AS (SELECT doc_id, p, l[p+1] || chr(10) || l[p+2] || chr(10) || l[p+3] AS s FROM w),
r AS (SELECT doc_id, p, row_number() OVER (PARTITION BY s ORDER BY doc_id, p) AS n FROM s
      WHERE regexp_matches(s, '[^ \\t\\r\\n]')),
c AS (SELECT DISTINCT doc_id, p + o AS ln FROM r, (VALUES (0), (1), (2)) AS t(o) WHERE n > 1),
e AS (SELECT doc_id, ln, l[ln+1] AS line FROM (SELECT doc_id, l, unnest(range(0, len(l))) AS ln FROM d) AS x),
k AS (SELECT e.doc_id, count(*) FILTER (WHERE c.ln IS NOT NULL) AS gone,
             string_agg(e.line, chr(10) ORDER BY e.ln) FILTER (WHERE c.ln IS NULL) AS kept
      FROM e LEFT JOIN c ON e.doc_id = c.doc_id AND e.ln = c.ln GROUP BY e.doc_id)
SELECT d.doc_id, CAST(coalesce(len(d.l), 0) AS BIGINT) AS n_lines, CAST(coalesce(k.gone, 0) AS BIGINT) AS n_removed_lines,
       CASE WHEN d.text IS NULL THEN NULL ELSE md5(coalesce(k.kept, '')) END AS deduped_md5
FROM d LEFT JOIN k ON d.doc_id = k.doc_id
"""


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: repeated passages go; a document of which nothing is left goes with them.

    Null, empty and short texts and rows with null ids stay as they are; rows that share an id are one document; an empty table
    stays empty; all columns pass through, ``n_chars`` follows the text.
    """
    release(spark)
    mine, back = shielded(docs, ["deduped", "n_removed_lines"])
    found = dedup_lines(mine)
    left = found.where((F.col("n_removed_lines") == 0) | F.col("deduped").rlike("\\S"))
    new = {"text": F.col("deduped")}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.when(F.col("n_removed_lines") > 0, F.length("deduped").cast("long")).otherwise(F.col("n_chars"))
    return left.withColumns(new).select(*mine.columns).withColumnsRenamed(back).select(*docs.columns)
