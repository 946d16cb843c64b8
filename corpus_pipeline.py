"""Five corpus stages in a row, each on all that the one before has kept.

A stage takes (spark, docs, sf_dir) and returns a DataFrame; ``run`` writes each result as Parquet in the shared
folder and reads it back as the next stage's input. All but the last return the columns of ``documents``.

Every stage takes nulls in any column, empty and very long texts, repeated rows and ids, an empty table and further columns;
what becomes of them stands in the stage's docstring. Null and letterless texts go in the first stage, documents that are
near copies go in the third, and the fourth repeats or drops documents by their rate, so that ids may repeat in the result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from coaccess.llm.bpe import round_trip
from coaccess.llm.common import load, release, written
from coaccess.llm.langid import language_stage
from coaccess.llm.line_dedup import line_stage
from coaccess.llm.mixing import mixing_stage
from coaccess.llm.ngram_join import near_copy_stage


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The surviving texts as token ids, with digests that prove the round trip; a null text counts as empty, repeated rows stay."""
    release(spark)
    return round_trip(docs.select("doc_id", "lang", "source", "text"), with_ids=True).drop("text")


STAGES = [
    ("language_id", language_stage),
    ("line_dedup", line_stage),
    ("ngram_jaccard_join", near_copy_stage),
    ("mixing", mixing_stage),
    ("bpe_encoding", encoding_stage),
]

#: The classifiers and the token ids are beyond SQL; tests hold the stages against brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), name)
    return docs
