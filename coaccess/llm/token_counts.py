"""Unigram token counts of whole texts by trie-shared dynamic programming (operator 8).

Each chunk's distinct pre-tokens go into a trie; the forward score of a prefix is computed once and the
count at a word's last node is stored, so a document's count is a sum of look-ups.

Defined results: a null or empty text has 0 pre-tokens and 0 tokens; special tokens count as one; repeated
rows get equal counts; an empty table gives an empty table; other columns pass through, and columns named
like an output are replaced.
"""

from __future__ import annotations

from pathlib import Path

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from coaccess.llm.bpe import default_vocabulary
from coaccess.llm.common import append_columns, kept, load
from coaccess.llm.trie import UnigramTrie, Vocabulary, WordCache

FIELDS = [T.StructField("n_pretokens", T.LongType()), T.StructField("n_tokens", T.LongType())]


class Counter:
    """Counts of one vocabulary, with the words that it knows so far."""

    def __init__(self, spec: str, shift: float):
        vocabulary = Vocabulary(spec)
        self.split, self.cache = vocabulary.splitter(), WordCache(UnigramTrie(vocabulary, shift), lambda word: 1)

    def __call__(self, texts: list[str | None]) -> tuple[list[int], list[int]]:
        words = [self.split(t or "") for t in texts]
        count = self.cache.look_up(words).__getitem__
        return [len(w) for w in words], [sum(map(count, w)) for w in words]


def counter_for(spec: str, shift: float) -> Counter:
    """The worker's counter; it and its known words outlive a task."""
    return kept(("unigram", hash(spec), shift), lambda: Counter(spec, shift))


def count_tokens(df: DataFrame, path: str | None = None, text: str = "text", shift: float = 2.7) -> DataFrame:
    """``df`` with ``n_pretokens`` and ``n_tokens`` of ``text`` under the vocabulary at ``path``."""
    spec = df.sparkSession.sparkContext.broadcast(Path(path or default_vocabulary()).read_text())

    def start():
        counter = counter_for(spec.value, shift)

        def compute(texts):
            return [pa.array(c, pa.int64()) for c in counter(texts.to_pylist())]

        return compute

    return append_columns(df, [text], FIELDS, start)


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return count_tokens(docs).drop("text")
