"""Byte-level BPE encoding and decoding of whole texts (operator 3).

Words are encoded along a prefix-sharing trie (``trie.MergeTrie``), token for token as the merge order of
the vocabulary demands; special tokens are recognised as the tokenizers library does by default.

Defined results: a null text counts as empty; an empty text has no tokens; null ids decode to the empty
text, ids outside the vocabulary add nothing; repeated rows get equal results; an empty table gives an empty
table; all other columns pass through, and columns named like an output are replaced.
"""

from __future__ import annotations

import hashlib
from itertools import chain
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from coaccess.llm.common import append_columns, kept, load
from coaccess.llm.trie import MergeTrie, Vocabulary, WordCache

DIGESTS = [T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())]
IDS = [T.StructField("ids", T.ArrayType(T.IntegerType(), False))]


def default_vocabulary() -> str:
    from coaccess import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class Codec:
    """``encode(texts) -> lists of ids`` and ``decode(ids) -> text`` of one vocabulary."""

    def __init__(self, spec: str):
        self.vocabulary = Vocabulary(spec)
        self.split = self.vocabulary.splitter()
        self.cache = WordCache(MergeTrie(self.vocabulary), lambda word: word)
        self.bytes_of = self.vocabulary.bytes_of
        self.text_of = {i: str(i) for i in self.bytes_of}

    def encode(self, texts: list[str | None]) -> list[list[int]]:
        words = [self.split(t or "") for t in texts]
        ids = self.cache.look_up(words).__getitem__
        return [list(chain.from_iterable(map(ids, w))) for w in words]

    def decode(self, ids) -> str:
        try:
            raw = b"".join(map(self.bytes_of.__getitem__, ids))
        except KeyError:
            raw = b"".join(self.bytes_of.get(i, b"") for i in ids)
        return raw.decode("utf-8", "replace")

    def listed(self, ids: list[int]) -> str:
        return ",".join(map(self.text_of.__getitem__, ids))


def codec_for(spec: str) -> Codec:
    """The worker's codec of this vocabulary; it and its known words outlive a task."""
    return kept(("bpe", hash(spec)), lambda: Codec(spec))


def _shipped(df: DataFrame, path: str | None):
    return df.sparkSession.sparkContext.broadcast(Path(path or default_vocabulary()).read_text())


def _ids_array(lists: list[list[int]]) -> pa.Array:
    offsets = np.zeros(len(lists) + 1, np.int32)
    np.cumsum([len(x) for x in lists], out=offsets[1:])
    flat = np.fromiter(chain.from_iterable(lists), np.int32, count=int(offsets[-1]))
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat))


def encode(df: DataFrame, path: str | None = None, text: str = "text") -> DataFrame:
    """``df`` with the token ids of ``text`` as ``ids array<int>``."""
    spec = _shipped(df, path)

    def start():
        codec = codec_for(spec.value)
        return lambda texts: [_ids_array(codec.encode(texts.to_pylist()))]

    return append_columns(df, [text], IDS, start)


def decode(df: DataFrame, path: str | None = None, ids: str = "ids") -> DataFrame:
    """``df`` with the text of ``ids`` as ``decoded``; special tokens are kept."""
    spec = _shipped(df, path)

    def start():
        codec = codec_for(spec.value)
        return lambda column: [pa.array([codec.decode(x or ()) for x in column.to_pylist()], pa.string())]

    return append_columns(df, [ids], [T.StructField("decoded", T.StringType())], start)


def round_trip(df: DataFrame, path: str | None = None, text: str = "text", with_ids: bool = False) -> DataFrame:
    """``df`` with count and digests of the ids and of the text decoded from them, in one pass."""
    spec = _shipped(df, path)

    def start():
        codec = codec_for(spec.value)
        digest = lambda s: hashlib.sha256(s.encode()).hexdigest()

        def compute(texts):
            ids = codec.encode(texts.to_pylist())
            made = [
                pa.array([len(x) for x in ids], pa.int64()),
                pa.array([digest(codec.listed(x)) for x in ids], pa.string()),
                pa.array([digest(codec.decode(x)) for x in ids], pa.string()),
            ]
            return made + [_ids_array(ids)] * with_ids

        return compute

    return append_columns(df, [text], DIGESTS + IDS * with_ids, start)


def op3_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return round_trip(docs).drop("text")
