"""Hierarchical language identification (operator 1).

First the language family is predicted, then one-versus-one linear support vector machines separate the
languages inside the winning family. Both levels work on the same features: letter bigrams and trigrams,
hashed, square-rooted and scaled to unit length. All machines are trained here by dual coordinate descent
on a bounded sample of labelled rows (``per_language`` ids of each language, the smallest by hash, and fewer
where ``most`` ids are shared by many languages), which is the only bound; prediction covers every row and
every character.

Defined results: a null text or one without a letter is ``und`` with score 0; rows with null ``lang`` or
null ``doc_id`` are not learned from but are predicted; repeated rows get equal results; an empty training
set makes every prediction ``und``; an empty table gives an empty table; other columns pass through and
columns named like an output are replaced.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from coaccess.llm.common import append_columns, cut, kept, load, release, shielded, smallest_by_hash

#: Languages by family; a code that is not listed belongs to the family "other".
FAMILIES = {
    "germanic": ["en", "de", "nl", "sv", "da", "no", "is", "af"],
    "romance": ["fr", "es", "pt", "it", "ro", "ca", "gl"],
    "slavic": ["ru", "uk", "pl", "cs", "sk", "bg", "sr", "hr", "sl"],
    "uralic": ["fi", "et", "hu"],
    "semitic": ["ar", "he"],
    "turkic": ["tr", "az", "kk"],
}
FAMILY_OF = {code: name for name, codes in FAMILIES.items() for code in codes}
UNKNOWN = "und"
BUCKETS = 4096
FIELDS = [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType()), T.StructField("family_pred", T.StringType())]


class Featuriser:
    """Letter n-grams of a whole text as one dense vector; None when the text has no letter."""

    def __init__(self):
        is_letter = np.zeros(0x110000, bool)
        is_letter[[c for c in range(0x110000) if chr(c).isalpha()]] = True
        self.is_letter = is_letter

    def __call__(self, text: str | None) -> np.ndarray | None:
        if not text:
            return None
        codes = np.frombuffer(text.lower().encode("utf-32-le", "replace"), np.uint32)
        letters = self.is_letter[codes]
        if not letters.any():
            return None
        c = np.where(letters, codes, 32).astype(np.uint32)
        c = np.concatenate(([np.uint32(32)], c, [np.uint32(32)]))
        keep = (c[1:] != 32) | (c[:-1] != 32)
        two = c[:-1] * np.uint32(2654435761) ^ (c[1:] * np.uint32(2246822519))
        three = two[:-1] * np.uint32(3266489917) ^ (c[2:] * np.uint32(668265263))
        counts = np.bincount(two[keep] >> np.uint32(20), minlength=BUCKETS) + np.bincount(three[keep[:-1]] >> np.uint32(20), minlength=BUCKETS)
        v = np.sqrt(counts)
        return v / np.linalg.norm(v)


def linear_svm(x: np.ndarray, y: np.ndarray, c: float = 10.0, epochs: int = 12, seed: int = 7) -> np.ndarray:
    """Weights (last one: bias) of a hinge-loss machine, by dual coordinate descent; y is +1 or -1."""
    x = np.hstack([x, np.ones((len(x), 1), x.dtype)])
    w, alpha, norm, order = np.zeros(x.shape[1]), np.zeros(len(x)), np.einsum("ij,ij->i", x, x), np.random.default_rng(seed)
    for _ in range(epochs):
        for i in order.permutation(len(x)):
            new = min(max(alpha[i] - (y[i] * (x[i] @ w) - 1) / norm[i], 0.0), c)
            if new != alpha[i]:
                w += (new - alpha[i]) * y[i] * x[i]
                alpha[i] = new
    return w


@dataclass
class Tournament:
    """One-versus-one machines among ``names``: most wins, then largest sum of margins."""

    names: list[str]
    pairs: list[tuple[int, int]] = field(default_factory=list)
    weights: np.ndarray = field(default_factory=lambda: np.zeros((0, BUCKETS + 1)))

    @classmethod
    def train(cls, names: list[str], x: np.ndarray, label: np.ndarray) -> Tournament:
        pairs, found = list(combinations(range(len(names)), 2)), []
        for a, b in pairs:
            rows = (label == names[a]) | (label == names[b])
            found.append(linear_svm(x[rows], np.where(label[rows] == names[a], 1.0, -1.0)))
        return cls(names, pairs, np.array(found).reshape(len(pairs), BUCKETS + 1))

    def play(self, v: np.ndarray) -> tuple[str, float]:
        """The winner, and the logistic value of its narrowest margin (1 if it has no rival)."""
        if len(self.names) == 1:
            return self.names[0], 1.0
        margins = self.weights[:, :-1] @ v + self.weights[:, -1]
        wins, total, least = ([0] * len(self.names), [0.0] * len(self.names), [math.inf] * len(self.names))
        for (a, b), m in zip(self.pairs, margins, strict=True):
            for side, s in ((a, m), (b, -m)):
                wins[side] += s > 0
                total[side] += s
                least[side] = min(least[side], s)
        best = max(range(len(self.names)), key=lambda i: (wins[i], total[i]))
        return self.names[best], 1 / (1 + math.exp(-3 * min(max(least[best], -30), 30)))


@dataclass
class LanguageModel:
    families: Tournament
    languages: dict[str, Tournament]

    def predict(self, v: np.ndarray | None) -> tuple[str, float, str]:
        if v is None or not self.languages:
            return UNKNOWN, 0.0, UNKNOWN
        family, sure = self.families.play(v)
        language, surer = self.languages[family].play(v)
        return language, sure * surer, family


def held_out(doc_id="doc_id"):
    """Rows whose labels are never learned from."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def fit(labelled: DataFrame, per_language: int = 300, text: str = "text", lang: str = "lang", key: str = "doc_id", most: int = 6000) -> LanguageModel:
    """Learn from ``labelled``: per language the ``per_language`` ids of smallest hash, whole texts; ``most`` ids in all."""
    keys = labelled.select(F.col(key).alias("_id"), F.col(lang).alias("_lang")).where("_lang is not null and _id is not null")
    counts = cut(keys.groupBy(F.col("_lang").alias("_group")).agg(F.approx_count_distinct("_id").alias("_n")))
    each = min(per_language, max(1, most // max(1, counts.count())))
    picked = F.broadcast(smallest_by_hash(keys, "_lang", "_id", each, counts).select("_key").distinct())  # ``most`` ids at most
    rows = labelled.select(F.col(key).alias("_key"), F.col(text).alias("_text"), F.col(lang).alias("_lang")).where("_lang is not null")
    rows = rows.join(picked, "_key", "left_semi")

    def start():
        features = kept("letters", Featuriser)

        def compute(texts):
            made = [features(t) for t in texts.to_pylist()]
            return [pa.array([None if v is None else v.astype(np.float16).tobytes() for v in made], pa.binary())]

        return compute

    found = append_columns(rows, ["_text"], [T.StructField("_v", T.BinaryType())], start).select("_key", "_lang", "_v").where("_v is not null").collect()
    found.sort(key=lambda r: (r["_key"], r["_lang"]))
    if not found:
        return LanguageModel(Tournament([]), {})
    x = np.array([np.frombuffer(r["_v"], np.float16) for r in found], np.float32)
    label = np.array([r["_lang"] for r in found])
    family = np.array([FAMILY_OF.get(r["_lang"], "other") for r in found])
    names = sorted(set(family))
    inside = {f: Tournament.train(sorted(set(label[family == f])), x[family == f], label[family == f]) for f in names}
    return LanguageModel(Tournament.train(names, x, family), inside)


def identify(df: DataFrame, model: LanguageModel, text: str = "text") -> DataFrame:
    """``df`` with ``lang_pred``, ``score`` and ``family_pred`` for every whole text."""
    shipped = df.sparkSession.sparkContext.broadcast(model)

    def start():
        features, learned = kept("letters", Featuriser), shipped.value

        def compute(texts):
            found = [learned.predict(features(t)) for t in texts.to_pylist()]
            return [pa.array([f[0] for f in found], pa.string()), pa.array([float(f[1]) for f in found], pa.float64()), pa.array([f[2] for f in found], pa.string())]

        return compute

    return append_columns(df, [text], FIELDS, start)


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = fit(docs.where(~held_out()))
    found = identify(docs.select("doc_id", "text"), model)
    return found.select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "family_pred")


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str, least: float = 0.2) -> DataFrame:
    """Pipeline stage: documents without a recognised language go, all others stay as they are.

    Null, empty and letterless texts go; rows with null ids and repeated rows are judged by their text like any other; an
    empty table stays empty. Columns named like this operator's outputs are returned as they were.
    """
    release(spark)
    columns = docs.columns
    model = fit(docs.where(~held_out()))
    names = [f.name for f in FIELDS]
    mine, back = shielded(docs, names)
    found = identify(mine, model)
    found = found.where((F.col("lang_pred") != UNKNOWN) & (F.col("score") >= least)).drop(*names)
    return found.withColumnsRenamed(back).select(*columns)
