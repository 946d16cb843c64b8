"""Mixing to target token totals under soft domain membership (operator 7), in DataFrame functions only.

A classifier learned from the labelled table gives each document a posterior over domains. Document rates
r >= 0 are then fitted so that the expected token totals E_k = sum r * n_tokens * p_k meet targets T_k: projected
gradient on the whitened least squares (E - T)' A^-1 (E - T) with A = sum n_tokens * p p', scaled by document
length, whose step bound is 1. A step is r <- max(0, r - p.g) with g = A^-1 (E - T), so a rate is a fold over
the short history of the vectors g: the driver holds K numbers a step, a step is one aggregation, and no rate
is ever stored or joined.

The only bound is ``per_domain`` labelled rows of each domain to learn from (smallest hash of the id first; the
classes are weighted back to their true counts). Posteriors, totals and rates cover every document.

Defined results: a null text has no tokens and gets the posterior of an empty one; label rows with null id or
nulls that leave no domain are not learned from, of repeated label rows the alphabetically last domain counts;
without labels there is one domain, ``unlabelled``; repeated documents count each time and get equal rates;
documents with null id get rates like others; an empty table gives an empty table; other columns pass through
and columns named like an output are replaced.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.ml.classification import LogisticRegression, LogisticRegressionModel
from pyspark.ml.feature import HashingTF
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from coaccess.llm.common import cut, load, release, shielded, smallest_by_hash, without, written

#: How much of its natural token total each domain shall have; 1 where nothing is named.
SHARES = {"toxic": 0.1}
FEATURES = 1 << 14


def label_domains(labels: DataFrame) -> DataFrame:
    """``doc_id, domain`` of the labelled table: toxic, else good or poor by quality."""
    domain = F.when(F.col("toxic") == 1, "toxic").when(F.col("quality") == 1, "good").when(F.col("quality") == 0, "poor")
    return labels.select("doc_id", domain.alias("domain"))


def tokens(text: str = "text") -> Column:
    """Words and runs of marks, lower case; may begin or end with an empty string."""
    return F.split(F.regexp_replace(F.lower(F.coalesce(F.col(text), F.lit(""))), r"([^\p{L}\s]+)", " $1 "), r"\s+")


def with_features(docs: DataFrame, text: str = "text") -> DataFrame:
    docs = docs.withColumn("_tokens", tokens(text))
    empty = sum(F.when(F.element_at("_tokens", i) == "", 1).otherwise(0) for i in (1, -1))
    docs = docs.withColumn("n_tokens", F.greatest(F.lit(0), F.size("_tokens") - empty).cast("long"))
    return HashingTF(numFeatures=FEATURES, binary=True, inputCol="_tokens", outputCol="_features").transform(docs).drop("_tokens")


@dataclass
class DomainModel:
    names: list[str]
    classifier: LogisticRegressionModel | None

    def outputs(self) -> list[str]:
        return ["n_tokens", *[f"p_{n}" for n in self.names], "_tokens", "_features", "rawPrediction", "probability", "prediction"]

    def posteriors(self, docs: DataFrame, text: str = "text") -> DataFrame:
        """``docs`` with ``n_tokens`` and one column ``p_<domain>`` for each domain."""
        docs = without(docs, self.outputs())
        rows = with_features(docs, text)
        if self.classifier is None:
            return rows.select(*docs.columns, "n_tokens", F.lit(1.0).alias(f"p_{self.names[0]}"))
        rows = self.classifier.transform(rows).withColumn("_p", vector_to_array("probability"))
        return rows.select(*docs.columns, "n_tokens", *[F.col("_p")[i].alias(f"p_{n}") for i, n in enumerate(self.names)])


def learn_domains(docs: DataFrame, labelled: DataFrame, per_domain: int = 3000, key: str = "doc_id") -> DomainModel:
    """Sparse multinomial logistic regression on hashed token presence, from ``labelled`` (doc_id, domain)."""
    known = labelled.where("doc_id is not null and domain is not null").groupBy("doc_id").agg(F.max("domain").alias("domain"))
    known = cut(known.join(docs.select(F.col(key).alias("doc_id")).distinct(), "doc_id", "left_semi"))
    counts = {r["domain"]: r["count"] for r in known.groupBy("domain").count().collect()}
    names = sorted(counts)
    if len(names) < 2:
        return DomainModel(names or ["unlabelled"], None)
    exact = docs.sparkSession.createDataFrame(list(counts.items()), "_group string, _n long")
    some = smallest_by_hash(known, "domain", "doc_id", per_domain, exact).select(F.col("_key").alias("doc_id"), F.col("_group").alias("domain"))
    numbers = F.create_map(*[F.lit(x) for i, n in enumerate(names) for x in (n, float(i))])
    weights = F.create_map(*[F.lit(x) for n in names for x in (n, counts[n] / min(counts[n], per_domain))])
    some = some.select(F.col("doc_id").alias("_key"), numbers[F.col("domain")].alias("label"), weights[F.col("domain")].alias("weight"))
    rows = docs.join(F.broadcast(some), F.col(key) == F.col("_key"))  # bounded by per_domain rows of each domain
    rows = cut(with_features(rows.select("text", "label", "weight")).select("_features", "label", "weight"))
    learner = LogisticRegression(featuresCol="_features", labelCol="label", weightCol="weight", regParam=0.001, elasticNetParam=1.0, maxIter=50, family="multinomial")
    return DomainModel(names, learner.fit(rows))


@dataclass
class Mixture:
    """Targets, what was reached, and the gradient vectors whose fold gives a rate."""

    names: list[str]
    natural: np.ndarray
    target: np.ndarray
    reached: np.ndarray
    history: list[np.ndarray]

    def totals(self) -> list[Column]:
        """``target_<domain>`` and ``reached_<domain>``: a fit that ends short of its targets shows."""
        return [F.lit(float(x)).alias(f"{what}_{n}") for what, values in (("target", self.target), ("reached", self.reached)) for n, x in zip(self.names, values, strict=True)]

    def rate(self) -> Column:
        r = F.lit(1.0)
        for g in self.history:
            r = F.greatest(F.lit(0.0), r - sum(F.col(f"p_{n}") * F.lit(float(x)) for n, x in zip(self.names, g, strict=True)))
        return r


def fit_rates(posteriors: DataFrame, names: list[str], target: dict[str, float] | None = None, shares: dict[str, float] | None = None, steps: int = 30, tolerance: float = 1e-6) -> Mixture:
    """Rates for ``target`` token totals by domain, or for ``shares`` of the natural totals.

    The whitening matrix is that of the documents whose rate is above zero, as the others do not answer to a step; where
    such a step overshoots, the matrix of all documents is used, whose step is always safe.
    """
    p, n = [F.col(f"p_{x}") for x in names], F.col("n_tokens")
    k = len(names)
    upper = [(i, j) for i in range(k) for j in range(i, k)]

    def totals(rate: Column) -> tuple[np.ndarray, np.ndarray]:
        active = F.when(rate > 0, n).otherwise(0)
        sums = posteriors.agg(*[F.sum(rate * n * q) for q in p], *[F.sum(active * p[i] * p[j]) for i, j in upper]).first()
        values, a = [float(x or 0) for x in sums], np.zeros((k, k))
        for (i, j), x in zip(upper, values[k:], strict=True):
            a[i, j] = a[j, i] = x
        return np.array(values[:k]), a

    natural, everyone = totals(F.lit(1.0))
    shares = SHARES if shares is None else shares
    wanted = np.array([target[x] for x in names]) if target is not None else natural * [shares.get(x, 1.0) for x in names]
    scale = np.maximum(wanted, 1e-9 * max(1.0, wanted.sum()))
    found, active, error = Mixture(names, natural, wanted, natural.copy(), []), everyone, np.inf
    while len(found.history) < steps:
        now = float(np.max(np.abs(found.reached - wanted) / scale))
        if now <= tolerance:
            break
        whiten = np.linalg.pinv(active if now < error else everyone)
        error = now
        found.history.append(whiten @ (found.reached - wanted))
        found.reached, active = totals(found.rate())
    return found


def copies(rate: Column, key: str = "doc_id", seed: int = 42) -> Column:
    """Whole copies of a document: its rate rounded up or down by a hash of its id, right in expectation."""
    u = F.pmod(F.xxhash64(F.col(key), F.lit(seed)), F.lit(1 << 40)) / F.lit(float(1 << 40))
    return F.floor(rate + u).cast("long")


def plan_mixture(docs: DataFrame, labels: DataFrame, **options) -> tuple[DomainModel, Mixture, DataFrame]:
    """Model, fitted mixture, and the checkpointed posteriors (without texts) that it was fitted on."""
    model = learn_domains(docs, label_domains(labels))
    slim = [c for c in docs.columns if c in ("doc_id", "source")]
    rows = cut(model.posteriors(docs.select(*slim, "text")).drop("text"))
    return model, fit_rates(rows, model.names, **options), rows


def op7_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, mixture, rows = plan_mixture(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))
    out = rows.withColumn("rate", mixture.rate())
    return out.withColumn("copies", copies(F.col("rate"))).select("*", *mixture.totals())


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: every document as often as its rate says.

    So ids repeat in the result by design. Null and empty texts have no tokens and keep their rate; repeated rows and rows with
    null ids count like others; without labels every rate is 1; an empty table stays empty; other columns pass through.
    """
    release(spark)
    model = learn_domains(docs, label_domains(load(spark, sf_dir, "labels")))
    mine, back = shielded(docs, [*model.outputs(), "_copies", "_copy"])
    rows = written(model.posteriors(mine), "posteriors")  # the classifier runs once for each document
    mixture = fit_rates(rows, model.names)
    rows = rows.withColumn("_copies", copies(mixture.rate()).cast("int")).where(F.col("_copies") > 0)
    once = rows.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_copies"))))
    return once.select(*mine.columns).withColumnsRenamed(back).select(*docs.columns)
