"""Weights of the factor model, learnt on a small labelled sample."""

from __future__ import annotations

from pyspark.ml.classification import LogisticRegression
from pyspark.ml.feature import VectorAssembler
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from worldjoin.operators.factors import PAIR, pair_features


def sample_pairs(edges: DataFrame, truth: DataFrame, frac: float = 0.05, seed: int = 3) -> DataFrame:
    """(a, b, label) of candidate pairs with an instance in a seeded hash sample of the instances; label: same truth."""
    chosen = lambda c: F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.col(c).cast("string"))), 1, 6), 16, 10).cast("long") < int(frac * 2**24)
    pick = chosen("src") | chosen("dst")
    one = edges.where((F.col("src") < F.col("dst")) & pick).select(F.col("src").alias("a"), F.col("dst").alias("b"))
    t = truth.select("instance_id", "truth_id")
    return one.join(t.select(F.col("instance_id").alias("a"), F.col("truth_id").alias("ta")), "a").join(t.select(F.col("instance_id").alias("b"), F.col("truth_id").alias("tb")), "b").select("a", "b", (F.col("ta") == F.col("tb")).cast("double").alias("label"))


def fit(pairs: DataFrame, vecs: DataFrame, regularise: float = 0.01) -> dict[str, float]:
    """Logistic weights of the pair features; the same weight serves the mean feature of both factor types, the intercept is the affinity bias.

    Without both labels the weights are zero.
    """
    labels = {r.label for r in pairs.select("label").distinct().collect()}
    if len(labels) < 2:
        return {}
    rows = VectorAssembler(inputCols=list(PAIR), outputCol="x").transform(pair_features(pairs, vecs, ("label",)))
    model = LogisticRegression(featuresCol="x", labelCol="label", regParam=regularise, maxIter=50).fit(rows)
    weights = {f: float(w) for f, w in zip(PAIR, model.coefficients, strict=True)}
    return {f"{kind}:{f}_mean": w for kind in "ar" for f, w in weights.items()} | {"a:bias": float(model.intercept)}
