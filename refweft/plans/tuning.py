"""Weights of the real-valued part, learned from pairs whose truth is known."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.ml.classification import LogisticRegression
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.linalg import Matrices
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from refweft.config import ONE, ReconConfig
from refweft.operators import graph as G
from refweft.session import materialise
from refweft.sources.worlds import ReferenceSet

SLOTS = (1, 2, 3)
SCORES = tuple(f"s{i}" for i in SLOTS)
MISSING = tuple(f"m{i}" for i in SLOTS)


@dataclass(frozen=True)
class FittedWeights:
    """Logistic weights of one class; ``score`` is a drop-in for its real-valued part."""

    cls: str
    weights: tuple[float, ...]
    intercept: float
    n_pairs: int

    def score(self) -> Column:
        z = F.lit(self.intercept)
        for w, x in zip(self.weights, _features(), strict=True):
            z = z + F.lit(w) * x
        return F.floor(ONE / (1 + F.exp(-z))).cast("long")

    def applied(self, cfg: ReconConfig) -> ReconConfig:
        own = dict(cfg.score_overrides) | {self.cls: self.score}
        return cfg.with_(score_overrides=tuple(own.items()))


def _features() -> list[Column]:
    """Scores in [0, 1], absent ones 0; then whether a side has no value to compare."""
    scores = [F.coalesce(F.col(f"x{i}"), F.lit(0)) / ONE for i in SLOTS]
    return scores + [(~F.coalesce(F.col(f"has{i}"), F.lit(False))).cast("double") for i in SLOTS]


def labelled_pairs(refs: ReferenceSet, cfg: ReconConfig, cls: str) -> DataFrame:
    """Candidate pairs of a class that gold covers on both sides, with ``same``; references without gold are left out."""
    nodes = G.atomic_nodes(refs, cfg.with_(classes=(cls,)))
    gold = refs.gold.where(F.col("cls") == cls).select("ref_id", "ent")
    left = gold.select(F.col("ref_id").alias("lo"), F.col("ent").alias("ent_lo"))
    right = gold.select(F.col("ref_id").alias("hi"), F.col("ent").alias("ent_hi"))
    return nodes.join(left, "lo").join(right, "hi").withColumn("same", (F.col("ent_lo") == F.col("ent_hi")).cast("double"))


def fit_weights(refs: ReferenceSet, cfg: ReconConfig, cls: str, max_pairs: int = 20_000) -> FittedWeights:
    """Fit on the ``max_pairs`` labelled pairs least by hash, the same at every run.

    Score weights are kept at zero or above, so that more similarity never lowers
    a pair's score and propagation still ends.  Raises if gold shows one label only.
    """
    rows = labelled_pairs(refs, cfg, cls).orderBy(F.xxhash64("lo", "hi"), "lo", "hi").limit(max_pairs)
    named = [x.alias(n) for x, n in zip(_features(), SCORES + MISSING, strict=True)]
    rows = materialise(rows.select("same", *named), "labelled")
    n, positive = rows.agg(F.count("*"), F.sum("same")).first()
    if not n or positive in (0, n):
        raise ValueError(f"{cls}: {n} labelled pairs, all alike; weights need both kinds")
    least = [0.0] * len(SCORES) + [float("-inf")] * len(MISSING)
    model = LogisticRegression(
        labelCol="same",
        standardization=False,
        maxIter=50,
        lowerBoundsOnCoefficients=Matrices.dense(1, len(least), least),
    ).fit(VectorAssembler(inputCols=[*SCORES, *MISSING], outputCol="features").transform(rows))
    return FittedWeights(cls, tuple(float(w) for w in model.coefficients), float(model.intercept), int(n))
