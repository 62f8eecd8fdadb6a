"""Why two references were or were not united."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refweft.config import ReconConfig
from refweft.operators import graph as G
from refweft.plans.reconcile import Reconciliation
from refweft.sources.worlds import ReferenceSet


def explain_pair(refs: ReferenceSet, cfg: ReconConfig, result: Reconciliation, cls: str, a: int, b: int) -> DataFrame:
    """Rows (kind, detail, score): value evidence, rules, merges that touch the pair, and the blocks of both."""
    lo, hi = min(a, b), max(a, b)
    pair = (F.col("cls") == cls) & (F.col("lo") == lo) & (F.col("hi") == hi)
    names = F.create_map(*[F.lit(x) for e in G.evidence_types(cfg) if e.cls == cls for x in (e.slot, e.name)])
    values = G.atomic_evidence(refs, cfg).where(pair).groupBy("slot").agg(F.max("sim").alias("sim"))
    out = values.select(F.lit("value").alias("kind"), F.element_at(names, F.col("slot")).alias("detail"), (F.col("sim") / 1e6).alias("score"))
    rules = result.cannot_link.where(pair).select(F.lit("rule").alias("kind"), F.col("rule").alias("detail"), F.lit(None).cast("double").alias("score"))
    near = (F.col("cls") == cls) & (F.col("lo").isin(lo, hi) | F.col("hi").isin(lo, hi))
    merges = result.merge_log.where(near).select(F.lit("merge").alias("kind"), F.concat_ws(" + ", F.col("lo").cast("string"), F.col("hi").cast("string")).alias("detail"), (F.col("sim") / 1e6).alias("score"))
    own = result.clusters.where((F.col("cls") == cls) & F.col("ref_id").isin(lo, hi))
    blocks = own.select(F.lit("block").alias("kind"), F.concat_ws(" in ", F.col("ref_id").cast("string"), F.col("cluster_id").cast("string")).alias("detail"), F.lit(None).cast("double").alias("score"))
    return out.unionByName(rules).unionByName(merges).unionByName(blocks)
