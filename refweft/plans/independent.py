"""The baseline: each pair decided on its own attributes by the same functions and thresholds, then closed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refweft.config import ATTRIBUTE_WISE, ReconConfig
from refweft.functions.scoring import real_valued
from refweft.operators import graph as G
from refweft.operators import metrics as M
from refweft.operators.closure import clusters_of, components_of_sets
from refweft.operators.propagate import KEY
from refweft.plans.reconcile import all_refs
from refweft.sources.worlds import ReferenceSet


def scored_pairs(refs: ReferenceSet, cfg: ReconConfig) -> DataFrame:
    """cls, ds, lo, hi, rv of every candidate pair, on attribute evidence alone."""
    own = cfg.with_(evidence=ATTRIBUTE_WISE)
    nodes = G.atomic_nodes(refs, own).select("*", F.lit(None).cast("long").alias("author"), F.lit(None).cast("long").alias("venue"))
    return nodes.select(*KEY, "ds", real_valued(own).alias("rv"))


def independent_pairs(refs: ReferenceSet, cfg: ReconConfig = ReconConfig()) -> DataFrame:
    return scored_pairs(refs, cfg).where(F.col("rv") >= cfg.merge_ref)


def independent(refs: ReferenceSet, cfg: ReconConfig = ReconConfig()) -> DataFrame:
    """Clusters (cls, ds, ref_id, cluster_id) of the baseline."""
    return clusters_of(all_refs(refs, cfg), independent_pairs(refs, cfg).select(*KEY))


def independent_cells(refs: ReferenceSet, cfg: ReconConfig = ReconConfig()) -> DataFrame:
    """``metrics.cells`` of the baseline on dealt references: every class is paired, closed and counted where its data sets lie."""
    out = None
    for cls in cfg.classes:
        found = components_of_sets(independent_pairs(refs, cfg.with_(classes=(cls,)))).withColumnRenamed("node", "ref_id")
        gold = refs.gold.where((F.col("cls") == cls) & F.col("ds").isNotNull() & F.col("ref_id").isNotNull())  # asked of all readers, so that they share what is dealt
        one = M.cells(gold.join(found, ["ds", "ref_id"], "left").withColumn("cluster_id", F.coalesce("label", "ref_id")))
        out = one if out is None else out.unionByName(one)
    return out
