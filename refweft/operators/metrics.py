"""Accuracy and cost measures, by counts of (cluster, entity) cells; no pair is ever listed."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _pairs(n: Column) -> Column:
    return n * (n - 1) / 2


def cells(rows: DataFrame) -> DataFrame:
    """(cls, ds, source, cluster_id, ent, n): how many references of each source are of an entity and in a cluster."""
    return rows.groupBy("cls", "ds", "source", "cluster_id", "ent").agg(F.count("*").alias("n"))


def accuracy(clusters: DataFrame, gold: DataFrame, by: tuple[str, ...] = ("cls",)) -> DataFrame:
    """Pairwise precision, recall, F, partitions, entities and entities with false positives per group.

    No predicted (gold) pair gives precision (recall) 1; F is 0 if both are 0.
    """
    return accuracy_of_cells(clusters.join(gold, ["cls", "ds", "ref_id"]).withColumn("n", F.lit(1).cast("long")), by)


def accuracy_of_cells(rows: DataFrame, by: tuple[str, ...] = ("cls",)) -> DataFrame:
    """``accuracy`` of ``cells``, with the columns ``by``."""
    by = list(by)
    cell = rows.groupBy(*{*by, "cls", "ds"}, "cluster_id", "ent").agg(F.sum("n").alias("n"))
    keys = sorted({*by, "cls", "ds"})
    block = cell.groupBy(*keys, "cluster_id").agg(F.sum("n").alias("n"), F.count("*").alias("ents"))
    entity = cell.groupBy(*keys, "ent").agg(F.sum("n").alias("n"))
    mixed = cell.join(block.where("ents > 1").select(*keys, "cluster_id"), [*keys, "cluster_id"]).select(*keys, "ent").distinct()
    parts = [
        cell.groupBy(*by).agg(F.sum(_pairs(F.col("n"))).alias("hit"), F.sum("n").alias("refs")),
        block.groupBy(*by).agg(F.sum(_pairs(F.col("n"))).alias("predicted"), F.count("*").alias("partitions")),
        entity.groupBy(*by).agg(F.sum(_pairs(F.col("n"))).alias("actual"), F.count("*").alias("entities")),
    ]
    out = parts[0].join(parts[1], by).join(parts[2], by)
    out = out.join(mixed.groupBy(*by).agg(F.count("*").alias("false_positive_entities")), by, "left").fillna(0, ["false_positive_entities"])
    return _measures(out, by)


def accuracy_of_sums(rows: DataFrame, by: tuple[str, ...] = ("cls",)) -> DataFrame:
    """``accuracy`` of ``local.sums_of``: nothing spans data sets or classes, so they add up."""
    total = [F.sum(c).alias(c) for c in ("hit", "refs", "predicted", "partitions", "actual", "entities", "false_positive_entities")]
    return _measures(rows.groupBy(*by).agg(*total), list(by))


def _measures(out: DataFrame, by: list[str]) -> DataFrame:
    p = F.when(F.col("predicted") > 0, F.col("hit") / F.col("predicted")).otherwise(1.0)
    r = F.when(F.col("actual") > 0, F.col("hit") / F.col("actual")).otherwise(1.0)
    f = F.when(p + r > 0, 2 * p * r / (p + r)).otherwise(0.0)
    return out.select(*by, "refs", "entities", "partitions", "false_positive_entities", F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(f, 6).alias("f_measure"))


def macro_average(measures: DataFrame, by: tuple[str, ...]) -> DataFrame:
    """Means of precision and recall over data sets, and F of the means."""
    p, r = F.avg("precision"), F.avg("recall")
    return measures.groupBy(*by).agg(F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(2 * p * r / (p + r), 6).alias("f_measure"))


def gap_reduction(p0: Column, p1: Column, entities: Column) -> Column:
    """Share of the surplus partitions that went, in per cent."""
    return F.when(p0 != entities, F.round(100.0 * (p0 - p1) / (p0 - entities), 2))


def gap_factor(pa: Column, pb: Column, entities: Column) -> Column:
    return F.when(pb != entities, F.round((pa - entities) / (pb - entities), 2))


def entity_breakdown(clusters: DataFrame, gold: DataFrame) -> DataFrame:
    """Per entity: references, the blocks they are in, and the share in its largest block."""
    cell = clusters.join(gold, ["cls", "ds", "ref_id"]).groupBy("cls", "ds", "ent", "cluster_id").agg(F.count("*").alias("n"))
    return cell.groupBy("cls", "ds", "ent").agg(F.sum("n").alias("refs"), F.count("*").alias("blocks"), F.round(F.max("n") / F.sum("n"), 6).alias("largest_share"))


def residual_conflicts(clusters: DataFrame, non_merge: DataFrame) -> DataFrame:
    """Non-merge pairs that ended in one block."""
    c = clusters.select("cls", "ref_id", "cluster_id")
    lo = c.select("cls", F.col("ref_id").alias("lo"), F.col("cluster_id").alias("ca"))
    hi = c.select("cls", F.col("ref_id").alias("hi"), F.col("cluster_id").alias("cb"))
    return non_merge.join(lo, ["cls", "lo"]).join(hi, ["cls", "hi"]).where("ca = cb").select("cls", "lo", "hi", "rule", F.col("ca").alias("cluster_id"))


def blocking_quality(candidates: DataFrame, gold: DataFrame) -> DataFrame:
    """Share of the gold pairs that blocking keeps, and of all pairs that it drops, per class and data set."""
    lo = gold.select("cls", "ds", F.col("ref_id").alias("lo"), F.col("ent").alias("ea"))
    hi = gold.select("cls", "ds", F.col("ref_id").alias("hi"), F.col("ent").alias("eb"))
    kept = candidates.join(lo, ["cls", "ds", "lo"]).join(hi, ["cls", "ds", "hi"]).groupBy("cls", "ds").agg(F.count("*").alias("candidates"), F.count_if(F.col("ea") == F.col("eb")).alias("gold_kept"))
    return blocking_quality_of_counts(kept, gold)


def blocking_quality_of_counts(kept: DataFrame, gold: DataFrame) -> DataFrame:
    """``blocking_quality`` from the candidates and gold pairs kept (cls, ds, candidates, gold_kept)."""
    pairs = gold.groupBy("cls", "ds", "ent").agg(F.count("*").alias("n")).groupBy("cls", "ds").agg(F.sum(_pairs(F.col("n"))).cast("long").alias("gold_pairs"), F.sum("n").alias("refs"))
    return blocking_quality_of_sums(pairs.join(kept, ["cls", "ds"], "left").fillna(0, ["candidates", "gold_kept"]))


def blocking_quality_of_sums(out: DataFrame) -> DataFrame:
    """``blocking_quality`` from cls, ds, refs, gold_pairs, candidates and gold_kept."""
    return out.select("cls", "ds", "refs", "candidates", "gold_pairs", "gold_kept", F.round(F.col("gold_kept") / F.col("gold_pairs"), 6).alias("recall"), F.round(1 - F.col("candidates") / _pairs(F.col("refs")), 6).alias("reduction"))
