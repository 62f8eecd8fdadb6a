"""Transitive closure: components of an edge list, for groups of any size.

Least-label rounds with pointer doubling: a round is grouped minima with
map-side combining, so a node with millions of neighbours is no hot task, and a
chain closes in a logarithmic number of rounds.  One flag a round reaches the
driver; labels are cut from their lineage every round, and those of the round
before are deleted.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refweft.session import materialise, materialise_counting, release


def label_components(edges: DataFrame, by: tuple[str, ...] = (), max_rounds: int = 60) -> DataFrame:
    """``(*by, node, label)`` for each end of edges (*by, a, b); the label is the least node it reaches.

    Null ends are ignored, loops and repeated edges are harmless, no edges give
    no rows.  Raises if ``max_rounds`` do not reach a fixed point.
    """
    e = edges.select(*by, F.col("a").alias("x"), F.col("b").alias("y")).where("x is not null and y is not null")
    e = materialise(e.unionByName(e.select(*by, F.col("y").alias("x"), F.col("x").alias("y"))).distinct(), "edges")
    state = materialise(e.groupBy(*by, F.col("x").alias("node")).agg(F.least("x", F.min("y")).alias("label")), "labels")
    for _ in range(max_rounds):
        near = e.join(state.withColumnRenamed("node", "y"), [*by, "y"]).groupBy(*by, F.col("x").alias("node")).agg(F.min("label").alias("near"))
        hop = near.join(state, [*by, "node"]).select(*by, "node", F.col("label").alias("old"), F.least("label", "near").alias("label"))
        jump = state.select(*by, F.col("node").alias("label"), F.col("label").alias("root"))
        new = hop.join(jump, [*by, "label"], "left").select(*by, "node", "old", F.least("label", F.coalesce("root", "label")).alias("label"))
        new, told = materialise_counting(new, "labels", changed=F.count_if(F.col("label") != F.col("old")))
        release(state)
        state = new
        if not told["changed"]:
            release(e)
            return new.select(*by, "node", "label")
    raise RuntimeError(f"closure: no fixed point in {max_rounds} rounds")


def connected_components(pairs: DataFrame, max_rounds: int = 60) -> DataFrame:
    """``(cls, ref_id, cluster_id)`` for each end of pairs (cls, lo, hi); the id is the least member."""
    found = label_components(pairs.select("cls", F.col("lo").alias("a"), F.col("hi").alias("b")), ("cls",), max_rounds)
    return found.select("cls", F.col("node").alias("ref_id"), F.col("label").alias("cluster_id"))


def clusters_of(refs: DataFrame, pairs: DataFrame) -> DataFrame:
    """A cluster for every reference (cls, ds, ref_id), singletons included."""
    return refs.join(connected_components(pairs), ["cls", "ref_id"], "left").select("cls", "ds", "ref_id", F.coalesce("cluster_id", "ref_id").alias("cluster_id"))


def _least_labels(rows: pd.DataFrame) -> pd.DataFrame:
    """``label_components`` of the edges of one key: places in the sorted nodes stand for them, so the least place is the least node."""
    nodes, at = np.unique(rows[["a", "b"]].to_numpy(), return_inverse=True)
    a, b = at.reshape(-1, 2).T
    label = np.arange(len(nodes))
    while True:
        new = label.copy()
        np.minimum.at(new, a, label[b])
        np.minimum.at(new, b, label[a])
        new = new[new]
        if (new == label).all():
            return pd.DataFrame({"ds": rows["ds"].iloc[0], "node": nodes, "label": nodes[label]})
        label = new


def components_of_sets(pairs: DataFrame) -> DataFrame:
    """``(ds, node, label)`` for each end of pairs (ds, lo, hi) of one class, a data set at a time; data sets are bounded, and dealt ones are not shuffled."""
    e = pairs.select("ds", F.col("lo").alias("a"), F.col("hi").alias("b"))
    return e.groupBy("ds").applyInPandas(_least_labels, "ds string, node long, label long")
