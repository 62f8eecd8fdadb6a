"""Connected components of a distributed edge list, for groups of any size."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refweft.operators.closure import label_components


def components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """``(node, label)`` for each node of ``edges``; label is the least node it reaches."""
    return label_components(edges.select(F.col(a).alias("a"), F.col(b).alias("b")), (), max_rounds)
