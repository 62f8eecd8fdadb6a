"""Lineage cuts in the shared folder."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession


def shared_root(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``.

    Only a session in local mode that has none (tests, notebooks) gets a
    temporary folder of this machine; a cluster without the setting is refused,
    since executors could not see each other's files.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return "file://" + os.path.join(tempfile.gettempdir(), "refweft_shared")


def new_dir(spark: SparkSession, tag: str) -> str:
    """A path of its own below the shared folder; nothing is created yet."""
    return f"{shared_root(spark)}/refweft/{tag}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` once to the shared folder and read it back.

    This cuts the lineage like a reliable checkpoint, survives lost executors,
    and is columnar and compressed, so later steps prune its columns.
    """
    spark = df.sparkSession
    path = new_dir(spark, tag)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.stored_at = path
    return out


def materialise_counting(df: DataFrame, tag: str, **counts: Column) -> tuple[DataFrame, dict[str, int]]:
    """``materialise``, with aggregates taken while writing, so that counting needs no job of its own."""
    seen = Observation()
    out = materialise(df.observe(seen, *[c.alias(n) for n, c in counts.items()]), tag)
    return out, {n: v or 0 for n, v in seen.get.items()}


def remove(spark: SparkSession, path: str) -> None:
    """Delete a file or folder of the shared folder; it may be gone already."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(at, True)


def release(*frames: DataFrame) -> None:
    """Delete what ``materialise`` wrote for frames that nothing reads any more."""
    for df in frames:
        if path := getattr(df, "stored_at", None):
            remove(df.sparkSession, path)
