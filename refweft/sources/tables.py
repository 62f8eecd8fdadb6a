"""Readers and writers: the given tables by declared schema, user files, sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, by its declared schema (no inference pass)."""
    return spark.read.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parquet")


def stream_events(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """``events`` files of a folder as a stream; event time as a UTC timestamp."""
    from pyspark.sql import functions as F

    raw = spark.readStream.schema(SCHEMAS["events"]).option("pathGlobFilter", "events*.parquet").option("maxFilesPerTrigger", files_per_trigger).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def read_user_references(spark: SparkSession, path: str, schema: str, fmt: str = "json") -> DataFrame:
    """References a user brings as JSON lines or CSV with header."""
    if fmt not in ("json", "csv"):
        raise ValueError(f"format {fmt!r} is neither json nor csv")
    reader = spark.read.schema(schema)
    return reader.json(path) if fmt == "json" else reader.option("header", True).csv(path)


def write_by_class(df: DataFrame, path: str) -> None:
    """Parquet partitioned by class, one shuffle so that each class has few files."""
    df.repartition("cls").write.mode("overwrite").partitionBy("cls").parquet(path)


def write_statistics(df: DataFrame, path: str) -> None:
    df.coalesce(1).write.mode("overwrite").json(path)


def write_bucketed(df: DataFrame, table: str, column: str, n: int) -> None:
    """Bucketed table: later joins on ``column`` need no exchange."""
    df.write.mode("overwrite").bucketBy(n, column).sortBy(column).saveAsTable(table)
