"""Streams of messages: windows, deduplication, and references united as they arrive."""

from __future__ import annotations

import time
import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from refweft.operators.closure import connected_components
from refweft.session import materialise, shared_root
from refweft.sources.tables import SCHEMAS, load
from refweft.sources.worlds import mail_persons


def _folder(spark: SparkSession, tag: str) -> str:
    return f"{shared_root(spark)}/refweft/{tag}-{uuid.uuid4().hex}"


def file_stream(spark: SparkSession, path: str, schema: str, files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def drain(query) -> None:
    query.awaitTermination()
    if query.exception():
        raise query.exception()


def hourly_counts(stream: DataFrame, watermark: str = "2 hours") -> DataFrame:
    """Messages per user and hour; hours close ``watermark`` after the latest message."""
    return stream.withWatermark("ts", watermark).groupBy(F.window("ts", "1 hour").alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.unix_timestamp("w.start").alias("hour_start"), "user_id", "n")


def deduplicated(stream: DataFrame, watermark: str = "2 hours") -> DataFrame:
    return stream.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def interval_join(stream: DataFrame, first: str, then: str, seconds: int = 3600, watermark: str = "2 hours") -> DataFrame:
    """Stream-stream join: ``then`` within ``seconds`` after ``first`` of the same user."""
    a = stream.where(F.col("event_type") == first).select(F.col("user_id").alias("ua"), F.col("event_id").alias("first_id"), F.col("ts").alias("ta")).withWatermark("ta", watermark)
    b = stream.where(F.col("event_type") == then).select(F.col("user_id").alias("ub"), F.col("event_id").alias("then_id"), F.col("ts").alias("tb")).withWatermark("tb", watermark)
    return a.join(b, F.expr(f"ua = ub and tb >= ta and tb <= ta + interval {seconds} seconds")).select(F.col("ua").alias("user_id"), "first_id", "then_id")


def with_directory(stream: DataFrame, directory: DataFrame) -> DataFrame:
    """Stream-static join with a customer directory."""
    return stream.join(directory, stream.user_id == directory.c_custkey, "left")


def _messages(spark: SparkSession, sf_dir: str, parts: int = 4) -> tuple[str, str]:
    """The events in four files in order of time, as the source of a replay.

    The stream takes files by their time of change, so each is written after the
    one before it is complete; what came out of order would be late, and dropped.
    """
    path, schema = _folder(spark, "replay"), SCHEMAS["events"].replace("timestamp_ntz", "timestamp")
    rows = spark.read.schema(SCHEMAS["events"]).parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    at = F.unix_micros("ts")
    cuts = rows.agg(F.percentile_approx(at, [i / parts for i in range(1, parts)])).first()[0] or []
    part = sum((F.when(at > c, 1).otherwise(0) for c in cuts), F.lit(0))
    for i in range(len(cuts) + 1):
        rows.where(part == i).repartition(1).sortWithinPartitions("ts", "event_id").write.mode("append").parquet(path)
        time.sleep(1)  # file systems may keep whole seconds
    return path, schema


def replay_hourly(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hourly counts of a complete replay, in complete mode so that no hour stays open; the last batch's rows are the result."""
    path, schema = _messages(spark, sf_dir)
    sink = _folder(spark, "hourly")
    out = hourly_counts(file_stream(spark, path, schema)).writeStream.outputMode("complete")
    drain(out.foreachBatch(lambda rows, _: rows.write.mode("overwrite").parquet(sink)).option("checkpointLocation", _folder(spark, "stream")).trigger(availableNow=True).start())
    return spark.read.schema("hour_start long, user_id long, n long").parquet(sink)


def _appended(spark: SparkSession, rows: DataFrame, schema: str) -> DataFrame:
    """The rows that a stream appends until its source is used up."""
    sink = _folder(spark, "appended")
    drain(rows.writeStream.outputMode("append").format("parquet").option("checkpointLocation", _folder(spark, "stream")).trigger(availableNow=True).start(sink))
    return spark.read.schema(schema).parquet(sink)


def replay_interval_pairs(spark: SparkSession, sf_dir: str, first: str, then: str) -> DataFrame:
    path, schema = _messages(spark, sf_dir)
    return _appended(spark, interval_join(file_stream(spark, path, schema), first, then), "user_id long, first_id long, then_id long")


def replay_directory(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, schema = _messages(spark, sf_dir)
    rows = with_directory(file_stream(spark, path, schema), load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"))
    return _appended(spark, rows.select("event_id", "user_id", "c_nationkey"), "event_id long, user_id long, c_nationkey int")


def account_states(stream: DataFrame) -> DataFrame:
    """Running (user_id, messages, last_event), one row for each account a batch touches; the state is two numbers an account."""

    def step(key, frames, state):
        messages, last = state.get if state.exists else (0, -1)
        for f in frames:
            messages, last = messages + len(f), max(last, int(f["event_id"].max()))
        state.update((messages, last))
        yield pd.DataFrame({"user_id": [key[0]], "messages": [messages], "last_event": [last]})

    rows = stream.select("user_id", "event_id").groupBy("user_id")
    return rows.applyInPandasWithState(step, "user_id long, messages long, last_event long", "messages long, last_event long", "update", GroupStateTimeout.NoTimeout)


def replay_accounts(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, schema = _messages(spark, sf_dir)
    sink = _folder(spark, "accounts")

    def keep(rows: DataFrame, batch: int) -> None:
        rows.write.mode("overwrite").parquet(f"{sink}/batch={batch}")

    out = account_states(file_stream(spark, path, schema)).writeStream.outputMode("update")
    drain(out.foreachBatch(keep).option("checkpointLocation", _folder(spark, "stream")).trigger(availableNow=True).start())
    told = spark.read.schema("user_id long, messages long, last_event long, batch int").parquet(sink)
    return told.groupBy("user_id").agg(F.max("messages").alias("messages"), F.max("last_event").alias("last_event"))


def replay_late(spark: SparkSession, sf_dir: str, watermark: str = "2 days") -> DataFrame:
    """The latest message first, sent twice, then all others: counts all, and those behind the watermark, as the stream drops them.

    A batch drops by the watermark with which the batch before it ran, so the second sending lets it take effect.
    """
    rows = materialise(spark.read.schema(SCHEMAS["events"]).parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp")).select("event_id", "ts"), "events")
    last = rows.agg(F.max("ts")).first()[0]
    source = _folder(spark, "late")
    for part in (rows.where(F.col("ts") == last), rows.where(F.col("ts") == last), rows.where(F.col("ts") < last)):
        part.coalesce(1).write.mode("append").parquet(source)
    stream = spark.readStream.schema("event_id long, ts timestamp").option("maxFilesPerTrigger", 1).parquet(source)
    # deduplication keeps one row a message, so what it drops as late are messages
    q = stream.withWatermark("ts", watermark).dropDuplicates(["event_id", "ts"]).writeStream.format("noop").outputMode("append")
    q = q.option("checkpointLocation", _folder(spark, "stream")).trigger(availableNow=True).start()
    drain(q)
    dropped = sum(o["numRowsDroppedByWatermark"] for p in q.recentProgress for o in p["stateOperators"])
    return rows.agg(F.count("*").alias("messages")).withColumn("late", F.lit(dropped).cast("long"))


def replay_deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each message sent twice, kept once."""
    path, schema = _messages(spark, sf_dir)
    sink = _folder(spark, "deduplicated")
    twice = file_stream(spark, path, schema).withColumn("again", F.explode(F.array(F.lit(0), F.lit(1))))
    out = deduplicated(twice, "30 days").select("event_id", (F.col("event_id") % 7).alias("bucket"))
    drain(out.writeStream.outputMode("append").format("parquet").option("checkpointLocation", _folder(spark, "stream")).trigger(availableNow=True).start(sink))
    return spark.read.schema("event_id long, bucket long").parquet(sink)


def incremental_union(batch_pairs: DataFrame, labels: DataFrame | None) -> DataFrame:
    """New (cls, ref_id, cluster_id) after a batch of pairs: only clusters the batch touches change."""
    pairs = batch_pairs
    if labels is not None:
        old = labels.select("cls", "ref_id", "cluster_id")
        pairs = batch_pairs.select("cls", "lo", "hi").unionByName(old.select("cls", F.col("cluster_id").alias("lo"), F.col("ref_id").alias("hi")).where("lo != hi"))
    return connected_components(pairs)


def reconcile_incremental(spark: SparkSession, stream: DataFrame, state: str, checkpoint: str):
    """Unite person references of one address as they stream in.

    Each micro-batch appends its references to the state folder under its batch
    id, which makes a repeated batch harmless, and writes the labels after it:
    references meet on the address among the batch and the known ones.
    """

    def step(batch: DataFrame, batch_id: int) -> None:
        session = batch.sparkSession
        batch.select("ref_id", "email").where("email is not null").write.mode("overwrite").parquet(f"{state}/refs/batch={batch_id}")
        known = session.read.schema("ref_id long, email string, batch int").parquet(f"{state}/refs").where(F.col("batch") <= batch_id).select("ref_id", "email")
        touched = known.join(batch.select("email").distinct(), "email", "left_semi")
        first = touched.groupBy("email").agg(F.min("ref_id").alias("lo"))
        pairs = touched.join(first, "email").select(F.lit("Person").alias("cls"), "lo", F.col("ref_id").alias("hi"))
        labels = session.read.parquet(f"{state}/labels-{batch_id - 1}") if batch_id else None
        incremental_union(pairs, labels).write.mode("overwrite").parquet(f"{state}/labels-{batch_id}")

    return stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def stream_vs_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows whose label differs between the stream and the batch closure, with the counts of both; a reference alone is its own label."""
    people = materialise(mail_persons(spark, sf_dir).select("ref_id", "email"), "people")
    source, state = _folder(spark, "people"), _folder(spark, "state")
    people.repartitionByRange(3, "ref_id").write.parquet(source)
    q = reconcile_incremental(spark, file_stream(spark, source, "ref_id long, email string"), state, _folder(spark, "stream"))
    drain(q)
    last = max(p["batchId"] for p in q.recentProgress if p["numInputRows"])
    streamed = spark.read.parquet(f"{state}/labels-{last}").select("ref_id", F.col("cluster_id").alias("streamed"))
    first = people.groupBy("email").agg(F.min("ref_id").alias("batch"))
    both = people.join(first, "email").join(streamed, "ref_id", "left").withColumn("streamed", F.coalesce("streamed", "ref_id"))
    return both.agg(F.count("*").alias("refs"), F.countDistinct("batch").alias("batch_clusters"), F.countDistinct("streamed").alias("stream_clusters"), F.count_if(F.col("batch") != F.col("streamed")).alias("different"))
