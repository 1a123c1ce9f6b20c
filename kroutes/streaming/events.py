"""Edge upkeep from the event stream: windows, sessions, joins, deduplication, keyed state, edges, answers.

Each function runs a stream over the given events file to its end
(``availableNow``) and returns what it wrote. Windowed counts are updates: events later than
the watermark are dropped, state behind it is freed, and the newest update of a
window counts. Sessions cannot be updated by this engine: they are kept complete, so nothing is dropped there.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from kroutes.operators.graph import build_graph
from kroutes.operators.solver import solve
from kroutes.plans.lineage import shared_dir
from kroutes.sources.graphs import handoff_links

LATE = "10 minutes"


def stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events file as a stream with the file's own schema."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/events*.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


def to_the_end(made: DataFrame, mode: str = "append", keys: list[str] | None = None) -> DataFrame:
    """Run a stream until its input is used up; the sink and its checkpoint lie in the shared folder.

    Other modes than append write a folder a micro-batch, overwritten if the batch is repeated. ``update`` reads
    the newest row of each of ``keys``, ``complete`` the last batch.
    """
    spark = made.sparkSession
    root = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        made.writeStream.format("parquet").option("path", f"{root}/out").option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(made.schema).parquet(f"{root}/out")

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{root}/out/batch={number}")

    made.writeStream.outputMode(mode).option("checkpointLocation", f"{root}/state").foreachBatch(put).trigger(availableNow=True).start().awaitTermination()
    found = spark.read.schema(T.StructType([*made.schema.fields, T.StructField("batch", T.LongType())])).parquet(f"{root}/out")
    if mode == "complete":
        return found.where(F.col("batch") == found.agg(F.max("batch")).first()[0]).drop("batch")
    rest = [c for c in made.columns if c not in keys]
    return found.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("newest_row")).select(*keys, "newest_row.*").select(*made.columns)


def _windowed(spark: SparkSession, sf_dir: str, *size: str) -> DataFrame:
    seen = stream(spark, sf_dir).withWatermark("ts", LATE)
    made = seen.groupBy(F.window("ts", *size), "user_id").agg(F.count(F.lit(1)).alias("n"), F.max("event_id").alias("newest"))
    return to_the_end(made.select(F.unix_timestamp("window.start").alias("start_s"), "user_id", "n", "newest"), "update", ["start_s", "user_id"])


def tumbling_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _windowed(spark, sf_dir, "1 hour")


def sliding_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _windowed(spark, sf_dir, "1 hour", "15 minutes")


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    seen = stream(spark, sf_dir).withWatermark("ts", LATE)
    made = seen.groupBy(F.session_window("ts", "30 minutes").alias("s"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return to_the_end(made.select("user_id", F.unix_timestamp("s.start").alias("start_s"), "n"), "complete")


def joined(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream of events with the static customer table."""
    static = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    return to_the_end(stream(spark, sf_dir).select("event_id", "user_id").join(static, "user_id").select("event_id", "user_id", "segment"))


def first_of_kind(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first event of each kind and user."""
    made = stream(spark, sf_dir).groupBy("event_type", "user_id").agg(F.min("event_id").alias("event_id"))
    return to_the_end(made, "update", ["event_type", "user_id"])


IDLE_MS = 90 * 24 * 3600 * 1000


def latest_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Newest time and count of each user in keyed state (one row a user and update; the last update is kept).

    A user's state is freed when the watermark is IDLE_MS past the newest event.
    """
    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        last, n = state.get if state.exists else (0, 0)
        for f in frames:
            last, n = max(last, int(f["ms"].max())), n + len(f)
        state.update((last, n))
        state.setTimeoutTimestamp(last + IDLE_MS)
        yield pd.DataFrame({"user_id": [key[0]], "last_ms": [last], "n": [n]})

    rows = stream(spark, sf_dir).withWatermark("ts", LATE).select("ts", "user_id", F.unix_millis("ts").alias("ms"))
    made = rows.groupBy("user_id").applyInPandasWithState(update, "user_id long, last_ms long, n long", "last_ms long, n long", "append", GroupStateTimeout.EventTimeTimeout)
    return to_the_end(made).groupBy("user_id").agg(F.max("last_ms").alias("last_ms"), F.max("n").alias("n"))


def kept_edges(events: DataFrame, root: str) -> DataFrame:
    """Edges (src, dst, w) of a stream of events (event_id, ts, user_id): users of consecutive events, least gap in milliseconds.

    Each micro-batch writes its own edges and its last event, which the next batch starts from, so no
    link is lost between batches; a repeated batch overwrites its folder. Events are taken to arrive in order across batches.
    """
    events.writeStream.foreachBatch(lambda batch, number: _keep_links(batch, number, root)).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start().awaitTermination()
    return _links_upto(events.sparkSession, root)


def _keep_links(batch: DataFrame, number: int, root: str) -> None:
    """Write the edges and the last event of a micro-batch, which starts from the last event before it."""
    spark = batch.sparkSession
    own = batch.select("event_id", "ts", "user_id")
    if number:
        own = own.unionByName(spark.read.schema(own.schema).parquet(f"{root}/last/batch={number - 1}").select(*own.columns))
    links = handoff_links(own).where("src <> dst").groupBy("src", "dst").agg(F.min("w").alias("w"))
    links.write.mode("overwrite").parquet(f"{root}/edges/batch={number}")
    own.agg(F.max(F.struct("ts", "event_id", "user_id")).alias("m")).where("m is not null").select("m.event_id", "m.ts", "m.user_id").write.mode("overwrite").parquet(f"{root}/last/batch={number}")


def _links_upto(spark: SparkSession, root: str, number: int | None = None) -> DataFrame:
    """Edges of all micro-batches, or of those up to a number."""
    found = spark.read.schema("src long, dst long, w long, batch long").parquet(f"{root}/edges")
    return (found if number is None else found.where(F.col("batch") <= number)).groupBy("src", "dst").agg(F.min("w").alias("w"))


def streamed_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kept_edges(stream(spark, sf_dir), f"{shared_dir(spark)}/edges-{uuid.uuid4().hex}")


def answers(events: DataFrame, queries: DataFrame, categories: DataFrame, checkpoint: str, sink: str):
    """Answer a batch of queries after each micro-batch on the graph of all events so far; a batch's answers replace what it wrote before.

    The edges are kept below ``sink`` with ``-links`` behind it.
    """

    def answer(batch: DataFrame, number: int) -> None:
        _keep_links(batch, number, f"{sink}-links")
        g = build_graph(_links_upto(batch.sparkSession, f"{sink}-links", number), categories)
        solve(g, queries, "escalate_fore").write.mode("overwrite").parquet(f"{sink}/batch={number}")

    return events.writeStream.foreachBatch(answer).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def streamed_answers(spark: SparkSession, sf_dir: str, categories: DataFrame, queries: DataFrame) -> DataFrame:
    """Routes after the last micro-batch of the events file, of all its events."""
    return last_answers(stream(spark, sf_dir), queries, categories)


def last_answers(events: DataFrame, queries: DataFrame, categories: DataFrame) -> DataFrame:
    """Run ``answers`` to the stream's end; the last micro-batch's answers."""
    spark = events.sparkSession
    root = f"{shared_dir(spark)}/answers-{uuid.uuid4().hex}"
    answers(events, queries, categories, f"{root}/state", f"{root}/out").awaitTermination()
    last = spark.read.schema("batch long").parquet(f"{root}/out-links/last").agg(F.max("batch")).first()[0]
    made = "qid long, rank int, length long, hops int, dest long, path array<long>"
    return spark.createDataFrame([], made) if last is None else spark.read.schema(made).parquet(f"{root}/out/batch={last}")
