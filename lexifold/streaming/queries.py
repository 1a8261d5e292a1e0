"""Structured Streaming: query streams against a static dictionary, and query weights over time.

Each job runs with ``availableNow`` over the events file, so its result equals the batch result;
a watermark bounds the state, and sinks are tables in the shared folder.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.order import shared_path, written
from ..plans import blocks
from ..plans.blocks import Dictionary
from ..sources.tables import read


_COPIES: dict[tuple, str] = {}


def _folder(spark: SparkSession, table: DataFrame) -> str:
    """A stream reads folders; the events are written to one of their own, once per session."""
    key = (spark.sparkContext.applicationId, tuple(table.inputFiles()))
    if key not in _COPIES:
        path = shared_path(spark)
        table.write.parquet(path)
        _COPIES[key] = path
    return _COPIES[key]


def run(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream to its end and return what its sink holds: a table in the shared folder, nothing on the driver.

    In complete mode a batch replaces the result, in the others it is added.
    """
    out = shared_path(df.sparkSession)

    def sink(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite" if mode == "complete" else "append").parquet(out)

    df.writeStream.outputMode(mode).foreachBatch(sink).option("checkpointLocation", shared_path(df.sparkSession)).trigger(availableNow=True).start().awaitTermination()
    return df.sparkSession.read.schema(df.schema).parquet(out)


def _stream(spark: SparkSession, sf_dir: str, plan: Callable[[DataFrame], DataFrame], mode: str) -> DataFrame:
    table = read(spark, sf_dir, "events")
    events = spark.readStream.schema(table.schema).parquet(_folder(spark, table))
    # a watermark needs a timestamp with a zone; the file's plain timestamps are taken in the session's
    return run(plan(events.withColumn("ts", F.col("ts").cast("timestamp"))), mode)


def customer(user: str = "user_id"):
    return F.format_string("Customer#%09d", F.col(user))


def stream_rank(spark: SparkSession, sf_dir: str, d: Dictionary) -> DataFrame:
    """event_id, found, rank: a stream of names looked up in the compressed customer dictionary, batch by batch."""
    table = read(spark, sf_dir, "events")
    events = spark.readStream.schema(table.schema).parquet(_folder(spark, table))
    out = shared_path(spark)

    def batch(df: DataFrame, epoch: int) -> None:
        q = written(df.select(F.col("event_id").alias("qid"), customer().alias("pattern")))
        blocks.lookup(d, q).select(F.col("qid").alias("event_id"), "found", "rank").write.mode("append").parquet(out)

    events.writeStream.foreachBatch(batch).option("checkpointLocation", shared_path(spark)).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("event_id long, found boolean, rank long").parquet(out)


def stream_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    """day, s, n: queries per name and day; the weights of the next day's layout."""

    def plan(e: DataFrame) -> DataFrame:
        n = e.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), customer().alias("s")).agg(F.count("*").alias("n"))
        return n.select(F.col("window.start").cast("timestamp_ntz").alias("day"), "s", "n")

    return _stream(spark, sf_dir, plan, "complete")


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _stream(spark, sf_dir, lambda e: e.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n"), "complete")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _stream(spark, sf_dir, lambda e: e.withWatermark("ts", "1 hour").groupBy(F.window("ts", "2 days", "1 day")).agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n"), "complete")


def session(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _stream(spark, sf_dir, lambda e: e.withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "1 hour"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n"), "complete")


def dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _stream(spark, sf_dir, lambda e: e.dropDuplicates(["user_id", "event_type"]).select("user_id", "event_type"), "append")



def static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_id, c_custkey: a stream joined with a static table."""
    names = read(spark, sf_dir, "customer").select("c_custkey", "c_name")
    return _stream(spark, sf_dir, lambda e: e.select("event_id", customer().alias("c_name")).join(names, "c_name").select("event_id", "c_custkey"), "append")


def stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """first_id, next_id: all events of one user that follow each other within ten minutes, the stream joined with itself on an interval."""

    def plan(e: DataFrame) -> DataFrame:
        a = e.select(F.col("event_id").alias("first_id"), F.col("user_id").alias("u"), F.col("ts").alias("t")).withWatermark("t", "1 hour")
        b = e.select(F.col("event_id").alias("next_id"), "user_id", "ts").withWatermark("ts", "1 hour")
        return a.join(b, F.expr("u = user_id and ts > t and ts <= t + interval 10 minutes")).select("first_id", "next_id")

    return _stream(spark, sf_dir, plan, "append")


def dedup_watermark(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_id: the first of each user's events of a type within the watermark."""
    return _stream(spark, sf_dir, lambda e: e.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("event_id"), "append")


HALF_LIFE_S = 86_400.0


def decayed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """s, weight, n: counts per name that halve every day; state is two numbers per name."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(key, frames, state):
        weight, at, n = state.get if state.exists else (0.0, 0.0, 0)
        times = sorted(t for f in frames for t in f["t"])
        for t in times:
            weight = weight * 0.5 ** (max(t - at, 0.0) / HALF_LIFE_S) + 1.0 if n else 1.0
            at, n = max(t, at), n + 1
        state.update((weight, at, n))
        yield pd.DataFrame({"s": [key[0]], "weight": [round(weight, 6)], "n": [n]})

    def plan(e: DataFrame) -> DataFrame:
        rows = e.select(customer().alias("s"), F.col("ts").cast("double").alias("t"))
        return rows.groupBy("s").applyInPandasWithState(step, "s string, weight double, n long", "weight double, at double, n long", "update", GroupStateTimeout.NoTimeout)

    return _stream(spark, sf_dir, plan, "update")
