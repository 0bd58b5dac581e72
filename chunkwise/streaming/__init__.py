"""Streaming forms of recovery and monitoring."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState

from ..plans.star import StarQuery, bound, merge, partials
from ..session import small

WORKERS = 4


def worker(df: DataFrame) -> DataFrame:
    """events read as a worker log: worker, ts, busy time."""
    return df.select("event_id", F.col("ts").cast("timestamp").alias("ts"), (F.col("user_id") % WORKERS).cast("int").alias("worker"), "event_type", F.col("value").alias("busy"))


def tumbling_share(df: DataFrame, width: str = "1 day") -> DataFrame:
    """Busy time by worker and tumbling window; the same on a stream and on a table."""
    rows = worker(df)
    rows = rows.withWatermark("ts", width) if df.isStreaming else rows
    return rows.groupBy(F.window("ts", width), "worker").agg(F.sum(F.col("busy").cast("decimal(18,6)")).alias("busy"), F.count("*").alias("n"))


def sliding_load(df: DataFrame, width: str = "2 days", slide: str = "1 day") -> DataFrame:
    rows = worker(df)
    rows = rows.withWatermark("ts", width) if df.isStreaming else rows
    return rows.groupBy(F.window("ts", width, slide), "worker").agg(F.count("*").alias("n"))


def up_sessions(df: DataFrame, gap: str = "20 minutes") -> DataFrame:
    """Periods in which a worker was heard of without a gap."""
    rows = worker(df)
    rows = rows.withWatermark("ts", gap) if df.isStreaming else rows
    return rows.groupBy(F.session_window("ts", gap), "worker").agg(F.count("*").alias("pings"))


def first_completions(df: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Duplicate completions of a chunk dropped, within the watermark on a stream."""
    return df.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["part_id", "chunk_id"]) if df.isStreaming else df.dropDuplicates(["part_id", "chunk_id"])


def resume_query(spark: SparkSession, sf_dir: str, q: StarQuery, chunks: str, checkpoint: str, out: str, files_per_batch: int = 8) -> DataFrame:
    """Chunk files as a stream: the stream's checkpoint remembers which are done, so that a second call does only what is left.

    Partial results are written by batch number, so a repeated batch overwrites its own.
    """
    schema = spark.read.parquet(chunks).schema

    def each(batch: DataFrame, number: int) -> None:
        partials(bound(batch.sparkSession, sf_dir, q, None, batch), q).write.mode("overwrite").parquet(f"{out}/batch={number}")

    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(chunks)
    stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return merge(spark.read.parquet(out).drop("batch"), q)


def with_ping_before(pings: DataFrame, width: str = "1 day") -> DataFrame:
    """(worker, ts) rows with the worker's ping before each, null for its first.

    Pings are ordered by worker and time slice; a slice's first looks at the last of the slice before, of
    which there is one row each. No task holds a worker's whole log.
    """
    seconds = int(pd.Timedelta(width).total_seconds())
    sliced = pings.withColumn("__slice", F.floor(F.unix_seconds("ts") / seconds))
    inner = sliced.withColumn("before", F.lag("ts").over(Window.partitionBy("worker", "__slice").orderBy("ts")))
    edges = sliced.groupBy("worker", "__slice").agg(F.max("ts").alias("last"))
    edges = edges.select("worker", "__slice", F.lag("last").over(Window.partitionBy("worker").orderBy("__slice")).alias("__earlier"))
    return inner.join(edges, ["worker", "__slice"]).withColumn("before", F.coalesce("before", "__earlier")).drop("__slice", "__earlier")


def heartbeats(df: DataFrame, timeout: str = "20 minutes", delay: str = "0 seconds") -> DataFrame:
    """(worker, at, change): a worker is down once it has been silent for the timeout, and up at its next ping.

    On a stream, state is one row per worker: its last ping and whether it counts as down. A silence
    that a later ping ends is seen however the stream is cut into batches; one that lasts is reported
    when the watermark passes it. On a table, silence after the last ping is not reported. Rows without
    a worker or a time say nothing and are dropped; of equal times one counts.
    """
    pings = worker(df).select("worker", "ts").where("worker is not null and ts is not null")
    if not df.isStreaming:
        late = F.col("ts") - F.col("before") >= F.expr(f"interval {timeout}")
        steps = with_ping_before(pings).where(F.col("before").isNull() | late)
        down = F.when(F.col("before").isNotNull(), F.struct((F.col("before") + F.expr(f"interval {timeout}")).alias("at"), F.lit("down").alias("change")))
        both = F.filter(F.array(down, F.struct(F.col("ts").alias("at"), F.lit("up").alias("change"))), lambda x: x.isNotNull())
        return steps.select("worker", F.explode(both).alias("x")).select("worker", "x.at", "x.change")
    wait = int(pd.Timedelta(timeout).total_seconds() * 1_000_000)

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        (last, silent), out = state.get if state.exists else (None, True), []
        if state.hasTimedOut:
            out.append((last + wait, "down"))
            state.update((last, True))
        else:
            for at in sorted({t for f in frames for t in f["micros"]}):
                if last is not None and at <= last:
                    continue
                if not silent and at - last >= wait:
                    out.append((last + wait, "down"))
                    silent = True
                if silent:
                    out.append((at, "up"))
                last, silent = at, False
            state.update((last, silent))
            if not silent:
                state.setTimeoutTimestamp(max((last + wait) // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"worker": [key[0]] * len(out), "micros": [m for m, _ in out], "change": [c for _, c in out]})

    marked = pings.withWatermark("ts", delay).select("worker", "ts", F.unix_micros("ts").alias("micros"))
    found = marked.groupBy("worker").applyInPandasWithState(run, "worker int, micros long, change string", "last long, silent boolean", "append", "EventTimeTimeout")
    return found.select("worker", F.timestamp_micros("micros").alias("at"), "change")


def with_dimension(stream: DataFrame, dim: DataFrame, on: str, key: str) -> DataFrame:
    """Stream-static star join: each batch meets the dimension, replicated while it is small; no state is kept."""
    return stream.join(small(dim), F.col(on) == F.col(key))


def split_late(stream: DataFrame, out: str, checkpoint: str, delay: str = "1 hour", time: str = "ts") -> None:
    """Write a stream's rows in folders ``kept`` and ``late`` by batch; late: over ``delay`` behind the latest time of earlier batches.

    Every batch also leaves its latest time in ``marks``, so that a repeated batch, or a restarted stream,
    decides as the first did. Rows without a time are kept.
    """

    def each(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        past = spark.read.schema("latest timestamp, batch long").parquet(f"{out}/marks").where(F.col("batch") < number).agg(F.max("latest")).first()[0] if number else None
        late = F.coalesce(F.col(time) < F.lit(past).cast("timestamp") - F.expr(f"interval {delay}"), F.lit(False))
        batch.persist()
        batch.where(~late).write.mode("overwrite").parquet(f"{out}/kept/batch={number}")
        batch.where(late).write.mode("overwrite").parquet(f"{out}/late/batch={number}")
        batch.agg(F.max(time).cast("timestamp").alias("latest")).write.mode("overwrite").parquet(f"{out}/marks/batch={number}")
        batch.unpersist()

    stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
