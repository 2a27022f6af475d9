"""Lists built from a stream of events: windows, sealed segments, joins. Every query runs to the end of the input and returns what it wrote."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.bits import gamma_bits
from ..operators.lists import segments, unsegmented
from ..sources.tables import shared_dir, table

LATE = "10 minutes"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event table as a stream, with an event time that watermarks accept."""
    schema = table(spark, sf_dir, "events").schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 4).parquet(f"{sf_dir}/events.parque?")  # a pattern: a stream takes no single file
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", LATE)


def appended(df: DataFrame) -> DataFrame:
    """Runs a stream in append mode into parquet."""
    path = f"{shared_dir(df.sparkSession)}/listpack-stream-{uuid.uuid4().hex}"
    q = df.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/log").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.read.schema(df.schema).parquet(f"{path}/out")


def updated(df: DataFrame, *key: str) -> DataFrame:
    """Runs a stream in update mode; each batch overwrites its own folder, so a repeated batch changes nothing. The last row of each key counts."""
    path = f"{shared_dir(df.sparkSession)}/listpack-stream-{uuid.uuid4().hex}"

    def write(batch: DataFrame, n: int) -> None:
        batch.withColumn("batch", F.lit(n)).write.mode("overwrite").parquet(f"{path}/out/turn={n}")

    q = df.writeStream.foreachBatch(write).option("checkpointLocation", f"{path}/log").outputMode("update").trigger(availableNow=True).start()
    q.awaitTermination()
    rows = df.sparkSession.read.parquet(f"{path}/out").drop("turn")
    last = rows.groupBy(*key).agg(F.max_by(F.struct(*df.columns), "batch").alias("x"))
    return last.select("x.*")


def _span(w: str) -> list:
    return [F.date_format(f"{w}.start", "yyyy-MM-dd HH:mm:ss").alias("starts"), F.date_format(f"{w}.end", "yyyy-MM-dd HH:mm:ss").alias("ends")]


def tumbling(spark: SparkSession, sf_dir: str, width: str = "1 hour", slide: str | None = None) -> DataFrame:
    """(event_type, starts, ends, n, first_id, last_id) of the windows that the watermark has closed."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    e = events(spark, sf_dir).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.min("event_id").alias("first_id"), F.max("event_id").alias("last_id"))
    return appended(e.select("event_type", *_span("w"), "n", "first_id", "last_id"))


def sessions(spark: SparkSession, sf_dir: str, gap: str = "30 minutes") -> DataFrame:
    e = events(spark, sf_dir).groupBy(F.session_window("ts", gap).alias("w"), "event_type").agg(F.count("*").alias("n"))
    return appended(e.select("event_type", *_span("w"), "n"))


def unique(spark: SparkSession, sf_dir: str) -> DataFrame:
    return appended(events(spark, sf_dir).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"))


def sealed_segments(spark: SparkSession, sf_dir: str, size: int = 64, idle_minutes: int | None = None, stream: DataFrame | None = None) -> DataFrame:
    """(key, seg_no, n, first_id, last_id, prev_id, gaps): a user's segment is emitted when it is full; the open tail is state. A tail is sealed short when the watermark has passed
    the user's last event by idle_minutes. Ids that come late, below what is sealed, go to overflow segments of their own, numbered -1, -2, ..., which compacted() merges; an
    id that is sealed already may come again in one."""
    out = "key long, seg_no long, n int, first_id long, last_id long, prev_id long, gaps array<long>"

    def row(key: int, no: int, own: list[int], prev: int) -> tuple:
        return (key, no, len(own), own[0], own[-1], prev, [b - a for a, b in zip([prev, *own], own)])

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        count, last, late_no, tail = state.get if state.exists else (0, 0, 0, [])
        frames = [] if state.hasTimedOut else list(parts)
        ids = sorted({*tail, *(int(i) for p in frames for i in p["id"])})
        late, ids = [i for i in ids if i <= last], [i for i in ids if i > last]
        late_no -= bool(late)
        rows = [row(key[0], late_no, late, 0)] if late else []
        while len(ids) >= size or state.hasTimedOut and ids:
            own, ids = ids[:size], ids[size:]
            rows.append(row(key[0], count, own, last))
            count, last = count + 1, own[-1]
        state.update((count, last, late_no, ids))
        if idle_minutes is not None and frames:
            newest = max(p["ts"].max() for p in frames)
            state.setTimeoutTimestamp(max(int(newest.timestamp() * 1000) + idle_minutes * 60_000, state.getCurrentWatermarkMs() + 1))
        if rows:
            yield pd.DataFrame(rows, columns=["key", "seg_no", "n", "first_id", "last_id", "prev_id", "gaps"])

    keyed = (stream or events(spark, sf_dir)).select(F.col("user_id").alias("key"), (F.col("event_id") + 1).alias("id"), "ts").groupBy("key")
    timeout = GroupStateTimeout.NoTimeout if idle_minutes is None else GroupStateTimeout.EventTimeTimeout
    return appended(keyed.applyInPandasWithState(step, out, "count long, last long, late_no long, tail array<long>", "append", timeout))


def compacted(segs: DataFrame, size: int = 65_536) -> DataFrame:
    """Segments without overflow: all ids are decoded, once each, sorted and cut anew."""
    return segments(unsegmented(segs).distinct(), size)


def shuffled_events(spark: SparkSession, sf_dir: str, files: int = 4) -> DataFrame:
    """The event table as a stream of several batches whose ids are out of order: every batch holds ids below those of earlier ones."""
    path = f"{shared_dir(spark)}/listpack-late-{uuid.uuid4().hex}"
    e = table(spark, sf_dir, "events")
    for i in range(files):  # one after the other, so that their times tell them apart
        e.where(F.pmod(F.xxhash64("event_id"), F.lit(files)) == i).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def with_customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events beside the customer of the same number: stream with static table."""
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    return appended(events(spark, sf_dir).join(c, "user_id").select("event_id", "user_id", "segment"))


def pairs_within(spark: SparkSession, sf_dir: str, first: str, second: str, minutes: int = 10) -> DataFrame:
    """(a, b): events of two types of one user at most so many minutes apart, the first one first: stream with stream."""
    one = events(spark, sf_dir).where(F.col("event_type") == first).select(F.col("user_id").alias("u1"), F.col("ts").alias("t1"), F.col("event_id").alias("a"))
    two = events(spark, sf_dir).where(F.col("event_type") == second).select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("event_id").alias("b"))
    near = (F.col("u1") == F.col("u2")) & (F.col("t2") >= F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"interval {minutes} minutes"))
    return appended(one.join(two, near).select("a", "b"))


def running_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(event_type, n, bits): the running size of the ids themselves in the gamma code, a lower layer of a running rate."""
    e = events(spark, sf_dir).groupBy("event_type").agg(F.count("*").alias("n"), F.sum(gamma_bits(F.col("event_id") + 1)).cast("long").alias("bits"))
    return updated(e, "event_type")
