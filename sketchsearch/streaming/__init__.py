"""Streams of events, elements and sketches, by Structured Streaming."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources import shared_dir

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """Event files as a stream, ts as an instant (the session's time zone must be the files').

    A path that ends in .parquet is taken as a pattern, so that it may be one file.
    """
    path = f"{path}*" if path.endswith(".parquet") else path
    rows = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(stream: DataFrame, width: str = "1 day", late: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def sliding(stream: DataFrame, width: str = "1 day", step: str = "6 hours", late: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", width, step).alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def sessions(stream: DataFrame, gap: str = "12 hours", late: str = "1 day") -> DataFrame:
    """Events of each user without a pause of `gap`: a graph segment's extent."""
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def distinct_events(stream: DataFrame, late: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def purchases_after(left: DataFrame, right: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Clicks joined with the same user's purchases in the time after them: an interval join of two streams."""
    a = left.where("event_type = 'click'").select(F.col("user_id"), F.col("event_id").alias("click_id"), F.col("ts").alias("click_ts")).withWatermark("click_ts", late)
    b = right.where("event_type = 'purchase'").select(F.col("user_id").alias("p_user"), F.col("event_id").alias("purchase_id"), F.col("ts").alias("purchase_ts")).withWatermark("purchase_ts", late)
    return a.join(b, F.expr(f"user_id = p_user AND purchase_ts >= click_ts AND purchase_ts <= click_ts + INTERVAL {within}")).drop("p_user")


def open_sessions(stream: DataFrame, gap_seconds: int = 12 * 3600, late: str = "1 day") -> DataFrame:
    """(user_id, first_ts, last_ts, n): sessions closed by a timer, kept as state for each user until then."""
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        closed = []
        current = list(state.get) if state.exists else None  # first, last, n in microseconds
        if state.hasTimedOut:
            if current:
                closed.append((key[0], current[0], current[1], current[2]))
            state.remove()
        else:
            times = sorted(t for b in batches for t in b["us"])
            for t in times:
                if current is not None and t - current[1] < gap_seconds * 1_000_000:
                    current = [current[0], max(current[1], t), current[2] + 1]
                else:
                    if current is not None:
                        closed.append((key[0], *current))
                    current = [t, t, 1]
            state.update(tuple(current))
            floor = state.getCurrentWatermarkMs() + 1
            state.setTimeoutTimestamp(max(floor, current[1] // 1000 + gap_seconds * 1000))
        yield pd.DataFrame(closed, columns=["user_id", "first_us", "last_us", "n"]).astype("int64")

    timed = stream.withWatermark("ts", late).select("user_id", "ts", F.unix_micros("ts").alias("us"))
    return timed.groupBy("user_id").applyInPandasWithState(step, "user_id long, first_us long, last_us long, n long", "first_us long, last_us long, n long", "append", GroupStateTimeout.EventTimeTimeout)


def run(stream: DataFrame, mode: str = "append", checkpoint: str | None = None, path: str | None = None) -> DataFrame:
    """Run a stream over all that is there and return what it gave.

    Every micro-batch is written under its number, so a retried batch replaces its own
    rows; in complete mode the last batch is the result. Given a checkpoint and a
    path, a later call goes on where this one ended.
    """
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    out, state = path or f"{base}/out", checkpoint or f"{base}/state"

    def keep(batch: DataFrame, number: int) -> None:
        target = out if mode == "complete" else f"{out}/batch={number}"
        batch.write.mode("overwrite").parquet(target)

    stream.writeStream.outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True).foreachBatch(keep).start().awaitTermination()
    got = spark.read.schema(stream.schema).parquet(out)
    return got.select(*stream.columns)


def grow_index(stream: DataFrame, append, checkpoint: str) -> None:
    """New elements into an index: `append` gets each micro-batch once, by its number (see plans.search.append)."""
    stream.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(append).start().awaitTermination()


def search_stream(sketches: DataFrame, search, checkpoint: str) -> None:
    """A stream of query vertices against a static index: `search` ranks each micro-batch."""
    sketches.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(search).start().awaitTermination()


def late_rows(spark: SparkSession, early: DataFrame, late: DataFrame, allowed: str = "1 day") -> DataFrame:
    """(kept, dropped): events in two files, `early` first; what of `late` lies behind the watermark by then is dropped, and counted by the stream's own progress."""
    base = f"{shared_dir(spark)}/late-{uuid.uuid4().hex}"
    dropped = 0
    for rows in (early, late):  # one file after the other, with one checkpoint
        rows.coalesce(1).write.mode("append").parquet(f"{base}/in")
        stream = spark.readStream.schema(EVENTS).parquet(f"{base}/in").withColumn("ts", F.col("ts").cast("timestamp"))
        kept = distinct_events(stream, allowed).select("event_id")
        query = kept.writeStream.option("checkpointLocation", f"{base}/state").trigger(availableNow=True).format("parquet").option("path", f"{base}/out").start()
        query.awaitTermination()
        dropped += sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])
    n = spark.read.schema("event_id long").parquet(f"{base}/out").count()
    return spark.range(1).select(F.lit(n).cast("long").alias("kept"), F.lit(dropped).cast("long").alias("dropped"))


def updates(stream: DataFrame) -> DataFrame:
    """The last state of each group of a stream in update mode: every micro-batch replaces the rows it has anew."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/updates-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch_no", F.lit(number)).write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    stream.writeStream.outputMode("update").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(keep).start().awaitTermination()
    rows = spark.read.schema(f"w struct<start:timestamp,end:timestamp>, event_type string, n long, total double, batch_no int").parquet(f"{base}/out/*")
    return rows.groupBy("w", "event_type").agg(F.max_by(F.struct("n", "total"), "batch_no").alias("s")).select("w", "event_type", "s.n", "s.total")


def searched(spark: SparkSession, queries: DataFrame, find, schema: str) -> DataFrame:
    """A stream of sketches, a file for each half of the query ids, against a static repository: `find(queries)` ranks each micro-batch."""
    base = f"{shared_dir(spark)}/sketches-{uuid.uuid4().hex}"
    for i in (0, 1):
        queries.where(F.col("query_id") % 2 == i).coalesce(1).write.mode("append").parquet(f"{base}/in")

    def rank(batch: DataFrame, number: int) -> None:
        find(batch).write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    stream = spark.readStream.schema(queries.schema).option("maxFilesPerTrigger", 1).parquet(f"{base}/in")
    search_stream(stream, rank, f"{base}/state")
    return spark.read.schema(schema).parquet(f"{base}/out/*")


def grown_dictionary(spark: SparkSession, vertices: DataFrame, parts: int = 3) -> DataFrame:
    """(attr, value, first_batch): a dictionary that grows with a stream of elements, in `parts` files by a hash of the project; only values that are new are added."""
    from ..operators import dictionary

    base = f"{shared_dir(spark)}/elements-{uuid.uuid4().hex}"
    for i in range(parts):
        vertices.where(F.pmod(F.xxhash64("project_id"), F.lit(parts)) == i).coalesce(1).write.mode("append").parquet(f"{base}/in")
    schema = "attr string, value_id long, value string, n long, first_batch int"

    def grow(batch: DataFrame, number: int) -> None:
        known = spark.read.schema(schema).parquet(*[f"{base}/out/batch={i}" for i in range(number)]) if number else spark.createDataFrame([], schema)
        fresh = dictionary.new_values(known, batch).withColumn("first_batch", F.lit(number))
        fresh.select("attr", "value_id", "value", "n", "first_batch").write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    stream = spark.readStream.schema(vertices.schema).option("maxFilesPerTrigger", 1).parquet(f"{base}/in")
    grow_index(stream, grow, f"{base}/state")
    return spark.read.schema(schema).parquet(f"{base}/out/*").select("attr", "value", "first_batch")
