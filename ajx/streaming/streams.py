"""Streaming: emitted results per micro-batch, joins, windows, late data, and a stateful tracker of heavy values."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ajx.operators.peel import EmitConf, peel_join
from ajx.operators.reduce import Rels, full_reduce
from ajx.plans.hypergraph import JoinQuery
from ajx.sources.store import shared_folder, shared_path, stored_all


def events_stream(spark: SparkSession, sf_dir: str, files_per_batch: int = 1) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    files = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return files.withColumn("ts", F.col("ts").cast("timestamp"))  # watermarks need an instant, the files hold local times


def drain(df: DataFrame, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Run to the end of what is there and return all that came out.

    Appended rows go to files in the shared folder, so their number does not matter to the driver.  The other modes write into a
    memory table, as files cannot be updated: use them for small results, such as counts per window."""
    spark, name = df.sparkSession, f"s{uuid.uuid4().hex}"
    place = checkpoint or f"{shared_folder(spark)}/{name}"
    q = df.writeStream.outputMode(mode).option("checkpointLocation", place)
    rows = shared_path(spark, name) if mode == "append" else None
    q = q.format("parquet").option("path", rows) if rows else q.format("memory").queryName(name)
    run = q.trigger(availableNow=True).start()
    try:
        run.awaitTermination()
    finally:
        run.stop()
    return spark.read.schema(df.schema).parquet(rows) if rows else spark.table(name)


def stream_emit(stream: DataFrame, name: str, q: JoinQuery, static: Rels, consume: Callable[[DataFrame, int], None], conf: EmitConf = EmitConf(), checkpoint: str | None = None):
    """Each micro-batch of relation `name` is an outer chunk of the join; the other relations are fixed.  Starts the query.

    Every batch is measured in one job; a batch larger than the memory bound is chunked inside the batch."""
    kept = stored_all(static)

    def step(batch: DataFrame, epoch: int) -> None:
        rels = full_reduce(q, {**kept, name: batch})
        consume(peel_join(q, rels, conf, strategy=[name], assume_reduced=True), epoch)

    writer = stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint or f"{shared_folder(stream.sparkSession)}/emit-{uuid.uuid4().hex}")
    return writer.trigger(availableNow=True).start()


def tumbling(df: DataFrame, size: str = "1 day", late: str = "1 hour") -> DataFrame:
    marked = df.withWatermark("ts", late) if df.isStreaming else df
    return marked.groupBy(F.window("ts", size), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def sliding(df: DataFrame, size: str = "2 days", slide: str = "1 day", late: str = "1 hour") -> DataFrame:
    marked = df.withWatermark("ts", late) if df.isStreaming else df
    return marked.groupBy(F.window("ts", size, slide)).agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


def sessions(df: DataFrame, gap: str = "2 hours", late: str = "1 hour") -> DataFrame:
    marked = df.withWatermark("ts", late) if df.isStreaming else df
    grouped = marked.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return grouped.select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n")


def in_modes(stream: DataFrame, make: Callable[[DataFrame], DataFrame], modes: tuple[str, ...] = ("complete", "update")) -> DataFrame:
    """The same aggregation drained once in each output mode, with a column `mode`.  In update mode a group has a row per batch that changed it."""
    parts = [drain(make(stream), m).withColumn("mode", F.lit(m)) for m in modes]
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def without_late(stream: DataFrame, size: str = "1 day", late: str = "1 hour") -> DataFrame:
    """Counts per window in append mode: a window comes out once the watermark has passed its end, and rows that arrive for it later are dropped."""
    counts = stream.withWatermark("ts", late).groupBy(F.window("ts", size)).agg(F.count("*").alias("n"))
    return counts.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


def stream_static_join(stream: DataFrame, static: DataFrame, key: str) -> DataFrame:
    return stream.join(static, key)


def stream_stream_join(a: DataFrame, b: DataFrame, minutes: int = 30) -> DataFrame:
    """Events of the same user within a time span, both sides watermarked."""
    x = a.withWatermark("ts", "1 hour").select(F.col("user_id").alias("u"), F.col("ts").alias("t"), F.col("event_id").alias("i"))
    y = b.withWatermark("ts", "1 hour").select("user_id", F.col("ts").alias("t2"), F.col("event_id").alias("j"))
    near = F.expr(f"u = user_id AND t2 > t AND t2 <= t + interval {minutes} minutes")
    return x.join(y, near).select("u", "i", "j")


def deduplicated(stream: DataFrame, key: str = "event_id") -> DataFrame:
    """Select the columns that are needed before: all others are carried through the exchange."""
    return stream.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark([key])


def heavy_tracker(stream: DataFrame, v: str, mem: int) -> DataFrame:
    """Announces a value once, when its running count reaches mem."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        before = state.get[0] if state.exists else 0
        now = before + sum(len(b) for b in batches)
        state.update((now,))
        if before < mem <= now:
            yield pd.DataFrame({"v": [key[0]], "n": [now]})

    kind = dict(stream.dtypes)[v]
    return stream.select(v).groupBy(v).applyInPandasWithState(update, f"v {kind}, n long", "n long", "append", GroupStateTimeout.NoTimeout)
