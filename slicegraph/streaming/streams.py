"""Structured Streaming around the graph methods; every stream reads files, runs to the end of what is there and returns its sink."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from slicegraph.plans.shared import shared_path


def event_stream(spark: SparkSession, path: str, files_per_trigger: int | None = None) -> DataFrame:
    """Events as a stream, event time as TIMESTAMP (watermarks reject the zone-free type)."""
    schema = spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    # A folder is watched; a single file is matched by its own name.
    folder, _, name = path.rpartition("/")
    reader = reader.option("pathGlobFilter", "*.parquet")
    source = reader.parquet(path) if not _is_file(spark, path) else reader.option("pathGlobFilter", name).parquet(folder)
    return source.withColumn("ts", F.col("ts").cast("timestamp"))


def _is_file(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(p).isFile()


def drain(stream: DataFrame, mode: str = "append", sink: str | None = None, checkpoint: str | None = None) -> DataFrame:
    """Run a stream over all that is available and read its result: Parquet for append, an in-memory table for the other modes."""
    spark = stream.sparkSession
    checkpoint = checkpoint or shared_path(spark, "stream-state")
    writer = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", checkpoint)
    if mode == "append":
        sink = sink or shared_path(spark, "stream-out")
        writer.format("parquet").option("path", sink).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(sink)
    out = sink or shared_path(spark, "stream-out")

    def replace(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite" if mode == "complete" else "append").parquet(out)

    writer.foreachBatch(replace).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def edge_append(edges: DataFrame, store: str) -> DataFrame:
    """Edge arrival: each micro-batch adds its distinct edges to the adjacency store, once however often it is retried."""
    spark = edges.sparkSession

    def add(batch: DataFrame, number: int) -> None:
        batch.select("src", "dst").distinct().write.mode("overwrite").parquet(f"{store}/batch={number}")

    edges.writeStream.trigger(availableNow=True).option("checkpointLocation", shared_path(spark, "edge-state")).foreachBatch(add).start().awaitTermination()
    return spark.read.parquet(store).select("src", "dst").distinct()


def tumbling(events: DataFrame, width: str = "1 day", late: str = "1 day") -> DataFrame:
    """Counts per event-time window and type; windows close ``late`` after they end."""
    w = F.window("ts", width)
    rows = events.withWatermark("ts", late) if events.isStreaming else events
    return rows.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "2 days", step: str = "1 day", late: str = "1 day") -> DataFrame:
    rows = events.withWatermark("ts", late) if events.isStreaming else events
    return rows.groupBy(F.window("ts", width, step).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "6 hours", late: str = "1 day") -> DataFrame:
    rows = events.withWatermark("ts", late) if events.isStreaming else events
    return rows.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def deduplicated(events: DataFrame, horizon: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", horizon).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id")


def degrees(edges: DataFrame) -> DataFrame:
    """Running in-degree by node (update mode: the last row of a node holds)."""
    return edges.groupBy("dst").agg(F.count("*").alias("deg"))


def reservoir(edges: DataFrame, k: int = 5) -> DataFrame:
    """A fixed-size neighbour sample per node: the ``k`` sources of least hash, kept as state of that size."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held = list(state.get[0]) if state.exists else []
        for frame in frames:
            held = [list(x) for x in {tuple(x) for x in held} | {(int(h), int(s)) for h, s in zip(frame["h"], frame["src"], strict=True)}]
            held = sorted(held)[:k]
        state.update((held,))
        yield pd.DataFrame({"dst": [key[0]], "sample": [[int(s) for _, s in held]]})

    keyed = edges.select("dst", "src", F.xxhash64("src", "dst").alias("h"))
    return keyed.groupBy("dst").applyInPandasWithState(update, "dst long, sample array<long>", "held array<array<long>>", "update", GroupStateTimeout.NoTimeout)


def static_join(events: DataFrame, static: DataFrame) -> DataFrame:
    return events.join(static, "user_id").select("event_id", "user_id", "segment")


def interval_join(events: DataFrame, first: str, second: str, within: str = "1 hour", late: str = "1 day") -> DataFrame:
    """Pairs of a ``first`` event and a ``second`` one of the same user within a time bound; both sides are watermarked."""
    a = events.where(F.col("event_type") == first).select(F.col("event_id").alias("a_id"), F.col("user_id").alias("a_user"), F.col("ts").alias("a_ts")).withWatermark("a_ts", late)
    b = events.where(F.col("event_type") == second).select(F.col("event_id").alias("b_id"), F.col("user_id").alias("b_user"), F.col("ts").alias("b_ts")).withWatermark("b_ts", late)
    return a.join(b, F.expr(f"a_user = b_user and b_ts >= a_ts and b_ts <= a_ts + interval {within}")).select("a_id", "b_id")


def restarted(spark: SparkSession, parts: list[DataFrame], watch: str) -> DataFrame:
    """Feed ``parts`` into a watched folder one by one, each read by a new start of the same query from its checkpoint."""
    state, sink, out = shared_path(spark, "restart-state"), shared_path(spark, "restart-out"), None
    for part in parts:
        part.write.mode("append").parquet(watch)
        stream = spark.readStream.schema(part.schema).parquet(watch)
        out = drain(stream, sink=sink, checkpoint=state)
    return out


def late_rows(spark: SparkSession, events: DataFrame, late: str = "1 hour") -> DataFrame:
    """(kept, dropped) when the newest half arrives first: rows behind the watermark are dropped and counted."""
    watch, state, sink = shared_path(spark, "late-in"), shared_path(spark, "late-state"), shared_path(spark, "late-out")
    middle = events.selectExpr("percentile(unix_micros(ts), 0.5)").first()[0]
    dropped = 0
    for half in (events.where(F.unix_micros("ts") >= middle), events.where(F.unix_micros("ts") < middle)):
        half.coalesce(1).write.mode("append").parquet(watch)
        stream = spark.readStream.schema(events.schema).parquet(watch)
        counts = tumbling(stream, "1 hour", late)
        query = counts.writeStream.format("parquet").option("path", sink).option("checkpointLocation", state).trigger(availableNow=True).start()
        query.awaitTermination()
        dropped += sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])
    return spark.createDataFrame([(events.count() - dropped, dropped)], "kept long, dropped long")
