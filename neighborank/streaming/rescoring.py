"""Feature scores that change all the time: windows over the event stream, and upkeep in micro-batches."""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators import index as pair_index
from ..operators import maintain

LATE = "10 minutes"


def source(spark: SparkSession, folder: str, schema, files_a_batch: int = 1) -> DataFrame:
    """Event files as a stream, in the order of their names' arrival."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_batch).parquet(folder)


def tumbling(events: DataFrame, late: str = LATE) -> DataFrame:
    """Latest score of each type and user in each hour."""
    if events.isStreaming:
        events = events.withWatermark("ts", late)
    return events.groupBy(F.window("ts", "1 hour"), "event_type", "user_id").agg(F.max(F.struct("ts", "event_id", "value")).alias("last"))


def sliding(events: DataFrame, late: str = LATE) -> DataFrame:
    """Events of each type over six hours, every hour, with the sum of their values in hundredths."""
    if events.isStreaming:
        events = events.withWatermark("ts", late)
    return events.groupBy(F.window("ts", "6 hours", "1 hour"), "event_type").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = LATE) -> DataFrame:
    if events.isStreaming:
        events = events.withWatermark("ts", late)
    return events.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def distinct_events(events: DataFrame, late: str = LATE) -> DataFrame:
    """Each event once; copies that arrive within the allowed lateness are dropped."""
    if not events.isStreaming:
        return events.dropDuplicates(["event_id"])
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def rescore_stream(updates: DataFrame, path: str, objects: DataFrame, features: DataFrame, checkpoint: str) -> StreamingQuery:
    """Apply (fset, feat_id, w, ts) updates to the index at ``path``, a version a micro-batch. Each version that
    a stream writes carries the number of the last batch of every stream so far and the scores of all features,
    so a replayed batch is known as such whoever else writes versions, and a score stays when no pair shows it.
    Scores that the pairs show go before stored ones, as others may have changed them since."""
    spark = objects.sparkSession

    def step(batch: DataFrame, number: int) -> None:
        last = batch.groupBy("fset", "feat_id").agg(F.max(F.struct("ts", "w")).alias("u")).select("fset", "feat_id", "u.w")
        stream = spark.sparkContext.getLocalProperty("sql.streaming.queryId") or checkpoint
        state = pair_index.stream_state(spark, path)
        if state["applied"].get(stream, -1) >= number:
            return  # this batch is in already
        now = pair_index.open_index(spark, path)
        pairs = now.rows.select(*maintain.PAIR_COLUMNS)
        shown = pairs.groupBy("fset", "feat_id").agg(F.max("w").alias("w"))
        stored = maintain.rescored(features, spark.read.parquet(f"{path}/{state['scores']}")) if state["scores"] else features
        current = maintain.rescored(stored, shown)
        after, scores = maintain.rescored(current, last), f"scores/{uuid.uuid4().hex}"
        after.select("fset", "feat_id", "w").write.parquet(f"{path}/{scores}")
        state = {"applied": state["applied"] | {stream: number}, "scores": scores}
        touched = maintain.touched_by(pairs, objects, current, last)
        pair_index.write(maintain.rebuild(maintain.refresh(pairs, last), objects, after, touched), path, state=json.dumps(state))

    return updates.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
