"""Streams of arriving documents, updates and queries. Each transformation works on batch and streaming frames alike."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import summaries


def open_stream(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def path_rate(events: DataFrame, width: str = "1 day") -> DataFrame:
    """Arrivals by kind in tumbling windows."""
    held = events.withWatermark("ts", "1 hour") if events.isStreaming else events
    return held.groupBy(F.window("ts", width), "event_type").agg(F.count(F.lit(1)).alias("n"))


def error_monitor(errors: DataFrame, width: str = "2 days", slide: str = "1 day") -> DataFrame:
    """Mean estimation error in sliding windows: ts, error."""
    held = errors.withWatermark("ts", "1 hour") if errors.isStreaming else errors
    return held.groupBy(F.window("ts", width, slide)).agg(F.avg("error").alias("error"))


def session_docs(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """A user's session as one document."""
    held = events.withWatermark("ts", "1 hour") if events.isStreaming else events
    return held.groupBy("user_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("nodes"))


def stream_updates(updates: DataFrame) -> DataFrame:
    """Each version of a document once within the watermark: doc_id, version, ts."""
    held = updates.withWatermark("ts", "1 hour")
    return held.dropDuplicatesWithinWatermark(["doc_id", "version"]) if updates.isStreaming else updates.dropDuplicates(["doc_id", "version"])


def latest_versions(updates: DataFrame) -> DataFrame:
    """The newest version of each user's row; older ones that come late are dropped."""
    newest = F.row_number().over(Window.partitionBy("user_id").orderBy(F.col("version").desc()))
    return updates.withColumn("r", newest).filter("r = 1").drop("r")


CELL = ["unit_id", "level", "bucket", "pos"]


def _settle(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    held = state.get[0] if state.exists else 0
    held += sum(int(b["change"].sum()) for b in batches)
    state.update((held,))
    yield pd.DataFrame([(*key, max(held, 0))], columns=[*CELL, "cnt"])


def unit_state(changes: DataFrame) -> DataFrame:
    """(unit_id, level, bucket, pos, cnt): the counters of unit summaries kept as state, one number for each cell; every micro-batch gives the new value of the cells that it touched.
    changes: a cell and by how much it changes, below zero where an old summary goes. Counts shown are never below zero. A batch frame gives the sums."""
    if not changes.isStreaming:
        return changes.groupBy(*CELL).agg(F.greatest(F.sum("change"), F.lit(0)).alias("cnt"))
    schema = "unit_id int, level int, bucket int, pos int, cnt bigint"
    return changes.groupBy(*CELL).applyInPandasWithState(_settle, schema, "held bigint", "update", "NoTimeout")


def queries_after_update(updates: DataFrame, queries: DataFrame, within: str = "10 minutes") -> DataFrame:
    """Queries on a document soon after its update; state is bounded by the interval."""
    u = updates.withWatermark("ts", "1 hour").select(F.col("doc_id").alias("u_doc"), F.col("ts").alias("u_ts"))
    q = queries.withWatermark("ts", "1 hour").select("qid", F.col("doc_id").alias("q_doc"), F.col("ts").alias("q_ts"))
    return u.join(q, F.expr(f"u_doc = q_doc and q_ts >= u_ts and q_ts <= u_ts + interval {within}"))


def stream_estimate(queries: DataFrame, summary: tuple[DataFrame, DataFrame], out: str, checkpoint: str):
    """Estimates of arriving queries against static summaries, by micro-batch, written to a folder for each batch, which a batch that is run again replaces; returns the started stream."""

    def answer(batch: DataFrame, batch_id: int) -> None:
        summaries.estimate(batch, summary).write.mode("overwrite").parquet(f"{out}/batch={batch_id}")

    return queries.writeStream.foreachBatch(answer).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def stream_assign(docs: DataFrame, score, save, checkpoint: str):
    """Arriving documents are scored against frozen units and stored, by micro-batch: score(batch) gives (owner, unit_id), save(frame, batch_id) keeps it."""

    def place(batch: DataFrame, batch_id: int) -> None:
        save(score(batch), batch_id)

    return docs.writeStream.foreachBatch(place).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
