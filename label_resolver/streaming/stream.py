"""Streams of records: resolution, counts per entity, deduplication, growing clusters.

Event times without a zone must be cast to ``timestamp`` (session zone UTC) before a
watermark can be set; ``event_stream`` does so.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import stored


def event_stream(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def resolve_stream(stream: DataFrame, label_keys: DataFrame, key: str = "title_key") -> DataFrame:
    """Stream against static labels: an equi-join on the canonical key, null entity where none fits. Stateless.

    Beside a stream the labels are written down first: what made them may not be allowed
    inside a streaming plan, and every micro-batch would repeat it.
    """
    if stream.isStreaming:
        label_keys = stored(label_keys, "static-labels")
    return stream.join(label_keys.select(F.col("label_key").alias(key), "entity_id"), key, "left")


def resolve_batches(stream: DataFrame, resolve: Callable[[DataFrame], DataFrame], path: str, checkpoint: str, refresh: Callable[[], None] | None = None):
    """Full two-tier resolution per micro-batch; ``refresh`` may reload labels before each one.

    A batch is written under its number, so a batch repeated after a restart replaces itself.
    """

    def one(batch: DataFrame, number: int) -> None:
        if refresh:
            refresh()
        resolve(batch).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def entity_counts(df: DataFrame, kind: str = "tumbling", delay: str = "1 hour", by: str = "entity_id") -> DataFrame:
    """Records per entity in one-day windows, six-hourly sliding days, or sessions with gaps of half an hour."""
    window = {"tumbling": F.window("ts", "1 day"), "sliding": F.window("ts", "1 day", "6 hours"), "session": F.session_window("ts", "30 minutes")}[kind]
    marked = df.withWatermark("ts", delay) if df.isStreaming else df
    counted = marked.groupBy(window.alias("w"), by).agg(F.count("*").alias("n"))
    return counted.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), by, "n")


def dedup(df: DataFrame, keys: list[str], delay: str = "1 hour") -> DataFrame:
    """First row per key; on a stream keys are remembered as long as the watermark allows."""
    return df.withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys) if df.isStreaming else df.dropDuplicates(keys)


def co_events(df: DataFrame, gap: str = "10 minutes", entity: str = "entity_id", id_col: str = "event_id") -> DataFrame:
    """Pairs of events of one entity at most ``gap`` apart, earlier first.

    Time is cut into cells of the gap's length; an event meets its own and the next cell
    only, so an entity's whole history never meets itself.
    """
    seconds = F.unix_timestamp("ts")
    origin = "timestamp'1970-01-01 00:00:00'"
    width = F.expr(f"unix_timestamp({origin} + interval {gap}) - unix_timestamp({origin})")
    cell = F.floor(seconds / width)
    left = df.select(entity, F.col(id_col).alias("left_id"), F.col("ts").alias("_a"), F.explode(F.array(cell, cell + 1)).alias("_cell"))
    right = df.select(entity, F.col(id_col).alias("right_id"), F.col("ts").alias("_b"), cell.alias("_cell"))
    apart = F.unix_timestamp("_b") - F.unix_timestamp("_a")
    later = (F.col("_b") > F.col("_a")) | ((F.col("_b") == F.col("_a")) & (F.col("right_id") > F.col("left_id")))
    return left.join(right, [entity, "_cell"]).filter(later & (apart <= width)).select(entity, "left_id", "right_id")


def pair_stream(left: DataFrame, right: DataFrame, gap: str = "10 minutes", delay: str = "1 hour", entity: str = "entity_id") -> DataFrame:
    """Stream-stream join of resolved records of one entity within ``gap``; state is bounded by the watermarks."""
    a = left.withWatermark("ts", delay).select(F.col(entity), F.col("event_id").alias("left_id"), F.col("ts").alias("left_ts"))
    b = right.withWatermark("ts", delay).select(F.col(entity).alias("_e"), F.col("event_id").alias("right_id"), F.col("ts").alias("right_ts"))
    return a.join(b, F.expr(f"{entity} = _e AND left_id < right_id AND right_ts BETWEEN left_ts - interval {gap} AND left_ts + interval {gap}")).select(entity, "left_id", "right_id")


def resolve_as_of(events: DataFrame, versions: DataFrame, key: str = "title_key") -> DataFrame:
    """The label version valid at the event's time: ``versions(key, valid_from, entity_id)``.

    Versions of a key are few; the latest one not after the event wins, per event id.
    """
    v = versions.select(F.col(key), "valid_from", "entity_id")
    met = events.join(v, key, "left").filter(F.col("valid_from").isNull() | (F.col("valid_from") <= F.col("ts")))
    best = met.groupBy("event_id").agg(F.max_by("entity_id", "valid_from").alias("entity_id"))
    return events.select("event_id", key, "ts").join(best, "event_id", "left")


def cluster_state(df: DataFrame, entity: str = "entity_id") -> DataFrame:
    """Running cluster size per entity: after each micro-batch ``entity_id, n``. State is one number per entity."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def grow(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        total = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((total,))
        yield pd.DataFrame({entity: [key[0]], "n": [total]})

    return df.groupBy(entity).applyInPandasWithState(grow, f"{entity} long, n long", "n long", "update", GroupStateTimeout.NoTimeout)
