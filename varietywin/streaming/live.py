"""Searches and tile statistics over event streams."""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from varietywin.config import SearchSpec
from varietywin.operators import cells
from varietywin.plans import methods
from varietywin.sources import views

EVENT_SCHEMA = "event_id bigint, user_id bigint, ts timestamp, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def tiled_events(events: DataFrame, width: float, height: float) -> DataFrame:
    """Events with the tile (tx, ty) of their point; works on tables and streams."""
    minutes = F.floor((F.unix_timestamp("ts") - F.unix_timestamp(F.lit("2024-01-01 00:00:00").cast("timestamp"))) / 60)
    placed = events.withColumn("x", minutes).withColumn("y", F.round(F.col("value") * 100).cast("long"))
    return placed.withColumn("tx", cells.cell(F.col("x"), width)).withColumn("ty", cells.cell(F.col("y"), height))


def tile_labels(events: DataFrame, height: float, size: str, slide: str | None = None, watermark: str | None = None) -> DataFrame:
    """Counts and categories by time window (tumbling, or sliding by slide) and tile in y."""
    tiles = tiled_events(events, 1.0, height)
    if watermark:
        tiles = tiles.withWatermark("ts", watermark)
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return tiles.groupBy(window.alias("w"), "ty").agg(F.count("*").alias("n"), F.size(F.collect_set("event_type")).alias("n_cat")).select(F.col("w.start").alias("start"), "ty", "n", "n_cat")


def session_labels(events: DataFrame, gap: str, watermark: str | None = None) -> DataFrame:
    """Sessions of each user: start, events, categories."""
    if watermark:
        events = events.withWatermark("ts", watermark)
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"), F.size(F.collect_set("event_type")).alias("n_cat")).select("user_id", F.col("w.start").alias("start"), "n", "n_cat")


def distinct_events(events: DataFrame, watermark: str) -> DataFrame:
    """Events once each, within the watermark."""
    return events.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def with_labels(events: DataFrame, dim: DataFrame) -> DataFrame:
    """Stream-static join with the label dimension (cat, bit)."""
    return events.join(F.broadcast(dim), events["event_type"] == dim["cat"])


def purchases_after_views(events: DataFrame, first: str, then: str, within: str, watermark: str) -> DataFrame:
    """Stream-stream join: events of type `then` within an interval after one of type `first` of the same user."""
    a = events.where(F.col("event_type") == first).select(F.col("user_id").alias("u"), F.col("ts").alias("first_ts"), F.col("event_id").alias("first_id")).withWatermark("first_ts", watermark)
    b = events.where(F.col("event_type") == then).select("user_id", F.col("ts").alias("then_ts"), F.col("event_id").alias("then_id")).withWatermark("then_ts", watermark)
    return b.join(a, F.expr(f"user_id = u AND then_ts >= first_ts AND then_ts <= first_ts + INTERVAL {within}")).select("user_id", "first_id", "then_id")


def tile_masks(events: DataFrame, height: float) -> DataFrame:
    """Running set of categories of each tile, kept as state and reported when it grows."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def grow(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        known = set(state.get[0].split(",")) if state.exists else set()
        seen = known.union(*(set(batch["event_type"]) for batch in batches))
        if seen != known:
            state.update((",".join(sorted(seen)),))
            yield pd.DataFrame({"ty": [key[0]], "n_cat": [len(seen)]})

    tiles = tiled_events(events, 1.0, height)
    return tiles.groupBy("ty").applyInPandasWithState(grow, "ty long, n_cat int", "cats string", "update", GroupStateTimeout.NoTimeout)


def windowed_search(events: DataFrame, spec: SearchSpec, size: str, watermark: str, sink: Callable[[DataFrame, int], None], k: int = 1):
    """Region search over each closed event-time window.

    Points gather in append mode by window and window-sized cell, so that no state holds a whole window and a window
    arrives once, when the watermark has passed its end; later rows are dropped. All windows that a batch closes are
    searched in one plan, with their start as a key. sink(the k best regions of each with its start, batch id). Returns
    the stream writer.
    """
    placed = tiled_events(events.withWatermark("ts", watermark), spec.a, spec.b)
    point = F.struct("event_id", "ts", "event_type", "value")
    closed = placed.groupBy(F.window("ts", size).alias("w"), "tx", "ty").agg(F.collect_list(point).alias("rows"))

    def search(batch: DataFrame, number: int) -> None:
        rows = batch.select(F.col("w.start").alias("start"), F.explode("rows").alias("r")).select("start", "r.*").persist()
        if not rows.isEmpty():
            sink(methods.search_each(views.events_as_poi(rows, "start"), spec, "start", k), number)
        rows.unpersist()

    return closed.writeStream.outputMode("append").foreachBatch(search)
