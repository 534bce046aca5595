"""Structured Streaming over ``events``: windows as dimensions, late rows,
duplicates, and incremental index state.

The event time of the given table is a timestamp without zone, which Spark does
not accept as event time; it is cast before any watermark.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nicherank.operators.aggregate import base_cuboid, strengths
from nicherank.operators.lattice import explode_cells, masks
from nicherank.schema import CubeSpec, normalize


def event_stream(spark: SparkSession, path: str, schema, files_per_trigger: int = 1, watermark: str = "1 day") -> DataFrame:
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return raw.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", watermark)


def distinct_events(stream: DataFrame, key: str = "event_id") -> DataFrame:
    """Each event once within the watermark."""
    return stream.dropDuplicatesWithinWatermark([key])


def windowed_counts(events: DataFrame, window: str = "1 day", slide: str | None = None, by: str = "event_type", at: str = "at") -> DataFrame:
    """Tumbling (or sliding) windows as a dimension."""
    w = F.window(at, window, slide) if slide else F.window(at, window)
    return events.groupBy(w.alias("w"), by).agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents")).select(F.col("w.start").alias("start"), by, "n", "cents")


def session_counts(events: DataFrame, gap: str = "6 hours", key: str = "user_id", at: str = "at") -> DataFrame:
    return events.groupBy(F.session_window(at, gap).alias("w"), key).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("stop"), key, "n")


def streaming_strengths(stream: DataFrame, spec: CubeSpec) -> DataFrame:
    """Running strengths of every (cell, object): a stateful aggregate in update
    mode. State grows with the cells, so keep to few dimensions."""
    rows = normalize(stream, spec)
    cells = explode_cells(rows.withColumn("c", F.lit(1).cast("long")), spec.d, masks(spec.d))
    return strengths(cells, spec)


class IndexRefresher:
    """``foreachBatch`` sink that folds each micro-batch into the strengths of all
    cells. State versions alternate between folders named by the batch, so that
    a batch which is run again replaces its own version only."""

    def __init__(self, spec: CubeSpec, path: str):
        self.spec, self.path, self.current = spec, path, None

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        from nicherank.operators.index import refresh_strengths

        spark, spec = batch.sparkSession, self.spec
        if self.current is None:
            state = strengths(explode_cells(base_cuboid(normalize(batch, spec), spec), spec.d, masks(spec.d)), spec)
        else:
            state = refresh_strengths(spark.read.parquet(self.current), batch, spec)
        out = f"{self.path}/version_{batch_id}"
        state.write.mode("overwrite").parquet(out)
        self.current = out


def refresh_from_stream(stream: DataFrame, spec: CubeSpec, path: str) -> DataFrame:
    """Run all available input through the refresher; the resulting strengths."""
    sink = IndexRefresher(spec, path)
    query = stream.writeStream.foreachBatch(sink).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.read.parquet(sink.current)
