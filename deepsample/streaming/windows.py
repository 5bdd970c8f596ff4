"""Window estimates over event streams. Batch frames take the same functions, so every streaming result has a batch twin."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

EVENT_SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def stream_events(spark: SparkSession, path: str, max_files: int = 1) -> DataFrame:
    """Parquet files of a folder as a stream, in order of arrival."""
    return spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", max_files).parquet(path)


def window_of(window: str | None = None, slide: str | None = None, gap: str | None = None) -> Column:
    """A tumbling, sliding or session window over ts."""
    if gap:
        return F.session_window("ts", gap)
    return F.window("ts", window, slide) if slide else F.window("ts", window)


def window_estimates(events: DataFrame, window: str | None = "1 hour", slide: str | None = None, gap: str | None = None, lateness: str | None = "10 minutes", eta: float = 150.0, by: tuple[str, ...] = ("event_type",)) -> DataFrame:
    """Count, mean, extremes and hits in each window. State is one row of sums for each open window and group.

    lateness None keeps the watermark that the stream has already (once_each sets one).
    """
    source = events.withWatermark("ts", lateness) if events.isStreaming and lateness else events
    y = F.col("value").cast("decimal(18,4)")
    got = source.groupBy(window_of(window, slide, gap).alias("w"), *by).agg(F.count(F.lit(1)).alias("cnt"), F.sum(y).alias("s"), F.max("value").alias("max_value"), F.min("value").alias("min_value"), F.count_if(F.col("value") > eta).alias("hits"))
    return got.select(F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), *by, "cnt", (F.col("s").cast("double") / F.col("cnt")).alias("avg_value"), "max_value", "min_value", "hits")


def once_each(events: DataFrame, lateness: str = "10 minutes", key: str = "event_id") -> DataFrame:
    """Each event once: within the watermark on a stream, over all rows in a batch."""
    return events.withWatermark("ts", lateness).dropDuplicatesWithinWatermark([key]) if events.isStreaming else events.dropDuplicates([key])


def dropped_late(query: StreamingQuery) -> int:
    """Rows that came after the watermark had passed them, over all progress reports that the query still holds."""
    return sum(int(state["numRowsDroppedByWatermark"]) for report in query.recentProgress for state in report["stateOperators"])


def with_categories(events: DataFrame, categories: DataFrame) -> DataFrame:
    """Stream-static join with a table of categories (event_type, category)."""
    return events.join(categories, "event_type", "left")


def follow_ups(first: DataFrame, then: DataFrame, within: str = "1 hour", lateness: str = "10 minutes") -> DataFrame:
    """Pairs of a user's events where the second follows in time: an interval join whose state the watermarks bound."""
    a = first.select(F.col("user_id").alias("user_a"), F.col("ts").alias("ts_a"), F.col("event_id").alias("id_a"))
    b = then.select(F.col("user_id").alias("user_b"), F.col("ts").alias("ts_b"), F.col("event_id").alias("id_b"))
    if first.isStreaming:
        a, b = a.withWatermark("ts_a", lateness), b.withWatermark("ts_b", lateness)
    return a.join(b, F.expr(f"user_a = user_b and ts_b > ts_a and ts_b <= ts_a + interval {within}")).select("user_a", "id_a", "id_b", "ts_a", "ts_b")


class CellTable:
    """An incrementally kept table of cells: each micro-batch adds its sums, counts and extremes to a new version of the files.

    A batch is applied at most once, by its number; a rerun after a failure overwrites its own version.
    """

    def __init__(self, path: str, keys: tuple[str, ...] = ("event_type", "hour")):
        self.path, self.keys = path, keys

    def version(self, spark: SparkSession, number: int) -> DataFrame:
        return spark.read.parquet(f"{self.path}/v={number}")

    def merge(self, batch: DataFrame, number: int) -> None:
        """For writeStream.foreachBatch."""
        y = F.col("value").cast("decimal(18,4)")
        fresh = batch.withColumn("hour", F.hour("ts").cast("long")).groupBy(*self.keys).agg(F.count(F.lit(1)).alias("cnt"), F.sum(y).cast("decimal(38,4)").alias("sum_y"), F.max(y).alias("max_y"), F.min(y).alias("min_y"))
        if number > 0:
            fresh = fresh.unionByName(self.version(batch.sparkSession, number - 1))
        merged = fresh.groupBy(*self.keys).agg(F.sum("cnt").alias("cnt"), F.sum("sum_y").cast("decimal(38,4)").alias("sum_y"), F.max("max_y").alias("max_y"), F.min("min_y").alias("min_y"))
        merged.write.mode("overwrite").parquet(f"{self.path}/v={number}")
