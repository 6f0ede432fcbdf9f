"""Online ingestion and monitoring as Structured Streaming queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources import store
from ..sources.store import Catalog


def read_table(spark: SparkSession, path: str, schema, per_trigger: int = 1) -> DataFrame:
    """A Parquet folder or file as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def ingest(stream: DataFrame, catalog: Catalog, path: str, checkpoint: str):
    """Starts the online phase: each micro-batch is shredded by the catalog and its units, specifications and miss counts
    are written below a folder of its own, so that a repeated batch overwrites itself. Lines that the catalog's encodings
    cannot hold are outliers. The result is a store: a catalog with this path reads it."""

    def one(batch: DataFrame, number: int) -> None:
        # a batch is read for its units, its specifications and its counts, and its rows are rendered once
        rows = batch.persist()
        shredded = store.fitting(store.shred(rows, catalog), catalog)
        store.wide(shredded, catalog).write.mode("overwrite").option("compression", "zstd").partitionBy("template_id").parquet(f"{path}/units/batch={number}")
        store.block_specs(shredded, catalog).write.mode("overwrite").parquet(f"{path}/spec/batch={number}")
        shredded.agg(F.count("*").alias("n"), F.count_if(~F.col("ok")).alias("n_miss")).write.mode("overwrite").parquet(f"{path}/misses/batch={number}")
        rows.unpersist()

    return stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def with_event_time(df: DataFrame, column: str = "ts", delay: str = "2 hours") -> DataFrame:
    """Event time as a zoned timestamp, which watermarks need, and a watermark if df is a stream."""
    out = df.withColumn(column, F.col(column).cast("timestamp"))
    return out.withWatermark(column, delay) if df.isStreaming else out


def tumbling(events: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    """(start, event_type, n) by time window; sliding with a slide. The same on tables and streams."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return with_event_time(events).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", by: str = "user_id") -> DataFrame:
    """(by, start, end, n): sessions of a user that a gap ends."""
    return with_event_time(events).groupBy(F.session_window("ts", gap).alias("w"), by).agg(F.count("*").alias("n")).select(by, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def deduplicated(events: DataFrame, key: str = "event_id") -> DataFrame:
    timed = with_event_time(events)
    return timed.dropDuplicatesWithinWatermark([key]) if events.isStreaming else timed.dropDuplicates([key])


def near(left: DataFrame, right: DataFrame, seconds: int, by: str = "user_id") -> DataFrame:
    """Pairs of a left and a right event of one user at most so many seconds apart; both sides need a watermark on streams."""
    a, b = with_event_time(left).alias("a"), with_event_time(right).alias("b")
    span = F.expr(f"b.ts BETWEEN a.ts - INTERVAL {seconds} SECONDS AND a.ts + INTERVAL {seconds} SECONDS")
    return a.join(b, (F.col(f"a.{by}") == F.col(f"b.{by}")) & span)


def drained(spark: SparkSession, stream: DataFrame, path: str, mode: str = "append") -> DataFrame:
    """What a stream gives until its input is used up, written below path and read again."""
    query = stream.writeStream.format("parquet").outputMode(mode).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start(f"{path}/rows")
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/rows")


def latest(spark: SparkSession, state: DataFrame, path: str) -> DataFrame:
    """The state of a streamed aggregate when its input is used up: every batch replaces the table, whole."""

    def one(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows")

    state.writeStream.foreachBatch(one).outputMode("complete").option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(state.schema).parquet(f"{path}/rows")


def alarms(misses: DataFrame, threshold_percent: int = 5) -> DataFrame:
    """The batches (…, n, n_miss) of an ingestion that miss more than the threshold: where to learn anew."""
    return misses.where(F.col("n_miss") * 100 > F.col("n") * threshold_percent)
