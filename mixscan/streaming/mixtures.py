"""Mixture of event types over time: tumbling, sliding and session windows, batch and streaming alike."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mixscan.functions.measures import e6, simpson_from_theta
from mixscan.operators.store import shared_dir

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A folder of event files, or one file, as a stream."""
    folder, _, name = path.rpartition("/")
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    one = where.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).getFileStatus(where).isFile()
    reader = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger)
    return reader.option("pathGlobFilter", name).parquet(folder) if one else reader.parquet(path)


def watermarked(stream: DataFrame, late: str) -> DataFrame:
    """Event time with a watermark; watermarks need a time zone, for which the session's stands."""
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def counted(events: DataFrame, window: Column, keys: list[str] = [], late: str | None = None) -> DataFrame:
    """window_start, keys, type, n. With ``late``, a stream drops rows that come later than that."""
    if late:
        events = watermarked(events, late)
    per = events.groupBy(window.alias("w"), *keys, F.col("event_type").alias("type")).agg(F.count("*").alias("n"))
    return per.select(F.col("w.start").alias("window_start"), *keys, "type", "n")


def folded(counts: DataFrame, keys: list[str] = []) -> DataFrame:
    """window_start, keys, n, simpson_e6 of counts per type; windows of a single row count as fully mixed."""
    by = counts.groupBy("window_start", *keys).agg(F.sum("n").alias("n"), F.sum(F.col("n") * (F.col("n") - 1)).alias("theta"))
    value = F.when(F.col("n") > 1, simpson_from_theta(F.col("theta"), F.col("n"))).otherwise(1.0)
    return by.select("window_start", *keys, "n", e6(value).alias("simpson_e6"))


def tumbling(width: str = "1 hour") -> Column:
    return F.window("ts", width)


def sliding(width: str = "2 hours", step: str = "30 minutes") -> Column:
    return F.window("ts", width, step)


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """window_start, user_id, n, simpson_e6 of each user's sessions. A session is one window over all types; counts per type are summed, not collected."""
    by = Window.partitionBy("user_id").orderBy("ts", "event_id")
    opens = F.lag("ts").over(by).isNull() | (F.col("ts") > F.lag("ts").over(by) + F.expr(f"INTERVAL {gap}"))
    told = events.withColumn("session", F.sum(opens.cast("long")).over(by))
    per = told.groupBy("user_id", "session", "event_type").agg(F.count("*").alias("c"), F.min("ts").alias("first"))
    of = per.groupBy("user_id", "session").agg(F.min("first").alias("window_start"), F.sum("c").alias("n"), F.sum(F.col("c") * (F.col("c") - 1)).alias("theta"))
    value = F.when(F.col("n") > 1, simpson_from_theta(F.col("theta"), F.col("n"))).otherwise(1.0)
    return of.select("window_start", "user_id", "n", e6(value).alias("simpson_e6"))


def deduplicated(stream: DataFrame, late: str = "10 minutes") -> DataFrame:
    return watermarked(stream, late).dropDuplicatesWithinWatermark(["event_id"])


def running_mixture(stream: DataFrame, key: str = "user_id") -> DataFrame:
    """key, n, theta after each micro-batch: state is the counts per type, and a row adds twice the earlier rows of its type."""

    def update(k: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        names, counts, theta = state.get if state.exists else ([], [], 0)
        held = dict(zip(names, counts))
        for f in frames:
            for kind, n in f["event_type"].value_counts().items():
                before = held.get(kind, 0)
                theta += (before + n) * (before + n - 1) - before * (before - 1)
                held[kind] = before + int(n)
        state.update((list(held), list(held.values()), int(theta)))
        yield pd.DataFrame({key: [k[0]], "n": [sum(held.values())], "theta": [int(theta)]})

    return stream.groupBy(key).applyInPandasWithState(update, f"{key} long, n long, theta long", "names array<string>, counts array<long>, theta long", "update", "NoTimeout")


def drained(stream: DataFrame, mode: str = "complete", each: Callable[[DataFrame, int], None] | None = None) -> DataFrame | None:
    """Runs a stream over all that is there; returns the memory table, or hands each micro-batch to ``each``."""
    spark = stream.sparkSession
    base = shared_dir(spark)
    name = f"mixture_{uuid.uuid4().hex}"
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/{name}").trigger(availableNow=True)
    query = (writer.foreachBatch(each) if each else writer.format("memory").queryName(name)).start()
    query.awaitTermination()
    return None if each else spark.table(name)


def as_batch(counts: DataFrame) -> DataFrame:
    """A stream's windows with times as the batch form has them."""
    return counts.withColumn("window_start", F.col("window_start").cast("timestamp_ntz"))


def normalised_stream(counts: DataFrame, reference: DataFrame) -> DataFrame:
    """Stream-static join of per-window sizes with reference levels (size, r)."""
    return counts.join(reference, counts["n"] == reference["size"])
