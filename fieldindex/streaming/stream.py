"""Samples that arrive over time: snapshots of a field, standing value queries, last values."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.query import sent

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files_at_once: int = 8) -> DataFrame:
    """A stream of event files."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_at_once).parquet(path)


def snapshots(events: DataFrame, window: str = "1 day", bins: int = 16, late: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Mean value (cents) of each user bin in each window, tumbling or sliding; later rows than the
    watermark allows are left out. Works on streams and tables alike."""
    bin_ = F.pmod("user_id", F.lit(bins)).alias("x")
    over = F.window("ts", window, slide) if slide else F.window("ts", window)
    return (
        events.withWatermark("ts", late).groupBy(over.alias("w"), bin_)
        .agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("total"))
        .select(F.col("w.start").alias("snapshot_ts"), "x", "n", F.call_function("div", F.col("total"), F.col("n")).alias("value"))
    )


def bursts(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Sessions of a user's samples."""
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def once(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event id once within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def watch(values: DataFrame, standing: DataFrame) -> DataFrame:
    """Which standing value queries (qid, lo, hi; a bounded table) each new sample satisfies."""
    cents = F.round(F.col("value") * 100).cast("long")
    return values.withColumn("w", cents).join(sent(standing), (F.col("w") >= F.col("lo")) & (F.col("w") <= F.col("hi"))).select("qid", "event_id", "user_id", "ts", "w")


def last_values(events: DataFrame) -> DataFrame:
    """The newest value of each user so far, kept as state: user_id, ts, value."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def newest(key, parts, state):
        best = state.get if state.exists else None
        for p in parts:
            for ts, event, value in zip(p["ts"], p["event_id"], p["value"], strict=True):
                now = (int(pd.Timestamp(ts).value // 1000), int(event), float(value))
                best = now if best is None or now[:2] > tuple(best)[:2] else best
        if best is not None:
            state.update(tuple(best))
            yield pd.DataFrame({"user_id": [key[0]], "micros": [best[0]], "value": [best[2]]})

    return events.groupBy("user_id").applyInPandasWithState(newest, "user_id long, micros long, value double", "micros long, event long, value double", "update", GroupStateTimeout.NoTimeout)


def drain(stream: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Run a stream over what is there and return the memory table: for tests and small results."""
    writer = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    q = writer.start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


def apply_updates(stream: DataFrame, handle, checkpoint: str):
    """Hand each micro-batch of snapshots to handle(batch, epoch), which rebuilds the touched blocks."""
    return stream.writeStream.foreachBatch(handle).option("checkpointLocation", checkpoint).outputMode("update").trigger(availableNow=True).start()
