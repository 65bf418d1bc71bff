"""The continuous query on Structured Streaming, and windowed aggregations of tuple streams.

Tuples are summed into ticks under a watermark. In each micro-batch the ticks that closed go to a history table,
one folder a tick (replaced as a whole: a batch that runs again leaves the same), and the batch functions answer for
exactly these ticks from the folders of the last h. History is the retention that window recall needs.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import series
from ..plans.engine import threshold_pairs
from ..sources.snapshot import shared_folder
from ..sources.tables import SCHEMAS, write_by_tick

TUPLES = "series_id long, ts timestamp, value double"


def folder(spark: SparkSession, what: str) -> str:
    return f"{shared_folder(spark)}/{what}-{uuid.uuid4().hex}"


def events_stream(spark: SparkSession, sf: str) -> DataFrame:
    """The events table as a stream of its files."""
    raw = spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", 1).parquet(f"{sf}/event[s].parquet")
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def replay(spark: SparkSession, tuples: DataFrame, parts: int) -> DataFrame:
    """tuples (series_id, ts, value) written in time order as so many files, and read as a stream a file a trigger."""
    path = folder(spark, "replay")
    ends = tuples.agg(F.min("ts").cast("long").alias("lo"), F.max("ts").cast("long").alias("hi")).first()
    step = (ends["hi"] - ends["lo"]) // parts + 1
    for k in range(parts):
        low = ends["lo"] + k * step
        own = tuples.where((F.col("ts").cast("long") >= low) & (F.col("ts").cast("long") < low + step))
        own.coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(TUPLES).option("maxFilesPerTrigger", 1).parquet(path)


def closed_ticks(stream: DataFrame, late: str = "0 seconds", tick: str = "1 day") -> DataFrame:
    """tick, series_id, value: sums of ticks that the watermark has passed."""
    summed = stream.withWatermark("ts", late).groupBy(F.window("ts", tick).alias("w"), "series_id").agg(F.sum("value").alias("value"))
    return summed.select(F.col("w.start").alias("tick"), "series_id", "value")


def continuous_pairs(stream: DataFrame, h: int, eps: float, out: str, history: str, late: str = "0 seconds", tick: str = "day", method: str = "pivot_affine", **options):
    """Starts the query; pairs of each closed tick appear under out/tick=..., its windows' values under history/tick=..."""
    spark = stream.sparkSession

    def answer(batch: DataFrame, batch_id: int) -> None:
        held = batch.persist()
        ends = held.agg(F.min("tick").alias("lo"), F.max("tick").alias("hi")).first()
        if ends["lo"] is not None:
            write_by_tick(held, history)
            step = F.expr(f"interval {h - 1} {tick}")
            near = spark.read.schema("series_id long, value double, tick timestamp").parquet(history).where((F.col("tick") >= F.lit(ends["lo"]) - step) & (F.col("tick") <= F.lit(ends["hi"])))
            windows = series.sliding(series.densify(near, tick), h).where(F.col("tick") >= F.lit(ends["lo"]))
            write_by_tick(threshold_pairs(series.unit(windows), eps, h, method, **options), out)
        held.unpersist()

    return closed_ticks(stream, late, f"1 {tick}").writeStream.outputMode("append").option("checkpointLocation", folder(spark, "query")).foreachBatch(answer).trigger(availableNow=True).start()


def run_to_table(df: DataFrame, mode: str) -> DataFrame:
    """Runs a streaming aggregation over what is there and returns its last result."""
    spark, name = df.sparkSession, f"t{uuid.uuid4().hex}"
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", folder(spark, "query")).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name)


def tumbling(stream: DataFrame, width: str = "1 day") -> DataFrame:
    return stream.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sliding(stream: DataFrame, width: str = "7 days", step: str = "1 day") -> DataFrame:
    return stream.groupBy(F.window("ts", width, step).alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sessions(stream: DataFrame, gap: str = "6 hours") -> DataFrame:
    return stream.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def weeks_of_days(stream: DataFrame, late: str = "0 seconds", width: str = "7 days", step: str = "1 day") -> DataFrame:
    """Counts of sliding windows over counts of tumbling ones: the sliding step keeps a row a day, not a row an event and window."""
    days = stream.withWatermark("ts", late).groupBy(F.window("ts", step).alias("d"), "event_type").agg(F.count("*").alias("n"))
    weeks = days.groupBy(F.window(F.window_time("d"), width, step).alias("w"), "event_type").agg(F.sum("n").alias("n"))
    return weeks.select(F.col("w.start").alias("start"), "event_type", "n")


def once_each(stream: DataFrame, late: str = "1 day") -> DataFrame:
    """Tuples without repeats that come within the watermark."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def clicks_before_purchases(stream: DataFrame, again: DataFrame, within: str = "1 hour", late: str = "1 day") -> DataFrame:
    """Clicks and purchases of one user with a purchase at most so long after its click: an interval join of two streams.

    Both sides have watermarks, so state is kept only as long as a partner may still come."""
    clicks = stream.where("event_type = 'click'").select(F.col("user_id").alias("click_user"), F.col("ts").alias("click_ts"), F.col("event_id").alias("click")).withWatermark("click_ts", late)
    buys = again.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("purchase")).withWatermark("ts", late)
    return clicks.join(buys, F.expr(f"user_id = click_user AND ts >= click_ts AND ts <= click_ts + interval {within}")).select("click", "purchase")


class WindowKeeper:
    """State of one series in applyInPandasWithState: the last h values, newest first."""

    def __init__(self, h: int) -> None:
        self.h = h

    def __call__(self, key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        held = list(state.get[0]) if state.exists else []
        rows = pd.concat(list(frames)).sort_values("tick")
        out = []
        for tick, value in zip(rows["tick"], rows["value"], strict=True):
            held = [float(value), *held][: self.h]
            if len(held) == self.h:
                out.append((tick, key[0], held))
        state.update((held,))
        yield pd.DataFrame(out, columns=["tick", "series_id", "w"])


def stateful_windows(ticks: DataFrame, h: int) -> DataFrame:
    """Windows from a stream of dense (tick, series_id, value), with h numbers of state a series."""
    return ticks.groupBy("series_id").applyInPandasWithState(WindowKeeper(h), "tick timestamp, series_id long, w array<double>", "held array<double>", "append", "NoTimeout")
