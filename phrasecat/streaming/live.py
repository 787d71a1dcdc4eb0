"""Structured Streaming over log lines: scoring with a frozen model, windowed counts, duplicates, joins, live density."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from phrasecat.plans.pipeline import PhraseCategorizerModel
from phrasecat.sources.corpora import log_lines  # noqa: F401  lines of a stream of events

EVENTS = T.StructType(
    [
        T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampType()), T.StructField("user_id", T.LongType()),
        T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType()),
    ]
)


def event_stream(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """Files of events as they appear in a folder."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def score_to(lines: DataFrame, model: PhraseCategorizerModel, out: str, checkpoint: str):
    """Annotates every micro-batch with the frozen model and appends it, one folder a batch: a repeated batch replaces its own."""

    def one(batch: DataFrame, number: int) -> None:
        model.transform(batch).write.mode("overwrite").parquet(f"{out}/batch={number}")

    return lines.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed_counts(events: DataFrame, kind: str = "tumbling", late: str = "1 hour") -> DataFrame:
    """Events per type and window: tumbling days, sliding 6 hours each hour, or sessions of a site with 30-minute gaps."""
    marked = events.withWatermark("ts", late)
    if kind == "session":
        return marked.groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("n")).select("w.start", "w.end", "user_id", "n")
    window = F.window("ts", "1 day") if kind == "tumbling" else F.window("ts", "6 hours", "1 hour")
    return marked.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select("w.start", "w.end", "event_type", "n", "total")


def without_repeats(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def errors_then_clicks(events: DataFrame, within: str = "10 minutes", late: str = "1 hour") -> DataFrame:
    """Clicks of a user at most ``within`` after that user's error: both sides bounded by watermarks."""
    e = events.filter("event_type = 'error'").select(F.col("user_id").alias("error_user"), F.col("ts").alias("error_ts"), F.col("event_id").alias("error_id")).withWatermark("error_ts", late)
    c = events.filter("event_type = 'click'").select("user_id", "ts", "event_id").withWatermark("ts", late)
    return c.join(e, F.expr(f"user_id = error_user AND ts >= error_ts AND ts <= error_ts + INTERVAL {within}")).select("user_id", "event_id", "error_id", "ts", "error_ts")


def running_bits(coded: DataFrame, n_bits: int = 32, alarm: float = 0.37, least: int = 20, idle: str | None = None) -> DataFrame:
    """(cluster, n, spread, drift) after each micro-batch: bit counts per cluster as state, spread = mean Hamming distance of its members.

    ``drift`` is raised when at least ``least`` members lie further apart, on average, than ``alarm`` as a share of bits (the cut
    that made the cluster).  State per cluster is n_bits + 1 numbers, whatever has passed; with ``idle`` ("7 days") it goes after
    so long without rows, which needs a query that runs on (with timeouts Spark never sees an available-now query as done).
    """
    state = T.StructType([T.StructField("n", T.LongType()), T.StructField("ones", T.ArrayType(T.LongType()))])
    result = T.StructType([T.StructField("cluster", T.LongType()), T.StructField("n", T.LongType()), T.StructField("spread", T.DoubleType()), T.StructField("drift", T.BooleanType())])
    wait = int(pd.Timedelta(idle).total_seconds() * 1000) if idle else None

    def update(key: tuple, frames: Iterator[pd.DataFrame], held) -> Iterator[pd.DataFrame]:
        if held.hasTimedOut:
            held.remove()
            return
        n, ones = (held.get[0], list(held.get[1])) if held.exists else (0, [0] * n_bits)
        for pdf in frames:
            n += len(pdf)
            codes = pdf.code.to_numpy()
            for b in range(n_bits):
                ones[b] += int(((codes >> b) & 1).sum())
        held.update((n, ones))
        if wait:
            held.setTimeoutDuration(wait)
        pairs = n * (n - 1) / 2
        spread = sum(p * (n - p) for p in ones) / pairs if pairs else 0.0
        yield pd.DataFrame({"cluster": [key[0]], "n": [n], "spread": [spread], "drift": [n >= least and spread > alarm * n_bits]})

    return coded.select(F.col("cluster").cast("long").alias("cluster"), "code").groupBy("cluster").applyInPandasWithState(update, result, state, "update", "ProcessingTimeTimeout" if wait else "NoTimeout")
