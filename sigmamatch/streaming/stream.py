"""Structured Streaming: queries that arrive, and vectors measured from observations that arrive."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.identify import mliq_scan, tiq_scan


def identify(stream: DataFrame, db: DataFrame, sink: Callable[[DataFrame, int], None], kind: str = "mliq", k: int = 1, threshold: float = 0.2, **options):
    """Answer each micro-batch of queries against a static database; ``sink`` gets (answers, batch id)."""

    def each(batch: DataFrame, number: int) -> None:
        queries = batch.select("qid", "mu", "sigma")
        sink(mliq_scan(db, queries, k) if kind == "mliq" else tiq_scan(db, queries, threshold), number)

    writer = stream.writeStream.foreachBatch(each).trigger(availableNow=True)
    for name, value in options.items():
        writer = writer.option(name, value)
    return writer.start()


def event_time(events: DataFrame) -> DataFrame:
    """Stored times have no zone; watermarks need one."""
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def windowed_pfv(events: DataFrame, size: str = "1 day", slide: str | None = None, late: str = "1 hour", least: int = 2) -> DataFrame:
    """Mean and standard error of ln(value) per user, event type and window; windows without a spread are left out."""
    timed = event_time(events).where("value > 0")
    if timed.isStreaming:
        timed = timed.withWatermark("ts", late)
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    x = F.log("value")
    rows = timed.groupBy(window.alias("w"), "user_id", "event_type").agg(F.count("*").alias("n"), F.avg(x).alias("mu"), F.stddev_samp(x).alias("sd"))
    return rows.where((F.col("n") >= least) & (F.col("sd") > 0)).select(F.col("w.start").alias("start"), "user_id", "event_type", "n", "mu", (F.col("sd") / F.sqrt(F.col("n").cast("double"))).alias("sigma"))


def session_pfv(events: DataFrame, gap: str = "1 hour", late: str = "1 hour", least: int = 2) -> DataFrame:
    timed = event_time(events).where("value > 0")
    if timed.isStreaming:
        timed = timed.withWatermark("ts", late)
    x = F.log("value")
    rows = timed.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"), F.avg(x).alias("mu"), F.stddev_samp(x).alias("sd"))
    return rows.where((F.col("n") >= least) & (F.col("sd") > 0)).select(F.col("w.start").alias("start"), "user_id", "n", "mu", (F.col("sd") / F.sqrt(F.col("n").cast("double"))).alias("sigma"))


def without_repeats(events: DataFrame, late: str = "1 hour") -> DataFrame:
    timed = event_time(events)
    return timed.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if timed.isStreaming else timed.dropDuplicates(["event_id"])


def running_pfv(events: DataFrame) -> DataFrame:
    """(user_id, n, mu, sigma) after each micro-batch: running mean and standard error per user (stateful)."""

    def update(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        import numpy as np

        n, mean, m2 = state.get if state.exists else (0, 0.0, 0.0)
        for pdf in frames:
            for x in np.log(pdf["value"].to_numpy()):
                n += 1
                delta = float(x) - mean
                mean += delta / n
                m2 += delta * (float(x) - mean)
        state.update((n, mean, m2))
        sigma = (m2 / (n - 1) / n) ** 0.5 if n > 1 else None
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "mu": [mean], "sigma": [sigma]})

    rows = events.where("value > 0").select("user_id", "value")
    return rows.groupBy("user_id").applyInPandasWithState(update, "user_id long, n long, mu double, sigma double", "n long, mean double, m2 double", "update", "NoTimeout")


def available(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.readStream.schema(schema).parquet(path)
