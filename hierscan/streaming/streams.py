"""Streaming forms: windowed counts and sums with watermarks, sessions, deduplication, and scoring of new windows against frozen references.

Event times are cast to TIMESTAMP, which watermarks need. Results of append mode hold the windows that the last watermark
has closed.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hierscan.operators import kernel
from hierscan.plans.lineage import settle


def events_stream(spark: SparkSession, sf_dir: str, files: int | None = None) -> DataFrame:
    """The events table as a stream with a proper event time.

    All files come in one trigger, so that no row is late whatever the order of the files; `files` a trigger drop rows of
    later files that are older than the watermark.
    """
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema)
    if files:
        reader = reader.option("maxFilesPerTrigger", files)
    stream = reader.parquet(path if _is_folder(spark, path) else f"{sf_dir}/events*.parquet")
    return stream.withColumn("time", F.col("ts").cast("timestamp"))


def _is_folder(spark: SparkSession, path: str) -> bool:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(where).isDirectory()


def hourly_sums(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """start, n, v by hour; repeated event ids within the watermark count once."""
    once = events.withWatermark("time", late).dropDuplicatesWithinWatermark(["event_id"])
    hours = once.groupBy(F.window("time", "1 hour")).agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100)).alias("v"))
    return hours.select(F.col("window.start").alias("start"), "n", "v")


def sliding_sums(events: DataFrame, late: str = "1 hour") -> DataFrame:
    s = events.withWatermark("time", late).groupBy(F.window("time", "2 hours", "1 hour"), "event_type").agg(F.count("*").alias("n"))
    return s.select(F.col("window.start").alias("start"), "event_type", "n")


def user_sessions(events: DataFrame, gap: str = "2 hours", late: str = "1 hour") -> DataFrame:
    """user_id, start, end, n of sessions that a pause ends."""
    s = events.withWatermark("time", late).groupBy(F.session_window("time", gap), "user_id").agg(F.count("*").alias("n"))
    return s.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def run_to_end(stream: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Runs a stream over what is there and gives the rows that it put out, as files in the session's shared folder, so that they needn't fit into the driver. Files only take append mode."""
    spark = stream.sparkSession
    settle(spark.range(0))  # makes sure of a shared folder
    base = f"{spark.sparkContext.getCheckpointDir()}/stream-{name}"
    where = spark._jvm.org.apache.hadoop.fs.Path(f"{base}/rows")
    where.getFileSystem(spark._jsc.hadoopConfiguration()).mkdirs(where)  # no files in: no batch, but a folder to read
    writer = stream.writeStream.format("parquet").queryName(name).outputMode(mode).trigger(availableNow=True)
    query = writer.option("path", f"{base}/rows").option("checkpointLocation", checkpoint or f"{base}/state").start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/rows")


def window_scorer(refs: dict[int, np.ndarray], stats: dict[int, tuple[float, float]], m: int) -> Callable:
    """State function for applyInPandasWithState: keeps the last m - 1 points of a series and scores each new window against frozen references.

    Points of a series come in order of t; a late one is dropped. Rows: series_id, t (of the window's first point), s.
    """

    def score(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        held_t, held_v = (list(x) for x in state.get) if state.exists else ([], [])
        points = pd.concat(list(batches)).sort_values("t", kind="stable")
        points = points[points.t > (held_t[-1] if held_t else -1)]
        t, v = held_t + points.t.tolist(), held_v + points.v.tolist()
        state.update((t[-(m - 1) :] if m > 1 else t[-1:], v[-(m - 1) :] if m > 1 else v[-1:]))
        if len(v) >= m:
            x = np.ascontiguousarray(np.lib.stride_tricks.sliding_window_view(np.array(v, np.float64), m))
            best = np.full(len(x), -np.inf)
            for level, r in refs.items():
                q = np.sqrt(kernel.squared(x, r).min(1))
                mu, sigma = stats[level]
                best = np.maximum(best, (q - mu) / sigma if sigma > 0 else 0.0)
            yield pd.DataFrame({"series_id": key[0], "t": t[: len(x)], "s": best})

    return score


def score_stream(points: DataFrame, refs: dict[int, np.ndarray], stats: dict[int, tuple[float, float]], m: int) -> DataFrame:
    """points: a stream of series_id, t, v."""
    return points.groupBy("series_id").applyInPandasWithState(window_scorer(refs, stats, m), "series_id string, t long, s double", "t array<long>, v array<double>", "append", "NoTimeout")
