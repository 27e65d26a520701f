"""Window length from the autocorrelation: the lag in [lo, hi] of its highest local maximum."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hierscan.operators.windows import POINTS_PER_CHUNK, chunk

LO, HI, DEFAULT = 8, 256, 64


def lag_sums(series: DataFrame, hi: int = HI) -> DataFrame:
    """series_id, lag, r for lags 0 ... hi + 1 of regular series (series_id, t, v): sums within chunks that reach hi + 1 points beyond their own, added up by lag.

    A series without spread has 0 at every lag, and so has a series at lags as long as itself.
    """
    series = series.select("series_id", "t", "v")
    stats = series.groupBy("series_id").agg(F.avg("v").alias("mu"), (F.var_pop("v") * F.count("*")).alias("all"))
    chunks = chunk(series, hi + 2).withColumn("own", F.lit(POINTS_PER_CHUNK) - F.col("t0") % POINTS_PER_CHUNK).join(stats, "series_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                name, xs, own, mu, whole = (batch.column(c)[k] for c in range(5))
                if not whole.as_py():
                    continue
                c = np.nan_to_num(xs.values.to_numpy(zero_copy_only=False).astype(np.float64) - mu.as_py())
                n = min(own.as_py(), len(c))
                sums = np.array([c[:n][: max(0, len(c) - lag)] @ c[lag : lag + n] for lag in range(hi + 2)])
                yield pa.record_batch({"series_id": pa.array([name.as_py()] * (hi + 2), pa.string()), "lag": pa.array(np.arange(hi + 2, dtype=np.int32)), "r": sums / whole.as_py()})

    found = chunks.select("series_id", "xs", "own", "mu", "all").mapInArrow(run, "series_id string, lag int, r double").groupBy("series_id", "lag").agg(F.sum("r").alias("r"))
    every = stats.select("series_id", F.explode(F.sequence(F.lit(0), F.lit(hi + 1))).alias("lag"))
    return every.join(found, ["series_id", "lag"], "left").select("series_id", "lag", F.coalesce("r", F.lit(0.0)).alias("r"))


def acf(series: DataFrame, hi: int = HI) -> DataFrame:
    """lag, r for lags 0 ... hi + 1 of a single regular series (t, v); lags as long as the series are left out."""
    one = series.withColumn("series_id", F.lit("s"))
    length = one.agg(F.count("*").alias("n"))
    return lag_sums(one, hi).crossJoin(F.broadcast(length)).where("lag < n").select("lag", "r")


def acf_choice(series: DataFrame, lo: int = LO, hi: int = HI, default: int = DEFAULT) -> DataFrame:
    """One row: m."""
    return choice(acf(series, hi), lo, hi, default)


def choice(a: DataFrame, lo: int = LO, hi: int = HI, default: int = DEFAULT) -> DataFrame:
    """One row: m, from lag and r."""
    before, after = a.select((F.col("lag") + 1).alias("lag"), F.col("r").alias("p")), a.select((F.col("lag") - 1).alias("lag"), F.col("r").alias("n"))
    peaks = a.join(before, "lag").join(after, "lag").where((F.col("r") > F.col("p")) & (F.col("r") > F.col("n")) & F.col("lag").between(lo, hi))
    return peaks.agg(F.coalesce(F.min(F.struct((-F.round("r", 9)).alias("r"), "lag"))["lag"].cast("long"), F.lit(default).cast("long")).alias("m"))


def acf_all(series: DataFrame, hi: int = HI) -> DataFrame:
    """lag, r: the mean over all series (series_id, t, v) of their autocorrelations."""
    return lag_sums(series, hi).groupBy("lag").agg(F.avg("r").alias("r"))


def acf_window(series: DataFrame, lo: int = LO, hi: int = HI, default: int = DEFAULT) -> int:
    """One length for a whole collection: the choice from the mean autocorrelation of all its series."""
    return int(choice(acf_all(series, hi), lo, hi, default).first()["m"])
