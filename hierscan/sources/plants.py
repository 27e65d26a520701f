"""Anomalies planted into a series, with labels: closed forms in t, no random numbers. T is the length, A the range and M the median of the values."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PLANTS = ("P1", "P2", "P3", "P4", "P5", "P6", "P7", "P8", "P9")
TYPES = {"P1": ("point", "several"), "P2": ("seq", "single"), "P3": ("seq", "single"), "P4": ("seq", "near-duplicate"), "P5": ("seq", "several"), "P6": ("seq", "different"), "P7": ("seq", "single"), "P8": ("mix", "different"), "P9": ("seq", "several")}


def within(t: Column, a: int, b: int) -> Column:
    return (t >= a) & (t < b)


def plant(series: DataFrame, name: str, m: int) -> DataFrame:
    """The series (channel 0 changed) with v and label."""
    size = series.where("channel = 0").agg(F.max("t") + 1, F.max("v") - F.min("v"), F.percentile("v", F.lit(0.5))).first()
    length, a, mid = int(size[0]), float(size[1]), float(size[2])
    t, v, steps = F.col("t"), F.col("v"), []

    def square(start: int) -> tuple[Column, Column]:
        return within(t, start, start + m), F.lit(mid) + 0.9 * a * F.signum(F.sin(2 * (t - start)))

    spikes = ((t == length // 7) | (t == length // 2 + 11), lambda x: x + 1.5 * a)
    shift = (within(t, length // 3, length // 3 + 2 * m), lambda x: x + 0.8 * a)
    twins = [(w, lambda x, y=y: y) for w, y in (square(k * length // 5) for k in (1, 3, 4))]
    if name == "P1":
        steps = [spikes]
    elif name == "P2":
        w, y = square(3 * length // 5)
        steps = [(w, lambda x: y)]
    elif name == "P3":
        steps = [shift]
    elif name == "P4":
        steps = twins
    elif name == "P5":
        bump = lambda at: (within(t, at, at + m), lambda x: x + 0.3 * a * F.signum(F.sin(2 * (t - at))))
        steps = [bump(length // 4), bump(3 * length // 4)]
        v = v + F.when(t >= length // 2, a).otherwise(0.0)
    elif name == "P6":
        at = [k * length // 5 for k in (1, 2, 3, 4)]
        steps = [
            (within(t, at[0], at[0] + 3 * m), lambda x: F.lit(mid) + 0.5 * a * F.sin(t - at[0])),
            (within(t, at[1], at[1] + 3 * m), lambda x: x + a * (t - at[1]) / (3 * m)),
            (within(t, at[2], at[2] + 3 * m), lambda x: F.lit(mid)),
            (within(t, at[3], at[3] + 3 * m), lambda x: x + F.when(t % 2 == 0, 0.3 * a).otherwise(-0.3 * a)),
        ]
    elif name == "P7":
        steps = [(within(t, length // 2, length // 2 + m // 2), lambda x: F.lit(0.0))]
    elif name == "P8":
        steps = [spikes, *twins, shift]
    elif name == "P9":
        steps = [spikes, (within(t, length // 3, length // 3 + m), lambda x: x + 0.1 * a * F.signum(F.sin(2 * (t - length // 3))))]
    else:
        raise ValueError(f"no plant {name}")
    label = F.lit(False)
    for where, change in steps:
        v, label = F.when(where, change(v)).otherwise(v), label | where
    first = F.col("channel") == 0
    return series.select("series_id", "channel", "t", F.round(F.when(first, v).otherwise(F.col("v"))).alias("v"), label.cast("int").alias("label"))
