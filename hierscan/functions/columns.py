"""Column functions on windows: the four normalisation policies and the distance."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def l2(x: Column | str, y: Column | str) -> Column:
    """Euclidean distance of two arrays."""
    return F.sqrt(F.aggregate(F.zip_with(x, y, lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, v: s + v))


def total(x: Column | str, f=lambda v: v) -> Column:
    return F.aggregate(x, F.lit(0.0), lambda s, v: s + f(v))


def normalised(x: Column | str, policy: str) -> Column:
    """none, zscore, minmax or unit; a window without spread (or length) becomes zeros."""
    x = F.col(x) if isinstance(x, str) else x
    if policy == "none":
        return x
    if policy == "zscore":
        mean = total(x) / F.size(x)
        sigma = F.sqrt(total(x, lambda v: (v - mean) * (v - mean)) / F.size(x))
        return F.transform(x, lambda v: F.when(sigma > 0, (v - mean) / sigma).otherwise(0.0))
    if policy == "minmax":
        low, span = F.array_min(x), F.array_max(x) - F.array_min(x)
        return F.transform(x, lambda v: F.when(span > 0, (v - low) / span).otherwise(0.0))
    if policy != "unit":
        raise ValueError("policy: none, zscore, minmax or unit")
    norm = F.sqrt(total(x, lambda v: v * v))
    return F.transform(x, lambda v: F.when(norm > 0, v / norm).otherwise(0.0))


def normalise(windows: DataFrame, policy: str, quantise_after: float | None = 10_000) -> DataFrame:
    """Windows under a policy. What isn't whole any more goes back to a lattice of steps 1 / quantise_after."""
    if policy == "none":
        return windows
    out = windows.withColumn("x", normalised("x", policy))
    return out.withColumn("x", F.transform("x", lambda v: F.round(v * quantise_after))) if quantise_after else out
