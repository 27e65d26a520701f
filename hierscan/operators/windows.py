"""Overlapping windows. Series are cut into chunks with a halo, and windows are slices of a chunk, so no task holds a whole series."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hierscan.plans.lineage import settle

POINTS_PER_CHUNK = 65_536


def chunk(series: DataFrame, m: int, points: int = POINTS_PER_CHUNK) -> DataFrame:
    """series_id, chunk_id, t0, xs: the points of a chunk and the m - 1 that follow it. Series are univariate and regular; `v` may be an array."""
    own = F.floor(F.col("t") / points).cast("long")
    back = (F.col("t") % points < m - 1) & (own > 0)
    dealt = series.select("series_id", "t", "v", F.explode(F.when(back, F.array(own, own - 1)).otherwise(F.array(own))).alias("chunk_id"))
    packed = dealt.groupBy("series_id", "chunk_id").agg(F.array_sort(F.collect_list(F.struct("t", "v"))).alias("points"))
    return packed.select("series_id", "chunk_id", F.col("points")[0]["t"].alias("t0"), F.col("points.v").alias("xs"))


def vectors(series: DataFrame) -> DataFrame:
    """Channels of a multivariate series side by side: series_id, t, v (array in the order of channels)."""
    packed = series.groupBy("series_id", "t").agg(F.array_sort(F.collect_list(F.struct("channel", "v"))).alias("c"))
    return packed.select("series_id", "t", F.col("c.v").alias("v"))


def slide(series: DataFrame, m: int, stride: int = 1, tail: str = "drop", points: int = POINTS_PER_CHUNK, keep: bool = False) -> DataFrame:
    """series_id, i, start, x: window i covers t = start ... start + m - 1. Windows with a null or a number that isn't finite are left out.

    tail="anchor" adds a last window that ends with the series if the stride leaves points uncovered. Shorter series than m have no window.
    keep: settle the chunks, so that windows are cut again from them in each use and never written themselves.
    """
    multi = "channel" in series.columns and series.where("channel > 0").limit(1).count() > 0
    source = vectors(series) if multi else series
    chunks = chunk(source, m, points)
    if tail == "anchor":
        ends = source.groupBy("series_id").agg((F.max("t") + 1 - m).alias("anchor"))
        chunks = chunks.join(ends, "series_id")
    chunks = settle(chunks) if keep else chunks
    first = F.col("chunk_id") * points
    last = F.least(first + points - 1, F.col("t0") + F.size("xs") - m)
    starts = F.when(last >= first, F.expr(f"filter(sequence(chunk_id * {points}, least(chunk_id * {points} + {points - 1}, t0 + size(xs) - {m})), s -> s % {stride} = 0 OR {'s = anchor' if tail == 'anchor' else 'false'})"))
    cut = chunks.select("series_id", "t0", "xs", F.explode(starts).alias("start"))
    x = F.slice("xs", (F.col("start") - F.col("t0") + 1).cast("int"), m)
    if multi:
        x = F.flatten(F.transform(F.sequence(F.lit(0), F.size(x[0]) - 1), lambda c: F.transform(x, lambda v: v[c])))
    found = cut.select("series_id", F.ceil(F.col("start") / stride).cast("long").alias("i"), "start", x.alias("x"))
    return found.where(F.forall("x", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))))


def standardise_channels(series: DataFrame, quantise_after: float | None = 10_000) -> DataFrame:
    """Each channel of a series to mean 0 and deviation 1 over its whole length; a constant channel becomes zeros. Then back to a lattice."""
    stats = series.groupBy("series_id", "channel").agg(F.avg("v").alias("mu"), F.stddev_pop("v").alias("sigma"))
    z = F.when(F.col("sigma") > 0, (F.col("v") - F.col("mu")) / F.col("sigma")).otherwise(0.0)
    z = F.round(z, 4) * quantise_after if quantise_after else z
    return series.join(stats, ["series_id", "channel"]).select("series_id", "channel", "t", (F.round(z) if quantise_after else z).alias("v"))


def covering(windows: DataFrame, points: DataFrame, m: int) -> DataFrame:
    """Points with the windows that cover them, as a range join on buckets of m slots."""
    w = windows.select("series_id", "i", "start", F.explode(F.array(F.floor(F.col("start") / m), F.floor(F.col("start") / m) + 1)).alias("bucket"))
    p = points.withColumn("bucket", F.floor(F.col("t") / m))
    return p.join(w, ["series_id", "bucket"]).where((F.col("t") >= F.col("start")) & (F.col("t") < F.col("start") + m)).drop("bucket")
