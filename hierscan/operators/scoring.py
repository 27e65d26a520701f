"""From level scores to a timeline: standardisation within levels, fusion across them, averaging over covering windows."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hierscan.operators.windows import POINTS_PER_CHUNK


def level_stats(scores: DataFrame) -> DataFrame:
    return scores.groupBy("series_id", "level").agg(F.count("*").alias("n"), F.avg("q").alias("mu"), F.stddev_pop("q").alias("sigma"))


def standardise_levels(scores: DataFrame, mode: str = "guard", delta: float = 1e-8) -> DataFrame:
    """series_id, level, i, z. guard: a level without spread gives 0; delta: sigma + delta divides; none: the raw scores."""
    if mode == "none":
        return scores.select("series_id", "level", "i", F.col("q").alias("z"))
    both = scores.join(level_stats(scores), ["series_id", "level"])
    if mode == "delta":
        z = (F.col("q") - F.col("mu")) / (F.col("sigma") + delta)
    elif mode == "guard":
        z = F.when(F.col("sigma") > 0, (F.col("q") - F.col("mu")) / F.col("sigma")).otherwise(0.0)
    else:
        raise ValueError("mode: guard, delta or none")
    return both.select("series_id", "level", "i", z.alias("z"))


def fuse(z: DataFrame, how: str = "max") -> DataFrame:
    """series_id, i, s, argmax_level (the lowest level of the largest z). how: max, mean, or aom (average of the maxima of even and odd levels)."""
    top = F.min(F.struct((-F.col("z")).alias("z"), "level"))
    if how == "max":
        return z.groupBy("series_id", "i").agg(F.max("z").alias("s"), top["level"].alias("argmax_level"))
    if how == "mean":
        return z.groupBy("series_id", "i").agg(F.avg("z").alias("s"), top["level"].alias("argmax_level"))
    if how != "aom":
        raise ValueError("how: max, mean or aom")
    halves = z.groupBy("series_id", "i", (F.col("level") % 2).alias("h")).agg(F.max("z").alias("m"), top.alias("t"))
    return halves.groupBy("series_id", "i").agg(F.avg("m").alias("s"), F.min("t")["level"].alias("argmax_level"))


def fuse_prefix(z: DataFrame) -> DataFrame:
    """series_id, depth, i, s: the fusion of levels up to each depth."""
    order = Window.partitionBy("series_id", "i").orderBy("level")
    return z.select("series_id", F.col("level").alias("depth"), "i", F.max("z").over(order).alias("s"))


def single_level(scores: DataFrame, share: float = 0.01) -> DataFrame:
    """The scores of the first level with fewer references than `share` of the windows, or of the last one. References score 0 at their own level."""
    sizes = scores.groupBy("series_id", "level").agg(F.count("*").alias("n"), F.sum((F.col("ref") == F.col("i")).cast("int")).alias("refs"))
    few = F.when((F.col("level") > 0) & (F.col("refs") < share * F.col("n")), F.col("level"))
    chosen = sizes.groupBy("series_id").agg(F.coalesce(F.min(few), F.max("level")).alias("chosen"))
    return scores.join(F.broadcast(chosen), "series_id").where("level = chosen").drop("chosen")


def overlap_average(windows: DataFrame, points: DataFrame, m: int, value: str = "s", points_per_chunk: int = POINTS_PER_CHUNK) -> DataFrame:
    """series_id, t, z: the mean over the windows (series_id, start, value) that cover each point (series_id, t), null where none does.

    Frames run within chunks of points, which repeat the m - 1 points before them.
    """
    own = F.floor(F.col("t") / points_per_chunk).cast("long")
    ahead = F.col("t") % points_per_chunk >= points_per_chunk - (m - 1)
    at = points.select("series_id", "t").join(windows.select("series_id", F.col("start").alias("t"), F.col(value).alias("_s")), ["series_id", "t"], "left")
    dealt = at.select("series_id", "t", "_s", own.alias("_own"), F.explode(F.when(ahead, F.array(own, own + 1)).otherwise(F.array(own))).alias("_chunk"))
    frame = Window.partitionBy("series_id", "_chunk").orderBy("t").rangeBetween(-(m - 1), 0)
    return dealt.select("series_id", "t", "_own", "_chunk", F.avg("_s").over(frame).alias("z")).where("_own = _chunk").select("series_id", "t", "z")


def ensemble(z: DataFrame, starts: DataFrame, points: DataFrame, m: int, how: str = "mean", share: float = 0.9) -> DataFrame:
    """Late fusion: a timeline for each level, standardised, then combined point by point.

    mean; max; aom, the average of the maxima of even and of odd levels; moa, the larger of the averages of even and of odd
    levels; thresh, the mean of what lies above the level's quantile `share`, less that quantile.
    """
    if how not in ("mean", "max", "aom", "moa", "thresh"):
        raise ValueError("how: mean, max, aom, moa or thresh")
    keyed = z.join(starts, ["series_id", "i"]).withColumn("series_id", F.concat_ws("\u0001", "series_id", "level"))
    levels = z.select("series_id", "level").distinct()
    grid = points.select("series_id", "t").join(levels, "series_id").select(F.concat_ws("\u0001", "series_id", "level").alias("series_id"), "t")
    lines = overlap_average(keyed, grid, m, "z").withColumn("level", F.element_at(F.split("series_id", "\u0001"), -1).cast("int"))
    lines = lines.select(F.expr("substring(series_id, 1, length(series_id) - 1 - length(level))").alias("series_id"), "level", "t", "z").where("z IS NOT NULL")
    stats = lines.groupBy("series_id", "level").agg(F.avg("z").alias("mu"), F.stddev_pop("z").alias("sigma"))
    scaled = lines.join(stats, ["series_id", "level"]).select("series_id", "level", "t", F.when(F.col("sigma") > 0, (F.col("z") - F.col("mu")) / F.col("sigma")).otherwise(0.0).alias("z"))
    if how in ("mean", "max"):
        return scaled.groupBy("series_id", "t").agg((F.avg("z") if how == "mean" else F.max("z")).alias("z"))
    if how == "thresh":
        cuts = scaled.groupBy("series_id", "level").agg(F.percentile("z", F.lit(share)).alias("cut"))
        return scaled.join(cuts, ["series_id", "level"]).groupBy("series_id", "t").agg(F.avg(F.greatest(F.lit(0.0), F.col("z") - F.col("cut"))).alias("z"))
    inner, outer = (F.max, F.avg) if how == "aom" else (F.avg, F.max)
    halves = scaled.groupBy("series_id", "t", (F.col("level") % 2).alias("h")).agg(inner("z").alias("z"))
    return halves.groupBy("series_id", "t").agg(outer("z").alias("z"))
