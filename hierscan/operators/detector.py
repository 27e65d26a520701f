"""The detector: from a series or a set of vectors to scores and a timeline, with the evidence kept."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hierscan.functions.acf import acf_window
from hierscan.functions.columns import normalise
from hierscan.operators import scoring
from hierscan.operators.hierarchy import Hierarchy, build
from hierscan.operators.nearest import by_broadcast
from hierscan.operators.windows import slide, standardise_channels
from hierscan.plans.lineage import settle


@dataclass
class Result:
    timeline: DataFrame | None
    window_scores: DataFrame
    level_scores: DataFrame
    z: DataFrame
    members: DataFrame
    windows: DataFrame
    m: int
    stats: dict = field(default_factory=dict)

    def levels(self) -> DataFrame:
        """series_id, level, size: the members of each level, and of the last one the references that were left."""
        sizes = self.members.groupBy("series_id", "level").agg(F.count("*").alias("size"))
        last = self.level_scores.groupBy("series_id").agg(F.max("level").alias("level"))
        left = self.level_scores.join(last, ["series_id", "level"]).where("ref = i AND level > 0").groupBy("series_id", "level").agg(F.count("*").alias("size"))
        return sizes.unionByName(left)

    def explain_point(self, t: int) -> DataFrame:
        """The windows that cover t, with the level that made each score and its nearest reference there."""
        w = self.windows.select("series_id", "i", "start").where((F.col("start") <= t) & (F.col("start") > t - self.m))
        evidence = self.level_scores.withColumnRenamed("level", "argmax_level")
        return w.join(self.window_scores, ["series_id", "i"]).join(evidence, ["series_id", "i", "argmax_level"])

    def top_anomalies(self, k: int, exclusion: int | None = None) -> DataFrame:
        """Up to k local peaks of the timeline by series, of which none has a higher point within the exclusion (m unless given)."""
        e = self.m if exclusion is None else exclusion
        around = Window.partitionBy("series_id", "_c").orderBy("t").rangeBetween(-e, e)
        size = 65_536
        own = F.floor(F.col("t") / size).cast("long")
        dealt = self.timeline.where("z IS NOT NULL").withColumn("_own", own).withColumn("_c", F.explode(F.array_distinct(F.array(F.floor((F.col("t") - e) / size).cast("long"), own, F.floor((F.col("t") + e) / size).cast("long")))))
        best = F.min(F.struct((-F.col("z")).alias("z"), "t")).over(around)
        peaks = dealt.withColumn("_b", best["t"]).where("_own = _c AND _b = t").select("series_id", "t", "z")
        return peaks.withColumn("rank", F.row_number().over(Window.partitionBy("series_id").orderBy(F.desc("z"), "t"))).where(F.col("rank") <= k)


@dataclass
class HRD:
    """Hierarchical reference detector.

    m: window length or "acf". k_target: references at which the hierarchy ends. nn: auto and exact are exact at any size; approx (or pivot, lsh, graph) is the approximate variant; the result's stats say which it was.
    mode "reference" scores against one level only. fuse: max, mean, aom, single, or ensemble: with mean, max, aom, moa or thresh.
    """

    m: int | str = "acf"
    stride: int = 1
    k_target: int = 1
    include_l0: bool = True
    nn: str = "auto"
    normalise: str = "none"
    tie: str = "printed"
    select: str = "root"
    fuse: str = "max"
    std_mode: str = "guard"
    mode: str = "full"
    level: int | None = None
    max_levels: int | None = None
    exclusion: int = 0
    tail: str = "drop"

    def _hierarchy(self, windows: DataFrame) -> Hierarchy:
        found = build(windows, self.nn, k_target=self.k_target, include_l0=self.include_l0, tie=self.tie, select=self.select, max_levels=self.max_levels, exclusion=self.exclusion)
        if found.stats.get("strategy") != "local":  # that one is settled as a whole
            found.scores, found.members = settle(found.scores), settle(found.members)
        return found

    def _scored(self, found: Hierarchy) -> tuple[DataFrame, DataFrame, DataFrame]:
        scores = found.scores
        if self.mode == "reference":
            scores = scores.where(F.col("level") == self.level)
        elif self.fuse == "single":
            scores = scoring.single_level(scores)
        z = scoring.standardise_levels(scores, self.std_mode)
        how = self.fuse if self.fuse in ("mean", "aom") else "max"
        return scores, z, scoring.fuse(z, how)

    def detect(self, series: DataFrame) -> Result:
        multi = series.where("channel > 0").limit(1).count() > 0 if "channel" in series.columns else False
        source = settle(standardise_channels(series) if multi else series)
        m = acf_window(source.where("channel = 0")) if self.m == "acf" else int(self.m)
        windows = normalise(slide(source, m, self.stride, self.tail, keep=True), self.normalise)
        found = self._hierarchy(windows)
        scores, z, fused = self._scored(found)
        points = source.where("channel = 0") if "channel" in source.columns else source
        starts = windows.select("series_id", "i", "start")
        if self.fuse.startswith("ensemble:"):
            timeline = scoring.ensemble(z, starts, points, m, self.fuse.split(":")[1])
        else:
            timeline = scoring.overlap_average(fused.join(starts, ["series_id", "i"]), points, m)
        return Result(timeline, fused, scores, z, found.members, windows, m, found.stats)

    def detect_vectors(self, df: DataFrame, id_col: str, vec_col: str, lattice: float | None = 10_000) -> Result:
        """Plain vectors as windows: there is no timeline."""
        x = F.transform(F.col(vec_col), lambda v: F.round(v.cast("double") * lattice) if lattice else v.cast("double"))
        windows = settle(df.select(F.lit("s").alias("series_id"), F.col(id_col).cast("long").alias("i"), F.col(id_col).cast("long").alias("start"), x.alias("x")))
        found = self._hierarchy(windows)
        scores, z, fused = self._scored(found)
        return Result(None, fused, scores, z, found.members, windows, 1, found.stats)


def references(result: Result) -> DataFrame:
    """series_id, level, i, x of each level's references."""
    at = result.level_scores.where("ref = i AND level > 0").select("series_id", "level", "i")
    return at.join(result.windows.select("series_id", "i", "x"), ["series_id", "i"])


def save_model(result: Result, path: str) -> None:
    """References and level statistics as Parquet."""
    references(result).write.mode("overwrite").parquet(f"{path}/refs")
    scoring.level_stats(result.level_scores).write.mode("overwrite").parquet(f"{path}/level_stats")


def load_model(spark, path: str) -> tuple[DataFrame, DataFrame]:
    return spark.read.parquet(f"{path}/refs"), spark.read.parquet(f"{path}/level_stats")


def score_against(model: tuple[DataFrame, DataFrame], windows: DataFrame) -> DataFrame:
    """Scores new windows (series_id, i, x) against the frozen references of their series, with its frozen level statistics: series_id, i, s, argmax_level."""
    refs, stats = model
    parts = None
    for (level,) in stats.where("level > 0").select("level").distinct().orderBy("level").collect():  # a handful
        q = by_broadcast(windows, refs.where(F.col("level") == level).select("series_id", "i", "x"))
        own = stats.where(F.col("level") == level).select("series_id", "mu", "sigma")
        z = F.when(F.col("sigma") > 0, (F.col("q") - F.col("mu")) / F.col("sigma")).otherwise(0.0)
        part = q.join(own, "series_id").select("series_id", F.lit(level).alias("level"), "i", z.alias("z"))
        parts = part if parts is None else parts.unionByName(part)
    return scoring.fuse(parts)


def contamination_by_level(result: Result, labels: DataFrame, share: float = 0.5) -> DataFrame:
    """Share of anomalous windows among the members of each level; labels: series_id, t, label. A window is anomalous if more than `share` of the points that it covers are."""
    from hierscan.operators.windows import covering

    marked = covering(result.windows.select("series_id", "i", "start"), labels, result.m).groupBy("series_id", "i").agg((F.avg("label") > share).cast("int").alias("label"))
    members = result.members.select("series_id", "level", "i").join(marked, ["series_id", "i"])
    return members.groupBy("series_id", "level").agg(F.count("*").alias("members"), F.avg("label").alias("share"))
