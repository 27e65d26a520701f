"""The experiment workloads on planted series: who finds what, and how each measure moves with each choice.

All give (method, series_id, measure, value), where series_id is base/plant/series, or tables made from that.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hierscan.baselines import windows as B
from hierscan.functions.columns import normalise
from hierscan.measure_queries import TOP_FIVE, run_method
from hierscan.metrics import accuracy as A
from hierscan.metrics import ranks as R
from hierscan.operators import nearest as N
from hierscan.operators import scoring
from hierscan.operators.detector import HRD
from hierscan.operators.windows import slide, standardise_channels
from hierscan.plans.lineage import settle
from hierscan.sources import plants as P

Runner = Callable[[DataFrame, int], DataFrame]
POLICIES = ("none", "zscore", "minmax", "unit")
WIDTHS = (16, 32, 64, 128)
MULTIVARIATE = ("kmeans_windows", "sub_knn", "sub_pca", "mcd", "cblof", "ocsvm_rff", "autoencoder", "conv_forecast", "linear_forecast", "random_score")


def panel(series: DataFrame, plants: tuple[str, ...], m: int, base: str) -> DataFrame:
    """The series once with each plant, as one panel, so that every method runs once over all of them."""
    named = (P.plant(series, p, m).withColumn("series_id", F.concat_ws("/", F.lit(base), F.lit(p), "series_id")) for p in plants)
    return settle(reduce(DataFrame.unionByName, named))


def marked(planted: DataFrame, timeline: DataFrame, method: str) -> DataFrame:
    """A timeline with the planted labels: what the measures take."""
    labels = planted.where("channel = 0").select("series_id", "t", "label")
    return timeline.where("z IS NOT NULL").join(labels, ["series_id", "t"]).select(F.lit(method).alias("method"), "series_id", "t", F.col("z").alias("score"), "label")


def compare(series: DataFrame, m: int, plants: tuple[str, ...], runners: dict[str, Runner], base: str, buffers: list[int] | None = None, measure: str | None = None) -> DataFrame:
    """All five measures, or the one named, of every runner on every plant. A runner takes the panel and m, and gives a timeline."""
    planted = panel(series, plants, m, base)
    parts = [settle(marked(planted, run(planted, m), method)) for method, run in runners.items()]
    found = A.all_measures(reduce(DataFrame.unionByName, parts), buffers or A.default_buffers(m))
    return settle(found.where(F.col("measure") == measure) if measure else found)


def detector(**options) -> Runner:
    return lambda series, m: HRD(**{"m": m, **options}).detect(series).timeline


def baseline(name: str, policy: str = "none", width: int | None = None) -> Runner:
    """width 1 scores points instead of windows."""

    def run(series: DataFrame, m: int) -> DataFrame:
        if name == "spectral_residual":
            return B.spectral_residual(series.where("channel = 0"))
        multi = not series.where("channel > 0").isEmpty()
        own = width or m
        w = normalise(slide(standardise_channels(series) if multi else series, own, keep=True), policy)
        scores = B.METHODS[name](w, own).join(w.select("series_id", "i", "start"), ["series_id", "i"])
        return scoring.overlap_average(scores, series.where("channel = 0"), own)

    return run


def overall(series: DataFrame, m: int, plants: tuple[str, ...], base: str, methods: tuple[str, ...] = TOP_FIVE) -> DataFrame:
    """The detector, exact and approximate, beside baselines."""
    return compare(series, m, plants, {"hrd": detector(), "hrd_approx": detector(nn="approx"), **{n: baseline(n) for n in methods}}, base)


def multivariate(series: DataFrame, m: int, plants: tuple[str, ...], base: str) -> DataFrame:
    """The detector beside the baselines on several channels, windows and points."""
    runners = {"hrd": detector(), "hrd_approx": detector(nn="approx"), **{n: baseline(n) for n in MULTIVARIATE}}
    return compare(series, m, plants, runners | {"point_pca": baseline("sub_pca", width=1), "point_knn": baseline("sub_knn", width=1)}, base)


def block_table(results: DataFrame, measure: str = "VUS-PR") -> DataFrame:
    return results.where(F.col("measure") == measure).select(F.col("series_id").alias("block"), "method", "value")


def significance(results: DataFrame, measure: str = "VUS-PR", alpha: float = 0.05) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Mean ranks of the methods, the pairs with their critical difference, and the runs of methods that a diagram joins."""
    table = block_table(results, measure)
    return R.mean_ranks(table), R.nemenyi(table, alpha), R.cliques(table, alpha)


def by_domain(results: DataFrame, domains: DataFrame, measure: str = "VUS-PR") -> DataFrame:
    """Domain means scaled by each domain's best; domains: series (last part of series_id), domain."""
    named = results.where(F.col("measure") == measure).withColumn("series", F.element_at(F.split("series_id", "/"), -1))
    return R.domain_table(named.join(domains, "series").select("domain", "method", "value"))


def normalisation(series: DataFrame, m: int, plants: tuple[str, ...], base: str, methods: tuple[str, ...] = TOP_FIVE, measure: str | None = None) -> DataFrame:
    """method/policy for the detector and baselines."""
    runners = {f"hrd/{p}": detector(normalise=p) for p in POLICIES}
    runners |= {f"{n}/{p}": baseline(n, p) for n in methods for p in POLICIES}
    return compare(series, m, plants, runners, base, measure=measure)


def sensitive_subset(results: DataFrame, low: float = 0.3, high: float = 0.7, least: int = 2) -> DataFrame:
    """Means of the raw variants over series on which at least `least` baselines stay below `low` raw and pass `high` with z-scores; none may qualify."""
    v = results.where("measure = 'VUS-PR'").withColumn("name", F.element_at(F.split("method", "/"), 1)).withColumn("policy", F.element_at(F.split("method", "/"), 2))
    wide = v.groupBy("series_id", "name").agg(F.max(F.when(F.col("policy") == "none", F.col("value"))).alias("raw"), F.max(F.when(F.col("policy") == "zscore", F.col("value"))).alias("z"))
    flipped = wide.where((F.col("name") != "hrd") & (F.col("raw") < low) & (F.col("z") > high)).groupBy("series_id").agg(F.count("*").alias("n")).where(F.col("n") >= least)
    return wide.join(flipped, "series_id", "left_semi").groupBy("name").agg(F.avg("raw").alias("raw"), F.count("*").alias("series"))


def window_length(series: DataFrame, plants: tuple[str, ...], base: str, widths: tuple[int, ...] = WIDTHS, plant_m: int = 16) -> DataFrame:
    """Fixed widths and the one from the autocorrelation, on anomalies of one length."""
    runners = {f"m={w}": detector(m=w) for w in widths}
    return compare(series, plant_m, plants, {**runners, "m=acf": detector(m="acf")}, base)


def aggregation(series: DataFrame, m: int, plants: tuple[str, ...], base: str) -> DataFrame:
    """Fusion of all levels, late ensembles, a single level, and level 0 alone."""
    kinds = {"fused": {}, "single level": {"fuse": "single"}, "level 0": {"mode": "reference", "level": 0}, "no level 0": {"include_l0": False}}
    kinds |= {f"ensemble {how}": {"fuse": f"ensemble:{how}"} for how in ("mean", "max", "aom", "moa", "thresh")}
    return compare(series, m, plants, {n: detector(**o) for n, o in kinds.items()}, base)


def by_type(results: DataFrame, measure: str = "VUS-PR") -> DataFrame:
    """Means by anomaly type and by multiplicity of the plants."""
    kinds = results.sparkSession.createDataFrame([(n, a, b) for n, (a, b) in P.TYPES.items()], "plant string, type string, multiplicity string")
    named = results.where(F.col("measure") == measure).withColumn("plant", F.element_at(F.split("series_id", "/"), 2)).join(F.broadcast(kinds), "plant")
    split = lambda kind: named.groupBy(F.lit(kind).alias("by"), F.col(kind).alias("group"), "method").agg(F.avg("value").alias("value"))
    return split("type").unionByName(split("multiplicity"))


def depth(series: DataFrame, m: int, plants: tuple[str, ...], base: str) -> DataFrame:
    """VUS-PR of the fusion of levels up to each depth: series_id, normalised_depth, value. The first depth is the level-0 line."""
    planted = panel(series, plants, m, base)
    r = HRD(m=m).detect(planted)
    z = settle(scoring.fuse_prefix(r.z))
    starts, deepest = settle(r.windows.select("series_id", "i", "start")), z.groupBy("series_id").agg(F.max("depth").alias("deepest"))
    keyed = z.join(starts, ["series_id", "i"]).withColumn("series_id", F.concat_ws("@", "series_id", "depth"))
    points = planted.where("channel = 0").select("series_id", "t", "label").join(z.select("series_id", "depth").distinct(), "series_id")
    points = points.select(F.concat_ws("@", "series_id", "depth").alias("series_id"), "t", F.lit(0).alias("channel"), "label")
    v = A.vus_pr(marked(points, scoring.overlap_average(keyed, points, m), "hrd"), A.default_buffers(m))
    parts = F.split("series_id", "@")
    return v.select(parts[0].alias("series_id"), parts[1].cast("int").alias("depth"), "value").join(deepest, "series_id").select("series_id", ((F.col("depth") + 1) / (F.col("deepest") + 1)).alias("normalised_depth"), "value")


def exact_and_approximate(series: DataFrame, lengths: tuple[int, ...], m: int = 32, plant: str = "P4") -> DataFrame:
    """length, recall, ratio, exact_pairs, approx_pairs, exact_vus, approx_vus on beginnings of a series with a plant; length is that of the beginning, shorter where the series is."""
    spark, out = series.sparkSession, []
    longest = settle(series.where(F.col("t") < max(lengths)))
    for most in lengths:
        start = longest.where(F.col("t") < most)
        n = start.where("channel = 0").count()
        planted = panel(start, (plant,), m, str(n))
        w = slide(planted, m, keep=True)
        counted = [spark.sparkContext.accumulator(0) for _ in range(2)]
        near = [settle(N.by_broadcast(w, w, meter=counted[0])), settle(N.by_pivot(w, w, meter=counted[1]))]
        found = R.nn_recall(*near).first()
        vus = {r["method"]: r["value"] for r in compare(start, m, (plant,), {"exact": detector(nn="broadcast"), "approx": detector(nn="pivot")}, str(n), measure="VUS-PR").collect()}
        out.append((n, found["recall"], found["ratio"], counted[0].value, counted[1].value, vus["exact"], vus["approx"]))
    return spark.createDataFrame(out, "length long, recall double, ratio double, exact_pairs long, approx_pairs long, exact_vus double, approx_vus double")


__all__ = ["aggregation", "exact_and_approximate", "multivariate", "panel", "by_domain", "by_type", "compare", "depth", "normalisation", "overall", "run_method", "sensitive_subset", "significance", "window_length"]
