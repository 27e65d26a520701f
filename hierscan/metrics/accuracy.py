"""Accuracy measures as aggregations: scored points are (method, series_id, t, score, label); every measure is per method and series.

Thresholds are the distinct scores, so ties count together. Cumulative counts run over distinct scores in descending order.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

KEY = ("method", "series_id")


def curve(scored: DataFrame, key: tuple[str, ...] = KEY, weight: str | None = None) -> DataFrame:
    """key, score, tp, fp, pos, neg: cumulative at each distinct score, from the highest down. weight: a soft label in [0, 1]."""
    w = F.col(weight or "label").cast("double")
    at = scored.groupBy(*key, "score").agg(F.sum(w).alias("p"), F.sum(1 - w).alias("n"))
    down = Window.partitionBy(*key).orderBy(F.desc("score")).rowsBetween(Window.unboundedPreceding, 0)
    every = Window.partitionBy(*key)
    return at.select(*key, "score", F.sum("p").over(down).alias("tp"), F.sum("n").over(down).alias("fp"), F.sum("p").over(every).alias("pos"), F.sum("n").over(every).alias("neg"))


def auc_pr(scored: DataFrame, key: tuple[str, ...] = KEY) -> DataFrame:
    """Average precision: steps of recall times precision. Null without a positive."""
    c = curve(scored, key)
    down = Window.partitionBy(*key).orderBy(F.desc("score"))
    step = c.withColumn("gain", F.col("tp") - F.coalesce(F.lag("tp").over(down), F.lit(0.0)))
    area = F.sum(F.col("gain") * F.col("tp") / (F.col("tp") + F.col("fp")))
    return step.groupBy(*key).agg(F.when(F.max("pos") > 0, area / F.max("pos")).alias("value"))


def auc_roc(scored: DataFrame, key: tuple[str, ...] = KEY) -> DataFrame:
    """Share of pairs ranked rightly, ties counting half. Null without both labels."""
    c = curve(scored, key)
    down = Window.partitionBy(*key).orderBy(F.desc("score"))
    step = c.withColumn("tp0", F.coalesce(F.lag("tp").over(down), F.lit(0.0))).withColumn("fp0", F.coalesce(F.lag("fp").over(down), F.lit(0.0)))
    area = F.sum((F.col("fp") - F.col("fp0")) * (F.col("tp") + F.col("tp0")) / 2)
    both = F.max("pos") * F.max("neg")
    return step.groupBy(*key).agg(F.when(both > 0, area / both).alias("value"))


def f1_best(scored: DataFrame, key: tuple[str, ...] = KEY) -> DataFrame:
    """The best F1 over all thresholds."""
    c = curve(scored, key)
    return c.groupBy(*key).agg(F.max(F.when(F.col("pos") > 0, 2 * F.col("tp") / (F.col("tp") + F.col("fp") + F.col("pos")))).alias("value"))


def f1_at(scored: DataFrame, threshold: float, key: tuple[str, ...] = KEY) -> DataFrame:
    flagged = F.col("score") >= threshold
    tp, some, pos = F.sum(F.when(flagged, F.col("label")).otherwise(0)), F.sum(flagged.cast("int")), F.sum("label")
    return scored.groupBy(*key).agg(F.when(some + pos > 0, 2 * tp / (some + pos)).otherwise(0.0).alias("value"))


def segments(scored: DataFrame, key: tuple[str, ...] = KEY) -> DataFrame:
    """key, a, b: the runs of labelled points."""
    marked = scored.where("label = 1").withColumn("g", F.col("t") - F.row_number().over(Window.partitionBy(*key).orderBy("t")))
    return marked.groupBy(*key, "g").agg(F.min("t").alias("a"), F.max("t").alias("b")).drop("g")


def buffered(scored: DataFrame, buffers: list[int], mode: str = "sloped", key: tuple[str, ...] = KEY) -> DataFrame:
    """Adds b and w: for each buffer length, 1 inside a segment, within b / 2 of one sqrt(1 - distance / b) (sloped) or 1 (binary), else 0."""
    reach = segments(scored, key).withColumnRenamed("b", "z").crossJoin(F.broadcast(scored.sparkSession.createDataFrame([(b,) for b in buffers], "b int")))
    points = reach.select(*key, "b", "a", "z", F.explode(F.sequence(F.col("a") - F.floor(F.col("b") / 2).cast("long"), F.col("z") + F.floor(F.col("b") / 2).cast("long"))).alias("t"))
    far = F.greatest(F.col("a") - F.col("t"), F.col("t") - F.col("z"), F.lit(0))
    soft = F.lit(1.0) if mode == "binary" else F.when(far == 0, 1.0).otherwise(F.sqrt(1 - far / F.col("b")))
    soft = points.withColumn("w", soft).groupBy(*key, "b", "t").agg(F.max("w").alias("w"))
    grid = scored.withColumn("b", F.explode(F.array(*map(F.lit, buffers))))
    return grid.join(soft, [*key, "b", "t"], "left").withColumn("w", F.coalesce("w", F.lit(0.0)))


def range_auc(scored: DataFrame, buffers: list[int], mode: str = "sloped", key: tuple[str, ...] = KEY) -> DataFrame:
    """key, b, ap, roc: range-aware areas for each buffer length.

    binary: buffered points are plain positives. sloped: weights count as true positives, positives are the mean of hard
    and soft ones, and recall is multiplied by the share of segments in whose buffer some point is flagged.
    """
    soft = buffered(scored, buffers, mode, key)
    keys = (*key, "b")
    if mode == "binary":
        plain = soft.select(*keys, "t", "score", F.col("w").alias("label"))
        return auc_pr(plain, keys).withColumnRenamed("value", "ap").join(auc_roc(plain, keys).withColumnRenamed("value", "roc"), list(keys))
    at = soft.groupBy(*keys, "score").agg(F.sum("w").alias("w"), F.sum("label").alias("hard"), F.count("*").alias("n"))
    every, down = Window.partitionBy(*keys), Window.partitionBy(*keys).orderBy(F.desc("score"))
    run = down.rowsBetween(Window.unboundedPreceding, 0)
    seg = segments(scored, key).withColumnRenamed("b", "z")
    half = F.floor(F.col("b") / 2).cast("long")
    grid = F.explode(F.array(*map(F.lit, buffers)))
    spans = seg.select(*key, "a", "z", grid.alias("b")).select(*key, "b", "a", F.explode(F.sequence(F.col("a") - half, F.col("z") + half)).alias("t"))  # as many rows as there are buffered points
    reached = soft.select(*keys, "t", "score").join(spans, [*keys, "t"])
    first = reached.groupBy(*keys, "a").agg(F.max("score").alias("score")).groupBy(*keys, "score").agg(F.count("*").alias("hit"))
    total = seg.groupBy(*key).agg(F.count("*").alias("segments"))
    c = at.join(first, [*keys, "score"], "left").join(total, list(key))
    c = c.select(*keys, "score", F.sum("w").over(run).alias("tp"), F.sum("n").over(run).alias("flagged"), F.sum("n").over(every).alias("all"), ((F.sum("hard").over(every) + F.sum("w").over(every)) / 2).alias("pos"), (F.sum(F.coalesce("hit", F.lit(0))).over(run) / F.col("segments")).alias("share"))
    c = c.withColumn("recall", F.least(F.lit(1.0), F.col("tp") / F.col("pos")) * F.col("share")).withColumn("precision", F.col("tp") / F.col("flagged")).withColumn("fpr", (F.col("flagged") - F.col("tp")) / (F.col("all") - F.col("pos")))
    c = c.withColumn("r0", F.coalesce(F.lag("recall").over(down), F.lit(0.0))).withColumn("f0", F.coalesce(F.lag("fpr").over(down), F.lit(0.0)))
    return c.groupBy(*keys).agg(F.sum((F.col("recall") - F.col("r0")) * F.col("precision")).alias("ap"), F.least(F.lit(1.0), F.sum((F.col("fpr") - F.col("f0")) * (F.col("recall") + F.col("r0")) / 2)).alias("roc"))


def default_buffers(m: int) -> list[int]:
    return sorted({k * m // 4 for k in range(9)})


def vus_pr(scored: DataFrame, buffers: list[int], mode: str = "sloped", key: tuple[str, ...] = KEY) -> DataFrame:
    """The mean range-aware area under the precision-recall curve over all buffer lengths."""
    return range_auc(scored, buffers, mode, key).groupBy(*key).agg(F.avg("ap").alias("value"))


def vus_roc(scored: DataFrame, buffers: list[int], mode: str = "sloped", key: tuple[str, ...] = KEY) -> DataFrame:
    return range_auc(scored, buffers, mode, key).groupBy(*key).agg(F.avg("roc").alias("value"))


def all_measures(scored: DataFrame, buffers: list[int], key: tuple[str, ...] = KEY) -> DataFrame:
    """key, measure, value for the five measures."""
    ranges = range_auc(scored, buffers, "sloped", key)
    parts = {"AUC-PR": auc_pr(scored, key), "AUC-ROC": auc_roc(scored, key), "F1": f1_best(scored, key), "VUS-PR": ranges.groupBy(*key).agg(F.avg("ap").alias("value")), "VUS-ROC": ranges.groupBy(*key).agg(F.avg("roc").alias("value"))}
    out = None
    for name, part in parts.items():
        part = part.select(*key, F.lit(name).alias("measure"), "value")
        out = part if out is None else out.unionByName(part)
    return out
