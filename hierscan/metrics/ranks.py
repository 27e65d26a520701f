"""Ranks over many series: Friedman and Nemenyi tests, tables of means, gains and spreads. Results are (block, method, value)."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Studentised range quantiles over sqrt(2) for 2 ... 20 methods, by level.
Q = {
    0.05: (1.960, 2.343, 2.569, 2.728, 2.850, 2.949, 3.031, 3.102, 3.164, 3.219, 3.268, 3.313, 3.354, 3.391, 3.426, 3.458, 3.489, 3.517, 3.544),
    0.1: (1.645, 2.052, 2.291, 2.459, 2.589, 2.693, 2.780, 2.855, 2.920, 2.978, 3.030, 3.077, 3.120, 3.159, 3.196, 3.230, 3.261, 3.291, 3.319),
}


def chi2_tail(x: float, k: int) -> float:
    """P(chi-square with k degrees of freedom > x): the regularised upper incomplete gamma function, by series or continued fraction."""
    a, x = k / 2, x / 2
    if x <= 0:
        return 1.0
    front = math.exp(a * math.log(x) - x - math.lgamma(a))
    if x < a + 1:
        term = total = 1 / a
        n = a
        while abs(term) > 1e-16 * abs(total):
            n += 1
            term *= x / n
            total += term
        return 1 - front * total
    b = x + 1 - a
    c, d = 1e300, 1 / b
    h = d
    for i in range(1, 500):
        an = -i * (i - a)
        b += 2
        d = 1 / (an * d + b)
        c = b + an / c
        h *= d * c
        if abs(d * c - 1) < 1e-15:
            break
    return front * h


def block_ranks(results: DataFrame) -> DataFrame:
    """block, method, rank: 1 for the highest value of a block; ties share the mean rank."""
    same = Window.partitionBy("block", "value")
    first = F.rank().over(Window.partitionBy("block").orderBy(F.desc("value")))
    return results.select("block", "method", (first + (F.count("*").over(same) - 1) / 2).alias("rank"))


def mean_ranks(results: DataFrame) -> DataFrame:
    return block_ranks(results).groupBy("method").agg(F.avg("rank").alias("mean_rank"), F.count("*").alias("blocks"))


def friedman(results: DataFrame) -> DataFrame:
    """One row: methods, blocks, chi2. Blocks hold every method once."""
    r = mean_ranks(results)
    k, n = F.count("*"), F.max("blocks")
    chi2 = 12 * n / (k * (k + 1)) * (F.sum(F.col("mean_rank") * F.col("mean_rank")) - k * (k + 1) * (k + 1) / 4)
    return r.agg(k.alias("methods"), n.alias("blocks"), chi2.alias("chi2"))


def friedman_test(results: DataFrame) -> tuple[float, float]:
    row = friedman(results).first()
    return row["chi2"], chi2_tail(row["chi2"], row["methods"] - 1)


def critical_difference(methods: int, blocks: int, alpha: float = 0.05) -> float:
    return Q[alpha][methods - 2] * math.sqrt(methods * (methods + 1) / (6 * blocks))


def nemenyi(results: DataFrame, alpha: float = 0.05) -> DataFrame:
    """Pairs of methods a, b with the difference of their mean ranks, the critical difference, and whether they are apart."""
    r = mean_ranks(results)
    q = F.element_at(F.array(*map(F.lit, Q[alpha])), (F.col("k") - 1).cast("int"))
    size = r.agg(F.count("*").alias("k"), F.max("blocks").alias("n")).select((q * F.sqrt(F.col("k") * (F.col("k") + 1) / (6 * F.col("n")))).alias("cd"))
    a, b = r.select(F.col("method").alias("a"), F.col("mean_rank").alias("ra")), r.select(F.col("method").alias("b"), F.col("mean_rank").alias("rb"))
    pairs = a.join(F.broadcast(b), F.col("a") < F.col("b")).crossJoin(F.broadcast(size))  # methods are a handful
    return pairs.select("a", "b", F.abs(F.col("ra") - F.col("rb")).alias("difference"), "cd", (F.abs(F.col("ra") - F.col("rb")) > F.col("cd")).alias("apart"))


def cliques(results: DataFrame, alpha: float = 0.05) -> DataFrame:
    """first, last, size: the longest runs of methods, by mean rank, of which no two are apart; what a critical-difference diagram joins by a line. Single methods are left out."""
    r = mean_ranks(results)
    q = F.element_at(F.array(*map(F.lit, Q[alpha])), (F.col("k") - 1).cast("int"))
    size = r.agg(F.count("*").alias("k"), F.max("blocks").alias("n")).select((q * F.sqrt(F.col("k") * (F.col("k") + 1) / (6 * F.col("n")))).alias("cd"))
    every = Window.orderBy("mean_rank", "method")  # methods are a handful
    placed = r.withColumn("place", F.row_number().over(every)).crossJoin(F.broadcast(size))
    a = placed.select(F.col("method").alias("first"), F.col("mean_rank").alias("ra"), F.col("place").alias("pa"), "cd")
    b = placed.select(F.col("method").alias("last"), F.col("mean_rank").alias("rb"), F.col("place").alias("pb"))
    reach = a.join(F.broadcast(b), (F.col("pb") >= F.col("pa")) & (F.col("rb") - F.col("ra") <= F.col("cd"))).groupBy("first", "pa").agg(F.max(F.struct("pb", "last")).alias("to"))
    longest = reach.select("first", F.col("to.last").alias("last"), "pa", F.col("to.pb").alias("pb")).withColumn("before", F.max("pb").over(Window.orderBy("pa").rowsBetween(Window.unboundedPreceding, -1)))
    return longest.where("pb > pa AND (before IS NULL OR pb > before)").select("first", "last", (F.col("pb") - F.col("pa") + 1).cast("long").alias("size"))


def domain_table(results: DataFrame) -> DataFrame:
    """domain, method, mean, scaled: means by domain, and their share of the domain's best."""
    means = results.groupBy("domain", "method").agg(F.avg("value").alias("mean"))
    return means.withColumn("scaled", F.col("mean") / F.max("mean").over(Window.partitionBy("domain")))


def relative_gain(results: DataFrame, ours: str) -> DataFrame:
    """One row: ours, best_baseline, gain of the means."""
    means = results.groupBy("method").agg(F.avg("value").alias("mean"))
    own, best = F.max(F.when(F.col("method") == ours, F.col("mean"))), F.max(F.when(F.col("method") != ours, F.col("mean")))
    return means.agg(own.alias("ours"), best.alias("best_baseline"), (own / best - 1).alias("gain"))


def spread_table(results: DataFrame, *by: str) -> DataFrame:
    return results.groupBy(*by).agg(*(F.percentile("value", F.lit(p)).alias(n) for p, n in ((0.25, "q1"), (0.5, "median"), (0.75, "q3"))))


def loglog_slope(runs: DataFrame, x: str, y: str) -> DataFrame:
    return runs.groupBy("method").agg(F.regr_slope(F.log(y), F.log(x)).alias("slope"))


def depth_length_corr(runs: DataFrame) -> DataFrame:
    """Rank correlation of depth and length."""
    both = runs.select(F.rank().over(Window.orderBy("length")).alias("a"), F.rank().over(Window.orderBy("depth")).alias("b"))
    return both.agg(F.corr("a", "b").alias("rho"))


def nn_recall(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """Share of windows whose nearest other is the same, and the mean ratio of the distances."""
    both = exact.select("series_id", "i", F.col("nn").alias("a"), F.col("d").alias("da")).join(approx.select("series_id", "i", F.col("nn").alias("b"), F.col("d").alias("db")), ["series_id", "i"])
    return both.agg(F.avg((F.col("a") == F.col("b")).cast("double")).alias("recall"), F.avg(F.when(F.col("da") > 0, F.col("db") / F.col("da")).otherwise(1.0)).alias("ratio"))
