"""Grouping as joins and aggregations: in-degrees, pointers, roots, groups, representatives. Frames have series_id and one level."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hierscan.functions.columns import l2
from hierscan.plans.lineage import settle


def in_degree(edges: DataFrame) -> DataFrame:
    """series_id, i, k for every member, 0 where none points at it."""
    pointed = edges.groupBy("series_id", F.col("nn").alias("i")).agg(F.count("*").alias("k"))
    return edges.select("series_id", "i").join(pointed, ["series_id", "i"], "left").select("series_id", "i", F.coalesce("k", F.lit(0)).alias("k"))


def pointer_rule(edges: DataFrame, degrees: DataFrame, tie: str = "printed") -> DataFrame:
    """series_id, i, to: the more pointed-at of a member and its nearest other. Ties go to the smaller id, or under "mutual" to the neighbour unless the pair is mutual."""
    mine = edges.join(degrees, ["series_id", "i"])
    theirs = degrees.select("series_id", F.col("i").alias("nn"), F.col("k").alias("k_nn"))
    both = mine.join(theirs, ["series_id", "nn"])
    even = F.least("i", "nn")
    if tie == "mutual":
        back = edges.select("series_id", F.col("i").alias("nn"), F.col("nn").alias("back"))
        both = both.join(back, ["series_id", "nn"])
        even = F.when((F.col("back") == F.col("i")) & (F.col("i") < F.col("nn")), F.col("i")).otherwise(F.col("nn"))
    to = F.when(F.col("k_nn") > F.col("k"), F.col("nn")).when(F.col("k_nn") < F.col("k"), F.col("i")).otherwise(even)
    return both.select("series_id", "i", to.alias("to"))


def resolve_roots(pointers: DataFrame) -> DataFrame:
    """series_id, i, p: pointers followed to their end, in a number of rounds that is the logarithm of the longest chain."""
    now = settle(pointers.select("series_id", "i", F.col("to").alias("p")))
    while True:
        up = now.select("series_id", F.col("i").alias("p"), F.col("p").alias("q"))
        after = settle(now.join(up, ["series_id", "p"]).select("series_id", "i", F.col("q").alias("p"), (F.col("q") != F.col("p")).alias("moved")))
        now = after.select("series_id", "i", "p")
        if after.where("moved").isEmpty():
            return now


def groups(parents: DataFrame) -> DataFrame:
    """series_id, p, size of each group."""
    return parents.groupBy("series_id", "p").agg(F.count("*").alias("size"))


def select_refs(parents: DataFrame, windows: DataFrame | None = None, degrees: DataFrame | None = None, rule: str = "root") -> DataFrame:
    """series_id, i of one member of each group: the root, the medoid (least summed distance within the group), or the most pointed-at."""
    if rule == "root":
        return parents.where("i = p").select("series_id", "i")
    if rule == "max_indegree":
        best = parents.join(degrees, ["series_id", "i"]).groupBy("series_id", "p").agg(F.min(F.struct((-F.col("k")).alias("k"), "i")).alias("b"))
        return best.select("series_id", "b.i")
    if rule != "medoid":
        raise ValueError("rule: root, medoid or max_indegree")
    own = parents.join(windows.select("series_id", "i", "x"), ["series_id", "i"])
    other = own.select("series_id", "p", F.col("x").alias("y"))
    sums = own.join(other, ["series_id", "p"]).groupBy("series_id", "p", "i").agg(F.sum(l2("x", "y")).alias("sum"))
    return sums.groupBy("series_id", "p").agg(F.min(F.struct("sum", "i")).alias("b")).select("series_id", "b.i")
