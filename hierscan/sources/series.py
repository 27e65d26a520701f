"""Series from tables: regular grids, gap filling, ordinals, and the series of the experiment workloads.

A series is (series_id, channel, t, v). Values are whole numbers kept as double where `quantise` multiplied and rounded
them, so that squared distances are exact and ties resolve alike everywhere.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hierscan.plans.lineage import settle


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def slot(time: Column, grid: str) -> Column:
    """Whole hours, days or Monday-based weeks since 1970, whatever the session's time zone."""
    days = F.datediff(time, F.lit("1970-01-01").cast("date")).cast("long")
    if grid == "hour":
        return days * 24 + F.hour(time)
    return days if grid == "day" else F.floor((days + 3) / 7).cast("long")


def make_series(df: DataFrame, time: Column, value: Column, grid: str, series: Column | None = None, channel: Column | None = None) -> DataFrame:
    """Sums by slot; t counts slots from the first one of the table."""
    keyed = df.select((F.lit("s") if series is None else series).cast("string").alias("series_id"), (F.lit(0) if channel is None else channel).cast("int").alias("channel"), slot(time, grid).alias("slot"), value.cast("double").alias("v"))
    summed = keyed.groupBy("series_id", "channel", "slot").agg(F.sum("v").alias("v"))
    first = keyed.agg(F.min("slot").alias("first"))  # one row
    return summed.crossJoin(F.broadcast(first)).select("series_id", "channel", (F.col("slot") - F.col("first")).alias("t"), "v")


def fill_gaps(series: DataFrame, how: str = "zero") -> DataFrame:
    """Every (series, channel) over all slots from 0 to the last one of the collection: zero, forward, linear, or null (left open)."""
    last = series.agg(F.max("t").alias("last"))
    grid = series.select("series_id", "channel").distinct().crossJoin(F.broadcast(last)).select("series_id", "channel", F.explode(F.sequence(F.lit(0).cast("long"), "last")).alias("t"))
    full = grid.join(series, ["series_id", "channel", "t"], "left")
    if how == "zero":
        return full.withColumn("v", F.coalesce("v", F.lit(0.0)))
    if how == "null":
        return full
    order = Window.partitionBy("series_id", "channel").orderBy("t")
    before, after = order.rowsBetween(Window.unboundedPreceding, 0), order.rowsBetween(0, Window.unboundedFollowing)
    prior = F.last("v", True).over(before)
    if how == "forward":
        return full.withColumn("v", F.coalesce(prior, F.lit(0.0)))
    if how != "linear":
        raise ValueError("how: zero, null, forward or linear")
    there = F.when(F.col("v").isNotNull(), F.col("t"))
    ends = full.withColumn("a", prior).withColumn("b", F.first("v", True).over(after)).withColumn("ta", F.last(there, True).over(before)).withColumn("tb", F.first(there, True).over(after))
    between = F.when(F.col("tb") == F.col("ta"), F.col("a")).otherwise(F.col("a") + (F.col("b") - F.col("a")) * (F.col("t") - F.col("ta")) / (F.col("tb") - F.col("ta")))
    return ends.select("series_id", "channel", "t", F.coalesce(between, "a", "b", F.lit(0.0)).alias("v"))


def validate_series(series: DataFrame, m: int) -> DataFrame:
    """Per series: n_points, n_null, n_duplicate, n_gap, too_short."""
    bad = F.col("v").isNull() | F.isnan("v") | (F.abs("v") == float("inf"))
    per = series.groupBy("series_id", "channel", "t").agg(F.count("*").alias("n"), F.max(bad.cast("int")).alias("bad"))
    return per.groupBy("series_id", "channel").agg(
        F.count("*").alias("n_points"), F.sum("bad").alias("n_null"), F.sum((F.col("n") > 1).cast("int")).alias("n_duplicate"),
        (F.max("t") - F.min("t") + 1 - F.count("*")).alias("n_gap"), (F.count("*") < m).alias("too_short"),
    )


def ordinals(df: DataFrame, *order: str) -> DataFrame:
    """Adds t, the row's place in the given order, without putting all rows into one task."""
    ranged = settle(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_part", F.spark_partition_id()))
    counts = ranged.groupBy("_part").agg(F.count("*").alias("n"))
    base = counts.select("_part", F.coalesce(F.sum("n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_base"))
    within = F.row_number().over(Window.partitionBy("_part").orderBy(*order))
    return ranged.withColumn("_row", within).join(F.broadcast(base), "_part").withColumn("t", (F.col("_base") + F.col("_row") - 1).cast("long")).drop("_part", "_base", "_row")


def cents(column: str) -> Column:
    return F.round(F.col(column) * 100)


def events_hourly(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fill_gaps(make_series(load(spark, sf_dir, "events"), F.col("ts"), cents("value"), "hour"))


def events_multichannel(spark: SparkSession, sf_dir: str) -> DataFrame:
    kinds = load(spark, sf_dir, "events").select("event_type").distinct()
    kinds = kinds.select("event_type", (F.row_number().over(Window.orderBy("event_type")) - 1).alias("channel"))  # a handful of types
    events = load(spark, sf_dir, "events").join(F.broadcast(kinds), "event_type")
    return fill_gaps(make_series(events, F.col("ts"), cents("value"), "hour", channel=F.col("channel")))


def lineitem_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fill_gaps(make_series(load(spark, sf_dir, "lineitem"), F.col("l_shipdate"), F.round(F.col("l_quantity")), "day"))


def lineitem_multichannel(spark: SparkSession, sf_dir: str) -> DataFrame:
    flags = F.array(*map(F.lit, ("AF", "AO", "NF", "NO", "RF", "RO")))
    channel = F.array_position(flags, F.concat("l_returnflag", "l_linestatus")).cast("int") - 1
    return fill_gaps(make_series(load(spark, sf_dir, "lineitem"), F.col("l_shipdate"), F.round(F.col("l_quantity")), "day", channel=channel))


def orders_daily(spark: SparkSession, sf_dir: str, how: str = "zero") -> DataFrame:
    return fill_gaps(make_series(load(spark, sf_dir, "orders"), F.col("o_orderdate"), cents("o_totalprice"), "day"), how)


def orders_by_nation_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers with the names of their nation and region."""
    nations = load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name", "r_regionkey")
    return load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey").join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey"))


def orders_by_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders with the names of their customer's nation and region; the dimensions are of fixed size."""
    nations = load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name", "r_regionkey")
    customers = load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey").join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey"))
    return load(spark, sf_dir, "orders").select("o_custkey", "o_orderdate", "o_totalprice").join(customers, F.col("o_custkey") == F.col("c_custkey"))


def orders_by_nation_priority(spark: SparkSession, sf_dir: str) -> DataFrame:
    """block (nation), domain (region), method (order priority), value (mean price): a table of the shape that rank tests take."""
    nations = load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    customers = load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey").join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey"))
    orders = load(spark, sf_dir, "orders").select("o_custkey", "o_orderpriority", "o_totalprice").join(customers, F.col("o_custkey") == F.col("c_custkey"))
    return orders.groupBy(F.col("n_name").alias("block"), F.col("r_name").alias("domain"), F.col("o_orderpriority").alias("method")).agg(F.round(F.avg("o_totalprice"), 2).alias("value"))


def nation_weekly(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fill_gaps(make_series(orders_by_nation(spark, sf_dir), F.col("o_orderdate"), cents("o_totalprice"), "week", series=F.col("n_name")))


def regions_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fill_gaps(make_series(orders_by_nation(spark, sf_dir), F.col("o_orderdate"), cents("o_totalprice"), "day", channel=F.col("r_regionkey")))


def events_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = ordinals(load(spark, sf_dir, "events").select("event_id", "value"), "event_id")
    return rows.select(F.lit("s").alias("series_id"), F.lit(0).alias("channel"), "t", cents("value").alias("v"))


def lineitem_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = ordinals(load(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_extendedprice"), "l_orderkey", "l_linenumber")
    return rows.select(F.lit("s").alias("series_id"), F.lit(0).alias("channel"), "t", cents("l_extendedprice").alias("v"))


def user_panel(spark: SparkSession, sf_dir: str) -> DataFrame:
    order = Window.partitionBy("user_id").orderBy("event_id")
    return load(spark, sf_dir, "events").select("user_id", "event_id", "value").select(F.col("user_id").cast("string").alias("series_id"), F.lit(0).alias("channel"), (F.row_number().over(order) - 1).cast("long").alias("t"), cents("value").alias("v"))


def generated(spark: SparkSession, length: int, period: int = 48, amplitude: int = 5000) -> DataFrame:
    """A closed-form periodic series with a bounded, seemingly irregular part."""
    t = F.col("id")
    return spark.range(length).select(F.lit("s").alias("series_id"), F.lit(0).alias("channel"), t.alias("t"), (F.round(amplitude * F.sin(2 * F.pi() * t / period)) + (t * 7919) % 601).cast("double").alias("v"))
