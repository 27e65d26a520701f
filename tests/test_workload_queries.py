from pyspark.sql import functions as F

from hierscan import workload_queries as Q


def stand_in(series, m, plants, runners, base, buffers=None, measure=None):
    """In place of the methods: values that hang on the table."""
    total = F.sum((F.col("v") * (F.col("t") + 1)) % 1009)
    methods = F.explode(F.array(*map(F.lit, sorted(runners))))
    found = series.agg(total.alias("total")).select(methods.alias("method"), F.lit(f"{base}/P4/s").alias("series_id"), F.lit(measure or "VUS-PR").alias("measure"), "total")
    return found.select("method", "series_id", "measure", (F.col("total") / 1e6 + F.length("method")).alias("value"))


def tables(spark, small, tmp_path):
    """Twice the same folder: as it is, and with other values of events."""
    events = spark.read.parquet(f"{small}/events.parquet")
    for value in (F.col("value"), F.col("event_id") % 17 * 1.5):
        events.withColumn("value", value).write.mode("overwrite").parquet(f"{tmp_path}/events.parquet")
        yield str(tmp_path)


def test_comparisons_come_from_the_table_as_it_is(spark, small, tmp_path, monkeypatch):
    monkeypatch.setattr(Q.W, "compare", stand_in)
    one, other = ([tuple(Q.QUERIES["workload_gain"](spark, d).first()), sorted(map(tuple, Q.QUERIES["workload_types"](spark, d).collect()))] for d in tables(spark, small, tmp_path))
    assert one[0] != other[0] and one[1] != other[1]


def test_normalisation_comes_from_the_table_as_it_is(spark, small, tmp_path, monkeypatch):
    monkeypatch.setattr(Q.W, "compare", lambda *a, **b: stand_in(*a, **b).withColumn("value", F.col("value") % 1))
    one, other = (sorted(map(tuple, Q.QUERIES["workload_normalisation_spread"](spark, d).collect())) for d in tables(spark, small, tmp_path))
    assert one != other and len(one) == len(other)
    monkeypatch.setattr(Q.W, "sensitive_subset", lambda r: r.groupBy(F.lit("x").alias("name")).agg(F.avg("value").alias("raw"), F.count("*").alias("series")))
    one, other = (tuple(Q.QUERIES["workload_sensitive_subset"](spark, d).first()) for d in tables(spark, small, tmp_path))
    assert one != other


def test_exact_and_approximate_take_the_raw_events(spark, small, tmp_path):
    one, other = ([tuple(r) for r in Q.W.exact_and_approximate(Q.S.events_raw(spark, d), (300,)).collect()] for d in tables(spark, small, tmp_path))
    assert one[0][0] == other[0][0] == 300 and one != other
