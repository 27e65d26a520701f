"""Registered queries of the operators around the detector: joins, grouping sets, frames, sets, functions, sources, sinks, SQL, streams."""

from __future__ import annotations

import uuid

import pyarrow.compute as pc

from pyspark.sql import Window
from pyspark.sql import functions as F

from hierscan import oracle as O
from hierscan import sqlapi
from hierscan.measure_queries import QUERIES, SQL
from hierscan.operators.detector import HRD, references
from hierscan.operators.scoring import level_stats
from hierscan.operators.windows import covering, slide
from hierscan.plans.lineage import settle
from hierscan.queries import M, hourly, hrd, query, r6
from hierscan.sources import series as S
from hierscan.streaming import streams

# ---- filters and functions ----


@query("SELECT event_id, user_id FROM events WHERE value > 150 AND event_type IN ('click', 'purchase')")
def filter_high_value_events(spark, d):
    return S.load(spark, d, "events").where("value > 150 AND event_type IN ('click', 'purchase')").select("event_id", "user_id")


@query(f"WITH {O.series(O.EVENTS)} SELECT series_id, t, CAST(abs(v - (SELECT avg(v) FROM s)) > 2 * (SELECT stddev_pop(v) FROM s) AS INT) AS flag FROM s")
def flag_two_sigma(spark, d):
    s = S.events_hourly(spark, d)
    stats = s.agg(F.avg("v").alias("mu"), F.stddev_pop("v").alias("sd"))
    return s.crossJoin(F.broadcast(stats)).select("series_id", "t", (F.abs(F.col("v") - F.col("mu")) > 2 * F.col("sd")).cast("int").alias("flag"))


@query("SELECT event_type, count(*) AS n, count(TRY_CAST(json_extract_string(props, '$.k') AS INT)) AS n_k, sum(TRY_CAST(json_extract_string(props, '$.k') AS BIGINT))::BIGINT AS sum_k FROM events GROUP BY event_type")
def json_props_stats(spark, d):
    k = F.expr("try_cast(get_json_object(props, '$.k') AS BIGINT)")
    return S.load(spark, d, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.count(k).alias("n_k"), F.sum(k).alias("sum_k"))


@query("SELECT year(o_orderdate) AS y, month(o_orderdate) AS mo, CAST(count(*) AS BIGINT) AS n, round(sqrt(sum(o_totalprice)), 4) AS root FROM orders GROUP BY ALL")
def calendar_features(spark, d):
    o = S.load(spark, d, "orders")
    return o.groupBy(F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("mo")).agg(F.count("*").alias("n"), F.round(F.sqrt(F.sum("o_totalprice")), 4).alias("root"))


@query("SELECT series_id, i, count(*) AS n_levels, round(max(z), 6) AS top FROM (" + O.detector(final="SELECT series_id, level, i, z FROM z") + ") GROUP BY ALL")
def level_map_scores(spark, d):
    packed = hrd(spark, d).z.groupBy("series_id", "i").agg(F.map_from_entries(F.collect_list(F.struct("level", "z"))).alias("m"))
    return packed.select("series_id", "i", F.size("m").cast("long").alias("n_levels"), F.round(F.array_max(F.map_values("m")), 6).alias("top"))


# ---- joins ----


@query(f"SELECT r_name, n_name, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM {O.NATION_JOIN} GROUP BY ALL")
def join_orders_region(spark, d):
    return S.orders_by_nation(spark, d).groupBy("r_name", "n_name").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("SELECT doc_id, n_chars, toxic FROM documents JOIN labels USING (doc_id)")
def join_scores_labels(spark, d):
    return S.load(spark, d, "documents").select("doc_id", "n_chars").hint("merge").join(S.load(spark, d, "labels").select("doc_id", "toxic"), "doc_id")


def level1(result):
    return result.level_scores.where("level = 1 AND ref = i").select("series_id", "i")


@query(O.detector(depth=1, final="SELECT series_id, i, start FROM w WHERE i IN (SELECT i FROM r1)"))
def refs_semi(spark, d):
    r = hrd(spark, d)
    return r.windows.select("series_id", "i", "start").join(level1(r), ["series_id", "i"], "left_semi")


@query(O.detector(depth=1, final="SELECT series_id, i, start FROM w WHERE i NOT IN (SELECT i FROM r1)"))
def dropped_windows_anti(spark, d):
    r = hrd(spark, d)
    return r.windows.select("series_id", "i", "start").join(level1(r), ["series_id", "i"], "left_anti")


@query(f"WITH {O.series(O.EVENTS)},{O.windows(M)} SELECT s.t, count(*) AS n, min(i) AS first, max(i) AS last FROM s JOIN w ON s.t BETWEEN start AND start + {M - 1} GROUP BY s.t")
def range_join_window_points(spark, d):
    s = S.events_hourly(spark, d)
    return covering(slide(s, M), s.select("series_id", "t"), M).groupBy("t").agg(F.count("*").alias("n"), F.min("i").alias("first"), F.max("i").alias("last"))


ASOF = O.detector(final="""SELECT event_id, a.t, round(z, 6) AS z FROM (SELECT event_id, datediff('day', DATE '1970-01-01', CAST(ts AS DATE)) * 24 + hour(ts) - (SELECT a FROM ends) AS h FROM events) e
ASOF LEFT JOIN (SELECT t, z FROM tl WHERE t % 5 = 0) a ON e.h >= a.t""")


@query(ASOF)
def asof_event_score(spark, d):
    """Each event with the latest of the scores that stand every five hours: both sides in one order, the last score carried forward within a day and the day before."""
    scores = hrd(spark, d).timeline.where("t % 5 = 0").select("t", "z")
    slot = S.slot(F.col("ts"), "hour")
    events = S.load(spark, d, "events")
    first = events.agg(F.min(slot).alias("first"))
    e = events.crossJoin(F.broadcast(first)).select("event_id", (slot - F.col("first")).alias("h"))
    both = e.select("event_id", F.col("h").alias("at"), F.lit(None).cast("long").alias("t"), F.lit(None).cast("double").alias("z"), F.lit(1).alias("side"))
    side = scores.select(F.lit(None).cast("long").alias("event_id"), F.col("t").alias("at"), "t", "z", F.lit(0).alias("side"))
    size = 24
    side = side.withColumn("c", F.explode(F.array(F.floor(F.col("at") / size), F.floor(F.col("at") / size) + 1)))
    both = both.withColumn("c", F.floor(F.col("at") / size)).unionByName(side)
    order = Window.partitionBy("c").orderBy("at", "side", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("best", F.last(F.when(F.col("side") == 0, F.struct("t", "z")), True).over(order))
    return found.where("side = 1").select("event_id", F.col("best.t").alias("t"), F.round("best.z", 6).alias("z"))


@query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE")
def interval_same_user(spark, d):
    """Events of a user that follow another within half an hour: an interval join on buckets of the interval's length."""
    e = S.load(spark, d, "events").select("event_id", "user_id", "ts", (F.hour("ts") * 60 + F.minute("ts") + F.datediff("ts", F.lit("1970-01-01").cast("date")) * 1440).alias("minute"))
    bucket = F.floor(F.col("minute") / 30)
    a = e.select(F.col("event_id").alias("a"), "user_id", F.col("ts").alias("ta"), F.explode(F.array(bucket, bucket + 1)).alias("bucket"))
    b = e.select(F.col("event_id").alias("b"), "user_id", F.col("ts").alias("tb"), bucket.alias("bucket"))
    return a.join(b, ["user_id", "bucket"]).where("tb > ta AND tb <= ta + INTERVAL 30 MINUTES").select("a", "b")


# ---- aggregation ----


@query(O.detector(final="SELECT series_id, level, count(*) AS n, round(avg(q), 6) AS mu, round(stddev_pop(q), 6) AS sigma FROM sc GROUP BY ALL"))
def level_statistics(spark, d):
    return level_stats(hrd(spark, d).level_scores).select("series_id", "level", "n", r6("mu"), r6("sigma"))


@query("SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")
def distinct_users(spark, d):
    return S.load(spark, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"))


@query()
def approx_users(spark, d):
    return S.load(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


@query("SELECT event_type, dayofweek(ts) + 1 AS dow, count(*) AS n, round(sum(value), 4) AS v FROM events GROUP BY CUBE (event_type, dayofweek(ts) + 1)")
def events_cube_type_day(spark, d):
    e = S.load(spark, d, "events").withColumn("dow", F.dayofweek("ts").cast("long"))
    return e.cube("event_type", "dow").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("v"))


@query(f"SELECT r_name, n_name, count(*) AS n FROM {O.NATION_JOIN} GROUP BY ROLLUP (r_name, n_name)")
def accuracy_rollup(spark, d):
    return S.orders_by_nation(spark, d).rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query("SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS qty FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
def grouping_sets_lineitem(spark, d):
    S.load(spark, d, "lineitem").select("l_returnflag", "l_linestatus", "l_quantity").createOrReplaceTempView("hierscan_lineitem")
    return spark.sql("SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS qty FROM hierscan_lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")


# ---- frames, sort, sets, pivots, samples ----


@query(O.detector(O.NATIONS, 8, 8, key="n_name", final="SELECT * FROM (SELECT series_id, t, round(z, 6) AS z, row_number() OVER (PARTITION BY series_id ORDER BY round(z, 6) DESC, t) AS rank FROM tl) WHERE rank <= 3"))
def topk_per_nation(spark, d):
    z = HRD(m=8).detect(S.nation_weekly(spark, d)).timeline.select("series_id", "t", r6("z"))
    ranked = z.withColumn("rank", F.row_number().over(Window.partitionBy("series_id").orderBy(F.desc("z"), "t")).cast("long"))
    return ranked.where("rank <= 3")


@query(O.detector(final="SELECT t, round(z, 6) AS z FROM tl ORDER BY round(z, 6) DESC, t LIMIT 10"))
def topk_global(spark, d):
    return hrd(spark, d).timeline.select("t", r6("z")).orderBy(F.desc("z"), "t").limit(10)


@query(f"WITH {O.series(O.NATIONS, 'n_name')} SELECT series_id, t, v - lag(v) OVER w AS step, sum(v) OVER (PARTITION BY series_id ORDER BY t ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS four, ntile(4) OVER (PARTITION BY series_id ORDER BY v, t) AS quarter, dense_rank() OVER (PARTITION BY series_id ORDER BY v) AS dense, round(percent_rank() OVER (PARTITION BY series_id ORDER BY v), 6) AS pct FROM s WINDOW w AS (PARTITION BY series_id ORDER BY t)")
def frames_nation(spark, d):
    w = Window.partitionBy("series_id").orderBy("t")
    by_v = Window.partitionBy("series_id").orderBy("v")
    return S.nation_weekly(spark, d).select(
        "series_id", "t", (F.col("v") - F.lag("v").over(w)).alias("step"), F.sum("v").over(w.rowsBetween(-3, 0)).alias("four"),
        F.ntile(4).over(Window.partitionBy("series_id").orderBy("v", "t")).cast("long").alias("quarter"), F.dense_rank().over(by_v).cast("long").alias("dense"), F.round(F.percent_rank().over(by_v), 6).alias("pct"),
    )


def detections(result, share=0.8):
    z = result.timeline.select("t", F.round("z", 6).alias("z"))
    cut = z.agg(F.percentile("z", F.lit(share)).alias("cut"))
    return z.crossJoin(F.broadcast(cut)).where("z > cut").select("t")


CUT = "SELECT t FROM (SELECT t, round(z, 6) AS z FROM tl) WHERE z > (SELECT quantile_cont(round(z, 6), 0.8) FROM tl)"


@query(f"SELECT t FROM ({O.detector(final=CUT)}) INTERSECT SELECT t FROM ({O.detector(policy='zscore', final=CUT)})")
def detections_intersect(spark, d):
    return detections(hrd(spark, d)).intersect(detections(hrd(spark, d, normalise="zscore")))


@query(f"SELECT t FROM ({O.detector(final=CUT)}) EXCEPT SELECT t FROM ({O.detector(policy='zscore', final=CUT)})")
def detections_except(spark, d):
    return detections(hrd(spark, d)).exceptAll(detections(hrd(spark, d, normalise="zscore")))


@query(f"WITH {O.series(O.EVENTS, channel='dense_rank() OVER (ORDER BY event_type) - 1')} SELECT t, " + ", ".join(f"sum(v) FILTER (channel = {c}) AS c{c}" for c in range(5)) + " FROM s GROUP BY t")
def pivot_channels(spark, d):
    wide = S.events_multichannel(spark, d).groupBy("t").pivot("channel", list(range(5))).agg(F.sum("v"))
    return wide.select("t", *(F.col(str(c)).alias(f"c{c}") for c in range(5)))


@query("SELECT event_type, measure, round(value, 4) AS value FROM (SELECT event_type, avg(value) AS mean, max(value) AS top FROM events GROUP BY ALL) UNPIVOT (value FOR measure IN (mean, top))")
def unpivot_measures(spark, d):
    wide = S.load(spark, d, "events").groupBy("event_type").agg(F.avg("value").alias("mean"), F.max("value").alias("top"))
    return wide.unpivot("event_type", ["mean", "top"], "measure", "value").select("event_type", "measure", F.round("value", 4).alias("value"))


@query("SELECT event_id FROM events WHERE (event_id * 7919 + 13) % 1009 < 100")
def hash_sample(spark, d):
    return S.load(spark, d, "events").where((F.col("event_id") * 7919 + 13) % 1009 < 100).select("event_id")


# ---- sources, sinks, SQL ----


def folder(spark) -> str:
    settle(spark.range(0))
    return f"{spark.sparkContext.getCheckpointDir()}/tables-{uuid.uuid4().hex}"


@query("SELECT event_type, count(*) AS n, round(sum(value), 4) AS v FROM events GROUP BY event_type")
def sink_parquet_roundtrip(spark, d):
    path = folder(spark)
    S.load(spark, d, "events").select("event_id", "event_type", "value").write.partitionBy("event_type").parquet(path)
    return spark.read.parquet(path).groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("v"))


@query("SELECT n_nationkey, n_name FROM nation")
def src_csv_roundtrip(spark, d):
    path = folder(spark)
    S.load(spark, d, "nation").select("n_nationkey", "n_name").write.option("header", True).csv(path)
    return spark.read.schema("n_nationkey int, n_name string").option("header", True).csv(path).select(F.col("n_nationkey").cast(S.load(spark, d, "nation").schema["n_nationkey"].dataType).alias("n_nationkey"), "n_name")


@query("SELECT 's' AS series_id, event_id AS t, round(value * 100) + CAST(event_id % 48 * 100 + (17364 * ((event_id + 5) % 65521) + 31) % 65521 % 601 AS DOUBLE) AS v FROM events")
def src_synth_series(spark, d):
    """The raw values of all events with a generated series added, which the data source makes as far as their ids go."""
    sqlapi.register(spark)
    events = S.load(spark, d, "events").select(F.col("event_id").alias("t"), S.cents("value").alias("own"))
    length = events.agg(F.coalesce(F.max("t") + 1, F.lit(0))).first()[0]
    made = spark.read.format("hierscan_synth").option("length", length).option("seed", 5).option("rowsPerPartition", 100_000).load()
    return events.join(made.select("t", "v"), "t", "left").select(F.lit("s").alias("series_id"), "t", (F.col("own") + F.col("v")).alias("v"))


@query(O.detector(O.NATIONS, 8, 8, key="n_name", final="SELECT series_id, i, round(s, 6) AS s FROM fused"))
def udtf_hrd_panel(spark, d):
    return sqlapi.detect_sql(spark, S.nation_weekly(spark, d), 8).select("series_id", "i", r6("s"))


@query(f"WITH {O.series(O.EVENTS)},{O.windows(M)} SELECT a.i, round(list_distance(a.x, b.x), 6) AS d FROM w a JOIN w b ON b.i = a.i + 1")
def udf_distance(spark, d):
    sqlapi.register(spark)
    w = hourly(spark, d)
    other = w.select((F.col("i") - 1).alias("i"), F.col("x").alias("y"))
    return w.join(other, "i").select("i", F.round(F.expr("window_distance(x, y)"), 6).alias("d"))


# ---- streams, run over what is there ----


@query("SELECT date_trunc('hour', ts) AS start, count(*) AS n, sum(round(value * 100)) AS v FROM events GROUP BY 1 QUALIFY date_trunc('hour', ts) + INTERVAL 1 HOUR <= max(max(ts)) OVER () - INTERVAL 1 HOUR")
def stream_hourly_sums(spark, d):
    out = streams.run_to_end(streams.hourly_sums(streams.events_stream(spark, d)), f"hours_{uuid.uuid4().hex}")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "n", "v")


@query()
def stream_session_users(spark, d):
    return streams.run_to_end(streams.user_sessions(streams.events_stream(spark, d)), f"sessions_{uuid.uuid4().hex}")


@query()
def score_against_frozen(spark, d):
    """New windows (a generated series) against the references of the hourly series."""
    from hierscan.operators.detector import score_against

    r = hrd(spark, d)
    return score_against((references(r), level_stats(r.level_scores)), slide(S.generated(spark, 500), M)).select("series_id", "i", r6("s"))


@query()
def score_stream_hourly(spark, d):
    """The hourly series as a stream, scored against the references that were learned from it."""
    from hierscan.operators.nearest import rows_of

    r = hrd(spark, d)
    table = references(r).select("level", "i", "x").toArrow()  # the references of one small series
    refs = {int(k): rows_of(table.filter(pc.equal(table.column("level"), k))) for k in sorted(set(table.column("level").to_pylist()))}
    stats = {s["level"]: (s["mu"], s["sigma"]) for s in level_stats(r.level_scores).where("level > 0").collect()}
    path = folder(spark)
    S.events_hourly(spark, d).select("series_id", "t", "v").write.parquet(path)
    stream = spark.readStream.schema("series_id string, t long, v double").parquet(path)
    out = streams.run_to_end(streams.score_stream(stream, refs, stats, M), f"scores_{uuid.uuid4().hex}")
    return out.select("series_id", "t", r6("s"))


@query("SELECT series_id, t, channel, v - lag(v) OVER (PARTITION BY series_id ORDER BY t) AS step FROM (WITH " + O.series(O.EVENTS) + " SELECT * FROM s)")
def lag_diff_hourly(spark, d):
    return S.events_hourly(spark, d).withColumn("step", F.col("v") - F.lag("v").over(Window.partitionBy("series_id").orderBy("t"))).drop("v")


@query("SELECT o_orderpriority, r_name, count(*) AS n, round(avg(o_totalprice), 4) AS mean FROM " + O.NATION_JOIN + " GROUP BY ROLLUP (r_name, o_orderpriority)")
def priority_rollup(spark, d):
    o = S.load(spark, d, "orders").select("o_orderkey", "o_orderpriority", "o_custkey", "o_totalprice")
    n = S.orders_by_nation_names(spark, d)
    return o.join(n, F.col("o_custkey") == F.col("c_custkey")).rollup("r_name", "o_orderpriority").agg(F.count("*").alias("n"), F.round(F.avg("o_totalprice"), 4).alias("mean")).select("o_orderpriority", "r_name", "n", "mean")


__all__ = ["QUERIES", "SQL"]
