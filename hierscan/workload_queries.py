"""Registered forms of the workloads: all plants of a base series are one panel, so that each method runs once."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hierscan import oracle as O
from hierscan import workloads as W
from hierscan.baselines import windows as B
from hierscan.metrics import ranks as R
from hierscan.operators import nearest
from hierscan.operators.detector import HRD, contamination_by_level
from hierscan.operators.graph import by_graph
from hierscan.operators.windows import slide
from hierscan.plans.lineage import settle
from hierscan.queries import DAYS, M, WEEKS, query, r6
from hierscan.sources import plants as P
from hierscan.sources import series as S
from hierscan.table_queries import QUERIES, SQL

def flat(results):
    return results.select("method", "series_id", "measure", r6("value"))


def accuracy(spark, d, measure=None):
    """All plants on the hourly series: the detector, exact and approximate, and all baselines."""
    runners = {"hrd": W.detector(), "hrd_approx": W.detector(nn="approx"), **{n: W.baseline(n) for n in (*B.METHODS, "spectral_residual")}}
    return W.compare(S.events_hourly(spark, d), M, P.PLANTS, runners, "events", measure=measure)


def normalised(spark, d, measure=None):
    return W.normalisation(S.events_hourly(spark, d), M, P.PLANTS, "events", measure=measure)


@query()
def workload_accuracy_hourly(spark, d):
    return flat(accuracy(spark, d))


@query()
def workload_accuracy_daily(spark, d):
    parts = [W.overall(f(spark, d), DAYS, P.PLANTS, n) for n, f in (("lineitem", S.lineitem_daily), ("orders", S.orders_daily))]
    return flat(parts[0].unionByName(parts[1]))


@query()
def workload_accuracy_nations(spark, d):
    return flat(W.overall(S.nation_weekly(spark, d), WEEKS, ("P1", "P3", "P4", "P8"), "nations"))


@query()
def workload_accuracy_multivariate(spark, d):
    return flat(W.multivariate(S.events_multichannel(spark, d), 8, P.PLANTS, "events5").unionByName(W.multivariate(S.regions_daily(spark, d), DAYS, ("P1", "P3", "P4", "P8"), "regions5")))


@query()
def workload_mean_ranks(spark, d):
    return W.significance(accuracy(spark, d, "VUS-PR"))[0].select("method", r6("mean_rank"), "blocks")


@query()
def workload_apart(spark, d):
    return W.significance(accuracy(spark, d, "VUS-PR"))[1].select("a", "b", r6("difference"), r6("cd"), "apart")


@query()
def workload_cliques(spark, d):
    return W.significance(accuracy(spark, d, "VUS-PR"))[2]


@query()
def workload_types(spark, d):
    return W.by_type(accuracy(spark, d, "VUS-PR")).select("by", "group", "method", r6("value"))


@query()
def workload_gain(spark, d):
    return R.relative_gain(W.block_table(accuracy(spark, d, "VUS-PR")).where("method NOT LIKE 'hrd%' OR method = 'hrd'"), "hrd").select(r6("ours"), r6("best_baseline"), r6("gain"))


@query()
def workload_normalisation(spark, d):
    return flat(normalised(spark, d))


@query()
def workload_normalisation_spread(spark, d):
    return R.spread_table(W.block_table(normalised(spark, d, "VUS-PR")), "method").select("method", r6("q1"), r6("median"), r6("q3"))


@query()
def workload_normalisation_ranks(spark, d):
    own = W.block_table(normalised(spark, d, "VUS-PR")).where("method LIKE 'hrd/%'")
    return R.mean_ranks(own).select("method", r6("mean_rank"), "blocks")


@query()
def workload_sensitive_subset(spark, d):
    return W.sensitive_subset(normalised(spark, d, "VUS-PR")).select("name", r6("raw"), "series")


@query()
def workload_window_length(spark, d):
    return flat(W.window_length(S.events_hourly(spark, d), P.PLANTS, "events"))


@query()
def workload_aggregation(spark, d):
    return flat(W.aggregation(S.events_hourly(spark, d), M, P.PLANTS, "events"))


@query()
def workload_depth_prefix(spark, d):
    return W.depth(S.events_hourly(spark, d), M, P.PLANTS, "events").select("series_id", r6("normalised_depth"), r6("value"))


@query()
def workload_domains(spark, d):
    """Nations as series, regions as domains."""
    n, r = S.load(spark, d, "nation"), S.load(spark, d, "region")
    domains = n.join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_name").alias("series"), F.col("r_name").alias("domain"))
    runners = {"hrd": W.detector(), **{n: W.baseline(n) for n in (*W.TOP_FIVE, "spectral_residual")}}
    found = W.compare(S.nation_weekly(spark, d), WEEKS, ("P1", "P4"), runners, "nations")
    return W.by_domain(found, domains).select("domain", "method", r6("mean"), r6("scaled"))


@query()
def workload_contamination(spark, d):
    planted = W.panel(S.events_hourly(spark, d), P.PLANTS, M, "events")
    return contamination_by_level(HRD(m=M).detect(planted), planted.select("series_id", "t", "label")).select("series_id", "level", "members", r6("share"))


def lengths(spark, d):
    """Depth of the hierarchy over prefixes of a generated series and of the raw events, as one panel."""
    parts = [base.where(F.col("t") < 2**k).withColumn("series_id", F.lit(f"{name}/{2**k}")) for name, base in (("generated", S.generated(spark, 2**13)), ("events", S.events_raw(spark, d))) for k in range(8, 14)]
    whole = parts[0]
    for p in parts[1:]:
        whole = whole.unionByName(p)
    r = HRD(m=M).detect(whole)
    size = whole.groupBy("series_id").agg(F.count("*").alias("length"))
    return settle(r.level_scores.groupBy("series_id").agg(F.max("level").alias("depth")).join(size, "series_id"))


@query()
def workload_depth_by_length(spark, d):
    return lengths(spark, d).select("series_id", "length", "depth")


@query()
def depth_length_rho(spark, d):
    return R.depth_length_corr(lengths(spark, d)).select(r6("rho"))


@query()
def workload_exact_and_approximate(spark, d):
    return W.exact_and_approximate(S.events_raw(spark, d), (2**10, 2**11, 2**12)).select("length", r6("recall"), r6("ratio"), "exact_pairs", "approx_pairs", r6("exact_vus"), r6("approx_vus"))


@query()
def ann_recall_raw(spark, d):
    """Recall of the approximate neighbours on raw values, windows of 64."""
    out = []
    for name, base in (("events", S.events_raw(spark, d)), ("lineitem", S.lineitem_raw(spark, d)), ("generated", S.generated(spark, 4096))):
        w = settle(slide(base.where("t < 4096"), 64))
        exact = settle(nearest.by_broadcast(w, w))
        for how, f in (("pivot", nearest.by_pivot), ("pivot, shuffled", lambda a, b: nearest.by_pivot(a, b, shuffle=True)), ("lsh", nearest.by_lsh), ("graph", by_graph)):
            out.append(R.nn_recall(exact, f(w, w)).select(F.lit(name).alias("series"), F.lit(how).alias("strategy"), r6("recall"), r6("ratio")))
    whole = out[0]
    for x in out[1:]:
        whole = whole.unionByName(x)
    return whole


@query()
def method_properties(spark, d):
    """Which method takes one channel, several, needs no labels, has few parameters; and, measured, whether three identical anomalies stay visible (average precision of 0.5 or more)."""
    rows = [("hrd", True, True, True, True), ("discord", True, True, True, True), ("weighted_cluster", True, False, True, False), ("kmeans_windows", True, True, True, False), ("sub_knn", True, True, True, False), ("sub_pca", True, True, True, False), ("linear_forecast", True, True, False, False)]
    static = spark.createDataFrame(rows, "method string, uni boolean, multi boolean, unsupervised boolean, few_parameters boolean")
    measured = accuracy(spark, d, "AUC-PR").where("series_id LIKE '%/P4/%'").select("method", r6("value"))
    return static.join(measured, "method").select(*static.columns, F.col("value").alias("twins_ap"), (F.col("value") >= 0.5).alias("contamination"))


# ---- panels ----

PANEL = f"WITH {O.series(O.NATIONS, 'n_name')},{O.windows(WEEKS)}"


def nation_windows(spark, d):
    return slide(S.nation_weekly(spark, d), WEEKS, keep=True)


@query(PANEL + f" SELECT a.series_id, a.i, round(min(list_distance(a.x, b.x)), 6) AS s FROM w a JOIN w b ON a.series_id = b.series_id AND abs(a.i - b.i) > {WEEKS // 2} GROUP BY ALL")
def discord_panel_nation(spark, d):
    return B.discord(nation_windows(spark, d), WEEKS // 2).select("series_id", "i", r6("s"))


KNN_PANEL = PANEL + ", nb AS (SELECT a.series_id, a.i, list_sort(list(list_distance(a.x, b.x)))[1:5] AS d FROM w a JOIN w b ON a.series_id = b.series_id AND a.i <> b.i GROUP BY ALL) SELECT series_id, i, round(d[5], 6) AS s FROM nb"


@query(KNN_PANEL)
def sub_knn_panel_nation(spark, d):
    return B.sub_knn(nation_windows(spark, d)).select("series_id", "i", r6("s"))


@query(KNN_PANEL)
def sub_knn_panel_blocks(spark, d):
    return B.sub_knn(nation_windows(spark, d), broadcast_bytes=0).select("series_id", "i", r6("s"))


NN_PANEL = PANEL + ", e AS (SELECT a.series_id, a.i, min({'d': list_distance(a.x, b.x), 'j': b.i}) AS e FROM w a JOIN w b ON a.series_id = b.series_id AND a.i <> b.i GROUP BY ALL) SELECT series_id, i, e.j AS nn, round(e.d, 6) AS d FROM e"


@query(NN_PANEL)
def nn_panel_broadcast(spark, d):
    w = nation_windows(spark, d)
    return nearest.by_broadcast(w, w).select("series_id", "i", "nn", r6("d"))


@query(NN_PANEL)
def nn_panel_blocks(spark, d):
    w = nation_windows(spark, d)
    return nearest.by_blocks(w, w, block=100).select("series_id", "i", "nn", r6("d"))


@query(PANEL + f", m AS (SELECT series_id, k, avg(x[k]) AS mu FROM w, range(1, {WEEKS + 1}) r(k) GROUP BY ALL), v AS (SELECT series_id, list(mu ORDER BY k) AS c FROM m GROUP BY series_id) SELECT series_id, i, round(list_distance(x, c), 4) AS s FROM w JOIN v USING (series_id)")
def kmeans_panel_one_centre(spark, d):
    return B.kmeans_windows(nation_windows(spark, d), k=1, iters=2).select("series_id", "i", F.round("s", 4).alias("s"))


@query()
def hrd_panel_approx(spark, d):
    """The approximate variant on a panel: each series looks into lists within its task."""
    return HRD(m=WEEKS, nn="approx").detect(S.nation_weekly(spark, d)).timeline.select("series_id", "t", r6("z"))


@query()
def hrd_panel_acf(spark, d):
    return HRD().detect(S.nation_weekly(spark, d)).timeline.select("series_id", "t", r6("z"))


__all__ = ["QUERIES", "SQL"]
