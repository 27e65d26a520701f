"""Registered queries of measures, ranks, baselines, plants and experiment workloads, with SQL where it gives the same rows."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hierscan import oracle as O
from hierscan.baselines import windows as B
from hierscan.metrics import accuracy as A
from hierscan.metrics import ranks as R
from hierscan.operators import nearest, scoring
from hierscan.operators.detector import HRD
from hierscan.operators.windows import slide
from hierscan.plans.lineage import settle
from hierscan.queries import M, QUERIES, SQL, hourly, query, r6
from hierscan.sources import plants as P
from hierscan.sources import series as S

# ---- measures over document lengths as scores and a label that they know nothing of ----

BUFFERS = [0, 4, 8]


def lengths(spark, d) -> DataFrame:
    """Labelled documents in order of their ids: the score is the length in bands of 50 characters, so there are ties."""
    docs = S.load(spark, d, "documents").select("doc_id", "n_chars").join(S.load(spark, d, "labels").select("doc_id", "toxic"), "doc_id")
    return S.ordinals(docs, "doc_id").select(F.lit("length").alias("method"), F.lit("s").alias("series_id"), "t", F.floor(F.col("n_chars") / 50).cast("double").alias("score"), F.col("toxic").alias("label"))


LENGTHS = "WITH sc AS MATERIALIZED (SELECT row_number() OVER (ORDER BY doc_id) - 1 AS t, floor(n_chars / 50) AS score, toxic AS label FROM documents JOIN labels USING (doc_id))"


def areas(points: str, key: str = "0") -> str:
    """CTEs after `points`(k, score, w): cur(k, score, tp, fp, pos, neg, tp0, fp0)."""
    return f""", grp AS (SELECT {key} AS k, score, sum(w) AS p, sum(1 - w) AS n FROM {points} GROUP BY ALL),
cum AS (SELECT k, score, sum(p) OVER d AS tp, sum(n) OVER d AS fp, sum(p) OVER (PARTITION BY k) AS pos, sum(n) OVER (PARTITION BY k) AS neg FROM grp WINDOW d AS (PARTITION BY k ORDER BY score DESC ROWS UNBOUNDED PRECEDING)),
cur AS (SELECT *, coalesce(lag(tp) OVER (PARTITION BY k ORDER BY score DESC), 0) AS tp0, coalesce(lag(fp) OVER (PARTITION BY k ORDER BY score DESC), 0) AS fp0 FROM cum)"""


PLAIN = LENGTHS + ", pts AS (SELECT score, label AS w FROM sc)" + areas("pts")
AP, ROC = "sum((tp - tp0) * tp / (tp + fp)) / max(pos)", "sum((fp - fp0) * (tp + tp0) / 2) / (max(pos) * max(neg))"
NAMES = "'length' AS method, 's' AS series_id"


@query(f"{PLAIN} SELECT {NAMES}, round({AP}, 6) AS value FROM cur")
def auc_pr_docs(spark, d):
    return A.auc_pr(lengths(spark, d)).select("method", "series_id", r6("value"))


@query(f"{PLAIN} SELECT {NAMES}, round({ROC}, 6) AS value FROM cur")
def auc_roc_docs(spark, d):
    return A.auc_roc(lengths(spark, d)).select("method", "series_id", r6("value"))


@query(f"{PLAIN} SELECT {NAMES}, round(max(2 * tp / (tp + fp + pos)), 6) AS value FROM cur")
def f1_best_docs(spark, d):
    return A.f1_best(lengths(spark, d)).select("method", "series_id", r6("value"))


@query(f"{LENGTHS} SELECT {NAMES}, round(2 * sum(label) FILTER (score >= 40) / (count(*) FILTER (score >= 40) + sum(label)), 6) AS value FROM sc")
def f1_at_docs(spark, d):
    return A.f1_at(lengths(spark, d), 40.0).select("method", "series_id", r6("value"))


SEGMENTS = ", seg AS MATERIALIZED (SELECT min(t) AS a, max(t) AS z FROM (SELECT t, t - row_number() OVER (ORDER BY t) AS g FROM sc WHERE label = 1) GROUP BY g)"
SOFT = (
    SEGMENTS
    + f", bs(b) AS (VALUES {', '.join(f'({b})' for b in BUFFERS)}), soft AS MATERIALIZED (SELECT b, t, score, label, coalesce(max(CASE WHEN a IS NULL THEN NULL WHEN f <= 0 THEN 1.0 ELSE {{}} END), 0) AS w FROM (SELECT b, t, score, label, a, greatest(a - t, t - z, 0) AS f FROM sc CROSS JOIN bs LEFT JOIN seg ON t BETWEEN a - b // 2 AND z + b // 2) GROUP BY ALL)"
)


@query(LENGTHS + SOFT.format("1.0") + areas("soft", "b") + f" SELECT {NAMES}, CAST(k AS INT) AS b, round({AP}, 6) AS ap, round({ROC}, 6) AS roc FROM cur GROUP BY k")
def range_auc_binary(spark, d):
    return A.range_auc(lengths(spark, d), BUFFERS, "binary").select("method", "series_id", "b", r6("ap"), r6("roc"))


@query(LENGTHS + SOFT.format("1.0") + areas("soft", "b") + f" SELECT {NAMES}, round(avg(ap), 6) AS value FROM (SELECT {AP} AS ap FROM cur GROUP BY k)")
def vus_pr_binary(spark, d):
    return A.vus_pr(lengths(spark, d), BUFFERS, "binary").select("method", "series_id", r6("value"))


@query(LENGTHS + SOFT.format("1.0") + areas("soft", "b") + f" SELECT {NAMES}, round(avg(roc), 6) AS value FROM (SELECT {ROC} AS roc FROM cur GROUP BY k)")
def vus_roc_binary(spark, d):
    return A.vus_roc(lengths(spark, d), BUFFERS, "binary").select("method", "series_id", r6("value"))


SLOPED = (
    LENGTHS + SOFT.format("sqrt(1 - f / b)")
    + """, grp AS (SELECT b, score, sum(w) AS w, sum(label) AS hard, count(*) AS n FROM soft GROUP BY ALL),
hits AS (SELECT b, score, count(*) AS hit FROM (SELECT b, a, max(score) AS score FROM soft JOIN seg ON t BETWEEN a - b // 2 AND z + b // 2 GROUP BY ALL) GROUP BY ALL),
cum AS (SELECT b, score, sum(w) OVER d AS tp, sum(n) OVER d AS flagged, sum(n) OVER (PARTITION BY b) AS total, (sum(hard) OVER (PARTITION BY b) + sum(w) OVER (PARTITION BY b)) / 2 AS pos,
  sum(coalesce(hit, 0)) OVER d / (SELECT count(*) FROM seg) AS share FROM grp LEFT JOIN hits USING (b, score) WINDOW d AS (PARTITION BY b ORDER BY score DESC ROWS UNBOUNDED PRECEDING)),
rec AS (SELECT *, least(1, tp / pos) * share AS recall, tp / flagged AS prec, (flagged - tp) / (total - pos) AS fpr FROM cum),
inc AS (SELECT *, recall - coalesce(lag(recall) OVER d, 0) AS dr, fpr - coalesce(lag(fpr) OVER d, 0) AS df, recall + coalesce(lag(recall) OVER d, 0) AS rr FROM rec WINDOW d AS (PARTITION BY b ORDER BY score DESC))"""
)


@query(SLOPED + f" SELECT {NAMES}, CAST(b AS INT) AS b, round(sum(dr * prec), 6) AS ap, round(least(1, sum(df * rr / 2)), 6) AS roc FROM inc GROUP BY b")
def range_auc_sloped(spark, d):
    return A.range_auc(lengths(spark, d), BUFFERS).select("method", "series_id", "b", r6("ap"), r6("roc"))


@query(SLOPED + f" SELECT {NAMES}, round(avg(ap), 6) AS value FROM (SELECT sum(dr * prec) AS ap FROM inc GROUP BY b)")
def vus_pr_sloped(spark, d):
    return A.vus_pr(lengths(spark, d), BUFFERS).select("method", "series_id", r6("value"))


@query(SLOPED + f" SELECT {NAMES}, round(avg(roc), 6) AS value FROM (SELECT least(1, sum(df * rr / 2)) AS roc FROM inc GROUP BY b)")
def vus_roc_sloped(spark, d):
    return A.vus_roc(lengths(spark, d), BUFFERS).select("method", "series_id", r6("value"))


# ---- ranks: nations are blocks, order priorities stand for methods, mean prices for values ----


def results(spark, d) -> DataFrame:
    return S.orders_by_nation_priority(spark, d)


RESULTS = """WITH res AS MATERIALIZED (SELECT n_name AS block, r_name AS domain, o_orderpriority AS method, round(avg(o_totalprice), 2) AS value FROM orders JOIN customer ON o_custkey = c_custkey
JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL),
rk AS (SELECT block, method, rank() OVER (PARTITION BY block ORDER BY value DESC) + (count(*) OVER (PARTITION BY block, value) - 1) / 2 AS rank FROM res),
mr AS (SELECT method, avg(rank) AS mean_rank, count(*) AS blocks FROM rk GROUP BY method)"""


@query(RESULTS + " SELECT method, round(mean_rank, 6) AS mean_rank, blocks FROM mr")
def friedman_ranks(spark, d):
    return R.mean_ranks(results(spark, d)).select("method", r6("mean_rank"), "blocks")


@query(RESULTS + " SELECT count(*) AS methods, max(blocks) AS blocks, round(12 * max(blocks) / (count(*) * (count(*) + 1)) * (sum(mean_rank * mean_rank) - count(*) * (count(*) + 1) * (count(*) + 1) / 4), 6) AS chi2 FROM mr")
def friedman_statistic(spark, d):
    return R.friedman(results(spark, d)).select("methods", "blocks", r6("chi2"))


def _cd(name, alpha):
    def run(spark, d):
        return R.nemenyi(results(spark, d), alpha).select("a", "b", r6("difference"), r6("cd"), "apart")

    run.__name__ = name
    quantiles = ", ".join(map(str, R.Q[alpha]))
    query(RESULTS + f""", cd AS (SELECT list_value({quantiles})[count(*) - 1] * sqrt(count(*) * (count(*) + 1) / (6 * max(blocks))) AS cd FROM mr)
SELECT x.method AS a, y.method AS b, round(abs(x.mean_rank - y.mean_rank), 6) AS difference, round(cd, 6) AS cd, abs(x.mean_rank - y.mean_rank) > cd AS apart FROM mr x JOIN mr y ON x.method < y.method, cd""")(run)


_cd("nemenyi_cd", 0.05)
_cd("nemenyi_cd_10", 0.1)


@query(RESULTS + ", m AS (SELECT domain, method, avg(value) AS mean FROM res GROUP BY ALL) SELECT domain, method, round(mean, 6) AS mean, round(mean / max(mean) OVER (PARTITION BY domain), 6) AS scaled FROM m")
def domain_table(spark, d):
    return R.domain_table(results(spark, d)).select("domain", "method", r6("mean"), r6("scaled"))


@query(RESULTS + ", m AS (SELECT method, avg(value) AS mean FROM res GROUP BY ALL), o AS (SELECT max(mean) FILTER (method = '1-URGENT') AS ours, max(mean) FILTER (method <> '1-URGENT') AS best_baseline FROM m) SELECT round(ours, 6) AS ours, round(best_baseline, 6) AS best_baseline, round(ours / best_baseline - 1, 6) AS gain FROM o")
def relative_gain(spark, d):
    return R.relative_gain(results(spark, d), "1-URGENT").select(r6("ours"), r6("best_baseline"), r6("gain"))


@query(RESULTS + " SELECT method, round(quantile_cont(value, 0.25), 6) AS q1, round(quantile_cont(value, 0.5), 6) AS median, round(quantile_cont(value, 0.75), 6) AS q3 FROM res GROUP BY method")
def spread_table(spark, d):
    return R.spread_table(results(spark, d), "method").select("method", r6("q1"), r6("median"), r6("q3"))


# ---- baselines on the hourly series ----


@query(f"WITH {O.series(O.EVENTS)},{O.windows(M)} SELECT a.series_id, a.i, round(min(list_distance(a.x, b.x)), 6) AS s FROM w a JOIN w b ON abs(a.i - b.i) > {M // 2} GROUP BY ALL")
def discord_hourly(spark, d):
    return B.discord(hourly(spark, d), M // 2).select("series_id", "i", r6("s"))


KNN = f"WITH {O.series(O.EVENTS)},{O.windows(M)}, nb AS (SELECT a.series_id, a.i, list_sort(list(list_distance(a.x, b.x)))[1:5] AS d FROM w a JOIN w b ON a.i <> b.i GROUP BY ALL)"


@query(KNN + " SELECT series_id, i, round(d[5], 6) AS s FROM nb")
def sub_knn_hourly(spark, d):
    return B.sub_knn(hourly(spark, d)).select("series_id", "i", r6("s"))


@query(KNN + " SELECT series_id, i, round(list_sum(d) / 5, 6) AS s FROM nb")
def sub_knn_mean_hourly(spark, d):
    return B.sub_knn(hourly(spark, d), agg="mean").select("series_id", "i", r6("s"))


FIRST = [0, 100, 200, 300]


def first_centres(windows: DataFrame):
    return nearest.local_refs(windows.where(F.col("i").isin(FIRST)))[1]


LLOYD = f"""WITH {O.series(O.EVENTS)},{O.windows(M)}, c0 AS (SELECT row_number() OVER (ORDER BY i) AS c, x FROM w WHERE i IN (0, 100, 200, 300)),
a0 AS (SELECT i, min({{'d': list_distance(w.x, c0.x), 'c': c}}).c AS c FROM w, c0 GROUP BY i),
s1 AS (SELECT c, k, avg(x[k]) AS v FROM w JOIN a0 USING (i), range(1, {M + 1}) r(k) GROUP BY ALL), c1 AS (SELECT c, list(v ORDER BY k) AS x FROM s1 GROUP BY c),
a1 AS (SELECT i, min({{'d': list_distance(w.x, c1.x), 'c': c}}).c AS c FROM w, c1 GROUP BY i),
s2 AS (SELECT c, k, avg(x[k]) AS v FROM w JOIN a1 USING (i), range(1, {M + 1}) r(k) GROUP BY ALL), c2 AS (SELECT c, list(v ORDER BY k) AS x FROM s2 GROUP BY c)"""


@query(LLOYD + " SELECT series_id, i, round(min(list_distance(w.x, c2.x)), 6) AS s FROM w, c2 GROUP BY series_id, i")
def kmeans_fixed_init_2iter(spark, d):
    w = settle(hourly(spark, d))
    return B.kmeans_windows(w, iters=2, centres=first_centres(w)).select("series_id", "i", r6("s"))


@query(LLOYD + """, n AS (SELECT c, count(*) AS n FROM a1 GROUP BY c), o AS (SELECT c, n, row_number() OVER (ORDER BY n DESC, c) AS p, sum(n) OVER (ORDER BY n DESC, c) AS run, lead(n) OVER (ORDER BY n DESC, c) AS nxt FROM n),
big AS (SELECT c FROM o WHERE p <= (SELECT min(p) FROM o WHERE run >= 0.9 * (SELECT sum(n) FROM n) OR n >= 5 * greatest(1, nxt)))
SELECT series_id, i, round(CASE WHEN min({'d': list_distance(w.x, c2.x), 'c': c}).c IN (SELECT c FROM big) THEN min(list_distance(w.x, c2.x)) ELSE min(list_distance(w.x, c2.x)) FILTER (c IN (SELECT c FROM big)) END, 6) AS s FROM w, c2 GROUP BY series_id, i""")
def cblof_fixed_init(spark, d):
    w = settle(hourly(spark, d))
    return B.cblof(w, iters=2, centres=first_centres(w)).select("series_id", "i", r6("s"))


def _poly_weights() -> list[float]:
    import numpy as np

    t = np.linspace(-1, 1, M)
    return (np.vander(t[-1:], 4) @ np.linalg.pinv(np.vander(t[:-1], 4)))[0].tolist()


@query(f"WITH {O.series(O.EVENTS)},{O.windows(M)} SELECT series_id, i, round(abs(x[{M}] - list_dot_product(x[1:{M - 1}], {_poly_weights()})), 4) AS s FROM w")
def poly_residual_hourly(spark, d):
    return B.poly_residual(hourly(spark, d)).select("series_id", "i", F.round("s", 4).alias("s"))


def _baseline(name):
    def run(spark, d):
        return B.METHODS[name](settle(hourly(spark, d)), M).select("series_id", "i", r6("s"))

    run.__name__ = f"baseline_{name}"
    query()(run)


for _n in ("kmeans_windows", "weighted_cluster", "sub_pca", "sequence_graph", "mcd", "cblof", "ocsvm_rff", "autoencoder", "conv_forecast", "linear_forecast", "random_score"):
    _baseline(_n)


@query()
def baseline_spectral_residual(spark, d):
    return B.spectral_residual(S.events_hourly(spark, d)).select("series_id", "t", r6("z"))


# ---- plants and workloads ----


def scored(series: DataFrame, z: DataFrame, method: str, name: str) -> DataFrame:
    """Timelines joined with the planted labels: what the measures take."""
    labels = series.where("channel = 0").select("series_id", "t", "label")
    return z.where("z IS NOT NULL").join(labels, ["series_id", "t"]).select(F.lit(method).alias("method"), F.concat_ws("/", F.lit(name), "series_id").alias("series_id"), "t", F.col("z").alias("score"), "label")


def run_method(method: str, series: DataFrame, windows: DataFrame, m: int) -> DataFrame:
    """series_id, t, z of the detector (hrd, hrd_pivot) or of a baseline."""
    if method.startswith("hrd"):
        return HRD(m=m, nn="approx" if method == "hrd_pivot" else "auto").detect(series).timeline
    if method == "spectral_residual":
        return B.spectral_residual(series)
    scores = B.METHODS[method](windows, m).join(windows.select("series_id", "i", "start"), ["series_id", "i"])
    return scoring.overlap_average(scores, series.where("channel = 0"), m)


def accuracy(series: DataFrame, m: int, plants, methods, base: str) -> DataFrame:
    """method, series_id (base/plant/series), measure, value."""
    parts = []
    for p in plants:
        planted = settle(P.plant(series, p, m))
        w = settle(slide(planted, m))
        parts += [scored(planted, run_method(x, planted, w, m), x, f"{base}/{p}") for x in methods]
    return A.all_measures(settle(reduce(DataFrame.unionByName, parts)), A.default_buffers(m))


TOP_FIVE = ("kmeans_windows", "discord", "sub_knn", "weighted_cluster", "sub_pca")


@query()
def ann_recall_hourly(spark, d):
    w = settle(hourly(spark, d))
    return R.nn_recall(nearest.by_broadcast(w, w), nearest.by_pivot(w, w)).select(r6("recall"), r6("ratio"))


def _plant(name):
    def run(spark, d):
        return P.plant(S.events_hourly(spark, d), name, M).select("series_id", "t", "v", "label")

    run.__name__ = f"plant_{name.lower()}"
    query(f"""WITH {O.series(O.EVENTS)}, k AS (SELECT max(t) + 1 AS n, max(v) - min(v) AS a, quantile_cont(v, 0.5) AS mid FROM s),
f AS (SELECT t, v, n, a, mid, {PLANTS[name][0]} AS hit, {PLANTS[name][1]} AS nv FROM s, k) SELECT 's' AS series_id, t, round(CASE WHEN hit THEN nv ELSE v END) AS v, CAST(hit AS INT) AS label FROM f""")(run)


def _range(start: str, length: int = M) -> str:
    return f"(t >= {start} AND t < {start} + {length})"


#: Where a plant changes the series and to what, in SQL; n is the length, a the range, mid the median.
PLANTS = {
    "P1": ("(t = n // 7 OR t = n // 2 + 11)", "v + 1.5 * a"),
    "P2": (_range("3 * n // 5"), "mid + 0.9 * a * sign(sin(2 * (t - 3 * n // 5)))"),
    "P3": (_range("n // 3", 2 * M), "v + 0.8 * a"),
    "P4": (" OR ".join(_range(f"{q} * n // 5") for q in (1, 3, 4)), "mid + 0.9 * a * sign(sin(2 * (t - CASE " + " ".join(f"WHEN {_range(f'{q} * n // 5')} THEN {q} * n // 5" for q in (4, 3, 1)) + " END)))"),
    "P7": (_range("n // 2", M // 2), "0"),
}
for _n in PLANTS:
    _plant(_n)

__all__ = ["QUERIES", "SQL"]
