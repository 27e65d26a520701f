"""The registered queries of the detector, and their SQL. Float results are rounded to six places."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hierscan import oracle as O
from hierscan.functions.acf import acf, acf_choice
from hierscan.functions.columns import normalise
from hierscan.operators import grouping, nearest, scoring
from hierscan.operators.detector import HRD
from hierscan.operators.hierarchy import level_by_level
from hierscan.operators.windows import slide, standardise_channels
from hierscan.sources import series as S

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
M, DAYS, WEEKS = 16, 7, 8


def query(sql: str | None = None):
    """Registers a query under its function's name."""

    def put(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return put


def r6(column: str) -> F.Column:
    return F.round(column, 6).alias(column)


def hourly(spark, d, m=M):
    return slide(S.events_hourly(spark, d), m)


def line(result) -> DataFrame:
    return result.timeline.select("series_id", "t", r6("z"))


# ---- series ----


@query("SELECT event_id, event_type, round(value, 2) AS value FROM events WHERE value > 100 AND event_type <> 'view'")
def scan_events_projected(spark, d):
    return S.load(spark, d, "events").where("value > 100 AND event_type <> 'view'").select("event_id", "event_type", F.round("value", 2).alias("value"))


def _series(name, f, source, key="'s'", channel="0"):
    def run(spark, d):
        return f(spark, d).select("series_id", "channel", "t", "v")

    run.__name__ = name
    query(f"WITH {O.series(source, key, channel)} SELECT series_id, channel, t, v FROM s")(run)


KINDS = "dense_rank() OVER (ORDER BY event_type) - 1"
FLAGS = "CASE l_returnflag || l_linestatus WHEN 'AF' THEN 0 WHEN 'AO' THEN 1 WHEN 'NF' THEN 2 WHEN 'NO' THEN 3 WHEN 'RF' THEN 4 ELSE 5 END"
_series("series_events_hourly", S.events_hourly, O.EVENTS)
_series("series_events_multichannel", S.events_multichannel, O.EVENTS, channel=KINDS)
_series("series_lineitem_daily", S.lineitem_daily, O.LINEITEM)
_series("series_lineitem_multichannel", S.lineitem_multichannel, O.LINEITEM, channel=FLAGS)
_series("series_orders_daily_filled", S.orders_daily, O.ORDERS)
_series("series_nation_weekly", S.nation_weekly, O.NATIONS, key="n_name")
_series("series_orders_region_multichannel", S.regions_daily, O.REGIONS, channel="r_regionkey")


@query("SELECT 's' AS series_id, row_number() OVER (ORDER BY event_id) - 1 AS t, round(value * 100) AS v FROM events")
def series_events_raw(spark, d):
    return S.events_raw(spark, d).select("series_id", "t", "v")


@query("SELECT CAST(user_id AS VARCHAR) AS series_id, row_number() OVER (PARTITION BY user_id ORDER BY event_id) - 1 AS t, round(value * 100) AS v FROM events")
def series_user_panel(spark, d):
    return S.user_panel(spark, d).select("series_id", "t", "v")


@query(f"""WITH {O.series(O.ORDERS)}, o AS (SELECT t, CASE WHEN EXISTS (SELECT 1 FROM summed WHERE summed.t = s.t) THEN v END AS v FROM s)
SELECT 's' AS series_id, t, round(coalesce(CASE WHEN tb = ta THEN a ELSE a + (b - a) * (t - ta) / (tb - ta) END, a, b, 0), 6) AS v FROM (
  SELECT t, last_value(v IGNORE NULLS) OVER p AS a, first_value(v IGNORE NULLS) OVER f AS b, last_value(CASE WHEN v IS NOT NULL THEN t END IGNORE NULLS) OVER p AS ta, first_value(CASE WHEN v IS NOT NULL THEN t END IGNORE NULLS) OVER f AS tb
  FROM o WINDOW p AS (ORDER BY t ROWS UNBOUNDED PRECEDING), f AS (ORDER BY t ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))""")
def series_orders_linear(spark, d):
    return S.orders_daily(spark, d, "linear").select("series_id", "t", r6("v"))


@query(f"WITH {O.series(O.ORDERS)} SELECT 's' AS series_id, 0 AS channel, count(*) AS n_points, 0 AS n_null, 0 AS n_duplicate, max(t) - min(t) + 1 - count(*) AS n_gap, count(*) < 64 AS too_short FROM summed")
def validate_orders(spark, d):
    raw = S.make_series(S.load(spark, d, "orders"), F.col("o_orderdate"), S.cents("o_totalprice"), "day")
    return S.validate_series(raw, 64)


# ---- windows and normalisation ----

DIGEST = "series_id, i, len(x) AS n, round(list_sum(x), 6) AS total, round(list_sum(list_transform(x, lambda v, k: v * k)), 6) AS weighted"


def digest(windows: DataFrame) -> DataFrame:
    """A window's length, sum, and sum weighted by place: what an array comes to in a flat result."""
    add = lambda x: F.aggregate(x, F.lit(0.0), lambda a, v: a + v)
    return windows.select("series_id", "i", F.size("x").cast("long").alias("n"), F.round(add(F.col("x")), 6).alias("total"), F.round(add(F.transform("x", lambda v, k: v * (k + 1))), 6).alias("weighted"))


@query(f"WITH {O.series(O.EVENTS)},{O.windows(M)} SELECT {DIGEST} FROM w")
def windows_hourly_m16(spark, d):
    return digest(hourly(spark, d))


@query(f"WITH {O.series(O.EVENTS)},{O.windows(M, 4)} SELECT {DIGEST} FROM w")
def windows_stride4(spark, d):
    return digest(slide(S.events_hourly(spark, d), M, 4))


@query(f"WITH {O.series(O.EVENTS, channel=KINDS)},{O.multi_windows(8)} SELECT {DIGEST} FROM w")
def windows_multi_m8(spark, d):
    return digest(slide(standardise_channels(S.events_multichannel(spark, d)), 8))


@query(f"WITH {O.series(O.EVENTS, channel=KINDS)},{O.multi_windows(8)} SELECT series_id, channel, t, v FROM zs")
def channel_zscore(spark, d):
    return standardise_channels(S.events_multichannel(spark, d))


def _norm(policy):
    def run(spark, d):
        return digest(normalise(hourly(spark, d), policy))

    run.__name__ = f"norm_{policy}"
    query(f"WITH {O.series(O.EVENTS)},{O.windows(M, 1, policy)} SELECT {DIGEST} FROM w")(run)


for _p in ("none", "zscore", "minmax", "unit"):
    _norm(_p)

ACF = f"""WITH {O.series(O.EVENTS)}, st AS (SELECT avg(v) AS mu, var_pop(v) AS var, count(*) AS n FROM s), c AS (SELECT t, v - mu AS c FROM s, st),
a AS (SELECT lag, sum(x.c * y.c) / (SELECT var * n FROM st) AS r FROM c x, range(0, 258) l(lag), c y WHERE y.t = x.t + lag GROUP BY lag)"""


@query(ACF + " SELECT CAST(lag AS INT) AS lag, round(r, 6) AS r FROM a")
def acf_hourly(spark, d):
    return acf(S.events_hourly(spark, d)).select("lag", r6("r"))


@query(ACF + """ SELECT coalesce((SELECT a.lag FROM a JOIN a b ON b.lag = a.lag - 1 JOIN a c ON c.lag = a.lag + 1 WHERE a.r > b.r AND a.r > c.r AND a.lag BETWEEN 8 AND 256 ORDER BY round(a.r, 9) DESC, a.lag LIMIT 1), 64) AS m""")
def acf_window_choice(spark, d):
    return acf_choice(S.events_hourly(spark, d))


# ---- the core, step by step, as joins and aggregations ----


def edges0(spark, d):
    w = hourly(spark, d)
    return nearest.by_broadcast(w, w).select("series_id", "i", "nn", "d")


@query(O.detector(depth=1, final="SELECT series_id, i, nn, round(d, 6) AS d FROM n0"))
def nn_level0(spark, d):
    return edges0(spark, d).select("series_id", "i", "nn", r6("d"))


@query(O.detector(depth=1, final="SELECT series_id, i, nn, round(d, 6) AS d FROM n0"))
def nn_level0_join(spark, d):
    w = hourly(spark, d)
    return nearest.by_join(w, w).select("series_id", "i", "nn", r6("d"))


@query(O.detector(depth=1, final="SELECT series_id, i, nn, round(d, 6) AS d FROM n0"))
def nn_level0_blocks(spark, d):
    w = hourly(spark, d)
    return nearest.by_blocks(w, w, block=200).select("series_id", "i", "nn", r6("d"))


@query(O.detector(depth=1, final="SELECT series_id, i, k FROM k0"))
def indegree_level0(spark, d):
    return grouping.in_degree(edges0(spark, d))


def pointers0(spark, d, tie="printed"):
    e = edges0(spark, d)
    return grouping.pointer_rule(e, grouping.in_degree(e), tie)


@query(O.detector(depth=1, final="SELECT series_id, i, j AS \"to\" FROM p0"))
def pointers_level0(spark, d):
    return pointers0(spark, d)


@query(O.detector(depth=1, tie="mutual", final="SELECT series_id, i, j AS \"to\" FROM p0"))
def pointers_level0_mutual(spark, d):
    return pointers0(spark, d, "mutual")


@query(O.detector(depth=1, more="," + O.roots(0), final="SELECT series_id, p, count(*) AS size FROM g0 GROUP BY ALL"))
def groups_level0(spark, d):
    return grouping.groups(grouping.resolve_roots(pointers0(spark, d)))


@query(O.detector(depth=1, final="SELECT series_id, i FROM r1"))
def refs_level1(spark, d):
    return grouping.select_refs(grouping.resolve_roots(pointers0(spark, d)))


def hrd(spark, d, **options):
    return HRD(m=M, **options).detect(S.events_hourly(spark, d))


SIZES = " UNION ALL ".join(f"SELECT series_id, {a} AS level, count(*) AS size FROM r{a} GROUP BY ALL" for a in range(9))


@query(O.detector(final=SIZES))
def level_sizes(spark, d):
    return hrd(spark, d).levels()


@query(O.detector(depth=1, final="SELECT series_id, i, round(d, 6) AS q FROM n0"))
def score_level0(spark, d):
    return hrd(spark, d).level_scores.where("level = 0").select("series_id", "i", r6("q"))


@query(O.detector(depth=1, final="SELECT series_id, i, ref, round(q, 6) AS q FROM q1"))
def score_level1(spark, d):
    return hrd(spark, d).level_scores.where("level = 1").select("series_id", "i", "ref", r6("q"))


@query(O.detector(final="SELECT series_id, level, i, ref, round(q, 6) AS q FROM sc"))
def hierarchy_all_levels(spark, d):
    return hrd(spark, d).level_scores.select("series_id", "level", "i", "ref", r6("q"))


@query(O.detector(final="SELECT series_id, level, i, ref, round(q, 6) AS q FROM sc"))
def hierarchy_level_by_level(spark, d):
    return level_by_level(hourly(spark, d), local=100).scores.select("series_id", "level", "i", "ref", r6("q"))


@query(O.detector(final="SELECT series_id, level, i, round(z, 6) AS z FROM z"))
def standardised_levels(spark, d):
    return hrd(spark, d).z.select("series_id", "level", "i", r6("z"))


@query(O.detector(final="SELECT series_id, i, round(s, 6) AS s FROM fused"))
def fused_window_scores(spark, d):
    return hrd(spark, d).window_scores.select("series_id", "i", r6("s"))


@query(O.detector())
def hrd_timeline(spark, d):
    return line(hrd(spark, d))


@query(O.detector(final="""SELECT series_id, t, round(z, 6) AS z, rank FROM (SELECT a.*, row_number() OVER (PARTITION BY series_id ORDER BY z DESC, t) AS rank FROM tl a
WHERE z IS NOT NULL AND NOT EXISTS (SELECT 1 FROM tl b WHERE b.series_id = a.series_id AND abs(b.t - a.t) <= 16 AND (b.z > a.z OR b.z = a.z AND b.t < a.t))) WHERE rank <= 5"""))
def hrd_topk_anomalies(spark, d):
    return hrd(spark, d).top_anomalies(5).select("series_id", "t", r6("z"), F.col("rank").cast("long").alias("rank"))


SINGLE = """, sz AS (SELECT series_id, level, count(*) AS n, count(*) FILTER (ref = i) AS refs FROM sc GROUP BY ALL),
ch AS (SELECT series_id, coalesce(min(level) FILTER (level > 0 AND refs < 0.01 * n), max(level)) AS level FROM sz GROUP BY ALL)"""


@query(O.detector(more=SINGLE, final="SELECT series_id, i, round(z, 6) AS s FROM z JOIN ch USING (series_id, level)"))
def hrd_single_level(spark, d):
    return hrd(spark, d, fuse="single").window_scores.select("series_id", "i", r6("s"))


ENSEMBLE = """, pt AS (SELECT DISTINCT level, p.series_id, p.t FROM s p, z WHERE p.series_id = z.series_id),
et AS (SELECT level, series_id, t, avg(v) OVER (PARTITION BY series_id, level ORDER BY t RANGE BETWEEN 15 PRECEDING AND CURRENT ROW) AS v
  FROM pt LEFT JOIN (SELECT level, z.series_id, start AS t, z AS v FROM z JOIN w USING (series_id, i)) USING (level, series_id, t)),
es AS (SELECT series_id, level, avg(v) AS mu, stddev_pop(v) AS sd FROM et GROUP BY ALL)"""


@query(O.detector(more=ENSEMBLE, final="SELECT series_id, t, round(avg(CASE WHEN sd > 0 THEN (v - mu) / sd ELSE 0 END), 6) AS z FROM et JOIN es USING (series_id, level) GROUP BY ALL"))
def hrd_ensemble_mean(spark, d):
    return line(hrd(spark, d, fuse="ensemble:mean"))


@query(O.detector(more=ENSEMBLE, final="SELECT series_id, t, round(max(CASE WHEN sd > 0 THEN (v - mu) / sd ELSE 0 END), 6) AS z FROM et JOIN es USING (series_id, level) GROUP BY ALL"))
def hrd_ensemble_max(spark, d):
    return line(hrd(spark, d, fuse="ensemble:max"))


HALVES = ", sc2 AS (SELECT series_id, level, t, CASE WHEN sd > 0 THEN (v - mu) / sd ELSE 0 END AS v FROM et JOIN es USING (series_id, level) WHERE v IS NOT NULL)"


@query(O.detector(more=ENSEMBLE + HALVES, final="SELECT p.series_id, p.t, round(avg(h.v), 6) AS z FROM (SELECT DISTINCT series_id, t FROM sc2) p JOIN (SELECT series_id, t, level % 2 AS half, max(v) AS v FROM sc2 GROUP BY ALL) h USING (series_id, t) GROUP BY ALL"))
def hrd_ensemble_aom(spark, d):
    return line(hrd(spark, d, fuse="ensemble:aom"))


@query(O.detector(more=ENSEMBLE + HALVES, final="SELECT series_id, t, round(max(v), 6) AS z FROM (SELECT series_id, t, level % 2 AS half, avg(v) AS v FROM sc2 GROUP BY ALL) GROUP BY ALL"))
def hrd_ensemble_moa(spark, d):
    return line(hrd(spark, d, fuse="ensemble:moa"))


@query(O.detector(more=ENSEMBLE + HALVES + ", cuts AS (SELECT series_id, level, quantile_cont(v, 0.9) AS cut FROM sc2 GROUP BY ALL)", final="SELECT series_id, t, round(avg(greatest(0, v - cut)), 6) AS z FROM sc2 JOIN cuts USING (series_id, level) GROUP BY ALL"))
def hrd_ensemble_thresh(spark, d):
    return line(hrd(spark, d, fuse="ensemble:thresh"))


@query(O.detector(final="SELECT f.series_id, f.i, w.start, round(f.s, 6) AS s, f.argmax_level, round(sc.q, 6) AS q, sc.ref FROM fused f JOIN w USING (series_id, i) JOIN sc ON sc.series_id = f.series_id AND sc.i = f.i AND sc.level = f.argmax_level WHERE w.start <= 100 AND w.start > 84"))
def explain_point_hourly(spark, d):
    return hrd(spark, d).explain_point(100).select("series_id", "i", "start", r6("s"), "argmax_level", r6("q"), "ref")


@query(O.detector(final="SELECT series_id, i, round(avg(m), 6) AS s FROM (SELECT series_id, i, level % 2 AS h, max(z) AS m FROM z GROUP BY ALL) GROUP BY ALL"))
def hrd_average_of_maxima(spark, d):
    return hrd(spark, d, fuse="aom").window_scores.select("series_id", "i", r6("s"))


@query(O.detector(final="SELECT series_id, level AS depth, i, round(max(z) OVER (PARTITION BY series_id, i ORDER BY level), 6) AS s FROM z"))
def hrd_depth_prefix(spark, d):
    return scoring.fuse_prefix(hrd(spark, d).z).select("series_id", "depth", "i", r6("s"))


@query(O.detector(include_l0=False))
def hrd_no_level0(spark, d):
    return line(hrd(spark, d, include_l0=False))


@query(O.detector(final="SELECT series_id, i, argmax_level FROM fused"))
def hrd_argmax_level(spark, d):
    return hrd(spark, d).window_scores.select("series_id", "i", "argmax_level")


@query(O.detector(final="SELECT series_id, i, round(z, 6) AS s FROM z WHERE level = 1"))
def hrd_reference_mode(spark, d):
    return hrd(spark, d, mode="reference", level=1).window_scores.select("series_id", "i", r6("s"))


@query(O.detector(final="SELECT series_id, i, round(max((q - mu) / (sigma + 1e-8)), 6) AS s FROM sc JOIN ls USING (series_id, level) GROUP BY ALL"))
def hrd_std_delta(spark, d):
    return hrd(spark, d, std_mode="delta").window_scores.select("series_id", "i", r6("s"))


@query(O.detector(final="SELECT series_id, i, round(max(q), 6) AS s FROM sc GROUP BY ALL"))
def hrd_raw_max(spark, d):
    return hrd(spark, d, std_mode="none").window_scores.select("series_id", "i", r6("s"))


# ---- variants ----


def _variant(name, sql_options, **options):
    def run(spark, d):
        return line(hrd(spark, d, **options))

    run.__name__ = name
    query(O.detector(**sql_options))(run)


for _p in ("zscore", "minmax", "unit"):
    _variant(f"hrd_{_p}", {"policy": _p}, normalise=_p)
_variant("hrd_stride4", {"stride": 4}, stride=4)
_variant("hrd_k_target8", {"k_target": 8}, k_target=8)
_variant("hrd_tie_mutual", {"tie": "mutual"}, tie="mutual")
_variant("hrd_medoid", {"select": "medoid"}, select="medoid")


@query(O.detector(O.LINEITEM, DAYS, 9))
def hrd_lineitem_daily(spark, d):
    return line(HRD(m=DAYS).detect(S.lineitem_daily(spark, d)))


@query(O.detector(O.ORDERS, DAYS, 9))
def hrd_orders_daily(spark, d):
    return line(HRD(m=DAYS).detect(S.orders_daily(spark, d)))


@query(O.detector(O.NATIONS, WEEKS, 8, key="n_name"))
def hrd_panel_nation(spark, d):
    return line(HRD(m=WEEKS).detect(S.nation_weekly(spark, d)))


@query(O.detector(O.EVENTS, 8, 9, channel=KINDS, multi=True))
def hrd_multivariate_events(spark, d):
    return line(HRD(m=8).detect(S.events_multichannel(spark, d)))


@query(O.detector(O.LINEITEM, DAYS, 9, channel=FLAGS, multi=True))
def hrd_multivariate_lineitem(spark, d):
    return line(HRD(m=DAYS).detect(S.lineitem_multichannel(spark, d)))


VECTORS = "WITH w AS MATERIALIZED (SELECT 's' AS series_id, CAST(vec_id AS BIGINT) AS i, list_transform(embedding, lambda v: round(CAST(v AS DOUBLE) * 10000)) AS x FROM embeddings)," + ",".join([O.levels(8), O.scores(8), O.Z])


@query(VECTORS + " SELECT i, round(s, 6) AS s, argmax_level FROM fused")
def hrd_vectors_embeddings(spark, d):
    return HRD().detect_vectors(S.load(spark, d, "embeddings"), "vec_id", "embedding").window_scores.select("i", r6("s"), "argmax_level")


@query("SELECT a.vec_id AS i, b.vec_id AS nn, round(list_distance(list_transform(a.embedding, lambda v: round(CAST(v AS DOUBLE) * 10000)), list_transform(b.embedding, lambda v: round(CAST(v AS DOUBLE) * 10000))), 4) AS d FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id QUALIFY row_number() OVER (PARTITION BY a.vec_id ORDER BY d, b.vec_id) = 1".replace("ORDER BY d,", "ORDER BY list_distance(list_transform(a.embedding, lambda v: round(CAST(v AS DOUBLE) * 10000)), list_transform(b.embedding, lambda v: round(CAST(v AS DOUBLE) * 10000))),"))
def knn_join_embeddings(spark, d):
    x = F.transform("embedding", lambda v: F.round(v.cast("double") * 10000))
    w = S.load(spark, d, "embeddings").select(F.lit("s").alias("series_id"), F.col("vec_id").cast("long").alias("i"), x.alias("x"))
    return nearest.by_broadcast(w, w).select("i", "nn", F.round("d", 4).alias("d"))


def _approx(name, strategy):
    def run(spark, d):
        return line(HRD(m=M, nn=strategy).detect(S.events_hourly(spark, d)))

    run.__name__ = name
    query()(run)


_approx("hrd_approx_pivot", "pivot")
_approx("hrd_approx_lsh", "lsh")
_approx("hrd_approx_graph", "graph")
