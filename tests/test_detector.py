"""The Spark forms against the kernel, each other, and the planted anomalies."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from hierscan.baselines import windows as B
from hierscan.functions.columns import normalise
from hierscan.measure_queries import run_method, scored
from hierscan.metrics import accuracy as A
from hierscan.metrics import ranks as R
from hierscan.operators import grouping, kernel, nearest, scoring
from hierscan.operators.detector import HRD, contamination_by_level, load_model, references, save_model, score_against
from hierscan.operators.hierarchy import level_by_level
from hierscan.operators.windows import chunk, slide
from hierscan.plans.lineage import settle
from hierscan.plans.nearest import plan
from hierscan.sources import plants as P
from hierscan.sources import series as S


def points(spark, values, series="s"):
    return spark.createDataFrame([(series, 0, k, float(v)) for k, v in enumerate(values)], "series_id string, channel int, t long, v double")


@pytest.fixture(scope="module")
def hourly(spark):
    return settle(S.events_hourly(spark, "/root/testdata/sf0.01"))


@pytest.fixture(scope="module")
def windows(hourly):
    return settle(slide(hourly, 16))


def test_slices_of_chunks_are_windows(spark):
    v = np.arange(50) ** 2 % 37
    for size in (7, 16, 100):
        got = {r.i: list(r.x) for r in slide(points(spark, v), 5, points=size).collect()}
        assert got == {k: v[k : k + 5].tolist() for k in range(46)}
    got = {r.start: list(r.x) for r in slide(points(spark, v), 5, 4, "anchor", points=16).collect()}
    assert sorted(got) == [*range(0, 46, 4), 45] and got[45] == v[45:].tolist()
    assert slide(points(spark, v[:3]), 5).count() == 0
    assert all(len(r.xs) <= 16 + 4 for r in chunk(points(spark, v), 5, 16).collect())


def test_windows_with_holes_are_left_out(spark):
    s = points(spark, range(10)).withColumn("v", F.when(F.col("t") == 4, None).otherwise(F.col("v")))
    assert sorted(r.i for r in slide(s, 3).collect()) == [0, 1, 5, 6, 7]


@pytest.mark.parametrize("name", ["join", "broadcast", "blocks"])
def test_strategies_are_the_kernel(windows, name):
    rows = sorted(windows.collect(), key=lambda r: r.i)
    x, ids = np.array([r.x for r in rows]), np.array([r.i for r in rows])
    some = windows.where("i % 3 = 0")
    keep = ids % 3 == 0
    ref, q, nn, d = kernel.nearest(x, ids, x[keep], ids[keep])
    options = {"block": 100} if name == "blocks" else {}
    got = {r.i: r for r in nearest.STRATEGIES[name](windows, some, **options).collect()}
    assert [got[i].ref for i in ids] == ref.tolist() and [got[i].nn for i in ids] == nn.tolist()
    assert np.allclose([got[i].q for i in ids], q) and np.allclose([got[i].d for i in ids], d)


def test_approximate_neighbours_are_near_and_repeatable(windows):
    exact, approx = settle(nearest.by_broadcast(windows, windows)), settle(nearest.by_pivot(windows, windows))
    r = R.nn_recall(exact, approx).first()
    assert r.recall >= 0.85 and r.ratio <= 1.05
    again = nearest.by_pivot(windows.repartition(7), windows.repartition(3), list_size=50)
    assert approx.select("i", "nn").exceptAll(again.select("i", "nn")).count() == 0
    assert approx.where("nn IS NULL OR nn = i").count() == 0


def test_graphs_by_shard(windows):
    from hierscan.operators.graph import by_graph

    exact = settle(nearest.by_broadcast(windows, windows))
    for shard in (200, 50_000):
        approx = settle(by_graph(windows, windows, shard=shard))
        r = R.nn_recall(exact, approx).first()
        assert r.recall >= 0.9 and r.ratio <= 1.05 and approx.where("nn IS NULL OR nn = i OR ref IS NULL").count() == 0


def test_levels_over_the_cluster_are_those_of_one_task(windows):
    local, spread = HRD(m=16)._hierarchy(windows), level_by_level(windows, local=100)
    assert spread.stats["levels"] == [705, 146, 25, 8, 2, 1]
    assert local.scores.exceptAll(spread.scores).count() == spread.scores.exceptAll(local.scores).count() == 0
    assert local.members.select("level", "i", "nn", "k", "to", "p").exceptAll(spread.members.select("level", "i", "nn", "k", "to", "p")).count() == 0


def test_grouping_by_joins(spark):
    x = [0, 2, 3, 7, 8, 10, 30]
    w = spark.createDataFrame([("s", k, [float(v)]) for k, v in enumerate(x)], "series_id string, i long, x array<double>")
    e = nearest.by_join(w, w)
    p = grouping.resolve_roots(grouping.pointer_rule(e, grouping.in_degree(e)))
    assert {r.i: r.p for r in p.collect()} == dict(enumerate([1, 1, 1, 4, 4, 4, 4]))
    assert sorted(r.i for r in grouping.select_refs(p).collect()) == [1, 4]
    assert sorted(r.i for r in grouping.select_refs(p, w, None, "medoid").collect()) == [1, 4]
    with pytest.raises(ValueError):
        nearest.by_join(w, w, pairs=10)


def test_overlap_average_across_chunks(spark):
    starts = spark.createDataFrame([("s", k, float(k * k)) for k in range(0, 18, 2)], "series_id string, start long, s double")
    got = {r.t: r.z for r in scoring.overlap_average(starts, points(spark, range(20)), 3, points_per_chunk=7).collect()}
    for t in range(20):
        own = [k * k for k in range(0, 18, 2) if k <= t < k + 3]
        assert got[t] == (pytest.approx(np.mean(own)) if own else None)


def test_normalisation(spark):
    w = spark.createDataFrame([("s", 0, [1.0, 2.0, 3.0]), ("s", 1, [5.0, 5.0, 5.0]), ("s", 2, [0.0, 0.0, 0.0])], "series_id string, i long, x array<double>")
    rows = lambda p: [list(r.x) for r in normalise(w, p, None).orderBy("i").collect()]
    assert np.allclose(rows("zscore"), [[-1.5**0.5, 0, 1.5**0.5], [0] * 3, [0] * 3])
    assert np.allclose(rows("minmax"), [[0, 0.5, 1], [0] * 3, [0] * 3])
    assert np.allclose(rows("unit"), [np.array([1, 2, 3]) / 14**0.5, [3**-0.5] * 3, [0] * 3])


def test_measures_by_hand(spark):
    labels, scores = [0, 1, 0, 1, 0, 0], [0.1, 0.9, 0.8, 0.7, 0.2, 0.2]
    frame = spark.createDataFrame([("a", "s", k, s, y) for k, (s, y) in enumerate(zip(scores, labels))], "method string, series_id string, t long, score double, label int")
    one = lambda f, *a: f(frame, *a).first().value
    assert one(A.auc_pr) == pytest.approx(0.833333, abs=1e-6) and one(A.auc_roc) == 0.875 and one(A.f1_best) == 0.8
    assert one(A.vus_pr, [0, 2], "binary") == pytest.approx(0.88)
    assert [r.ap for r in A.range_auc(frame, [0, 2]).orderBy("b").collect()] == pytest.approx([0.75, 0.873707], abs=1e-6)


def test_ranks_by_hand(spark):
    ranks = [(1, 2, 3), (1, 3, 2), (1, 2, 3), (2, 1, 3)]
    frame = spark.createDataFrame([(str(b), m, float(-r)) for b, row in enumerate(ranks) for m, r in zip("abc", row)], "block string, method string, value double")
    assert [r.mean_rank for r in R.mean_ranks(frame).orderBy("method").collect()] == [1.25, 2, 2.75]
    assert R.friedman_test(frame) == pytest.approx((4.5, 0.105399), abs=1e-6)
    assert R.critical_difference(3, 4) == pytest.approx(1.656751, abs=1e-6)
    assert R.nemenyi(frame).where("apart").count() == 0


def precision(series, method, m=16):
    planted = settle(series)
    return A.auc_pr(scored(planted, run_method(method, planted, settle(slide(planted, m)), m), method, "x")).first().value


def test_twins_and_shifts(hourly):
    twins = P.plant(hourly, "P4", 16)
    assert precision(twins, "hrd") >= 0.9 and precision(twins, "discord") <= 0.2
    assert precision(P.plant(hourly, "P3", 16), "hrd") >= 0.95


def test_spikes_need_the_lower_levels(spark):
    base = P.plant(S.generated(spark, 2000), "P1", 32)
    r = HRD(m=32).detect(base)
    last = r.z.agg(F.max("level")).first()[0]
    only = scoring.overlap_average(r.z.where(F.col("level") == last).join(r.windows.select("series_id", "i", "start"), ["series_id", "i"]), base, 32, "z")
    assert A.auc_pr(scored(base, r.timeline, "hrd", "x")).first().value == pytest.approx(1.0)
    assert A.auc_pr(scored(base, only, "last", "x")).first().value <= 0.1


def test_anomalous_members_get_fewer_and_go(hourly):
    planted = settle(P.plant(hourly, "P4", 16))
    rows = contamination_by_level(HRD(m=16).detect(planted), planted.select("series_id", "t", "label")).orderBy("level").collect()
    counts = [round(r.share * r.members) for r in rows]
    assert counts == sorted(counts, reverse=True) and counts[0] > 40 and counts[-1] == 0


def test_saved_model_scores_alike(spark, hourly, tmp_path):
    r = HRD(m=16, include_l0=False).detect(hourly)
    save_model(r, str(tmp_path))
    again = score_against(load_model(spark, str(tmp_path)), r.windows)
    both = again.join(r.window_scores.withColumnRenamed("s", "s0"), ["series_id", "i"])
    assert both.count() == 705 and both.where("abs(s - s0) > 1e-9").count() == 0


def test_plan():
    assert plan(100, 100, 16).name == "local" and plan(100_000, 100_000, 16).name == "broadcast"
    assert plan(10**7, 10**7, 64, "approx").name == "pivot" and not plan(10**7, 10**7, 64, "approx").exact
    assert plan(10**7, 10**7, 64).name == plan(10**7, 10**7, 64, "exact").name == "blocks" and plan(10**9, 1000, 64).exact  # size alone never gives up exactness


@pytest.mark.parametrize("name", sorted(B.METHODS))
def test_baselines_score_every_window(windows, name):
    got = B.METHODS[name](windows, 16)
    assert got.where("s IS NOT NULL AND NOT isnan(s)").select("i").distinct().count() == 705


def test_empty_and_tiny_series(spark):
    for values in ([], [1], [1, 2, 3], [1, 2, 3, 4]):
        s = points(spark, values)
        r = HRD(m=4).detect(s)
        assert r.timeline.count() == len(values) and r.window_scores.count() == max(0, len(values) - 3)
