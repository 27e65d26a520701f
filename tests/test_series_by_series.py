"""A panel's result is that of each of its series alone, for every strategy and baseline; measures of the new rules by hand."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from hierscan.baselines import windows as B
from hierscan.functions.acf import acf, lag_sums
from hierscan.metrics import ranks as R
from hierscan.operators import nearest
from hierscan.operators.detector import HRD
from hierscan.operators.graph import by_graph
from hierscan.operators.windows import slide
from hierscan.plans.lineage import settle


def series(spark, n=90):
    rows = [(f"s{k}", 0, t, float(round(100 * np.sin(2 * np.pi * t / (9 + 4 * k))) + (t * (7919 + k)) % 31)) for k in range(3) for t in range(n)]
    return settle(spark.createDataFrame(rows, "series_id string, channel int, t long, v double"))


@pytest.fixture(scope="module")
def panel(spark):
    return settle(slide(series(spark), 8))


def rows(df, *columns):
    return sorted((tuple(round(v, 7) if isinstance(v, float) else v for v in r) for r in df.select("series_id", "i", *columns).collect()), key=repr)


@pytest.mark.parametrize("name", ["discord", "sub_knn", "kmeans_windows", "sub_pca", "mcd", "sequence_graph", "cblof"])
def test_baselines_of_a_panel(panel, name):
    whole = rows(B.METHODS[name](panel, 8), "s")
    alone = [r for k in range(3) for r in rows(B.METHODS[name](panel.where(f"series_id = 's{k}'"), 8), "s")]
    assert [r[:2] for r in whole] == sorted([r[:2] for r in alone], key=repr)
    assert np.allclose([r[2] for r in whole], [r[2] for r in sorted(alone, key=repr)], rtol=1e-6, atol=1e-6)


def test_strategies_of_a_panel(panel):
    want = rows(nearest.by_join(panel, panel), "ref", "q", "nn", "d")
    forms = {"broadcast": nearest.by_broadcast(panel, panel), "blocks": nearest.by_blocks(panel, panel, block=30), "all lists": nearest.by_pivot(panel, panel, probes=1000), "all lists, shuffled": nearest.by_pivot(panel, panel, probes=1000, shuffle=True, list_size=5)}
    for name, found in forms.items():
        assert rows(found, "ref", "q", "nn", "d") == want, name
    for found in (by_graph(panel, panel), nearest.by_lsh(panel, panel)):
        got = rows(found, "nn", "d")
        assert len(got) == len(want) and np.mean([a[2] == b[4] for a, b in zip(got, want)]) >= 0.9


def test_distances_are_counted(spark, panel):
    meter = spark.sparkContext.accumulator(0)
    nearest.by_broadcast(panel, panel, meter=meter).count()
    assert meter.value == 3 * 83 * 83
    lists = spark.sparkContext.accumulator(0)
    nearest.by_pivot(panel, panel, probes=2, meter=lists).write.format("noop").mode("overwrite").save()
    assert 0 < lists.value < meter.value


def test_approximate_panel(spark):
    s = series(spark)
    exact, approx = HRD(m=8).detect(s), HRD(m=8, nn="approx").detect(s)
    assert exact.stats["exact"] and not approx.stats["exact"]
    both = exact.timeline.select("series_id", "t", F.col("z").alias("a")).join(approx.timeline, ["series_id", "t"]).where("z IS NOT NULL")
    assert both.count() == 3 * 90 and both.agg(F.corr("a", "z")).first()[0] > 0.9


def test_lag_sums_are_numpy(spark):
    s = series(spark, 60)
    got = {(r.series_id, r.lag): r.r for r in lag_sums(s.select("series_id", "t", "v"), 70).collect()}
    v = np.array([r.v for r in s.where("series_id = 's1'").orderBy("t").collect()])
    c = v - v.mean()
    for lag in range(72):
        assert got["s1", lag] == pytest.approx((c[: 60 - lag] @ c[lag:]) / (c @ c) if lag < 60 else 0.0)
    assert acf(s.where("series_id = 's1'"), 70).count() == 60


def test_cliques_by_hand(spark):
    ranks = {"a": (1, 1, 1, 1), "b": (2, 2, 2, 3), "c": (3, 3, 3, 2), "d": (4, 4, 4, 4)}
    frame = spark.createDataFrame([(str(k), m, float(-r)) for m, row in ranks.items() for k, r in enumerate(row)], "block string, method string, value double")
    assert R.critical_difference(4, 4) == pytest.approx(2.345, abs=1e-3)
    assert [tuple(r) for r in R.cliques(frame).orderBy("first").collect()] == [("a", "c", 3), ("b", "d", 3)]
