import math

import pytest
from pyspark.sql import functions as F

from hierscan.functions.acf import acf_window
from hierscan.operators import scoring
from hierscan.operators.hierarchy import build, per_series


def waves(spark, periods, n=240):
    rows = [(f"s{k}", t, round(100 * math.sin(2 * math.pi * t / p)) + 0.0) for k, p in enumerate(periods) for t in range(n)]
    return spark.createDataFrame(rows, "series_id string, t long, v double").repartition(3, "t")


def test_unknown_ensemble_is_refused():
    with pytest.raises(ValueError):
        scoring.ensemble(None, None, None, 4, "median")


def test_window_length_is_of_all_series(spark):
    for periods in ((30, 12, 12, 12), (12, 12, 12, 30)):
        assert acf_window(waves(spark, periods), hi=20) == 12
    assert acf_window(waves(spark, (30,)).limit(0)) == 64


def test_a_hot_series_does_not_stop_a_panel(spark):
    long, short = ([(name, k, [float((k * k * 7919) % 1009), float(k * 31 % 503)]) for k in range(n)] for name, n in (("hot", 120), ("a", 20)))
    windows = spark.createDataFrame(long + short + [("b", k, x) for _, k, x in short], "series_id string, i long, x array<double>")
    got, want = build(windows, local=50), per_series(windows)
    key = lambda rows: sorted(map(tuple, rows.select("series_id", "level", "i", F.round("q", 9)).collect()))
    assert key(got.scores) == key(want.scores)
    assert got.members.count() == want.members.count()
