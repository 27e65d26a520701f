"""The SQL surface: `register(spark)`, then `SELECT * FROM hrd_scores(TABLE(points) PARTITION BY series_id ORDER BY (t), m)`."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from hierscan.sources import synth


class HrdScores:
    """Per series of a table with series_id, t, v: the fused score of each window. A series of fewer than m points has none."""

    def __init__(self) -> None:
        self.key, self.t, self.v, self.m = None, [], [], 1

    def eval(self, row: Row, m: int) -> None:
        self.key, self.m = row["series_id"], m
        self.t.append(row["t"])
        self.v.append(row["v"])

    def terminate(self) -> Iterator[tuple[str, int, float]]:
        import numpy as np

        from hierscan.operators.kernel import hierarchy

        if len(self.v) < self.m:
            return
        x = np.lib.stride_tricks.sliding_window_view(np.array(self.v, np.float64), self.m)
        _, scores, _ = hierarchy(np.ascontiguousarray(x), np.arange(len(x)))
        best = np.full(len(x), -np.inf)
        for _, q, _ in scores:
            sigma = q.std()
            best = np.maximum(best, (q - q.mean()) / sigma if sigma > 0 else 0.0)
        for k, s in enumerate(best.tolist()):
            yield self.key, int(self.t[k]), s


def register(spark: SparkSession) -> None:
    """Table function hrd_scores, scalar function window_distance, data source hierscan_synth."""
    spark.udtf.register("hrd_scores", udtf(HrdScores, returnType="series_id string, i bigint, s double"))
    spark.udf.register("window_distance", F.pandas_udf(_distance, "double"))
    synth.register(spark)


def _distance(x, y):
    import numpy as np
    import pandas as pd

    return pd.Series([float(np.sqrt(((np.asarray(a) - np.asarray(b)) ** 2).sum())) for a, b in zip(x, y)])


def detect_sql(spark: SparkSession, series: DataFrame, m: int) -> DataFrame:
    register(spark)
    series.createOrReplaceTempView("hierscan_points")
    return spark.sql(f"SELECT * FROM hrd_scores(TABLE(SELECT series_id, t, v FROM hierscan_points) PARTITION BY series_id ORDER BY (t), {int(m)})")
