"""A Python data source of generated series: `spark.read.format("hierscan_synth").option("length", n)`. Closed forms, so every reread agrees."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

#: Fixed values of the linear congruential noise: modulus, factor, increment.
MODULUS, FACTOR, INCREMENT = 65_521, 17_364, 31
BATCH = 65_536


@dataclass
class Stretch(InputPartition):
    start: int
    end: int


class SynthReader(DataSourceReader):
    def __init__(self, options: dict[str, str]) -> None:
        self.length, self.period = int(options.get("length", 1000)), int(options.get("period", 48))
        self.seed, self.rows = int(options.get("seed", 0)), int(options.get("rowsPerPartition", 1_000_000))

    def partitions(self) -> list[InputPartition]:
        return [Stretch(a, min(self.length, a + self.rows)) for a in range(0, max(1, self.length), self.rows)]

    def read(self, partition: Stretch) -> Iterator[pa.RecordBatch]:
        for a in range(partition.start, partition.end, BATCH):
            t = np.arange(a, min(partition.end, a + BATCH), dtype=np.int64)
            noise = (FACTOR * ((t + self.seed) % MODULUS) + INCREMENT) % MODULUS % 601
            v = (t % self.period * 100 + noise).astype(np.float64)
            yield pa.RecordBatch.from_arrays([pa.array(["s"] * len(t)), pa.array(np.zeros(len(t), np.int32)), pa.array(t), pa.array(v)], names=["series_id", "channel", "t", "v"])


class SynthSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "hierscan_synth"

    def schema(self) -> str:
        return "series_id string, channel int, t long, v double"

    def reader(self, schema: StructType) -> SynthReader:
        return SynthReader(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SynthSource)
