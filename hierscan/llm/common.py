"""Helpers that several corpus operators share: tables, lineage cuts, joins on hot keys, byte-level words, per-process caches."""

from __future__ import annotations

import sys
import tempfile
import types
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of one key that one task takes in a join; keys that have more are dealt over several tasks. Most keys in the list of those.
ROWS_PER_KEY, HOT_KEYS = 1_000, 20_000
#: Rows and bytes of texts that are Python objects at once.
SLICE_ROWS, SLICE_BYTES = 512, 32 << 20

#: Maps a UTF-8 byte to itself if it belongs to an alphanumeric word (0-9, a-z, any non-ASCII), A-Z to lower case, the rest to a space.
ALNUM = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def settle(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint in the session's shared folder. Where none is named, a local master takes a temporary one (tests) and a cluster is refused."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        folder = df.sparkSession.conf.get("spark.checkpoint.dir", None)
        if folder is None and not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="hierscan-"))
    return df.checkpoint(eager=True)


def dealt_join(rows: DataFrame, groups: DataFrame, key: str, n: str, by: Column, total: int) -> DataFrame:
    """Left join of rows with groups, one row a key, of which column n counts the rows. Keys of many rows are dealt over several tasks by the hash `by`.

    The list of such keys is broadcast: there are at most HOT_KEYS, as the limit rises with the total of rows.
    """
    limit = max(ROWS_PER_KEY, -(-total // HOT_KEYS))
    hot = groups.where(F.col(n) > limit).select(key, F.ceil(F.col(n) / limit).cast("int").alias("_parts"))
    left = rows.join(F.broadcast(hot), key, "left").withColumn("_part", F.coalesce(F.pmod(by, F.col("_parts")).cast("int"), F.lit(0))).drop("_parts")
    parts = F.when(F.col(n) > limit, F.ceil(F.col(n) / limit).cast("int")).otherwise(1)
    right = groups.withColumn("_part", F.explode(F.sequence(F.lit(0), parts - 1)))
    return left.join(right, [key, "_part"], "left").drop("_part")


def alnum_words(data: bytes) -> list[bytes]:
    """Words of 0-9, A-Z lower-cased, a-z and non-ASCII characters; everything else separates."""
    return data.translate(ALNUM).split()


def remainder(column: Column, n: int) -> Column:
    """crc32 of the value as text, mod n; null stays null."""
    return F.crc32(column.cast("string").cast("binary")) % n


def process_cache(name: str, make: Callable[[], object]) -> object:
    """One object per Python process and name, which later tasks of a reused worker find again."""
    held = sys.modules.setdefault("_hierscan_process_cache", types.ModuleType("_hierscan_process_cache"))
    if not hasattr(held, name):
        setattr(held, name, make())
    return getattr(held, name)


def text_bytes(batch: pa.RecordBatch, name: str) -> list[bytes | None]:
    """UTF-8 bytes of a string column, without decoding it."""
    column = batch.column(batch.schema.get_field_index(name))
    return column.cast(pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()).to_pylist()


def in_slices(batches: Iterator[pa.RecordBatch], rows: int = SLICE_ROWS, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The batches in pieces of a few rows and bytes, so that a Python copy of the texts stays small. A row is never cut, so one very long text is a piece of its own."""
    for batch in batches:
        sizes = None
        for column in batch.columns:
            if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) or pa.types.is_binary(column.type):
                own = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype("int64")
                sizes = own if sizes is None else sizes + own
        ends = sizes.cumsum() if sizes is not None else None
        at = 0
        while at < batch.num_rows:
            stop = min(batch.num_rows, at + rows)
            if ends is not None:
                reach = (ends[at - 1] if at else 0) + most
                stop = max(at + 1, min(stop, int(ends.searchsorted(reach, "right"))))
            yield batch.slice(at, stop - at)
            at = stop
