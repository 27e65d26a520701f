"""Nearest-window joins. Each gives, per window: ref and q (nearest reference, itself allowed), nn and d (nearest other reference).

Equal distances go to the smaller id. Windows and references have series_id, i, x, and a window meets references of its own
series only, in every strategy. `meter`, an accumulator, counts the distances that were evaluated.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.accumulators import Accumulator
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hierscan.functions.columns import l2
from hierscan.operators.kernel import Lists, lists_of, nearest, nearest_pivot, probed
from hierscan.plans.lineage import settle
from hierscan.plans.nearest import BROADCAST_BYTES

FOUND = "series_id string, i long, ref long, q double, nn long, d double"
#: Pairs that the plain join may evaluate, references in a block, lists that a window probes, references in a list before it is split.
JOIN_PAIRS, BLOCK, PROBES, LIST_SIZE = 20_000_000, 8_192, 48, 20_000


def rows_of(table: pa.RecordBatch | pa.Table, column: str = "x") -> np.ndarray:
    x = table.column(column)
    x = x.combine_chunks() if isinstance(x, pa.ChunkedArray) else x
    n = len(x)
    return np.asarray(x.flatten().to_numpy(zero_copy_only=False), np.float64).reshape(n, -1) if n else np.zeros((0, 1))


def found(series: pa.Array, i: np.ndarray, ref: np.ndarray, q: np.ndarray, nn: np.ndarray, d: np.ndarray) -> pa.RecordBatch:
    """A batch of results; -1 stands for no reference and becomes null, with its distance."""
    hide = lambda v, ids: pa.array(v, mask=ids < 0)
    return pa.RecordBatch.from_arrays([series, pa.array(i), hide(ref, ref), hide(q, ref), hide(nn, nn), hide(d, nn)], names=["series_id", "i", "ref", "q", "nn", "d"])


def by_join(windows: DataFrame, refs: DataFrame, exclusion: int = 0, pairs: int = JOIN_PAIRS, meter: Accumulator | None = None) -> DataFrame:
    """Plain equi-join on the series with distances in built-in functions; refuses more pairs than allowed."""
    a = windows.groupBy("series_id").agg(F.count("*").alias("n"))
    b = refs.groupBy("series_id").agg(F.count("*").alias("r"))
    if (a.join(b, "series_id").agg(F.sum(F.col("n") * F.col("r"))).first()[0] or 0) > pairs:
        raise ValueError("too many pairs for the plain join; take broadcast, blocks or pivot")
    other = refs.select("series_id", F.col("i").alias("j"), F.col("x").alias("y"))
    both = windows.select("series_id", "i", "x").join(F.broadcast(other), "series_id").select("series_id", "i", F.struct(l2("x", "y").alias("d"), "j").alias("e"))
    apart = F.abs(F.col("e.j") - F.col("i")) > exclusion
    best = both.groupBy("series_id", "i").agg(F.min("e").alias("a"), F.min(F.when(apart, F.col("e"))).alias("o"))
    return best.select("series_id", "i", F.col("a.j").alias("ref"), F.col("a.d").alias("q"), F.col("o.j").alias("nn"), F.col("o.d").alias("d"))


def local_refs(refs: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Ids and rows of references on the driver, in order of ids; refused beyond BROADCAST_BYTES."""
    n = refs.count()
    width = len(refs.first()["x"]) if n else 0
    if n * width * 8 > BROADCAST_BYTES:
        raise ValueError("references are too large to broadcast; take blocks or pivot")
    table = refs.select("i", "x").toArrow().sort_by("i")
    return table.column("i").to_numpy().astype(np.int64), rows_of(table)


def collected(refs: DataFrame, *more: str) -> dict[str | None, pa.Table]:
    """References on the driver by series, with the columns i, x and more; refused beyond BROADCAST_BYTES."""
    n = refs.count()
    width = len(refs.first()["x"]) if n else 0
    if n * width * 8 > BROADCAST_BYTES:
        raise ValueError("references are too large to broadcast; take blocks or pivot")
    table = refs.select("series_id", "i", "x", *more).toArrow().sort_by([("series_id", "ascending"), ("i", "ascending")]).combine_chunks()
    return {key: part for key, part in runs(table)}


def runs(table: pa.Table | pa.RecordBatch) -> Iterator[tuple[str | None, pa.Table | pa.RecordBatch]]:
    """Stretches of rows of one series."""
    if not table.num_rows:
        return
    column = table.column("series_id")
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    coded = column.dictionary_encode()
    codes = coded.indices.fill_null(-1).to_numpy()
    edges = [0, *(np.flatnonzero(codes[1:] != codes[:-1]) + 1).tolist(), len(codes)]
    for a, b in zip(edges, edges[1:]):
        yield column[a].as_py(), table.slice(a, b - a)


def by_broadcast(windows: DataFrame, refs: DataFrame, exclusion: int = 0, meter: Accumulator | None = None) -> DataFrame:
    """References in a broadcast of checked size; each task compares its windows with them in tiles. No shuffle. Windows of a series without references give no row."""
    held = {key: (t.column("i").to_numpy().astype(np.int64), rows_of(t)) for key, t in collected(refs).items()}
    shared = windows.sparkSession.sparkContext.broadcast(held)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for key, part in runs(batch):
                if key in shared.value:
                    r_ids, r = shared.value[key]
                    ids = part.column(1).to_numpy()
                    if meter is not None:
                        meter.add(len(ids) * len(r_ids))
                    yield found(part.column(0), ids, *nearest(rows_of(part), ids, r, r_ids, exclusion))

    return windows.select("series_id", "i", "x").mapInArrow(run, FOUND)


def merged(parts: DataFrame) -> DataFrame:
    """The best of several partial results for a window."""
    some = lambda d, j: F.min(F.when(F.col(j).isNotNull(), F.struct(F.col(d).alias("d"), F.col(j).alias("j"))))
    best = parts.groupBy("series_id", "i").agg(some("q", "ref").alias("a"), some("d", "nn").alias("o"))
    return best.select("series_id", "i", F.col("a.j").alias("ref"), F.col("a.d").alias("q"), F.col("o.j").alias("nn"), F.col("o.d").alias("d"))


def compared(key: list[str], windows: DataFrame, refs: DataFrame, exclusion: int, meter: Accumulator | None = None) -> DataFrame:
    """Partial results of windows against the references of the same key, which begins with series_id."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows or not right.num_rows:
            return pa.Table.from_batches([], schema=found(pa.array([], pa.string()), *(np.zeros(0, t) for t in (np.int64, np.int64, float, np.int64, float))).schema)
        if meter is not None:
            meter.add(left.num_rows * right.num_rows)
        right = right.sort_by("j")
        ids = left.column("i").to_numpy()
        series = left.column("series_id").combine_chunks()
        return pa.Table.from_batches([found(series if isinstance(series, pa.Array) else series.chunk(0), ids, *nearest(rows_of(left), ids, rows_of(right, "y"), right.column("j").to_numpy(), exclusion))])

    other = refs.select(*(F.col(k).alias(f"_{k}") for k in key), F.col("i").alias("j"), F.col("x").alias("y"))  # both sides may come from one frame
    return windows.groupBy(*key).cogroup(other.groupBy(*(f"_{k}" for k in key))).applyInArrow(run, FOUND)


def sizes_of(windows: DataFrame, refs: DataFrame) -> DataFrame:
    """series_id, n and r: the windows and references of each series that has both."""
    a = windows.groupBy("series_id").agg(F.count("*").alias("n"))
    b = refs.groupBy(F.col("series_id").alias("_s")).agg(F.count("*").alias("r"))
    return settle(a.join(b, F.col("series_id").eqNullSafe(F.col("_s"))).drop("_s"))


def with_sizes(df: DataFrame, sizes: DataFrame) -> DataFrame:
    other = sizes.withColumnRenamed("series_id", "_s")
    return df.join(other, F.col("series_id").eqNullSafe(F.col("_s"))).drop("_s")


def by_blocks(windows: DataFrame, refs: DataFrame, exclusion: int = 0, block: int = BLOCK, meter: Accumulator | None = None) -> DataFrame:
    """Exact, for references of any number: both sides of a series are cut into blocks, each pair of blocks is a group of its own, partial results are merged."""
    sizes = sizes_of(windows, refs)
    blocks = lambda c: F.ceil(F.col(c) / block).cast("long")
    every = lambda c: F.explode(F.sequence(F.lit(0).cast("long"), blocks(c) - 1))
    w = with_sizes(windows.select("series_id", "i", "x"), sizes).select("series_id", "i", "x", F.pmod(F.xxhash64("i"), blocks("n")).alias("wb"), every("r").alias("rb"))
    s = with_sizes(refs.select("series_id", "i", "x"), sizes).select("series_id", "i", "x", F.pmod(F.xxhash64("i", F.lit(1)), blocks("r")).alias("rb"), every("n").alias("wb"))
    return merged(compared(["series_id", "wb", "rb"], w, s, exclusion, meter))


def pivots(refs: DataFrame, sizes: DataFrame) -> dict[str | None, np.ndarray]:
    """Rows of about sqrt(R) references of each series, by hash, so reruns agree; at least one of each."""
    share = F.pmod(F.xxhash64("i", F.lit(7)), F.lit(1_000_003)) / 1_000_003.0
    least = refs.groupBy(F.col("series_id").alias("_t")).agg(F.min("i").alias("_first"))
    own = with_sizes(refs.select("series_id", "i", "x"), sizes).join(least, F.col("series_id").eqNullSafe(F.col("_t")))
    chosen = own.where((share < 1 / F.sqrt("r")) | (F.col("i") == F.col("_first"))).select("series_id", "i", "x")
    return {key: rows_of(t) for key, t in collected(chosen).items()}


def by_pivot(windows: DataFrame, refs: DataFrame, exclusion: int = 0, probes: int = PROBES, list_size: int = LIST_SIZE, meter: Accumulator | None = None, shuffle: bool = False) -> DataFrame:
    """Approximate: references are listed by their nearest of about sqrt(R) pivots of their series; a window is compared with the lists of its `probes` nearest pivots.

    Lists of up to BROADCAST_BYTES go to the tasks as they are, and windows stay where they are; larger ones (or `shuffle`)
    meet the windows by list, those above list_size split. Windows that find no other reference are compared with all.
    """
    context, sizes = windows.sparkSession.sparkContext, sizes_of(windows, refs)
    shared = context.broadcast(pivots(refs, sizes))

    def listed(batches: Iterator[pa.RecordBatch], probes: int) -> Iterator[pa.RecordBatch]:
        from hierscan.operators.kernel import squared

        for batch in batches:
            for key, part in runs(batch):
                if key in shared.value:
                    x, p = rows_of(part), shared.value[key]
                    k = min(probes, len(p))
                    near = nearest_pivot(x, p)[:, None] if probes == 1 else np.concatenate([np.argpartition(squared(x[a : a + 1024], p), k - 1, axis=1)[:, :k] for a in range(0, len(x), 1024)])
                    if meter is not None:
                        meter.add(len(x) * len(p))
                    yield pa.RecordBatch.from_arrays([*part.columns, pa.array(list(near.astype(np.int64)), pa.list_(pa.int64()))], names=[*part.schema.names, "lists"])

    schema = "series_id string, i long, x array<double>, lists array<long>"
    own = refs.select("series_id", "i", "x").mapInArrow(lambda b: listed(b, 1), schema).select("series_id", "i", "x", F.col("lists")[0].alias("list"))
    m = len(refs.first()["x"]) if not refs.isEmpty() else 0
    if not shuffle and (sizes.agg(F.sum("r")).first()[0] or 0) * m * 8 <= BROADCAST_BYTES:
        held: dict[str | None, Lists] = {}
        for key, t in collected(own, "list").items():
            held[key] = lists_of(t.column("i").to_numpy().astype(np.int64), rows_of(t), shared.value[key], t.column("list").to_numpy())
        index = context.broadcast(held)

        def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for key, part in runs(batch):
                    if key in index.value:
                        ids = part.column(1).to_numpy()
                        best, pairs = probed(rows_of(part), ids, index.value[key], probes, exclusion)
                        if meter is not None:
                            meter.add(pairs)
                        yield found(part.column(0), ids, *best)

        return windows.select("series_id", "i", "x").mapInArrow(look, FOUND)
    parts = own.groupBy("series_id", "list").agg(F.ceil(F.count("*") / list_size).cast("long").alias("parts")).withColumnRenamed("series_id", "_s")
    parts = settle(parts)
    same = F.col("series_id").eqNullSafe(F.col("_s"))
    own = own.join(parts.withColumnRenamed("list", "_l"), same & (F.col("list") == F.col("_l"))).select("series_id", "list", F.pmod(F.xxhash64("i"), "parts").alias("part"), "i", "x")
    asked = windows.select("series_id", "i", "x").mapInArrow(lambda b: listed(b, probes), schema).select("series_id", "i", "x", F.explode("lists").alias("list"))
    asked = asked.join(parts.withColumnRenamed("list", "_l"), same & (F.col("list") == F.col("_l"))).withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)))
    return completed(settle(merged(compared(["series_id", "list", "part"], asked.select("series_id", "i", "x", "list", "part"), own, exclusion, meter))), windows, refs, exclusion, meter)


def completed(best: DataFrame, windows: DataFrame, refs: DataFrame, exclusion: int, meter: Accumulator | None) -> DataFrame:
    """The results, and for windows without another reference those of a comparison with all."""
    there = best.where("nn IS NOT NULL")
    gone = there.select(F.col("series_id").alias("_s"), F.col("i").alias("_i"))
    alone = settle(windows.select("series_id", "i", "x").join(gone, F.col("series_id").eqNullSafe(F.col("_s")) & (F.col("i") == F.col("_i")), "left_anti"))
    return best if alone.isEmpty() else there.unionByName(by_blocks(alone, refs, exclusion, meter=meter))


def by_lsh(windows: DataFrame, refs: DataFrame, exclusion: int = 0, tables: int = 12, seed: int = 11, list_size: int = LIST_SIZE, meter: Accumulator | None = None) -> DataFrame:
    """Approximate, by buckets of random projections; common buckets are split, pairs are compared within tasks. Windows left without another reference are compared with all."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector, vector_to_array

    mean = lambda f: F.avg(F.expr(f"aggregate(x, 0D, (s, v) -> s + {f}) / size(x)"))
    row = refs.agg(mean("v").alias("a"), mean("v * v").alias("b"), F.max(F.size("x")).alias("m")).first()
    spread = max(0.0, (row["b"] or 0.0) - (row["a"] or 0.0) ** 2) ** 0.5 or 1.0  # projections on unit vectors spread as single values do
    model = BucketedRandomProjectionLSH(inputCol="f", outputCol="h", bucketLength=spread, numHashTables=tables, seed=seed).fit(refs.limit(1).select(array_to_vector("x").alias("f")))

    def bucketed(df: DataFrame) -> DataFrame:
        hashed = model.transform(df.select("series_id", "i", "x", array_to_vector("x").alias("f"))).select("series_id", "i", "x", F.posexplode("h").alias("table", "v"))
        return hashed.select("series_id", "i", "x", F.concat_ws(":", "table", vector_to_array("v")[0].cast("long")).alias("list"))

    own = bucketed(refs)
    parts = settle(own.groupBy(F.col("series_id").alias("_s"), F.col("list").alias("_l")).agg(F.ceil(F.count("*") / list_size).cast("long").alias("parts")))
    same = F.col("series_id").eqNullSafe(F.col("_s")) & (F.col("list") == F.col("_l"))
    own = own.join(parts, same).select("series_id", "list", F.pmod(F.xxhash64("i"), "parts").alias("part"), "i", "x")
    asked = bucketed(windows).join(parts, same).withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)))
    return completed(settle(merged(compared(["series_id", "list", "part"], asked.select("series_id", "i", "x", "list", "part"), own, exclusion, meter))), windows, refs, exclusion, meter)


STRATEGIES = {"join": by_join, "broadcast": by_broadcast, "blocks": by_blocks, "pivot": by_pivot, "lsh": by_lsh}
