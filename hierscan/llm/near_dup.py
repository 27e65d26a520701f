"""SimHash near-duplicates by anchor-point covering.

Fingerprints are cut into two 32-bit halves. Of two fingerprints that differ in at most two bits, one half differs in at
most one. The anchors of a half are the words of a perfect [31,26] Hamming code times the free last bit: every half lies
within covering radius 1 of exactly one anchor, its home. A fingerprint is replicated to every anchor within covering
radius plus threshold (1 + 1) of each half, so a linked fingerprint meets the other at that one's home, where they are
compared over all 64 bits. A half has at most 17 such anchors, so replication is bounded by 34 whatever the data.

Only distinct fingerprints take part, so copies cost one row; a fingerprint has at most 2080 others within two bits, so
links are bounded by the number of distinct fingerprints. Comparison is an equi-join on the anchor. Where very many
fingerprints share a home, the other half is cut in three as well: it differs in two bits at most, so one piece is equal,
and the comparison goes by anchor and piece.

Components come from contraction rounds: each partition of the links is reduced to its trees. If more are left than one
task holds, they are dealt over several tasks by number and reduced there, trees that share a member are linked by their
roots, and the next round works on roots alone.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hierscan.llm.common import dealt_join, in_slices, settle, text_bytes
from hierscan.llm.similar import similar

SHINGLE, BITS, SEED = 3, 2, 42
#: Links that one task reduces at once; more links are dealt over more tasks.
LINKS_PER_TASK = 250_000
SIGN = 1 << 63
#: Fingerprints at one home from which the other half's pieces are taken too; most homes in the list of those. Pieces as (first bit, bits).
FULL_HOME, FULL_HOMES = 2_000, 20_000
PIECES = ((0, 11), (11, 11), (22, 10))


def simhash(data: bytes | None, size: int = SHINGLE, block: int = 1 << 14) -> int:
    """The unsigned fingerprint of a UTF-8 text; 0 if it has no word."""
    words = (data or b"").lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    size = min(size, len(words))
    starts, ends = starts[: len(words) - size + 1].tolist(), ends[size - 1 :].tolist()
    digest, ones = partial(xxhash.xxh64_intdigest, seed=SEED), np.zeros(64, np.int64)
    for at in range(0, len(starts), block):
        hashes = np.array([digest(joined[a:b]) for a, b in zip(starts[at : at + block], ends[at : at + block])], np.uint64)
        ones += np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return sum(1 << k for k in np.flatnonzero(2 * ones > len(starts)).tolist())


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = SHINGLE) -> DataFrame:
    """doc_id and fp, the fingerprint as a signed long; null and wordless texts have 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in in_slices(batches):
            found = [simhash(x, size) for x in text_bytes(batch, "text")]
            yield pa.record_batch({"doc_id": batch.column(0), "fp": pa.array([x - 2 * SIGN if x >= SIGN else x for x in found], pa.int64())})

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, fp long")


def anchored(fps: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Of distinct fingerprints `fp`: their homes, and their replicas at all anchors in reach; anchor is half << 32 | code word."""
    masks = [sum(1 << (i - 1) for i in range(1, 32) if i >> k & 1) for k in range(5)]
    halves = fps.select("fp", F.explode(F.array(*(F.struct(F.lit(h << 32).cast("long").alias("tag"), F.shiftrightunsigned("fp", 32 * h).bitwiseAND(F.lit((1 << 32) - 1)).alias("x")) for h in (0, 1)))).alias("half")).select("fp", "half.*")
    syndrome = sum((F.bit_count(F.col("x").bitwiseAND(F.lit(m))) % 2) * (1 << k) for k, m in enumerate(masks))
    halves = halves.withColumn("s", syndrome.cast("int")).withColumn("home", F.expr("x ^ if(s = 0, 0L, shiftleft(1L, s - 1))"))
    homes = halves.select("fp", (F.col("tag") + F.col("home")).alias("anchor"))
    free, pairs = 1 << 31, "transform(filter(sequence(1, 31), i -> s <> 0 and (i ^ s) > i), i -> x ^ shiftleft(1L, i - 1) ^ shiftleft(1L, (i ^ s) - 1))"
    replicas = halves.select("fp", "tag", F.explode(F.expr(f"concat(array(home, home ^ {free}L), {pairs})")).alias("anchor")).select("fp", (F.col("tag") + F.col("anchor")).alias("anchor"))
    return homes, replicas


def met(a: DataFrame, b: DataFrame, on: list[str]) -> DataFrame:
    """Pairs u < v that share the columns `on` and differ in at most BITS bits."""
    return a.join(b, on).where((F.col("u") < F.col("v")) & (F.bit_count(F.col("u").bitwiseXOR(F.col("v"))) <= BITS)).select("u", "v")


def links(fps: DataFrame, full: int = FULL_HOME) -> DataFrame:
    """Pairs u < v of distinct fingerprints with at most two differing bits, each once or more often."""
    homes, replicas = anchored(fps)
    limit = max(full, -(-2 * fps.count() // FULL_HOMES))
    busy = settle(homes.groupBy("anchor").agg(F.count("*").alias("n")).where(F.col("n") > limit).select("anchor"))  # at most FULL_HOMES
    a, b = homes.select("anchor", F.col("fp").alias("u")), replicas.select("anchor", F.col("fp").alias("v"))
    if busy.isEmpty():
        return met(a, b, ["anchor"])

    def pieces(side: DataFrame, fp: str) -> DataFrame:
        other = F.when(F.col("anchor") >= F.lit(1 << 32), F.col(fp)).otherwise(F.shiftrightunsigned(fp, 32))
        cut = (F.struct(F.lit(k).alias("piece"), F.shiftright(other, at).bitwiseAND(F.lit((1 << size) - 1)).alias("bits")) for k, (at, size) in enumerate(PIECES))
        return side.join(F.broadcast(busy), "anchor", "left_semi").select("anchor", fp, F.inline(F.array(*cut)))

    rest = (side.join(F.broadcast(busy), "anchor", "left_anti") for side in (a, b))
    return met(*rest, ["anchor"]).unionByName(met(pieces(a, "u"), pieces(b, "v"), ["anchor", "piece", "bits"]))


def roots_of(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each node of the links and the smallest node that it reaches by them."""
    nodes, place = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b, up = place[: len(u)], place[len(u) :], np.arange(len(nodes))
    while True:
        x, y = up[a], up[b]
        if not (apart := x != y).any():
            return nodes, nodes[up]
        np.minimum.at(up, np.maximum(x, y)[apart], np.minimum(x, y)[apart])
        while not (up == (jumped := up[up])).all():
            up = jumped


def components(pairs: DataFrame, links_per_task: int = LINKS_PER_TASK) -> DataFrame:
    """node and label, equal within a component, for the nodes of links u, v. No links: no rows.

    Links are reduced where they lie first. What is left is dealt out by number, not by key, so a task holds a bounded
    number of links whatever the partitions and hubs, and what one task can hold is finished there at once.
    """

    def reduce(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for x in batches:
            if x.num_rows:
                held.append((x.column(0).to_numpy(), x.column(1).to_numpy()))
                n += x.num_rows
            if n >= links_per_task:
                yield trees_of(held)
                held, n = [], 0
        if held:
            yield trees_of(held)

    def trees_of(held: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        node, root = roots_of(*(np.concatenate(x) for x in zip(*held)))
        return pa.record_batch({"node": node, "root": root})

    reduced = "node long, root long"
    maps, pairs = [], settle(pairs.select("u", "v").mapInArrow(reduce, reduced).where("root <> node").select(F.col("root").alias("u"), F.col("node").alias("v")))
    while (n := pairs.count()) > links_per_task:
        trees = settle(pairs.repartition(math.ceil(n / links_per_task)).mapInArrow(reduce, reduced))
        up = trees.groupBy("node").agg(F.min("root").alias("up"))
        maps.append(up)
        pairs = settle(trees.join(up, "node").where("root <> up").select(F.col("up").alias("u"), F.col("root").alias("v")).distinct())
    if n:
        maps.append(pairs.repartition(1).mapInArrow(reduce, reduced).select("node", F.col("root").alias("up")))
    if not maps:
        return pairs.select(F.col("u").alias("node"), F.col("v").alias("label"))
    out = maps[0].select("node", F.col("up").alias("label"))
    for up in maps[1:]:
        out = out.join(up.select(F.col("node").alias("label"), "up"), "label", "left").select("node", F.coalesce("up", "label").alias("label"))
    return out


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = SHINGLE, similarity: float | None = None) -> DataFrame:
    """Per document: doc_id, fp and component_id, the smallest doc_id that it reaches over links.

    Links join fingerprints at most two bits apart; if a similarity is given, texts whose sets of shingles have that
    Jaccard similarity or more, by the anchors and beyond their reach (see similar.py), and fp is a hash of the words. Null and wordless texts share one fp
    and link like any other. Rows with a null id give a row with their component's id, which is null only if no linked
    row has an id. Repeated rows each give a row. Columns of other names don't matter. No rows in: no rows out.
    """
    if similarity is None:
        docs = settle(fingerprints(docs, id_col, text_col, size))
        labels = settle(components(links(docs.select("fp").distinct())))
    else:
        docs, labels = similar(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")), size, similarity, links, components)
    first = docs.groupBy("fp").agg(F.min("doc_id").alias("first"), F.count("*").alias("n"))
    linked = labels.join(first, labels.node == first.fp).select("node", "label", "first")
    smallest = linked.groupBy("label").agg(F.min("first").alias("least"))
    least = linked.join(smallest, "label").select(F.col("node").alias("fp"), "least")
    groups = settle(first.join(least, "fp", "left").select("fp", F.coalesce("least", "first").alias("component_id"), "n"))
    return dealt_join(docs.select("doc_id", "fp"), groups, "fp", "n", F.xxhash64("doc_id"), docs.count()).select("doc_id", "fp", "component_id")


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = SHINGLE, similarity: float | None = None) -> DataFrame:
    """The rows of docs whose id is their component's; of rows that repeat an id, one. Rows without an id go if a linked row has one."""
    found = near_duplicates(docs, id_col, text_col, size, similarity)
    kept = settle(found.where("doc_id <=> component_id").groupBy("doc_id").agg(F.count("*").alias("times")))
    out = docs.join(kept.select(F.col("doc_id").alias("_kept_id")), F.col(id_col).cast("long").eqNullSafe(F.col("_kept_id")), "left_semi")
    if kept.where("times > 1").isEmpty():
        return out
    again = kept.where("times > 1").select(F.col("doc_id").alias("_kept_id"))
    same = F.col(id_col).cast("long").eqNullSafe(F.col("_kept_id"))
    return out.join(again, same, "left_anti").unionByName(out.join(again, same, "left_semi").dropDuplicates([id_col]))


def op4_anchor_simhash(spark, sf_dir):
    from hierscan.llm.common import table

    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
