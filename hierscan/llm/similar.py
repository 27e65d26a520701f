"""Pairs of texts by the exact Jaccard similarity of their word shingles, as far as components need them.

Candidates come from two sides, and the shingles of each candidate pair are compared exactly. The anchors of near_dup.py
give texts whose fingerprints over these shingles are at most two bits apart: close copies. They can't reach a similarity
of 0.8, which stands for some 10 of 64 bits, so what lies beyond is met by the rarest shingles:

Shingles have one global order, rarer ones first. Two sets of similarity t or more share a shingle among the first
n - ceil(t n) + 1 of each, so texts that never meet there needn't be compared. The order comes from the counts of all
texts' shingles, kept in a fixed number of counters; any order is right, a good one keeps common passages out of those
first shingles. Pairs that meet are dropped before any comparison if their sizes, the place of the shared shingle, or the
parities of their shingles in 512 cells show that they differ too much: none of these can drop a similar pair.

Where a shingle's texts leave few such pairs, all of them are compared at once. Not all pairs of a dense group are: after
the links of the anchors and of the other pairs, first each text with one leader of each shingle that it shares, in a few
rounds with other leaders, then, of pairs that meet, only those that the links found so far don't connect. So the
components are those of all pairs.

Postings of a dense shingle carry their number c, by which those of a common one are dealt over several tasks in every join.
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

from hierscan.llm.common import ROWS_PER_KEY, dealt_join, in_slices, settle, text_bytes

#: Counters of shingles, few enough for each task to hand on; texts in a list that one row holds; rounds of leaders.
COUNTERS, SEED, LIST, ROUNDS = 1 << 16, 42, 1_000, 3
#: Postings that one task groups; pairs a text up to which a shingle's pairs are all compared, and pairs that are arrays at once; keys that a task remembers.
POSTINGS_PER_TASK, DENSE, PAIRS, SEEN = 250_000, 2, 1 << 18, 200_000
EPS = 1e-9
POSTING = "s long, c long, fp long, at int, n int, cells array<long>"


def hashes(data: bytes | None, size: int) -> tuple[int, np.ndarray]:
    """The signed key of a text's lower-cased words, and the hashes of its shingles, repeats included; a shorter text is one shingle."""
    words = (data or b"").lower().split()
    joined = b" ".join(words)
    key = xxhash.xxh64_intdigest(joined, seed=SEED)
    key -= (key >> 63) << 64
    if not words:
        return key, np.empty(0, np.uint64)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    size = min(size, len(words))
    digest = partial(xxhash.xxh64_intdigest, seed=SEED)
    return key, np.array([digest(joined[a:b]) for a, b in zip(starts[: len(words) - size + 1].tolist(), ends[size - 1 :].tolist())], np.uint64)


def shingles(data: bytes | None, size: int) -> tuple[int, np.ndarray]:
    """The key, and the distinct shingles as sorted hashes."""
    key, h = hashes(data, size)
    return key, np.unique(h)


def fingerprint(h: np.ndarray, block: int = 1 << 14) -> int:
    """The signed SimHash of hashes: near_dup.simhash of their text."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(h), block):
        ones += np.unpackbits(h[at : at + block].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view(np.int64)[0])


def rarity(docs: DataFrame, size: int) -> np.ndarray:
    """In how many texts there are shingles of each counter; docs: text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(COUNTERS, np.int64)
        for batch in in_slices(batches):
            held = [shingles(x, size)[1] for x in text_bytes(batch, "text")]
            total += np.bincount((np.concatenate(held) % COUNTERS).astype(np.int64), minlength=COUNTERS)
        at = np.flatnonzero(total)
        yield pa.record_batch({"at": at, "n": total[at]})

    rows = docs.select("text").mapInArrow(run, "at long, n long").groupBy("at").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(COUNTERS, np.int64)
    out[rows.column("at").to_numpy()] = rows.column("n").to_numpy()
    return out


def prefixes(docs: DataFrame, counts: np.ndarray, size: int, t: float) -> DataFrame:
    """doc_id, raw, fp, sim (the fingerprint), n, prefix (the first shingles in the global order) and cells (parities); docs: doc_id, raw, text.

    Equal words have equal shingles, so prefix and cells are null where the task has had the key before.
    """
    shared = docs.sparkSession.sparkContext.broadcast(counts)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in in_slices(batches):
            keys, sims, sizes, first, cells = [], [], [], [], []
            for x in text_bytes(batch, "text"):
                key, h = hashes(x, size)
                s = np.unique(h)
                keys.append(key)
                sims.append(fingerprint(h))
                sizes.append(len(s))
                if key in seen:
                    first.append(None)
                    cells.append(None)
                    continue
                if len(seen) >= SEEN:
                    seen.clear()
                seen.add(key)
                order = np.lexsort((s, shared.value[(s % COUNTERS).astype(np.int64)]))
                first.append(s[order[: len(s) - math.ceil(t * len(s) - EPS) + 1]].view(np.int64))
                cells.append(parities(s))
            yield pa.record_batch({"doc_id": batch.column(0), "raw": batch.column(1), "fp": pa.array(keys, pa.int64()), "sim": pa.array(sims, pa.int64()), "n": pa.array(sizes, pa.int32()), "prefix": pa.array(first, pa.list_(pa.int64())), "cells": pa.array(cells, pa.list_(pa.int64()))})

    return docs.select("doc_id", "raw", "text").mapInArrow(run, "doc_id long, raw long, fp long, sim long, n int, prefix array<long>, cells array<long>")


def held_columns(batches: Iterator[pa.RecordBatch]) -> pa.Table | None:
    """All rows of a task."""
    held = [x for x in batches if x.num_rows]
    return pa.Table.from_batches(held).combine_chunks() if held else None


def several(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of all postings s, fp, at of some shingles, those of shingles in two texts or more, with the number of their texts."""
    rows = held_columns(batches)
    if rows is None:
        return
    s, fp, at = (rows.column(c).to_numpy() for c in ("s", "fp", "at"))
    order = np.lexsort((fp, s))
    s, fp, at = s[order], fp[order], at[order]
    new = np.ones(len(s), bool)
    new[1:] = (s[1:] != s[:-1]) | (fp[1:] != fp[:-1])
    s, fp, at = s[new], fp[new], at[new]
    _, group, size = np.unique(s, return_inverse=True, return_counts=True)
    keep = size[group] > 1
    yield from pa.table({"s": s[keep], "c": size[group][keep].astype(np.int64), "fp": fp[keep], "at": at[keep]}).to_batches(max_chunksize=10_000)


def near_pairs(t: float, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Postings of some shingles to rows fp, v: pairs that may be similar, or to the postings of shingles that are common or leave many such pairs."""
    rows = held_columns(batches)
    if rows is None:
        return
    rows = rows.take(pa.array(np.argsort(rows.column("s").to_numpy(), kind="stable")))
    s, c, fp, at, n = (rows.column(x).to_numpy() for x in ("s", "c", "fp", "at", "n"))
    cells = rows.column("cells").combine_chunks().flatten().to_numpy().reshape(-1, 8).view(np.uint64)
    dense, found = c > LIST, []
    begin = np.flatnonzero(np.concatenate([[True], s[1:] != s[:-1]]) & ~dense)
    for k in np.unique(c[begin]).tolist():
        x, y = np.triu_indices(k, 1)
        own = begin[c[begin] == k]
        step = max(1, PAIRS // len(x))
        for g in range(0, len(own), step):
            base = own[g : g + step, None]
            a, b = (base + x).ravel(), (base + y).ravel()
            which = np.repeat(base.ravel(), len(x))
            total = n[a].astype(np.float64) + n[b]
            ok = np.minimum(n[a] - at[a], n[b] - at[b]) * (1 + t) >= total * t - EPS
            a, b, which, total = a[ok], b[ok], which[ok], total[ok]
            ok = np.bitwise_count(cells[a] ^ cells[b]).sum(1, dtype=np.int64) <= total * ((1 - t) / (1 + t)) + EPS
            a, b, which = a[ok], b[ok], which[ok]
            at_group, many = np.unique(which, return_counts=True)
            full = at_group[many > DENSE * k]
            for start in full.tolist():
                dense[start : start + k] = True
            ok = ~np.isin(which, full)
            found.append(np.stack([np.minimum(fp[a[ok]], fp[b[ok]]), np.maximum(fp[a[ok]], fp[b[ok]])], 1))
    pairs = np.unique(np.concatenate(found), axis=0) if found else np.empty((0, 2), np.int64)
    empty = pa.nulls(len(pairs))
    kinds = {"s": pa.int64(), "c": pa.int64(), "fp": pa.int64(), "at": pa.int32(), "n": pa.int32(), "cells": pa.list_(pa.int64()), "v": pa.int64()}
    yield from pa.table({x: pa.array(pairs[:, 0]) if x == "fp" else pa.array(pairs[:, 1]) if x == "v" else empty.cast(kind) for x, kind in kinds.items()}).to_batches(max_chunksize=10_000)
    rest = rows.filter(pa.array(dense))
    yield from pa.table({x: pa.nulls(rest.num_rows, kind) if x == "v" else rest.column(x).cast(kind) for x, kind in kinds.items()}).to_batches(max_chunksize=10_000)


def parities(s: np.ndarray) -> np.ndarray:
    """Whether an odd number of the hashes falls into each of 512 cells. Each element of only one of two sets changes one parity."""
    return np.packbits(np.bincount((s >> np.uint64(40) & np.uint64(511)).astype(np.int64), minlength=512).astype(np.uint8) & 1).view(np.int64)


def may_be_similar(a: str, b: str, t: float) -> str:
    """SQL: sizes, what both sets hold from the shared shingle on, and their parities still allow for similarity t."""
    apart = " + ".join(f"bit_count({a}.cells[{k}] ^ {b}.cells[{k}])" for k in range(8))
    return f"least({a}.n - {a}.at, {b}.n - {b}.at) * {1 + t}D >= ({a}.n + {b}.n) * {t}D - {EPS}D AND {apart} <= ({a}.n + {b}.n) * {(1 - t) / (1 + t)}D + {EPS}D"


def labelled(postings: DataFrame, labels: DataFrame) -> DataFrame:
    """Postings with the label of their text's component; a text without a link is its own."""
    return postings.join(labels.withColumnRenamed("node", "fp"), "fp", "left").select("s", "part", "c", "fp", "e", F.coalesce("label", "fp").alias("label"))


def in_order(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.least("a.fp", "b.fp").alias("u"), F.greatest("a.fp", "b.fp").alias("v")).distinct()


def verified(pairs: DataFrame, texts: DataFrame, size: int, t: float) -> DataFrame:
    """The pairs u, v whose sets have similarity t or more; texts: fp, text, one of each key."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, own = None, None
        for batch in in_slices(batches):
            keep = []
            for u, a, b in zip(batch.column(0).to_pylist(), text_bytes(batch, "a"), text_bytes(batch, "b")):
                if u != last:  # pairs come by u
                    last, own = u, shingles(a, size)[1]
                other = shingles(b, size)[1]
                shared = len(np.intersect1d(own, other, assume_unique=True))
                keep.append(shared * (1 + t) >= (len(own) + len(other)) * t - EPS)
            yield pa.record_batch({"u": batch.column(0), "v": batch.column(1)}).filter(pa.array(keep, pa.bool_()))

    both = pairs.join(texts.select(F.col("fp").alias("v"), F.col("text").alias("b")), "v").join(texts.select(F.col("fp").alias("u"), F.col("text").alias("a")), "u")
    return both.select("u", "v", "a", "b").mapInArrow(run, "u long, v long")


def joined(labels: DataFrame, more: DataFrame, components) -> DataFrame:
    """Labels of the components so far and more links. Those links are settled first, so that no task needs a Python worker for them and one for the components."""
    return settle(components(labels.select(F.col("label").alias("u"), F.col("node").alias("v")).unionByName(settle(more))))


def by_fingerprint(keys: DataFrame, links) -> DataFrame:
    """Pairs u, v of texts whose fingerprints the anchors link: each text with one of its fingerprint, and one of each fingerprint with one of each that is linked. keys: sim, fp."""
    keys = settle(keys.distinct())
    one = settle(keys.groupBy("sim").agg(F.min("fp").alias("one"), F.count("*").alias("n")))
    equal = dealt_join(keys, one.where("n > 1"), "sim", "n", F.xxhash64("fp"), keys.count()).where("one < fp").select(F.col("one").alias("u"), F.col("fp").alias("v"))
    linked = links(one.select(F.col("sim").alias("fp"))).distinct()
    ends = (one.select(F.col("sim").alias(x), F.col("one").alias(f"one_{x}")) for x in "uv")
    linked = linked.join(next(ends), "u").join(next(ends), "v").select(F.least("one_u", "one_v").alias("u"), F.greatest("one_u", "one_v").alias("v"))
    return equal.unionByName(linked)


def similar(docs: DataFrame, size: int, t: float, links, components) -> tuple[DataFrame, DataFrame]:
    """doc_id and fp, the key of its words, by row; and node, label of the components of keys that have links. docs: doc_id, text; links and components as in near_dup.py."""
    docs = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("raw", F.xxhash64("text"))
    found = settle(prefixes(docs, rarity(docs, size), size, t))
    tasks = math.ceil((found.agg(F.sum(F.size("prefix"))).first()[0] or 0) / POSTINGS_PER_TASK) or 1
    postings = found.where("prefix IS NOT NULL").select("fp", F.posexplode("prefix").alias("at", "s")).select("s", "fp", "at")
    sketches = found.where("cells IS NOT NULL").groupBy("fp").agg(F.first("n").alias("n"), F.first("cells").alias("cells"))
    met = postings.repartition(tasks, "s").mapInArrow(several, "s long, c long, fp long, at int").join(sketches, "fp")
    met = met.select("s", "c", "fp", "at", "n", "cells").repartition(tasks, F.when(F.col("c") > LIST, F.xxhash64("fp")).otherwise(F.col("s")))
    near = settle(met.mapInArrow(partial(near_pairs, t), f"{POSTING}, v long"))
    dense = near.where("v IS NULL")
    compared = settle(near.where("v IS NOT NULL").select(F.col("fp").alias("u"), "v").unionByName(by_fingerprint(found.select("sim", "fp"), links)).distinct())

    # one text of each key that is compared; copies are merged before the shuffle, so those of a large group don't come to one task
    asked = compared.select(F.col("u").alias("fp")).union(compared.select("v")).union(dense.select("fp")).distinct()
    raws = found.groupBy("fp").agg(F.min("raw").alias("raw")).join(asked, "fp", "left_semi")
    texts = settle(docs.groupBy("raw").agg(F.first("text").alias("text")).join(raws, "raw").select("fp", "text"))
    labels = settle(components(settle(verified(compared, texts, size, t))))
    if dense.isEmpty():
        return found.select("doc_id", "fp"), labels

    parts = F.ceil(F.col("c") / ROWS_PER_KEY).cast("int")
    deal = F.sequence(F.lit(0), parts - 1)
    postings = settle(dense.select("s", F.pmod(F.xxhash64("fp"), parts).cast("int").alias("part"), "c", "fp", F.struct("fp", "n", "at", "cells").alias("e")))
    for k in range(ROUNDS):
        marked = labelled(postings, labels)
        best = F.min(F.struct(F.xxhash64("label", F.lit(k)).alias("h"), F.col("e").alias("a"), F.col("label").alias("l")))  # by label: what is still apart leads as often as a large component
        leaders = marked.groupBy("s", "c").agg(best.alias("b")).select("s", "c", "b.a", "b.l").withColumn("part", F.explode(deal)).drop("c")
        stars = marked.select("s", "part", "label", F.col("e").alias("b")).join(leaders, ["s", "part"]).where((F.col("label") != F.col("l")) & F.expr(may_be_similar("a", "b", t)))
        stars = settle(in_order(stars).join(compared, ["u", "v"], "left_anti"))
        if stars.isEmpty():
            break
        compared = compared.unionByName(stars)
        labels = joined(labels, verified(stars, texts, size, t), components)

    marked = labelled(postings, labels)
    mixed = marked.groupBy("s", "c").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo < hi").withColumn("part", F.explode(deal)).select("s", "part")
    few = F.pmod(F.xxhash64("fp", F.lit(1)), F.ceil(F.least(F.col("c"), F.lit(ROWS_PER_KEY)) / LIST))  # a part has about ROWS_PER_KEY postings at most
    lists = settle(marked.join(mixed, ["s", "part"], "left_semi").groupBy("s", "part", few.alias("few"), "label").agg(F.collect_list("e").alias("held")))
    left, right = (lists.select("s", F.col("label").alias(f"{side}_label"), F.col("held").alias(f"{side}_held")) for side in "ab")
    some = F.expr(f"exists(a_held, a -> exists(b_held, b -> {may_be_similar('a', 'b', t)}))")
    apart = left.join(right, (left.s == right.s) & (F.col("a_label") < F.col("b_label")) & some)
    apart = apart.select(F.expr(f"inline(flatten(transform(a_held, a -> transform(filter(b_held, b -> {may_be_similar('a', 'b', t)}), b -> struct(a, b)))))"))
    rest = settle(in_order(apart).join(compared, ["u", "v"], "left_anti"))
    if not rest.isEmpty():
        labels = joined(labels, verified(rest, texts, size, t), components)
    return found.select("doc_id", "fp"), labels
