"""Benchmark decontamination by Wu-Manber multi-pattern search over words.

Patterns are the windows of a benchmark item. Patterns of one length m share a searcher: its shift table tells, for the
block of two words that ends at a position, how far the search may jump; a block that occurs in no pattern allows m - 1
words at once. A block that ends a pattern leads to a bucket, within it to the patterns that begin alike, and these are
compared with the text word by word. Windows have 10 words; items of fewer words get searchers of their own length.

The benchmark is read in blocks of at most WINDOWS_PER_BLOCK windows, each broadcast by itself; with more than one block
the documents pass from block to block and carry the spans found so far, so the benchmark may have any size.
"""

from __future__ import annotations

import hashlib
import sys
import types
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hierscan.llm.common import alnum_words, in_slices, settle, table, text_bytes

WINDOW = 10
WINDOWS_PER_BLOCK = 100_000


class Searcher:
    """Patterns of one length, with the ids of the items that have them."""

    def __init__(self, patterns: dict[tuple[bytes, ...], set[str]]):
        self.m = len(next(iter(patterns)))
        self.block = min(2, self.m)
        self.jump = self.m - self.block + 1
        self.shift: dict = {}
        self.buckets: dict = {}
        for words, items in patterns.items():
            for end in range(self.block, self.m + 1):
                key = words[end - self.block : end]
                self.shift[key] = min(self.shift.get(key, self.jump), self.m - end)
            self.buckets.setdefault(words[-self.block :], {}).setdefault(words[: self.block], []).append((words, items))

    def occurrences(self, words: list[bytes]) -> Iterator[tuple[int, set[str]]]:
        m, block, jump, shift, at, n = self.m, self.block, self.jump, self.shift.get, self.m, len(words)
        while at <= n:
            key = (words[at - 2], words[at - 1]) if block == 2 else (words[at - 1],)
            if step := shift(key, jump):
                at += step
                continue
            start = at - m
            for pattern, items in self.buckets[key].get(tuple(words[start : start + block]), ()):
                if all(a == b for a, b in zip(pattern, words[start:at])):
                    yield start, items
            at += 1


def searchers(block: list[tuple[str | None, list[bytes]]], window: int) -> list[Searcher]:
    by_length: dict[int, dict[tuple[bytes, ...], set[str]]] = {}
    for item, words in block:
        size = min(window, len(words))
        for at in range(len(words) - size + 1):
            by_length.setdefault(size, {}).setdefault(tuple(words[at : at + size]), set()).add(item)
    return [Searcher(x) for _, x in sorted(by_length.items())]


def held_searchers(name: str, block: list[tuple[str | None, list[bytes]]], window: int) -> list[Searcher]:
    """The searchers of a block, made once in a Python process; the next block's take their place."""
    held = sys.modules.setdefault("_hierscan_searchers", types.ModuleType("_hierscan_searchers"))
    if getattr(held, "name", None) != name:
        held.name, held.made = name, searchers(block, window)
    return held.made


def blocks(benchmark: DataFrame, id_col: str, text_col: str, window: int, most: int) -> Iterator[list[tuple[str, list[bytes]]]]:
    """Items as (id, words) in blocks of at most `most` windows; a longer item is cut into stretches that overlap by window - 1 words."""
    block, n = [], 0
    for row in benchmark.select(F.col(id_col).cast("string"), F.col(text_col).cast("string")).where(F.col(text_col).isNotNull()).toLocalIterator():
        words, at = alnum_words(row[1].encode()), 0
        while at < len(words):
            size = most - n + window - 1
            block.append((row[0], words[at : at + size]))
            n += max(1, len(block[-1][1]) - window + 1)
            at = len(words) if at + size >= len(words) else at + size - window + 1
            if n >= most:
                yield block
                block, n = [], 0
    if block:
        yield block


def covered(spans: np.ndarray) -> int:
    """Words inside any of the spans, rows of start and end."""
    if not len(spans):
        return 0
    spans = spans[np.argsort(spans[:, 0], kind="stable")]
    ends = np.maximum.accumulate(spans[:, 1])
    return int((ends - np.maximum(spans[:, 0], np.concatenate([[0], ends[:-1]]))).clip(0).sum())


def find(words: list[bytes], by_length: list[Searcher]) -> tuple[list[tuple[int, int]], set[str]]:
    spans, items = [], set()
    for s in by_length:
        for start, ids in s.occurrences(words):
            spans.append((start, start + s.m))
            items |= ids
    return spans, items - {None}


def contamination(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", window: int = WINDOW, windows_per_block: int = WINDOWS_PER_BLOCK) -> DataFrame:
    """Per document: doc_id, n_words, n_hit, n_items, items_sha256, contaminated, and the hit spans as `spans` (start, end in words).

    Null texts have no words. Items with a null text, or without a word, have no windows; those of an item without an id
    are hit like any others, but it is not counted or named. Rows with a null or repeated id give a row each. An empty benchmark leaves every document clean; items_sha256 is then that of "".
    """
    state = "doc_id long, text string, spans array<struct<start:int,end:int>>, items array<string>"
    out = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    span_type = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))

    def search(held, first: bool):
        name = uuid.uuid4().hex

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            by_length = held_searchers(name, held.value, window)
            for batch in in_slices(batches):
                spans, items = [], []
                old = [[], []] if first else [batch.column(2).to_pylist(), batch.column(3).to_pylist()]
                for k, data in enumerate(text_bytes(batch, "text")):
                    found, ids = find(alnum_words(data or b""), by_length)
                    spans.append(([] if first else [(x["start"], x["end"]) for x in old[0][k]]) + found)
                    items.append(sorted(ids if first else ids | set(old[1][k])))
                spans = [[{"start": a, "end": b} for a, b in x] for x in spans]
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(spans, span_type), pa.array(items, pa.list_(pa.string()))], names=["doc_id", "text", "spans", "items"])

        return run

    def close(held, first: bool):
        name = uuid.uuid4().hex

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            by_length = held_searchers(name, held.value, window)
            for batch in in_slices(batches):
                rows = []
                old = [[], []] if first else [batch.column(2).to_pylist(), batch.column(3).to_pylist()]
                for k, data in enumerate(text_bytes(batch, "text")):
                    words = alnum_words(data or b"")
                    spans, ids = find(words, by_length)
                    if not first:
                        spans, ids = spans + [(x["start"], x["end"]) for x in old[0][k]], ids | set(old[1][k])
                    n = covered(np.array(spans, np.int64).reshape(-1, 2))
                    rows.append((len(words), n, len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest(), n > 0, [{"start": a, "end": b} for a, b in sorted(spans)]))
                columns = list(zip(*rows)) or [[]] * 6
                types = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.bool_(), span_type)
                yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(x, t) for x, t in zip(columns, types))], names=names)

        return run

    names = ["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated", "spans"]
    result = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean, spans array<struct<start:int,end:int>>"
    context, last, first = docs.sparkSession.sparkContext, [], True
    for block in blocks(benchmark, item_col, item_text, window, windows_per_block):
        if last:
            out, first = settle(out.mapInArrow(search(context.broadcast(last), first), state)), False
        last = block
    return out.mapInArrow(close(context.broadcast(last), first), result)


def decontaminated(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text: str = "text", window: int = WINDOW, windows_per_block: int = WINDOWS_PER_BLOCK) -> DataFrame:
    """The rows of docs, all columns, in which no window of the benchmark occurs; null texts stay."""

    def clean(held):
        name = uuid.uuid4().hex

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            by_length = held_searchers(name, held.value, window)
            for batch in in_slices(batches):
                words = map(alnum_words, (x or b"" for x in text_bytes(batch, text_col)))
                yield batch.filter(pa.array([not any(True for s in by_length for _ in s.occurrences(w)) for w in words], pa.bool_()))

        return run

    schema = T.StructType([T.StructField(f.name, f.dataType, True) for f in docs.schema.fields])
    for block in blocks(benchmark, item_col, item_text, window, windows_per_block):
        docs = docs.mapInArrow(clean(docs.sparkSession.sparkContext.broadcast(block)), schema)
    return docs


def op3_wu_manber(spark, sf_dir):
    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("spans")


def _words(column: str) -> str:
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return rf"regexp_extract_all(translate(coalesce({column}, ''), '{upper}', '{upper.lower()}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"


OP3_SQL = f"""
WITH item AS (SELECT CAST(item_id AS VARCHAR) AS item_id, {_words('text')} AS w FROM benchmark),
     doc AS (SELECT doc_id, {_words('text')} AS w, row_number() OVER () AS r FROM documents),
     pattern AS (SELECT DISTINCT item_id, size, array_to_string(w[p:p + size - 1], ' ') AS s
                 FROM (SELECT item_id, w, least({WINDOW}, len(w)) AS size, unnest(range(1, len(w) - least({WINDOW}, len(w)) + 2)) AS p FROM item WHERE len(w) > 0)),
     spot AS (SELECT r, size, p, array_to_string(w[p:p + size - 1], ' ') AS s
              FROM (SELECT r, w, size, unnest(range(1, len(w) - size + 2)) AS p FROM doc, (SELECT DISTINCT size FROM pattern))),
     hit AS (SELECT r, spot.size, p, item_id FROM spot JOIN pattern ON spot.size = pattern.size AND spot.s = pattern.s),
     n AS (SELECT r, count(DISTINCT x) AS n_hit FROM (SELECT DISTINCT r, unnest(range(p, p + size)) AS x FROM hit) GROUP BY r),
     i AS (SELECT r, count(item_id) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT r, item_id FROM hit) GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM doc LEFT JOIN n USING (r) LEFT JOIN i USING (r)
"""
