"""Best-two-fit packing of tokenized documents into fixed-length sequences.

A packing depends on lengths alone, of which there are at most 4096. So the driver packs the histogram of lengths, whose
size doesn't grow with the corpus: it opens a bin, fills it greedily with the longest lengths that fit, then tries to
put two unpacked lengths in the place of the bin's smallest where they fill its expanded gap more tightly, and uses the
resulting pattern as often as the histogram allows. Each pattern uses up a length, so the plan is bounded too. Pieces
then find their slot from their rank within their length, which is counted by (length, bucket), so that a length shared
by a third of all pieces is still spread.
"""

from __future__ import annotations

import json
import math
import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hierscan.llm.common import in_slices, process_cache, settle, table, text_bytes

MAX_TOKENS, END_ID = 4096, 1
#: Words whose ids a Python worker keeps; the cache is emptied when full.
CACHED_WORDS = 600_000
PIECES_PER_BUCKET = 500_000


#: Splits off a full stop or comma that ends a word in an ASCII or Latin-1 letter, as the tokenizer does itself.
STOP = re.compile(rb"[.,](?:(?<=[a-z][.,])|(?<=\xc3[\x80-\x96\x98-\xb6\xb8-\xbf][.,]))(?=[\x20\x09-\x0d]|$)")


#: Words of lower-case ASCII and Latin-1 letters: the tokenizer's normalizer leaves them alone and its pre-tokenizer takes them whole.
PLAIN = re.compile(rb"(?:[a-z]|\xc3[\x9f-\xb6\xb8-\xbf])+")
#: How the byte-level step writes the bytes that aren't printable: by characters from 256 on, in their order.
WRITTEN_AS = {b: 256 + k for k, b in enumerate(b for b in range(256) if not (33 <= b <= 126 or 161 <= b <= 172 or b >= 174))}


#: The steps before the model of the tokenizers whose texts may be encoded word by word: lower case, then runs of letters, single digits and runs of other signs, by bytes.
STEPS = (
    {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]},
    {"type": "Sequence", "pretokenizers": [{"type": "Split", "pattern": {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}, "behavior": "Removed", "invert": True}, {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False}]},
)


class WholeTexts:
    """Ids of whole texts by the tokenizer as it is: for any tokenizer."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.encoder = Tokenizer.from_file(path)

    def of(self, texts: list[bytes | None]) -> list[bytes]:
        out = []
        for x in texts:
            ids = self.encoder.encode((x or b"").decode(), add_special_tokens=False).ids
            out.append(struct.pack(f"<{len(ids) + 1}I", *ids, END_ID))
        return out


def ids_of(path: str) -> "WordIds | WholeTexts":
    """Word by word where the file's steps are the known ones, else text by text."""
    with open(path, encoding="utf-8") as f:
        own = json.load(f)
    known = (own.get("normalizer"), own.get("pre_tokenizer")) == STEPS and own["model"]["type"] == "BPE" and all(x["content"].startswith("<|") and not x["normalized"] for x in own["added_tokens"])
    return (WordIds if known else WholeTexts)(path)


class WordIds(dict):
    """Little-endian ids by word. The tokenizer never joins across ASCII white space, so words can be encoded apart from each other."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.encoder = Tokenizer.from_file(path)

    def learn(self, words: list[bytes]) -> None:
        """Encodes unknown words: plain ones by the tokenizer's model alone, others many in one call, their ids dealt out by the words' places."""
        tokenize, plain = self.encoder.model.tokenize, [w for w in words if PLAIN.fullmatch(w)]
        for w in plain:
            ids = [x.id for x in tokenize(w.decode("latin-1").translate(WRITTEN_AS))]
            self[w] = struct.pack(f"<{len(ids)}I", *ids)
        words = [w for w in words if w not in self]
        for at in range(0, len(words), 4096):
            texts = [w.decode() for w in words[at : at + 4096]]
            ends = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)) + 1)
            found = self.encoder.encode(" ".join(texts), add_special_tokens=False)
            ids = np.array(found.ids, "<u4").tobytes()
            cuts = np.searchsorted(np.array([x[0] for x in found.offsets], np.int64), ends) * 4
            self.update(zip(words[at : at + 4096], (ids[a:b] for a, b in zip([0, *cuts[:-1].tolist()], cuts.tolist()))))

    def of(self, texts: list[bytes | None]) -> list[bytes]:
        """The ids of each text and the end id after them. Lower case and stops are taken off beforehand where no special token can be meant."""
        split = [(STOP.sub(rb" \g<0>", data.lower()) if b"<|" not in data else data).split() for data in (x or b"" for x in texts)]
        words = set().union(*split)
        unknown = words.difference(self)
        if len(self) + len(unknown) > CACHED_WORDS:
            self.clear()
            unknown = words
        self.learn(list(unknown))
        return [b"".join(map(self.__getitem__, x)) + struct.pack("<I", END_ID) for x in split]


def default_tokenizer() -> str:
    from hierscan import _tokenizer_assets

    return str(_tokenizer_assets.path("word_bpe_49k.json"))


def pieces(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None, max_tokens: int = MAX_TOKENS) -> DataFrame:
    """Per piece of at most max_tokens: doc_id, piece, start, length, ids_crc32. A null or empty text is one piece of the end id."""
    path = tokenizer or default_tokenizer()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = process_cache(f"word_ids_{zlib.crc32(path.encode())}", lambda: ids_of(path))
        for batch in in_slices(batches):
            rows = []
            for key, ids in zip(batch.column(0).to_pylist(), words.of(text_bytes(batch, "text"))):
                rows += ((key, k, at // 4, len(part := ids[at : at + 4 * max_tokens]) // 4, zlib.crc32(part)) for k, at in enumerate(range(0, len(ids), 4 * max_tokens)))
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()))], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


def best_two_fit(counts: dict[int, int], capacity: int = MAX_TOKENS) -> list[tuple[int, list[tuple[int, int]]]]:
    """Patterns as (times used, [(length, how many)]); together they use each length as often as counts says."""
    left = np.zeros(capacity + 1, np.int64)
    for length, n in counts.items():
        left[length] = n
    plan = []
    while (there := np.flatnonzero(left)).size:
        floor = np.zeros(capacity + 1, np.int64)  # the longest unpacked length that is not above each size
        floor[there] = there
        floor = np.maximum.accumulate(floor)
        free, gap, used = left.copy(), capacity, {}
        while gap and (length := int(floor[gap])):
            while length and not free[length]:
                length = int(floor[length - 1])
            if not length:
                break
            n = int(min(free[length], gap // length))
            used[length] = used.get(length, 0) + n
            free[length] -= n
            gap -= n * length
        if gap and used:
            small = min(used)
            room = gap + small
            first = there[(there < room) & (free[there] > 0)]
            if first.size:
                open_floor = np.zeros(capacity + 1, np.int64)
                still = np.flatnonzero(free)
                open_floor[still] = still
                open_floor = np.maximum.accumulate(open_floor)
                second = open_floor[np.minimum(room - first, first)]  # the pair's shorter one, so each pair is seen once
                lone = (second == first) & (free[first] < 2)
                second[lone] = open_floor[second[lone] - 1]
                total = np.where(second > 0, first + second, 0)
                if total[k := int(total.argmax())] > small:
                    used[small] -= 1
                    for length in (int(first[k]), int(second[k])):
                        used[length] = used.get(length, 0) + 1
        used = {length: n for length, n in used.items() if n}
        times = min(int(left[length]) // n for length, n in used.items())
        for length, n in used.items():
            left[length] -= times * n
        plan.append((times, sorted(used.items(), reverse=True)))
    return plan


def slots(plan: list[tuple[int, list[tuple[int, int]]]]) -> np.ndarray:
    """Rows of (length, first rank, first sequence, times used, first offset), by length and rank."""
    rows, ranks, sequence = [], {}, 0
    for times, items in plan:
        offset = 0
        for length, n in items:
            rows.append((length, ranks.get(length, 0), sequence, times, offset))
            ranks[length] = ranks.get(length, 0) + times * n
            offset += n * length
        sequence += times
    return np.array(sorted(rows), np.int64).reshape(-1, 5)


def pack(found: DataFrame, capacity: int = MAX_TOKENS) -> DataFrame:
    """Adds sequence_id and offset to pieces. No pieces: no rows. Equal rows each get a place of their own."""
    found = settle(found)
    histogram = {r["length"]: r["n"] for r in found.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most `capacity` rows
    plan = found.sparkSession.sparkContext.broadcast(slots(best_two_fit(histogram, capacity)))
    buckets = max(1, math.ceil(sum(histogram.values()) / PIECES_PER_BUCKET)) if histogram else 1
    dealt = found.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets * 16)).cast("int"))
    before = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    bases = dealt.groupBy("length", "bucket").agg(F.count("*").alias("n")).select("length", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    order = Window.partitionBy("length", "bucket").orderBy("doc_id", "piece", "start", "ids_crc32")
    ranked = dealt.withColumn("rank", F.row_number().over(order) - 1).join(bases, ["length", "bucket"])
    ranked = ranked.select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("base") + F.col("rank")).alias("rank"))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table_ = plan.value
        keys = (table_[:, 0] << 48) + table_[:, 1]
        for batch in batches:
            length, rank = (batch.column(k).to_numpy() for k in (3, 5))
            row = table_[np.searchsorted(keys, (length << 48) + rank, "right") - 1]
            turn = rank - row[:, 1]
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(row[:, 2] + turn % row[:, 3]), pa.array(row[:, 4] + turn // row[:, 3] * length)], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return ranked.mapInArrow(place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def op5_best_two_fit(spark, sf_dir):
    return pack(pieces(table(spark, sf_dir, "documents")))
