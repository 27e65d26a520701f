"""Toxic passages by maximum-scoring segment search over token log-odds.

Fit: on a bounded sample of labelled documents, count in how many toxic and other documents each unit (a word, or a
prefix of 4 to 8 characters of a longer word) occurs. Log-odds are smoothed by a Dirichlet prior in proportion to the
unit's overall share, and a unit's score is the lower confidence bound of its log-odds. A word scores the highest of its
units, and words without one cost DRIFT, so that ordinary text has a negative mean.

Search: all maximal scoring segments of a document in one linear scan. A segment of score S in n words is expected
K n exp(-lambda S) times by chance; lambda and K come from the score distribution of documents that aren't toxic, so
passages of short and long documents compare. The significant segments' log expectations add up to one statistic, which
a two-parameter logistic fit turns into a probability.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hierscan.llm.common import in_slices, remainder, settle, table

#: Most labelled documents to fit on, most units kept, and most documents for the calibration.
FIT_ROWS, MOST_UNITS, CALIBRATION_ROWS = 40_000, 50_000, 20_000
#: Weight of the prior against the counts, standard errors that a unit's score lies below its log-odds, cost of any other word.
PRIOR, ERRORS_BELOW, DRIFT = 0.1, 1.64, 0.4
#: Segments expected more often than this by chance don't count.
SIGNIFICANT = 0.5
PREFIXES = (4, 5, 6, 7, 8)
MOST_STATISTIC = 60.0
WORD = re.compile(r"[^\W\d_]+")
#: Words whose score one task keeps; then it starts afresh.
CACHED_WORDS = 300_000


def units(word: str) -> list[str]:
    return [word, *(word[:k] + "*" for k in PREFIXES if len(word) > k)]


@dataclass(frozen=True)
class ToxicityModel:
    scores: dict[str, float]
    lam: float
    k: float
    slope: float
    bias: float

    def statistic(self, segments: list[float], n: int) -> float:
        """Sum of -ln E over the significant segments."""
        base = math.log(max(self.k * n, 1e-12))
        limit = -math.log(SIGNIFICANT)
        return min(MOST_STATISTIC, sum(x for s in segments if (x := self.lam * s - base) > limit))

    def probability(self, statistic: float) -> float:
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, self.slope * statistic + self.bias))))


class WordScores(dict):
    def __init__(self, scores: dict[str, float]):
        self.scores = scores

    def __missing__(self, word: str) -> float:
        found = [self.scores[u] for u in units(word) if u in self.scores]
        return self.setdefault(word, max(found) if found else -DRIFT)

    def of(self, text: str | None) -> np.ndarray:
        if len(self) > CACHED_WORDS:
            self.clear()
        words = WORD.findall((text or "").lower())
        return np.fromiter(map(self.__getitem__, words), np.float64, len(words))


def maximal_segments(scores: np.ndarray) -> list[tuple[int, int, float]]:
    """All maximal scoring segments as (start, end, score), in one scan of the positive positions; candidates are kept with the totals before and after them."""
    total = np.concatenate([[0.0], np.cumsum(scores)])
    held: list[tuple[int, int, float, float]] = []
    lower: list[int] = []  # of each candidate: the last one before it that begins at a lower total
    for at in np.flatnonzero(scores > 0).tolist():
        start, end, low, high = at, at + 1, float(total[at]), float(total[at + 1])
        j = len(held) - 1
        while True:
            while j >= 0 and held[j][2] >= low:
                j = lower[j]
            if j < 0 or held[j][3] >= high:
                held.append((start, end, low, high))
                lower.append(j)
                break
            start, low, before = held[j][0], held[j][2], lower[j]
            del held[j:], lower[j:]
            j = before
    return [(a, b, high - low) for a, b, low, high in held]


def labelled(docs: DataFrame, labels: DataFrame, label: str, id_col: str = "doc_id", text_col: str = "text", folds: int = 5, held: int = 0, rows: int = FIT_ROWS) -> DataFrame:
    """fit_id, text and y of at most `rows` labelled documents outside the held-out fold, those of least hash, one row an id (the least of its texts); their ids are broadcast, so other texts stay where they are."""
    known = labels.select(F.col(id_col).cast("long").alias("fit_id"), F.col(label).cast("int").alias("y")).where((remainder(F.col(id_col), folds) != held) & F.col(label).isNotNull())
    known = known.groupBy("fit_id").agg(F.max("y").alias("y")).orderBy(F.xxhash64("fit_id"), "fit_id").limit(rows)
    return docs.select(F.col(id_col).cast("long").alias("fit_id"), F.col(text_col).cast("string").alias("text")).join(F.broadcast(known), "fit_id").groupBy("fit_id", "y").agg(F.min("text").alias("text")).select("fit_id", "text", "y")


def unit_counts(fit: DataFrame) -> DataFrame:
    """unit, toxic and other: in how many documents of either kind it occurs. The unit "" counts documents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = (Counter(), Counter())

        def out() -> pa.RecordBatch:
            names = list(counts[0] | counts[1])
            return pa.record_batch({"unit": pa.array(names, pa.string()), "toxic": pa.array([counts[1][x] for x in names], pa.int64()), "other": pa.array([counts[0][x] for x in names], pa.int64())})

        for batch in in_slices(batches):
            for text, y in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                counts[y].update({u for w in set(WORD.findall((text or "").lower())) for u in units(w)} | {""})
            if len(counts[0]) + len(counts[1]) > 500_000:
                yield out()
                counts[0].clear(), counts[1].clear()
        yield out()

    return fit.select("text", F.when(F.col("y") == 1, 1).otherwise(0).alias("y")).mapInArrow(run, "unit string, toxic long, other long").groupBy("unit").agg(F.sum("toxic").alias("toxic"), F.sum("other").alias("other"))


def log_odds(counts: DataFrame, most: int = MOST_UNITS) -> dict[str, float]:
    """Score by unit: the lower confidence bound of its log-odds where that is well above 0, the `most` highest."""
    total = counts.where("unit = ''").collect()
    if not total or not total[0]["toxic"] or not total[0]["other"]:
        return {}
    t, o = total[0]["toxic"], total[0]["other"]
    prior = PRIOR * (F.col("toxic") + F.col("other"))
    rest = PRIOR * (t + o)
    y1, y0 = F.col("toxic") + prior, F.col("other") + prior
    bound = F.log(y1 / (t + rest + 1 - y1)) - F.log(y0 / (o + rest + 1 - y0)) - ERRORS_BELOW * F.sqrt(1 / y1 + 1 / y0)
    kept = counts.where("unit <> '' AND toxic > 0").select("unit", bound.alias("bound")).where(F.col("bound") > 2 * DRIFT)
    return {r["unit"]: r["bound"] for r in kept.orderBy(F.desc("bound"), "unit").limit(most).collect()}


def root_lambda(values: Counter) -> float:
    """The positive root of E[exp(lambda s)] = 1 for a distribution of token scores with negative mean."""
    s = np.array(list(values), np.float64)
    p = np.array(list(values.values()), np.float64)
    p /= p.sum()
    if not (s > 0).any() or p @ s >= 0:
        return 1.0
    low, high = 1e-6, 1.0
    while p @ np.exp(high * s) < 1 and high < 64:
        high *= 2
    for _ in range(60):
        mid = (low + high) / 2
        low, high = (mid, high) if p @ np.exp(mid * s) < 1 else (low, mid)
    return low


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-3) -> tuple[float, float]:
    """Slope and bias of P(y=1 | x) by Newton steps."""
    if not len(y) or y.min() == y.max():
        return 0.0, math.log((y.sum() + 0.5) / (len(y) - y.sum() + 0.5)) if len(y) else -3.0
    design, w = np.stack([x, np.ones_like(x)], 1), np.array([0.0, math.log(y.mean() / (1 - y.mean()))])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(design @ w, -30, 30)))
        gradient = design.T @ (y - p) - ridge * w
        hessian = (design * (p * (1 - p))[:, None]).T @ design + ridge * np.eye(2)
        step = np.linalg.solve(hessian, gradient)
        w = w + np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    return float(max(w[0], 0.0)), float(w[1])


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label: str = "toxic", folds: int = 5, held: int = 0) -> ToxicityModel:
    """Learns from a bounded sample, which is settled once: at most FIT_ROWS labelled documents outside the held-out fold and MOST_UNITS units."""
    sample = settle(labelled(docs, labels, label, id_col, text_col, folds, held))
    scores = log_odds(unit_counts(sample))
    context = docs.sparkSession.sparkContext
    shared = context.broadcast(scores)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = WordScores(shared.value)
        for batch in in_slices(batches):
            rows = [(len(x := known.of(text)), [s for _, _, s in maximal_segments(x)], x[x > 0].tolist()) for text in batch.column(0).to_pylist()]
            n, segments, positive = zip(*rows) if rows else ((), (), ())
            yield pa.record_batch({"n": pa.array(n, pa.int64()), "segments": pa.array(segments, pa.list_(pa.float64())), "positive": pa.array(positive, pa.list_(pa.float64())), "y": batch.column(1)})

    half = sample.orderBy(F.xxhash64("fit_id", F.lit(1)), "fit_id").limit(CALIBRATION_ROWS).select(F.col("fit_id").alias("calibration_id"))
    part = sample.join(F.broadcast(half), F.col("fit_id") == F.col("calibration_id"), "left_semi")
    rows = part.select("text", "y").mapInArrow(run, "n long, segments array<double>, positive array<double>, y int").collect()
    values: Counter = Counter()
    for r in rows:
        if r["y"] == 0:
            values.update(r["positive"])
            values[-DRIFT] += r["n"] - len(r["positive"])
    lam = root_lambda(values) if values else 1.0
    clean = [r for r in rows if r["y"] == 0]
    found = sorted(s for r in clean for s in r["segments"])
    words = max(1, sum(r["n"] for r in clean))
    middle = found[len(found) // 2] if found else 0.0
    k = max(1, sum(s >= middle for s in found)) * math.exp(min(50.0, lam * middle)) / words
    model = ToxicityModel(scores, lam, k, 1.0, 0.0)
    x = np.array([model.statistic(r["segments"], max(1, r["n"])) for r in rows], np.float64)
    slope, bias = logistic(x, np.array([r["y"] == 1 for r in rows], np.float64))
    return ToxicityModel(scores, lam, k, slope, bias)


def score_texts(model: ToxicityModel, known: WordScores, texts: list[str | None]) -> list[tuple[float, list[tuple[int, int, float]]]]:
    """Probability and significant passages (first word, last word + 1, -ln of the expected number) of each text."""
    out = []
    for text in texts:
        scores = known.of(text)
        segments = maximal_segments(scores)
        n = max(1, len(scores))
        base = math.log(max(model.k * n, 1e-12))
        passages = [(a, b, model.lam * s - base) for a, b, s in segments if model.lam * s - base > -math.log(SIGNIFICANT)]
        out.append((model.probability(min(MOST_STATISTIC, sum(p[2] for p in passages))), passages))
    return out


def toxicity(docs: DataFrame, model: ToxicityModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: doc_id, score, passages (start, end in words; evidence). Null and wordless texts have no passage and the score that follows from it.

    Very long texts are scored whole, a few at a time. Repeated rows and rows without an id each give a row; other columns don't matter.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)
    passage = pa.struct([("start", pa.int32()), ("end", pa.int32()), ("evidence", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        known = WordScores(model.scores)
        for batch in in_slices(batches):
            found = score_texts(model, known, batch.column(1).to_pylist())
            passages = [[{"start": a, "end": b, "evidence": e} for a, b, e in x[1]] for x in found]
            yield pa.record_batch({"doc_id": batch.column(0), "score": pa.array([x[0] for x in found], pa.float64()), "passages": pa.array(passages, pa.list_(passage))})

    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return source.mapInArrow(run, "doc_id long, score double, passages array<struct<start:int,end:int,evidence:double>>")


def acceptable(docs: DataFrame, model: ToxicityModel, text_col: str = "text", threshold: float = 0.5) -> DataFrame:
    """The rows of docs, all columns, whose score is below the threshold."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    schema = T.StructType([T.StructField(f.name, f.dataType, True) for f in docs.schema.fields])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        known = WordScores(model.scores)
        for batch in in_slices(batches):
            texts = batch.column(batch.schema.get_field_index(text_col)).to_pylist()
            yield batch.filter(pa.array([x[0] < threshold for x in score_texts(model, known, texts)], pa.bool_()))

    return docs.mapInArrow(run, schema)


def op7_toxic_segments(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    found = toxicity(docs, fit(docs, table(spark, sf_dir, "labels")))
    held = F.coalesce(remainder(F.col("doc_id"), 5) == 0, F.lit(False))
    return found.select("doc_id", held.alias("held_out"), "score", F.when(F.col("score") >= 0.5, 1).otherwise(0).alias("predicted"))
