"""Language identification: sparse multinomial logistic regression on TF-IDF character n-grams.

Features are the 1- to 3-grams of the lower-cased letters and spaces of a text, hashed to DIMENSIONS places, with
log(1 + count) times inverse document frequency and unit length. Weights are learned by follow-the-regularised-leader
with an elastic-net penalty, per coordinate, so that most stay exactly zero. The temperature of the softmax is then
fitted on part of the sample that the weights haven't seen.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hierscan.llm.common import in_slices, remainder, table

DIMENSIONS, ORDERS = 1 << 14, (1, 2, 3)
#: Most documents to fit on, for each language; passes over them.
FIT_ROWS, PASSES = 600, 3
ALPHA, BETA, L1, L2 = 0.5, 1.0, 2e-4, 1e-4
#: Characters of a text that are hashed at once.
STRETCH = 1 << 20
NO_LANGUAGE = "und"
NOT_LETTER = re.compile(r"[\W\d_]+")


def counts(text: str) -> np.ndarray:
    """Hashed n-gram counts of a whole text."""
    total = np.zeros(DIMENSIONS, np.int64)
    letters = " " + NOT_LETTER.sub(" ", text.lower()).strip() + " "
    codes = np.frombuffer(letters.encode("utf-32-le", "replace"), np.uint32).astype(np.uint64)
    for at in range(0, len(codes), STRETCH):
        part = codes[at : at + STRETCH + max(ORDERS) - 1]
        for k in ORDERS:
            n = min(STRETCH, len(part) - k + 1)
            if n <= 0:
                continue
            h = np.full(n, k, np.uint64)
            for j in range(k):
                h = (h ^ part[j : j + n]) * np.uint64(0x9E3779B97F4A7C15)
                h ^= h >> np.uint64(29)
            total += np.bincount((h >> np.uint64(50)).astype(np.int64), minlength=DIMENSIONS)
    return total


def has_letter(text: str | None) -> bool:
    return bool(text) and any(map(str.isalpha, text))


@dataclass(frozen=True)
class LanguageModel:
    languages: tuple[str, ...]
    idf: np.ndarray
    weights: np.ndarray  # dimensions by languages
    bias: np.ndarray
    temperature: float

    def features(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        found = counts(text)
        at = np.flatnonzero(found)
        x = np.log1p(found[at]) * self.idf[at]
        return at, x / max(1e-12, float(np.sqrt(x @ x)))

    def logits(self, text: str) -> np.ndarray:
        at, x = self.features(text)
        return x @ self.weights[at] + self.bias

    def predict(self, text: str | None) -> tuple[str, float]:
        """The likeliest language and its probability; `und` with 1 for a null text or one without a letter, and with 0 if nothing was learned."""
        if not has_letter(text):
            return NO_LANGUAGE, 1.0
        if not self.languages:
            return NO_LANGUAGE, 0.0
        z = self.logits(text) / self.temperature
        p = np.exp(z - z.max())
        k = int(p.argmax())
        return self.languages[k], float(p[k] / p.sum())


def follow_the_leader(rows: list[tuple[np.ndarray, np.ndarray]], y: np.ndarray, classes: int, passes: int = PASSES, seed: int = 7) -> tuple[np.ndarray, np.ndarray]:
    """Weights and biases. Each coordinate's weight is the closed-form minimiser given its summed gradients z and squared gradients n."""
    z, n = np.zeros((DIMENSIONS + 1, classes)), np.zeros((DIMENSIONS + 1, classes))

    def solved(at: np.ndarray) -> np.ndarray:
        penalty = np.where(at == DIMENSIONS, 0.0, L1)[:, None] * np.maximum(1, seen)
        own = z[at]
        shrunk = np.sign(own) * np.maximum(np.abs(own) - penalty, 0)
        return -shrunk / ((BETA + np.sqrt(n[at])) / ALPHA + L2 * np.maximum(1, seen))

    seen, order = 0, np.random.default_rng(seed)
    for _ in range(passes):
        for i in order.permutation(len(rows)).tolist():
            at, x = np.append(rows[i][0], DIMENSIONS), np.append(rows[i][1], 1.0)
            w = solved(at)
            s = x @ w
            p = np.exp(s - s.max())
            p /= p.sum()
            p[y[i]] -= 1
            g = x[:, None] * p
            squares = g * g
            z[at] += g - (np.sqrt(n[at] + squares) - np.sqrt(n[at])) / ALPHA * w
            n[at] += squares
            seen += 1
    out = solved(np.arange(DIMENSIONS + 1))
    return out[:-1], out[-1]


def fit_counts(found: list[tuple[np.ndarray, np.ndarray]], langs: list[str]) -> LanguageModel:
    """Fits on the n-gram counts (places, counts) of whole texts; every fifth of them calibrates the temperature."""
    languages = tuple(sorted(set(langs)))
    df = np.zeros(DIMENSIONS, np.int64)
    for at, _ in found:
        df[at] += 1
    idf = np.log((1 + len(found)) / (1 + df)) + 1
    empty = LanguageModel(languages, idf, np.zeros((DIMENSIONS, len(languages))), np.zeros(len(languages)), 1.0)
    if len(languages) < 2:
        return empty
    rows = []
    for at, n in found:
        x = np.log1p(n) * idf[at]
        rows.append((at, x / max(1e-12, float(np.sqrt(x @ x)))))
    y = np.array([languages.index(x) for x in langs])
    held = np.arange(len(rows)) % 5 == 4
    weights, bias = follow_the_leader([r for r, h in zip(rows, held) if not h], y[~held], len(languages))
    logits = np.array([rows[i][1] @ weights[rows[i][0]] + bias for i in np.flatnonzero(held)]).reshape(-1, len(languages))
    best, temperature = math.inf, 1.0
    for t in np.geomspace(0.05, 5, 60):
        s = logits / t
        top = s.max(1)
        loss = float((np.log(np.exp(s - top[:, None]).sum(1)) + top - s[np.arange(len(s)), y[held]]).mean()) if len(s) else 0.0
        if loss < best - 1e-9:
            best, temperature = loss, float(t)
    return LanguageModel(languages, idf, weights, bias, temperature)


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", folds: int = 4, held: int = 2, rows: int = FIT_ROWS) -> LanguageModel:
    """Learns from at most `rows` documents of each language outside the held-out fold, those of least hash, one row an id. Texts without a letter don't count.

    Only the n-gram counts of the whole texts come to the driver, those above 0.
    """
    from pyspark.sql import Window

    ids = docs.select(F.col(id_col).cast("long").alias("fit_id"), F.col(lang_col).cast("string").alias("fit_lang")).where(F.col("fit_lang").isNotNull() & (remainder(F.col(id_col), folds) != held))
    order = F.xxhash64("fit_id")
    # A range of hashes that holds some more than `rows` of each language stands for a sort of all documents.
    shares = ids.groupBy("fit_lang").agg(F.least(F.lit(1.0), (2.0 * rows + 50.0) / F.count("*")).alias("share"))
    near = ids.join(F.broadcast(shares), "fit_lang").where(F.abs(order / F.lit(2.0**63)) <= F.col("share"))  # one row a language; else all rows of a language come to one task
    few = near.withColumn("k", F.row_number().over(Window.partitionBy("fit_lang").orderBy(order, "fit_id"))).where(F.col("k") <= rows).select("fit_id", "fit_lang").distinct()
    own = docs.select(F.col(id_col).cast("long").alias("fit_id"), F.col(text_col).cast("string").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in in_slices(batches):
            ids, langs, texts = (x.to_pylist() for x in batch.columns)
            found = [(i, x, c := counts(t), np.flatnonzero(c)) for i, x, t in zip(ids, langs, texts) if has_letter(t)]
            yield pa.record_batch({"fit_id": pa.array([x[0] for x in found], pa.int64()), "lang": pa.array([x[1] for x in found], pa.string()), "places": pa.array([x[3].astype(np.int16) for x in found], pa.list_(pa.int16())), "n": pa.array([x[2][x[3]].astype(np.int32) for x in found], pa.list_(pa.int32()))})

    once = own.join(F.broadcast(few), "fit_id").groupBy("fit_id", "fit_lang").agg(F.min("text").alias("text"))  # at most `rows` a language
    sample = once.mapInArrow(run, "fit_id long, lang string, places array<short>, n array<int>").toArrow()
    got, langs = [], []
    for part in sample.sort_by([("fit_id", "ascending"), ("lang", "ascending")]).to_batches(256):
        for lang, places, n in zip(part.column("lang").to_pylist(), part.column("places"), part.column("n")):
            langs.append(lang)
            got.append((places.values.to_numpy().astype(np.int64), n.values.to_numpy()))
    return fit_counts(got, langs)


def languages(docs: DataFrame, model: LanguageModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: doc_id, lang_pred, score. Null texts and texts without a letter are `und`."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for batch in in_slices(batches):
            found = [model.predict(t) for t in batch.column(1).to_pylist()]
            yield pa.record_batch({"doc_id": batch.column(0), "lang_pred": pa.array([x[0] for x in found], pa.string()), "score": pa.array([x[1] for x in found], pa.float64())})

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, lang_pred string, score double")


def op8_ftrl_langid(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    found = languages(docs, fit(docs))
    return found.select("doc_id", F.coalesce(remainder(F.col("doc_id"), 4) == 2, F.lit(False)).alias("held_out"), "lang_pred", "score")
