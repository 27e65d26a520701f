"""Quality by hierarchical empirical Bayes: a document's own evidence, shrunk towards its path, host and the whole corpus.

A logistic regression on a few text statistics, fitted on a bounded sample of labelled documents, gives each document a
probability. Hosts have a beta prior around the corpus mean, paths one around their host's posterior mean; the prior's
strengths come from the spread of the group means (method of moments), so that sparse sites lean on what lies above them.
A document's score is the classifier's likelihood ratio times the odds of its path, from which its own share is taken out.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hierscan.llm.common import in_slices, settle, table, text_bytes
from hierscan.llm.toxicity import labelled

FIT_ROWS = 20_000
#: At most so many paths are broadcast; more are joined by shuffle.
BROADCAST_PATHS = 100_000
LEAST_STRENGTH, MOST_STRENGTH = 1.0, 10_000.0
#: Log-odds that the classifier's evidence and a path's prior are held to.
MOST_EVIDENCE, MOST_PRIOR = 12.0, 3.0
STATISTICS = 9
NONE = "\u0000"


def statistics(data: bytes | None) -> list[float]:
    """Length, word length, shares of upper case, digits, symbols, exclamation marks and bars, share of distinct words, words per line."""
    data = data or b""
    words, size = data.split(), max(1, len(data))
    n = max(1, len(words))
    share = lambda these: (len(data) - len(data.translate(None, these))) / size
    lines = data.count(b"\n") + 1
    return [
        np.log1p(len(words)), size / n, share(bytes(range(65, 91))), share(b"0123456789"), share(b"#*$%&<>"), share(b"!"), words.count(b"|") / n,
        len(set(words)) / n ** 0.9, np.log1p(n / lines),
    ]


class EvidenceModel:
    """Mean and scale of the statistics, weights and bias, and the share of good documents in the sample."""

    def __init__(self, x: np.ndarray, y: np.ndarray, ridge: float = 1e-2) -> None:
        self.prior = float(np.clip((y.sum() + 1) / (len(y) + 2), 0.01, 0.99))
        self.mean = x.mean(0) if len(x) else np.zeros(STATISTICS)
        self.scale = np.maximum(x.std(0), 1e-6) if len(x) else np.ones(STATISTICS)
        self.w = np.zeros(2 * STATISTICS + 1)
        self.w[-1] = np.log(self.prior / (1 - self.prior))
        if len(y) and 0 < y.sum() < len(y):
            design = self.design(x)
            for _ in range(40):
                p = 1 / (1 + np.exp(-np.clip(design @ self.w, -30, 30)))
                step = np.linalg.solve((design * (p * (1 - p))[:, None]).T @ design + ridge * np.eye(len(self.w)), design.T @ (y - p) - ridge * self.w)
                self.w = self.w + np.clip(step, -2, 2)
                if np.abs(step).max() < 1e-7:
                    break

    def design(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.scale, -8, 8)
        return np.concatenate([z, z * z / 4, np.ones((len(z), 1))], 1)

    def evidence(self, x: np.ndarray) -> np.ndarray:
        """Log likelihood ratio of good against bad."""
        return np.clip(self.design(x) @ self.w - np.log(self.prior / (1 - self.prior)), -MOST_EVIDENCE, MOST_EVIDENCE)


def matrix(texts: list[bytes | None]) -> np.ndarray:
    return np.array([statistics(t) for t in texts], np.float64).reshape(-1, STATISTICS)


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label: str = "quality", folds: int = 5, held: int = 0, rows: int = FIT_ROWS) -> EvidenceModel:
    """Learns from at most `rows` labelled documents outside the held-out fold; only their statistics come to the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in in_slices(batches):
            x = matrix(text_bytes(batch, "text"))
            yield pa.record_batch({"fit_id": batch.column(0), "x": pa.array(list(x), pa.list_(pa.float64())), "y": batch.column(2)})

    got = sorted((r["fit_id"], r["x"], r["y"]) for r in labelled(docs, labels, label, id_col, text_col, folds, held, rows).mapInArrow(run, "fit_id long, x array<double>, y int").collect())
    return EvidenceModel(np.array([r[1] for r in got], np.float64).reshape(-1, STATISTICS), np.array([r[2] for r in got], np.float64))


def strength(mean: Column, between: Column) -> Column:
    """Of a beta prior with this mean, when the group means spread by this variance."""
    return F.greatest(F.lit(LEAST_STRENGTH), F.least(F.lit(MOST_STRENGTH), F.when(between > 0, mean * (1 - mean) / between - 1).otherwise(MOST_STRENGTH)))


def site_posteriors(docs: DataFrame, model: EvidenceModel, id_col: str = "doc_id", text_col: str = "text", host: str | Column = "host", path: str | Column = "path", threshold: float = 0.5) -> DataFrame:
    """Per document: doc_id, evidence, host_mean, path_mean, score, kept.

    Null hosts and paths make up a group of their own. Null texts are empty texts. Rows that repeat an id, or have none,
    each give a row and count in their groups. No rows in: no rows out.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in in_slices(batches):
            evidence = shared.value.evidence(matrix(text_bytes(batch, "text")))
            odds = evidence + np.log(shared.value.prior / (1 - shared.value.prior))
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(evidence), pa.array(1 / (1 + np.exp(-odds)))], names=["doc_id", "host", "path", "evidence", "p"])

    key = lambda c: F.coalesce((F.col(c) if isinstance(c, str) else c).cast("string"), F.lit(NONE))
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), key(host).alias("host"), key(path).alias("path"), F.col(text_col).cast("string").alias("text"))
    found = settle(source.mapInArrow(run, "doc_id long, host string, path string, evidence double, p double"))
    paths = found.groupBy("host", "path").agg(F.count("*").alias("n_path"), F.sum("p").alias("s_path"))
    paths = settle(paths)
    hosts = paths.groupBy("host").agg(F.sum("n_path").alias("n_host"), F.sum("s_path").alias("s_host"))
    mean, floor = F.col("s") / F.col("n"), F.lit(1e-9)
    corpus = hosts.agg(F.sum("n_host").alias("n"), F.sum("s_host").alias("s"), (F.sum(F.col("s_host") * F.col("s_host") / F.col("n_host")) / F.sum("n_host")).alias("square"), F.count("*").alias("groups"))
    # Weighted variance of the group means, less what sampling alone would give.
    corpus = corpus.select(mean.alias("mu"), strength(mean, F.greatest(floor, F.col("square") - mean * mean - F.col("groups") / F.col("n") * mean * (1 - mean))).alias("kh"))
    within = paths.join(hosts, "host").agg(
        (F.sum(F.pow(F.col("s_path") / F.col("n_path") - F.col("s_host") / F.col("n_host"), 2) * F.col("n_path")) / F.sum("n_path")).alias("square"), F.sum("n_path").alias("n"), F.sum("s_path").alias("s"), F.count("*").alias("groups")
    ).select(strength(mean, F.greatest(floor, F.col("square") - F.col("groups") / F.col("n") * mean * (1 - mean))).alias("kp"))
    sites = paths.join(hosts, "host")
    sites = F.broadcast(sites) if paths.count() <= BROADCAST_PATHS else sites
    one = F.broadcast(corpus.crossJoin(within))  # a single row
    out = found.join(sites, ["host", "path"]).crossJoin(one)
    others = lambda s, n: (F.col(s) - F.col("p"), F.col(n) - 1)
    (sh, nh), (sp, np_) = others("s_host", "n_host"), others("s_path", "n_path")
    out = out.withColumn("host_mean", (F.col("kh") * F.col("mu") + sh) / (F.col("kh") + nh))
    out = out.withColumn("path_mean", (F.col("kp") * F.col("host_mean") + sp) / (F.col("kp") + np_))
    bounded = F.greatest(F.lit(1e-6), F.least(F.lit(1 - 1e-6), F.col("path_mean")))
    prior = F.greatest(F.lit(-MOST_PRIOR), F.least(F.lit(MOST_PRIOR), F.log(bounded / (1 - bounded))))
    out = out.withColumn("score", 1 / (1 + F.exp(-(F.col("evidence") + prior))))
    return out.select("doc_id", *(F.round(c, 9).alias(c) for c in ("evidence", "host_mean", "path_mean", "score")), (F.col("score") >= threshold).alias("kept"))


def host_and_path(url: Column) -> tuple[Column, Column]:
    """The host of an address in lower case without its port, and the host with the first part of the path; null if there is no host."""
    host = F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/@?#]*@)?([^/:?#]+)", 1))
    host = F.when(host != "", host)
    return host, F.concat(host, F.lit("/"), F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*/([^/?#]*)/", 1))


def op1_site_posterior(spark, sf_dir):
    """Documents have no address: source stands for the host, source and language for the path."""
    docs = table(spark, sf_dir, "documents")
    return site_posteriors(docs, fit(docs, table(spark, sf_dir, "labels")), host="source", path=F.concat_ws("/", F.col("source"), F.col("lang")))
