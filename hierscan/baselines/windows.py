"""Baselines on windows (series_id, i, x). Each gives series_id, i, s; the higher s, the stranger. Windows are raw unless normalised before.

Fits that need a whole matrix work on per-batch sums (moments, counts) that are added up by grouped aggregation, or on a
bounded sample by hash; nothing collects all windows. Each series is a problem of its own: in a panel the small ones are
fitted whole in a task each, by the same functions, and the large ones one after the other over the cluster.
"""

from __future__ import annotations

import struct
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import wraps

import numpy as np
import pyarrow as pa
import pyarrow.compute
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hierscan.operators.kernel import squared
from hierscan.operators.nearest import BLOCK, by_blocks, by_broadcast, by_pivot, collected, rows_of, runs, sizes_of, with_sizes
from hierscan.plans.nearest import BROADCAST_BYTES, LOCAL_WINDOWS

SCORES = "series_id string, i long, s double"
#: Windows in a sample for fits that aren't sums.
SAMPLE = 20_000


@dataclass
class Local:
    """The windows of one series within a task, in the place of a frame."""

    ids: np.ndarray
    rows: np.ndarray


def paneled(f: Callable) -> Callable:
    """Fits each series of a panel by itself."""

    @wraps(f)
    def run(windows, *args, **options):
        if isinstance(windows, Local):
            return f(windows, *args, **options)
        sizes = windows.groupBy("series_id").agg(F.count("*").alias("n"))
        if len(sizes.limit(2).collect()) < 2:
            return f(windows, *args, **options)

        def one(table: pa.Table) -> pa.Table:
            table = table.sort_by("i")
            ids = table.column("i").to_numpy().astype(np.int64)
            return pa.table({"series_id": table.column("series_id"), "i": ids, "s": pa.array(np.asarray(f(Local(ids, rows_of(table)), *args, **options), np.float64))})

        large = [r[0] for r in sizes.where((F.col("n") > LOCAL_WINDOWS) & F.col("series_id").isNotNull()).select("series_id").collect()]
        small = windows.where(~F.coalesce(F.col("series_id").isin(large), F.lit(False))) if large else windows
        out = small.select("series_id", "i", "x").groupBy("series_id").applyInArrow(one, SCORES)
        for x in large:
            out = out.unionByName(f(windows.where(F.col("series_id") == x), *args, **options))
        return out

    return run


def width(windows: DataFrame | Local) -> int:
    return windows.rows.shape[1] if isinstance(windows, Local) else len(windows.first()["x"])


def quantile(scores: DataFrame | np.ndarray, share: float) -> float:
    """Of the scores that mapped gives. Over the cluster within a ten-thousandth of the ranks, so no task holds all of them."""
    return float(np.quantile(scores, share, method="inverted_cdf")) if isinstance(scores, np.ndarray) else scores.agg(F.percentile_approx("s", F.lit(share), F.lit(10_000))).first()[0]


def mapped(windows: DataFrame | Local, f: Callable[[np.ndarray], np.ndarray], *shared) -> DataFrame | np.ndarray:
    """Scores each batch of windows by f(rows, *shared)."""
    if isinstance(windows, Local):
        return np.asarray(f(windows.rows, *shared), np.float64)
    held = windows.sparkSession.sparkContext.broadcast(shared)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                yield pa.record_batch({"series_id": batch.column(0), "i": batch.column(1), "s": pa.array(np.asarray(f(rows_of(batch), *held.value), np.float64))})

    return windows.select("series_id", "i", "x").mapInArrow(run, SCORES)


def summed(windows: DataFrame | Local, f: Callable[[np.ndarray], np.ndarray], *shared) -> np.ndarray:
    """The sum over all windows of an array that f gives for a batch, added up within tasks and then by place."""
    if isinstance(windows, Local):
        return np.asarray(f(windows.rows, *shared), np.float64).ravel()
    held = windows.sparkSession.sparkContext.broadcast(shared)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for batch in batches:
            if batch.num_rows:
                part = np.asarray(f(rows_of(batch), *held.value), np.float64).ravel()
                total = part if total is None else total + part
        if total is not None:
            yield pa.record_batch({"k": pa.array(np.arange(len(total))), "v": pa.array(total)})

    rows = windows.select("series_id", "i", "x").mapInArrow(run, "k long, v double").groupBy("k").agg(F.sum("v").alias("v")).toArrow()
    out = np.zeros(rows.num_rows)
    out[rows.column("k").to_numpy()] = rows.column("v").to_numpy()
    return out


def sample(windows: DataFrame, n: int = SAMPLE, seed: int = 3) -> np.ndarray:
    """At most n windows of least hash, in a fixed order; the hash is that of the frame's form in a task too."""
    if isinstance(windows, Local):
        signed = lambda h: h - (h >> 63 << 64)
        hashes = [signed(xxhash.xxh64_intdigest(struct.pack("<i", seed), seed=xxhash.xxh64_intdigest(struct.pack("<q", i), seed=42))) for i in windows.ids.tolist()]
        return windows.rows[np.lexsort((windows.ids, np.array(hashes, np.int64)))[:n]]
    return rows_of(windows.select("i", "x").orderBy(F.xxhash64("i", F.lit(seed)), "i").limit(n).select("x").toArrow())


# ---- neighbours ----


def neighbours(windows: DataFrame, exclusion: int, exact: bool = True) -> DataFrame:
    """Exact at any size, by a broadcast or by blocks; approximate only if asked for."""
    if not exact:
        return by_pivot(windows, windows, exclusion)
    m = width(windows) if not windows.isEmpty() else 0
    return (by_broadcast if windows.count() * m * 8 <= BROADCAST_BYTES else by_blocks)(windows, windows, exclusion)


def discord(windows: DataFrame, exclusion: int, exact: bool = True) -> DataFrame:
    """Distance to the nearest window of the series that isn't a trivial match, more than `exclusion` places away."""
    return neighbours(windows, exclusion, exact).select("series_id", "i", F.coalesce("d", F.lit(0.0)).alias("s"))


def closest(x: np.ndarray, ids: np.ndarray, r: np.ndarray, r_ids: np.ndarray, k: int) -> np.ndarray:
    """The k least squared distances to other references, ascending; infinite where there are fewer."""
    out = np.full((len(x), k), np.inf)
    for a in range(0, len(x), 1024):
        d = squared(x[a : a + 1024], r)
        d[ids[a : a + 1024, None] == r_ids[None]] = np.inf
        kk = min(k, d.shape[1])
        out[a : a + 1024, :kk] = np.sort(np.partition(d, kk - 1, axis=1)[:, :kk], axis=1)
    return out


def of_closest(d: np.ndarray, agg: str) -> np.ndarray:
    """The last, or the mean, of what there is in rows of ascending squared distances; 0 where there is nothing."""
    there = np.isfinite(d)
    root = np.sqrt(np.where(there, d, 0.0))
    return root.max(1) if agg == "kth" else root.sum(1) / np.maximum(1, there.sum(1))


def sub_knn(windows: DataFrame, k: int = 5, agg: str = "kth", refs: DataFrame | None = None, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """Distance to the k-th nearest other window of the series, or the mean of the k nearest; against a broadcast of checked size, beyond it by pairs of blocks."""
    refs = windows if refs is None else refs
    m = width(refs) if not refs.isEmpty() else 0
    if refs.count() * m * 8 <= broadcast_bytes:
        held = {key: (t.column("i").to_numpy().astype(np.int64), rows_of(t)) for key, t in collected(refs).items()}
        shared = windows.sparkSession.sparkContext.broadcast(held)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for key, part in runs(batch):
                    if key in shared.value:
                        ids, (r_ids, r) = part.column(1).to_numpy(), shared.value[key]
                        yield pa.record_batch({"series_id": part.column(0), "i": part.column(1), "s": of_closest(closest(rows_of(part), ids, r, r_ids, k), agg)})

        return windows.select("series_id", "i", "x").mapInArrow(run, SCORES)
    sizes = sizes_of(windows, refs)
    blocks = lambda c: F.ceil(F.col(c) / BLOCK).cast("long")
    every = lambda c: F.explode(F.sequence(F.lit(0).cast("long"), blocks(c) - 1))
    w = with_sizes(windows.select("series_id", "i", "x"), sizes).select("series_id", "i", "x", F.pmod(F.xxhash64("i"), blocks("n")).alias("wb"), every("r").alias("rb"))
    o = with_sizes(refs.select("series_id", F.col("i").alias("j"), F.col("x").alias("y")), sizes).select(F.col("series_id").alias("_s"), "j", "y", F.pmod(F.xxhash64("j", F.lit(1)), blocks("r")).alias("_rb"), every("n").alias("_wb"))

    def pair(left: pa.Table, right: pa.Table) -> pa.Table:
        ids = left.column("i").to_numpy()
        d = closest(rows_of(left), ids, rows_of(right, "y"), right.column("j").to_numpy(), k) if left.num_rows and right.num_rows else np.full((left.num_rows, k), np.inf)
        return pa.table({"series_id": left.column("series_id"), "i": left.column("i"), "d": pa.array(list(d), pa.list_(pa.float64()))})

    parts = w.groupBy("series_id", "wb", "rb").cogroup(o.groupBy("_s", "_wb", "_rb")).applyInArrow(pair, "series_id string, i long, d array<double>")
    best = parts.groupBy("series_id", "i").agg(F.slice(F.array_sort(F.flatten(F.collect_list("d"))), 1, k).alias("d"))  # k numbers from each block of references
    there = F.transform(F.filter("d", lambda v: v < float("inf")), lambda v: F.sqrt(v))
    value = F.coalesce(F.array_max(there), F.lit(0.0)) if agg == "kth" else F.aggregate(there, F.lit(0.0), lambda a, v: a + v) / F.greatest(F.lit(1), F.size(there))
    return best.select("series_id", "i", value.alias("s"))


# ---- clusters ----


def kmeans(windows: DataFrame, k: int, iters: int = 20, seed: int = 3, centres: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Centres and cluster sizes by Lloyd's steps; each step adds up sums and counts over the cluster."""
    if centres is None:
        pool, rng = sample(windows, seed=seed), np.random.default_rng(seed)
        chosen = [int(rng.integers(len(pool)))]
        while len(chosen) < min(k, len(pool)):  # spread out by squared distance
            d = squared(pool, pool[chosen]).min(1)
            chosen.append(int(rng.choice(len(pool), p=d / d.sum())) if d.sum() > 0 else int(rng.integers(len(pool))))
        centres = pool[chosen]

    def sums(x: np.ndarray, c: np.ndarray) -> np.ndarray:
        own = squared(x, c).argmin(1)
        out = np.zeros((len(c), x.shape[1] + 1))
        np.add.at(out, own, np.concatenate([x, np.ones((len(x), 1))], 1))
        return out

    sizes = np.zeros(len(centres))
    for _ in range(iters):
        total = summed(windows, sums, centres).reshape(len(centres), -1)
        sizes = total[:, -1]
        moved = np.where(sizes[:, None] > 0, total[:, :-1] / np.maximum(1, sizes)[:, None], centres)
        if np.abs(moved - centres).max() < 1e-9:
            break
        centres = moved
    return centres, sizes


@paneled
def kmeans_windows(windows: DataFrame, k: int = 20, iters: int = 20, seed: int = 3, centres: np.ndarray | None = None) -> DataFrame:
    """Distance to the own cluster's centre."""
    c, _ = kmeans(windows, k, iters, seed, centres)
    return mapped(windows, lambda x, c: np.sqrt(squared(x, c).min(1)), c)


@paneled
def weighted_cluster(windows: DataFrame, k: int = 8, iters: int = 20, seed: int = 3) -> DataFrame:
    """Mean distance to all centres, each weighted by its cluster's share of the windows and its nearness to the other centres."""
    c, n = kmeans(windows, k, iters, seed)
    w = n / n.sum() / (1 + np.sqrt(squared(c, c)).mean(1) / max(1e-12, np.sqrt(squared(c, c)).mean()))
    return mapped(windows, lambda x, c, w: np.sqrt(squared(x, c)) @ w, c, w / w.sum())


@paneled
def cblof(windows: DataFrame, k: int = 8, alpha: float = 0.9, beta: float = 5.0, seed: int = 3, iters: int = 20, centres: np.ndarray | None = None) -> DataFrame:
    """Distance to the own centre if its cluster is large, else to the nearest large one."""
    c, n = kmeans(windows, k, iters, seed, centres)
    order = np.argsort(-n, kind="stable")
    share = np.cumsum(n[order]) / n.sum()
    cut = next((p + 1 for p in range(len(c)) if share[p] >= alpha or p + 1 < len(c) and n[order[p]] >= beta * max(1, n[order[p + 1]])), len(c))
    large = np.zeros(len(c), bool)
    large[order[:cut]] = True

    def score(x: np.ndarray, c: np.ndarray, large: np.ndarray) -> np.ndarray:
        d = np.sqrt(squared(x, c))
        own = d.argmin(1)
        return np.where(large[own], d.min(1), d[:, large].min(1))

    return mapped(windows, score, c, large)


# ---- subspaces and shapes ----


def moments(windows: DataFrame) -> tuple[float, np.ndarray, np.ndarray]:
    """Count, mean and covariance."""
    m = width(windows)

    def part(x: np.ndarray) -> np.ndarray:
        one = np.concatenate([x, np.ones((len(x), 1))], 1)
        return one.T @ one

    s = summed(windows, part).reshape(m + 1, m + 1)
    n = s[-1, -1]
    mean = s[-1, :-1] / n
    return n, mean, s[:-1, :-1] / n - np.outer(mean, mean)


@paneled
def sub_pca(windows: DataFrame, rank: int | float = 0.9) -> DataFrame:
    """Distance to the space of the leading components: so many, or as many as explain this share of the variance."""
    _, mean, cov = moments(windows)
    value, vector = np.linalg.eigh(cov)
    value, vector = np.maximum(value[::-1], 0), vector[:, ::-1]
    r = int(rank) if rank >= 1 else int(np.searchsorted(np.cumsum(value) / max(1e-300, value.sum()), rank) + 1)
    keep = vector[:, :r]
    return mapped(windows, lambda x, mean, keep: np.linalg.norm((x - mean) - (x - mean) @ keep @ keep.T, axis=1), mean, keep)


@paneled
def mcd(windows: DataFrame, support: float = 0.75, iters: int = 10) -> DataFrame:
    """Mahalanobis distance under the mean and covariance of the closest share of the windows, found by repeated concentration."""
    n, mean, cov = moments(windows)

    def distance(x: np.ndarray, mean: np.ndarray, inv: np.ndarray) -> np.ndarray:
        y = x - mean
        return np.sqrt(np.maximum(0, ((y @ inv) * y).sum(1)))

    inverse = lambda c: np.linalg.pinv(c + 1e-9 * np.trace(c) / len(c) * np.eye(len(c)), hermitian=True)
    inv, last = inverse(cov), None
    for _ in range(iters):
        cut = quantile(mapped(windows, distance, mean, inv), support)
        if last is not None and abs(cut - last) <= 1e-9 * max(1.0, abs(last)):
            break

        def part(x: np.ndarray, mean: np.ndarray, inv: np.ndarray, cut: float) -> np.ndarray:
            own = x[distance(x, mean, inv) <= cut]
            one = np.concatenate([own, np.ones((len(own), 1))], 1)
            return one.T @ one

        s = summed(windows, part, mean, inv, cut).reshape(len(mean) + 1, -1)
        mean, last = s[-1, :-1] / s[-1, -1], cut
        inv = inverse(s[:-1, :-1] / s[-1, -1] - np.outer(mean, mean))
    return mapped(windows, distance, mean, inv)


@paneled
def poly_residual(windows: DataFrame, degree: int = 3) -> DataFrame:
    """Error of the last point against a polynomial through the points before it in the window."""
    m = width(windows)
    t = np.linspace(-1, 1, m)
    design = np.vander(t[:-1], degree + 1)
    weights = np.vander(t[-1:], degree + 1) @ np.linalg.pinv(design)
    return mapped(windows, lambda x, w: np.abs(x[:, -1] - x[:, :-1] @ w[0]), weights)


@paneled
def sequence_graph(windows: DataFrame, bins: int = 24) -> DataFrame:
    """Windows of mean 0 and deviation 1, on the plane of two components, become angles; rare steps from an angle to the next score high."""
    from pyspark.sql import Window

    from hierscan.functions.columns import normalise

    if isinstance(windows, Local):
        spread = windows.rows.std(1, keepdims=True)
        z = np.where(spread > 0, (windows.rows - windows.rows.mean(1, keepdims=True)) / np.where(spread > 0, spread, 1), 0) * 10_000
        flat = Local(windows.ids, np.sign(z) * np.floor(np.abs(z) + 0.5))
    else:
        flat = normalise(windows, "zscore")
    _, mean, cov = moments(flat)
    plane = np.linalg.eigh(cov)[1][:, -2:]
    angle = mapped(flat, lambda x, mean, plane, bins: np.floor((np.arctan2(*((x - mean) @ plane).T) + np.pi) / (2 * np.pi) * bins).clip(0, bins - 1), mean, plane, bins)
    if isinstance(windows, Local):
        before = np.concatenate([[-1.0], angle[:-1]])
        _, place, n = np.unique(np.stack([before, angle]), axis=1, return_inverse=True, return_counts=True)
        return 1.0 / n[place.ravel()]
    size = 65_536
    dealt = angle.withColumn("c", F.explode(F.array_distinct(F.array(F.floor(F.col("i") / size), F.floor((F.col("i") + 1) / size)))))
    step = dealt.withColumn("b", F.lag("s").over(Window.partitionBy("series_id", "c").orderBy("i"))).where(F.col("c") == F.floor(F.col("i") / size))
    step = step.withColumn("b", F.coalesce("b", F.lit(-1.0))).select("series_id", "i", "b", "s")
    counts = step.groupBy("series_id", "b", "s").agg(F.count("*").alias("n"))  # at most bins * (bins + 1) by series
    return step.join(counts, ["series_id", "b", "s"]).select("series_id", "i", (1.0 / F.col("n")).alias("s"))


# ---- forecasts and reconstructions: stand-ins with the same idea as the neural methods, not the same networks ----


def ridge(windows: DataFrame, features: Callable[[np.ndarray], np.ndarray], penalty: float = 1.0) -> tuple[np.ndarray, float, float]:
    """Weights that forecast a window's last point from features of the rest, with the scale by which values were divided."""
    _, mean, cov = moments(windows)
    centre, scale = float(mean.mean()), float(np.sqrt(np.trace(cov) / len(mean))) or 1.0

    def part(x: np.ndarray, centre: float, scale: float) -> np.ndarray:
        z = (x - centre) / scale
        f = np.concatenate([features(z[:, :-1]), z[:, -1:]], 1)
        return f.T @ f

    s = summed(windows, part, centre, scale)
    k = int(np.sqrt(len(s)))
    s = s.reshape(k, k)
    return np.linalg.solve(s[:-1, :-1] + penalty * np.eye(k - 1), s[:-1, -1]), centre, scale


def with_one(z: np.ndarray) -> np.ndarray:
    return np.concatenate([z, np.ones((len(z), 1))], 1)


@paneled
def linear_forecast(windows: DataFrame, penalty: float = 1.0) -> DataFrame:
    """Forecast error of an autoregression; stands in for the recurrent forecaster."""
    w, centre, scale = ridge(windows, with_one, penalty)
    return mapped(windows, lambda x, w, c, s: np.abs((x[:, -1] - c) / s - with_one((x[:, :-1] - c) / s) @ w), w, centre, scale)


@paneled
def conv_forecast(windows: DataFrame, filters: int = 16, width: int = 5, seed: int = 3, penalty: float = 1.0) -> DataFrame:
    """Forecast error of a ridge on random convolutions with a rectifier; stands in for the convolutional forecaster."""
    bank = np.random.default_rng(seed).normal(size=(width, filters))

    def features(z: np.ndarray) -> np.ndarray:
        k = min(width, z.shape[1])
        view = np.lib.stride_tricks.sliding_window_view(z, k, axis=1)
        return with_one(np.concatenate([np.maximum(0, view @ bank[:k]).mean(1), np.maximum(0, view[:, -1] @ bank[:k]), z], 1))

    w, centre, scale = ridge(windows, features, penalty)
    return mapped(windows, lambda x, w, c, s: np.abs((x[:, -1] - c) / s - features((x[:, :-1] - c) / s) @ w), w, centre, scale)


@paneled
def autoencoder(windows: DataFrame, hidden: int = 8, epochs: int = 60, seed: int = 3, rate: float = 0.05) -> DataFrame:
    """Reconstruction error of a network with one hidden layer, trained on a bounded sample on the driver."""
    _, mean, cov = moments(windows)
    scale = float(np.sqrt(np.trace(cov) / len(mean))) or 1.0
    x, rng = (sample(windows, 4096, seed) - mean) / scale, np.random.default_rng(seed)
    a, b = rng.normal(0, 0.3, (x.shape[1], hidden)), rng.normal(0, 0.3, (hidden, x.shape[1]))
    for _ in range(epochs):
        for at in range(0, len(x), 256):
            z = x[at : at + 256]
            h = np.tanh(z @ a)
            e = (h @ b - z) / len(z)
            ga, gb = z.T @ ((e @ b.T) * (1 - h * h)), h.T @ e
            a, b = a - rate * np.clip(ga, -1, 1), b - rate * np.clip(gb, -1, 1)
    return mapped(windows, lambda x, mean, scale, a, b: np.linalg.norm(np.tanh((x - mean) / scale @ a) @ b - (x - mean) / scale, axis=1), mean, scale, a, b)


@paneled
def ocsvm_rff(windows: DataFrame, nu: float = 0.1, features: int = 128, epochs: int = 20, seed: int = 3) -> DataFrame:
    """One-class boundary on random Fourier features, by stochastic gradients on a bounded sample."""
    _, mean, cov = moments(windows)
    scale = float(np.sqrt(np.trace(cov))) or 1.0
    rng = np.random.default_rng(seed)
    w, p = rng.normal(0, 1.0, (len(mean), features)), rng.uniform(0, 2 * np.pi, features)
    lift = lambda x, mean, scale, w, p: np.sqrt(2 / len(p)) * np.cos((x - mean) / scale @ w + p)
    z = lift(sample(windows, 4096, seed), mean, scale, w, p)
    v, rho = z.mean(0), 0.0
    for k in range(epochs):
        for at in range(0, len(z), 256):
            part = z[at : at + 256]
            out = part @ v < rho
            v = v - 0.1 / (1 + k) * (v - part[out].sum(0) / (nu * len(part)))
            rho = rho - 0.1 / (1 + k) * (-1 + out.mean() / nu) * -1
        rho = float(np.quantile(z @ v, nu))
    return mapped(windows, lambda x, mean, scale, w, p, v, rho: rho - lift(x, mean, scale, w, p) @ v, mean, scale, w, p, v, rho)


def random_score(windows: DataFrame, seed: int = 3) -> DataFrame:
    return windows.select("series_id", "i", (F.pmod(F.xxhash64("i", F.lit(seed)), F.lit(1_000_003)) / 1_000_003.0).alias("s"))


def spectral_residual(series: DataFrame, smooth: int = 3, average: int = 21, chunk: int = 16_384, halo: int = 1_024) -> DataFrame:
    """series_id, t, z: saliency of each point from the log spectrum less its moving mean, by chunks of the series that reach `halo` points into their neighbours."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        table = table.sort_by("t")
        own = pa.compute.equal(table.column("own"), table.column("c"))
        v = table.column("v").to_numpy()
        n = len(v)
        f = np.fft.fft(v)
        amplitude = np.maximum(np.abs(f), 1e-8)
        logs = np.log(amplitude)
        mean = np.convolve(np.pad(logs, (smooth // 2, smooth - 1 - smooth // 2), "wrap"), np.ones(smooth) / smooth, "valid")
        saliency = np.abs(np.fft.ifft(np.exp(logs - mean) * f / amplitude))
        past = np.cumsum(np.concatenate([np.zeros(1), saliency]))
        low = np.maximum(0, np.arange(n) - average)
        level = (past[np.arange(n)] - past[low]) / np.maximum(1, np.arange(n) - low)
        z = np.where(level > 0, (saliency - level) / np.maximum(level, 1e-12), 0.0)
        return pa.table({"series_id": table.column("series_id"), "t": table.column("t"), "z": z}).filter(own)

    places = F.array_distinct(F.transform(F.array(F.greatest(F.lit(0), F.col("t") - halo), F.col("t"), F.col("t") + halo), lambda t: F.floor(t / chunk)))
    cut = series.select("series_id", F.floor(F.col("t") / chunk).alias("own"), F.explode(places).alias("c"), "t", "v")
    return cut.groupBy("series_id", "c").applyInArrow(lambda k, t: run(k, t), "series_id string, t long, z double")


#: By name: function of windows and the window length.
METHODS = {
    "kmeans_windows": lambda w, m: kmeans_windows(w),
    "discord": lambda w, m: discord(w, m // 2),
    "sub_knn": lambda w, m: sub_knn(w),
    "weighted_cluster": lambda w, m: weighted_cluster(w),
    "sub_pca": lambda w, m: sub_pca(w),
    "sequence_graph": lambda w, m: sequence_graph(w),
    "poly_residual": lambda w, m: poly_residual(w),
    "mcd": lambda w, m: mcd(w),
    "cblof": lambda w, m: cblof(w),
    "ocsvm_rff": lambda w, m: ocsvm_rff(w),
    "autoencoder": lambda w, m: autoencoder(w),
    "conv_forecast": lambda w, m: conv_forecast(w),
    "linear_forecast": lambda w, m: linear_forecast(w),
    "random_score": lambda w, m: random_score(w),
}
