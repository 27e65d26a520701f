"""Approximate neighbours by navigable graphs, one for each shard of the references.

A graph is built in batches that double: a batch searches the graph so far and links to what it finds. A search starts from
the nearest of about sqrt(n) entry nodes and keeps a beam of the best nodes seen, for many queries at once. Everything is
fixed by the order of ids' hashes, so reruns agree.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hierscan.operators.kernel import squared
from hierscan.operators.nearest import FOUND, completed, found, merged, rows_of, sizes_of, with_sizes
from hierscan.plans.lineage import settle

#: Links of a node, beam of a search, references of a shard, windows that search a shard in one task, queries at once.
LINKS, BEAM, SHARD, QUERIES, BATCH = 16, 64, 50_000, 50_000, 512


def search(x: np.ndarray, rows: np.ndarray, links: np.ndarray, entries: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
    """Nodes and squared distances of the beam of each query, nearest first; -1 fills up."""
    b = len(x)
    d0 = squared(x, rows[entries])
    k = min(8, len(entries))
    first = np.argsort(d0, axis=1, kind="stable")[:, :k]
    node, dist = np.full((b, beam), -1, np.int64), np.full((b, beam), np.inf)
    node[:, :k], dist[:, :k] = entries[first], np.take_along_axis(d0, first, 1)
    open_ = np.zeros((b, beam), bool)
    open_[:, :k] = True
    live = np.arange(b)
    while len(live):
        best = np.where(open_[live], dist[live], np.inf).argmin(1)
        go = open_[live, best]
        live, best = live[go], best[go]
        if not len(live):
            break
        open_[live, best] = False
        near = links[node[live, best]]
        diff = rows[np.maximum(near, 0)] - x[live, None]
        d = np.where(near >= 0, np.einsum("bkm,bkm->bk", diff, diff), np.inf)
        d[(near[:, :, None] == node[live][:, None]).any(2)] = np.inf
        all_n, all_d = np.concatenate([node[live], near], 1), np.concatenate([dist[live], d], 1)
        all_o = np.concatenate([open_[live], np.isfinite(d)], 1)
        order = np.argsort(all_d, axis=1, kind="stable")[:, :beam]
        node[live], dist[live] = np.take_along_axis(all_n, order, 1), np.take_along_axis(all_d, order, 1)
        open_[live] = np.take_along_axis(all_o, order, 1) & np.isfinite(dist[live])
    node[~np.isfinite(dist)] = -1
    return node, dist


def linked(rows: np.ndarray, per_node: int = LINKS, beam: int = BEAM) -> tuple[np.ndarray, np.ndarray]:
    """Links (n by 2 per_node, -1 fills up) and entry nodes of a graph over rows, taken in their order."""
    n, most = len(rows), 2 * per_node
    links = np.full((n, most), -1, np.int64)
    entries = np.arange(max(1, min(n, round(n**0.5))))
    done = min(n, max(64, len(entries)))
    spread = np.r_[np.arange(per_node - per_node // 3), np.linspace(per_node, beam - 1, per_node // 3).astype(int)]  # some farther ones keep clusters joined
    own = squared(rows[:done], rows[:done])
    np.fill_diagonal(own, np.inf)
    close = np.argsort(own, axis=1, kind="stable")[:, : min(per_node, done - 1)]
    links[:done, : close.shape[1]] = close
    while done < n:
        end = min(n, 2 * done)
        for a in range(done, end, BATCH):
            new = np.arange(a, min(end, a + BATCH))
            node, _ = search(rows[new], rows, links, entries[entries < done], beam)
            links[new, :per_node] = node[:, spread]
        old = links[done:end, :per_node]
        src, dst = np.repeat(np.arange(done, end), per_node), old.ravel()
        src, dst = src[dst >= 0], dst[dst >= 0]
        order = np.argsort(dst, kind="stable")
        dst, src = dst[order], src[order]
        for start, stop in zip(np.flatnonzero(np.r_[True, dst[1:] != dst[:-1]]), np.flatnonzero(np.r_[dst[1:] != dst[:-1], True]) + 1):
            node = dst[start]
            back = np.concatenate([links[node][links[node] >= 0], src[start:stop]])
            ranked = back[np.argsort(squared(rows[node][None], rows[back])[0], kind="stable")]
            keep = ranked if len(ranked) <= most else ranked[np.r_[np.arange(most - per_node // 2), np.linspace(most - per_node // 2, len(ranked) - 1, per_node // 2).astype(int)]]
            links[node] = -1
            links[node, : len(keep)] = keep
        done = end
    return links, entries


def by_graph(windows: DataFrame, refs: DataFrame, exclusion: int = 0, shard: int = SHARD, per_node: int = LINKS, beam: int = BEAM, meter=None) -> DataFrame:
    """Nearest references through one graph per shard of a series; every window searches all shards of its series and the best results are kept. Windows that find no other reference are compared with all."""
    sizes = sizes_of(windows, refs)
    shards, parts = F.ceil(F.col("r") / shard).cast("long"), F.ceil(F.col("n") / QUERIES).cast("long")
    upto = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), n - 1))
    own = with_sizes(refs.select("series_id", "i", "x"), sizes).select("series_id", F.pmod(F.xxhash64("i", F.lit(5)), shards).alias("shard"), F.col("i").alias("j"), F.col("x").alias("y"))

    def build(key: tuple, table: pa.Table) -> pa.Table:
        ids, rows = table.column("j").to_numpy(), rows_of(table, "y")
        order = np.argsort(ids * np.int64(-7046029254386353131), kind="stable")
        links, entries = linked(rows[order], per_node, beam)
        return pa.table({"series_id": pa.array([key[0].as_py()], pa.string()), "shard": [key[1].as_py()], "ids": [ids[order].tobytes()], "rows": [np.ascontiguousarray(rows[order]).tobytes()], "links": [links.tobytes()], "entries": [entries.tobytes()]})

    graphs = settle(own.groupBy("series_id", "shard").applyInArrow(build, "series_id string, shard long, ids binary, rows binary, links binary, entries binary"))
    graphs = with_sizes(graphs, sizes).withColumn("part", upto(parts)).drop("n", "r")
    asked = with_sizes(windows.select("series_id", "i", "x"), sizes).select("series_id", "i", "x", F.pmod(F.xxhash64("i"), parts).alias("part"), upto(shards).alias("shard"))

    def look(left: pa.Table, right: pa.Table) -> pa.Table:
        out = []
        if left.num_rows and right.num_rows:
            g = {c: right.column(c)[0].as_py() for c in ("ids", "rows", "links", "entries")}
            ids = np.frombuffer(g["ids"], np.int64)
            rows, links = np.frombuffer(g["rows"]).reshape(len(ids), -1), np.frombuffer(g["links"], np.int64).reshape(len(ids), -1)
            for batch in left.to_batches(BATCH):
                q_ids = batch.column("i").to_numpy()
                node, dist = search(rows_of(batch), rows, links, np.frombuffer(g["entries"], np.int64), beam)
                name = np.where(node >= 0, ids[np.maximum(node, 0)], np.iinfo(np.int64).max)
                other = np.where(np.abs(name - q_ids[:, None]) <= exclusion, np.inf, dist)
                best = []
                for d in (dist, other):
                    low = d.min(1)
                    j = np.where(d == low[:, None], name, np.iinfo(np.int64).max).min(1)
                    best += [np.where(np.isfinite(low), j, -1), np.sqrt(low)]
                out.append(found(batch.column("series_id"), q_ids, *best))
        return pa.Table.from_batches(out, schema=None if out else found(pa.array([], pa.string()), *(np.zeros(0, t) for t in (np.int64, np.int64, float, np.int64, float))).schema)

    best = settle(merged(asked.groupBy("series_id", "shard", "part").cogroup(graphs.groupBy("series_id", "shard", "part")).applyInArrow(look, FOUND)))
    return completed(best, windows, refs, exclusion, meter)
