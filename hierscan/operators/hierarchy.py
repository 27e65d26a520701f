"""Hierarchies: in one task per series, or level by level over the cluster with a local finish.

Both give level scores (series_id, level, i, q, ref) and members (series_id, level, i, nn, d, k, to, p), the windows that
took part in the grouping of a level.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hierscan.operators import grouping
from hierscan.operators.graph import by_graph
from hierscan.operators.kernel import choose, group, most_levels, nearest
from hierscan.operators.kernel import hierarchy as local_hierarchy
from hierscan.operators.nearest import PROBES, STRATEGIES, local_refs, rows_of
from hierscan.plans.lineage import settle
from hierscan.plans.nearest import APPROXIMATE, LOCAL_WINDOWS, plan

SCORES = "series_id string, level int, i long, q double, ref long"
MEMBERS = "series_id string, level int, i long, nn long, d double, k long, to long, p long"


@dataclass
class Hierarchy:
    scores: DataFrame
    members: DataFrame
    stats: dict = field(default_factory=dict)


def per_series(windows: DataFrame, k_target: int = 1, include_l0: bool = True, tie: str = "printed", select: str = "root", max_levels: int | None = None, exclusion: int = 0, probes: int = 0) -> Hierarchy:
    """Each series whole in one task: for series of at most LOCAL_WINDOWS windows. A task takes its series one after the other from a sorted stream. probes: 0 for exact neighbours, else the lists that a window looks into."""
    types = {"series_id": pa.string(), "level": pa.int32(), "i": pa.int64(), "q": pa.float64(), "ref": pa.int64(), "nn": pa.int64(), "d": pa.float64(), "k": pa.int64(), "to": pa.int64(), "p": pa.int64()}

    def one(key: str | None, parts: list[pa.RecordBatch]) -> pa.Table:
        ids, x = np.concatenate([p.column(1).to_numpy() for p in parts]), np.concatenate([rows_of(p) for p in parts])
        levels, scores, _ = local_hierarchy(x, ids, k_target, include_l0, tie, select, max_levels, None, exclusion, probes)
        found = [{"level": np.full(len(ids), level, np.int32), "i": ids, "q": q, "ref": ref} for level, q, ref in scores]
        found += [{"level": np.full(len(v.members), level, np.int32), "i": v.members, "nn": v.nn, "d": v.d, "k": v.k, "to": v.to, "p": v.root} for level, v in enumerate(levels)]
        tables = []
        for f in found:
            n = len(f["i"])
            tables.append(pa.table([pa.array([key] * n, pa.string()) if c == "series_id" else pa.array(f[c], t) if c in f else pa.nulls(n, t) for c, t in types.items()], names=list(types)))
        return pa.concat_tables(tables) if tables else pa.schema(list(types.items())).empty_table()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held, out = None, [], []
        for batch in batches:
            if not batch.num_rows:
                continue
            names = np.array(batch.column(0).to_pylist(), object)
            edges = [0, *(np.flatnonzero(names[1:] != names[:-1]) + 1).tolist(), batch.num_rows]
            for start, stop in zip(edges, edges[1:]):
                if held and names[start] != key:
                    out.append(one(key, held))
                    held = []
                    if sum(t.num_rows for t in out) > 50_000:
                        yield from pa.concat_tables(out).combine_chunks().to_batches()
                        out = []
                key = names[start]
                held.append(batch.slice(start, stop - start))
        if held:
            out.append(one(key, held))
        if out:
            yield from pa.concat_tables(out).combine_chunks().to_batches()

    schema = "series_id string, level int, i long, q double, ref long, nn long, d double, k long, to long, p long"
    dealt = windows.select("series_id", "i", "x").repartition("series_id").sortWithinPartitions("series_id", "i")
    both = settle(dealt.mapInArrow(run, schema))
    return Hierarchy(both.where("q IS NOT NULL").select("series_id", "level", "i", "q", "ref"), both.where("nn IS NOT NULL").select("series_id", "level", "i", "nn", "d", "k", "to", "p"), {"strategy": "local", "exact": not probes})


def level_by_level(windows: DataFrame, nn: str = "auto", k_target: int = 1, include_l0: bool = True, tie: str = "printed", select: str = "root", max_levels: int | None = None, exclusion: int = 0, local: int = LOCAL_WINDOWS) -> Hierarchy:
    """One series over the cluster. Every level has one nearest-window join, which gives the scores and, for the survivors, the next grouping.

    When a level is small enough, the driver groups the rest of the hierarchy, and one last pass scores all windows
    against all remaining levels: these are nested, so each distance is evaluated once.
    """
    windows = windows.select("series_id", "i", "x")  # slices of settled chunks, cut anew where they are needed
    meter = windows.sparkSession.sparkContext.accumulator(0)
    n = windows.count()
    m = len(windows.first()["x"]) if n else 0
    stats = {"windows": n, "levels": [n], "strategies": [], "seconds": [], "pairs": 0, "approx_levels": 0, "stopped": "target"}
    limit, level, refs, size = max_levels or most_levels(n), 0, windows, n
    scores, members = [], []
    ask = windows
    while size > k_target and (size > local or level == 0):
        if level >= limit:
            stats["stopped"] = "max_levels"
            break
        began = time.time()
        s = plan(n, size, m, nn, 0)
        before = meter.value
        stats["strategies"].append(s.name)
        stats["approx_levels"] += not s.exact
        near = settle({**STRATEGIES, "graph": by_graph}[s.name](ask, refs, exclusion, meter=meter))
        if level == 0:
            if include_l0:
                scores.append(near.select("series_id", F.lit(0).alias("level"), "i", F.col("d").alias("q"), F.col("nn").alias("ref")))
        else:
            scores.append(near.select("series_id", F.lit(level).alias("level"), "i", "q", "ref"))
        edges = near.where("nn IS NOT NULL").join(refs.select("series_id", "i"), ["series_id", "i"], "left_semi").select("series_id", "i", "nn", "d") if level else near.select("series_id", "i", "nn", "d")
        edges = settle(edges)
        degrees = settle(grouping.in_degree(edges))
        pointers = grouping.pointer_rule(edges, degrees, tie)
        parents = grouping.resolve_roots(pointers)
        members.append(edges.join(degrees, ["series_id", "i"]).join(pointers, ["series_id", "i"]).join(parents, ["series_id", "i"]).select("series_id", F.lit(level).alias("level"), "i", "nn", "d", "k", "to", "p"))
        refs = settle(refs.join(grouping.select_refs(parents, refs, degrees, select), ["series_id", "i"], "left_semi"))
        size, level = refs.count(), level + 1
        stats.setdefault("level_pairs", []).append(meter.value - before)
        stats["levels"].append(size)
        stats["seconds"].append(time.time() - began)
    began = time.time()
    if size and level and stats["stopped"] == "target":
        tail = finish(windows, refs, level, k_target, tie, select, limit, exclusion, stats)
        scores.append(tail.scores)
        if tail.members is not None:
            members.append(tail.members)
    stats["seconds"].append(time.time() - began)
    stats["pairs"] += meter.value  # of the levels that were joined; the last pass adds its own
    stats["exact"] = not stats["approx_levels"]
    union = lambda parts, schema: _union(parts) if parts else windows.sparkSession.createDataFrame([], schema)
    return Hierarchy(union(scores, SCORES), union(members, MEMBERS), stats)


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def finish(windows: DataFrame, refs: DataFrame, level: int, k_target: int, tie: str, select: str, limit: int, exclusion: int, stats: dict) -> Hierarchy:
    """Groups all further levels of a few references, then scores all windows against each of them in one pass."""
    ids, x = local_refs(refs)
    series = refs.first()["series_id"]
    highest, current, rows, found = np.full(len(ids), level, np.int64), ids, np.arange(len(ids)), []
    at = level
    while len(current) > k_target and at < limit:
        _, _, nn, d = nearest(x[rows], current, x[rows], current, exclusion)
        if (nn < 0).any():
            break
        k, to, root = group(current, nn, tie)
        found.append(pa.table({"level": np.full(len(current), at, np.int32), "i": current, "nn": nn, "d": d, "k": k, "to": to, "p": root}))
        current = choose(current, x[rows], root, k, select)
        rows = np.searchsorted(ids, current)
        at += 1
        highest[rows] = at
        stats["levels"].append(len(current))
    if len(current) > k_target:
        stats["stopped"] = "max_levels" if at >= limit else "no neighbour"
    order = np.argsort(-highest, kind="stable")
    shared = windows.sparkSession.sparkContext.broadcast((ids[order], x[order], highest[order]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        r_ids, r, top = shared.value
        bands = [np.flatnonzero(top == v) for v in range(at, level - 1, -1)]
        for batch in batches:
            if not batch.num_rows:
                continue
            own, w = batch.column(1).to_numpy(), rows_of(batch)
            best, who = np.full(len(own), np.inf), np.full(len(own), -1, np.int64)
            for v, band in zip(range(at, level - 1, -1), bands):
                if len(band):
                    by_id = band[np.argsort(r_ids[band])]
                    ref, q, _, _ = nearest(w, own, r[by_id], r_ids[by_id])
                    closer = (q < best) | (q == best) & (ref < who)
                    best, who = np.where(closer, q, best), np.where(closer, ref, who)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.full(len(own), v, np.int32)), batch.column(1), pa.array(best), pa.array(who)], names=["series_id", "level", "i", "q", "ref"])

    stats["pairs"] += stats["windows"] * len(ids)
    members = None
    if found:
        table = pa.concat_tables(found)
        table = table.add_column(0, "series_id", pa.array([series] * table.num_rows, pa.string()))
        members = windows.sparkSession.createDataFrame(table).select(*(F.col(c.split()[0]).cast(c.split()[1]) for c in MEMBERS.split(", ")))
    return Hierarchy(windows.mapInArrow(run, SCORES), members)


def build(windows: DataFrame, nn: str = "auto", local: int = LOCAL_WINDOWS, **options) -> Hierarchy:
    """Small series whole in a task each, large ones one after the other level by level. nn: auto or exact; approx or one of its forms; broadcast, blocks or join by name.

    Small series of the approximate forms look into lists within their task. A form asked for by name takes a single series over the cluster whatever its size.
    """
    sizes = windows.groupBy("series_id").agg(F.count("*").alias("n"))
    one_form = nn in ("broadcast", "blocks", "join", "pivot", "lsh", "graph", "exact")
    large = [r[0] for r in sizes.where((F.col("n") > local) & F.col("series_id").isNotNull()).select("series_id").collect()]
    if one_form and not large and sizes.limit(2).count() == 1:
        return level_by_level(windows, nn, local=local, **options)
    inside = {**options, "probes": PROBES if nn in APPROXIMATE else 0}
    if not large:
        return per_series(windows, **inside)
    small = windows.where(~F.coalesce(F.col("series_id").isin(large), F.lit(False)))
    one_by_one = {x: level_by_level(windows.where(F.col("series_id") == x), nn, local=local, **options) for x in large}
    if len(large) == 1 and small.isEmpty():
        return one_by_one[large[0]]
    parts = [per_series(small, **inside), *one_by_one.values()]
    return Hierarchy(_union([p.scores for p in parts]), _union([p.members for p in parts]), {"strategy": "mixed", "large": {x: p.stats for x, p in one_by_one.items()}})
