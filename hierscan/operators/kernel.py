"""Array kernels that run inside a task: nearest neighbours in tiles, grouping, and a whole hierarchy of one series."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np

TILE = 1024


def squared(x: np.ndarray, r: np.ndarray) -> np.ndarray:
    """Squared distances between rows. Whole numbers that stay below 2**53 allow the matrix product, which is then exact."""
    top = max(float(np.abs(x).max(initial=0)), float(np.abs(r).max(initial=0)))
    if 4 * top * top * x.shape[1] < 2**53 and (x == np.rint(x)).all() and (r == np.rint(r)).all():
        return (x * x).sum(1)[:, None] + (r * r).sum(1)[None] - 2 * (x @ r.T)
    out = np.zeros((len(x), len(r)))
    for k in range(x.shape[1]):
        d = x[:, k, None] - r[None, :, k]
        out += d * d
    return out


def nearest(x: np.ndarray, x_ids: np.ndarray, r: np.ndarray, r_ids: np.ndarray, exclusion: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """For each x: nearest reference and distance, itself allowed; nearest other and distance, references within the exclusion left out.

    Equal distances go to the smaller id; r_ids ascend. Without another reference its id is -1 and its distance infinite.
    """
    n = len(x)
    ref, d, other, e = np.full(n, -1, np.int64), np.full(n, np.inf), np.full(n, -1, np.int64), np.full(n, np.inf)
    for a in range(0, n, TILE):
        rows = slice(a, min(n, a + TILE))
        for b in range(0, len(r), 4 * TILE):
            ids = r_ids[b : b + 4 * TILE]
            s = squared(x[rows], r[b : b + 4 * TILE])
            for out_id, out_d, t in ((ref, d, s), (other, e, np.where(np.abs(x_ids[rows, None] - ids[None]) <= exclusion, np.inf, s))):
                k = t.argmin(1)
                best = t[np.arange(len(t)), k]
                closer = best < out_d[rows]
                out_id[rows] = np.where(closer, ids[k], out_id[rows])
                out_d[rows] = np.where(closer, best, out_d[rows])
    return ref, np.sqrt(d), other, np.sqrt(e)


@dataclass
class Lists:
    """References dealt into lists by their nearest pivot: rows in order of (list, id), and where each list begins."""

    pivots: np.ndarray
    ids: np.ndarray
    rows: np.ndarray
    begins: np.ndarray


def pivots_of(ids: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """About sqrt(n) rows by a hash of their ids, so reruns agree."""
    order = np.argsort((ids.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15), kind="stable")
    return rows[order[: max(1, round(len(ids) ** 0.5))]]


def nearest_pivot(rows: np.ndarray, pivots: np.ndarray) -> np.ndarray:
    return np.concatenate([squared(rows[a : a + TILE], pivots).argmin(1) for a in range(0, len(rows), TILE)]) if len(rows) else np.zeros(0, np.int64)


def lists_of(ids: np.ndarray, rows: np.ndarray, pivots: np.ndarray | None = None, own: np.ndarray | None = None) -> Lists:
    pivots = pivots_of(ids, rows) if pivots is None else pivots
    own = nearest_pivot(rows, pivots) if own is None else own
    order = np.lexsort((ids, own))
    return Lists(pivots, ids[order], rows[order], np.searchsorted(own[order], np.arange(len(pivots) + 1)))


def probed(x: np.ndarray, x_ids: np.ndarray, lists: Lists, probes: int, exclusion: int = 0) -> tuple[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray], int]:
    """What nearest gives, from the references in the lists of the `probes` nearest pivots, and the number of distances. What finds no other reference is compared with all."""
    n, none = len(x), np.iinfo(np.int64).max
    ref, d, other, e = np.full(n, none), np.full(n, np.inf), np.full(n, none), np.full(n, np.inf)
    k = len(lists.pivots)
    near = squared(x, lists.pivots)
    asked = np.argpartition(near, min(probes, k) - 1, axis=1)[:, : min(probes, k)]
    pairs = n * k
    order = np.argsort(asked, axis=None, kind="stable")
    which, rows = asked.ravel()[order], order // asked.shape[1]
    cuts = np.searchsorted(which, np.arange(k + 1))
    for c in range(k):
        a, b = lists.begins[c], lists.begins[c + 1]
        at = rows[cuts[c] : cuts[c + 1]]
        if a == b or not len(at):
            continue
        ids = lists.ids[a:b]
        for p in range(0, len(at), 4 * TILE):
            q = at[p : p + 4 * TILE]
            s = squared(x[q], lists.rows[a:b])
            pairs += s.size
            for out_id, out_d, away in ((ref, d, False), (other, e, True)):
                if away:
                    s[np.abs(x_ids[q, None] - ids[None]) <= exclusion] = np.inf
                j = s.argmin(1)
                best = s[np.arange(len(q)), j]
                closer = (best < out_d[q]) | (best == out_d[q]) & (ids[j] < out_id[q]) & np.isfinite(best)
                out_id[q], out_d[q] = np.where(closer, ids[j], out_id[q]), np.where(closer, best, out_d[q])
    alone = np.flatnonzero(other == none)
    ref[ref == none], other[other == none], d, e = -1, -1, np.sqrt(d), np.sqrt(e)
    if len(alone) and len(lists.ids):
        by_id = np.argsort(lists.ids)
        for out, found in zip((ref, d, other, e), nearest(x[alone], x_ids[alone], lists.rows[by_id], lists.ids[by_id], exclusion)):
            out[alone] = found
        pairs += len(alone) * len(lists.ids)
    return (ref, d, other, e), pairs


def group(ids: np.ndarray, nn: np.ndarray, tie: str = "printed") -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """In-degrees, pointers and roots (as ids) from each member's nearest other; ids ascend."""
    at = np.searchsorted(ids, nn)
    k = np.bincount(at, minlength=len(ids))
    mine, theirs, here = k, k[at], np.arange(len(ids))
    if tie == "mutual":
        even = np.where((at[at] == here) & (here < at), here, at)
    else:
        even = np.minimum(here, at)
    to = np.where(theirs > mine, at, np.where(theirs < mine, here, even))
    root = to
    while not (root == (jumped := root[root])).all():
        root = jumped
    return k, ids[to], ids[root]


def choose(ids: np.ndarray, x: np.ndarray, root: np.ndarray, k: np.ndarray, rule: str = "root") -> np.ndarray:
    """One member of each group, ascending: its root, its member of least summed distance, or its member of highest in-degree."""
    if rule == "root":
        return np.unique(root)
    out = []
    for u in np.unique(root):
        own = np.flatnonzero(root == u)
        if rule == "max_indegree":
            out.append(ids[own[np.argmax(k[own])]])
        else:
            out.append(ids[own[np.argmin(np.sqrt(squared(x[own], x[own])).sum(1))]])
    return np.sort(np.array(out, np.int64))


@dataclass
class Level:
    members: np.ndarray
    nn: np.ndarray
    d: np.ndarray
    k: np.ndarray
    to: np.ndarray
    root: np.ndarray


def most_levels(n: int) -> int:
    return 4 * max(1, math.ceil(math.log2(max(2, n))))


def hierarchy(x: np.ndarray, ids: np.ndarray, k_target: int = 1, include_l0: bool = True, tie: str = "printed", select: str = "root", max_levels: int | None = None, start: np.ndarray | None = None, exclusion: int = 0, probes: int = 0) -> tuple[list[Level], list[tuple[int, np.ndarray, np.ndarray]], str]:
    """The levels, the scores (level, q, nearest reference) of all windows, and why it stopped.

    start: ids of the references to begin with, if the first levels were done elsewhere; there is no level 0 then.
    probes: 0 for exact neighbours, else lists that each window looks into.
    """
    if k_target < 1:
        raise ValueError("k_target is at least 1")
    levels, scores = [], []
    members = ids if start is None else start
    limit, why = max_levels or most_levels(len(ids)), "target"
    place = {int(v): k for k, v in enumerate(ids)}
    rows = np.arange(len(ids)) if start is None else np.array([place[int(v)] for v in start], np.int64)
    if start is None and len(ids) == 1 and include_l0:
        scores.append((0, np.zeros(1), ids.copy()))
    level, again = 0, None
    while len(members) > k_target:
        if level >= limit:
            why = "max_levels"
            break
        near = (lambda q, q_ids: probed(q, q_ids, lists_of(members, x[rows]), probes, exclusion)[0]) if probes and len(members) >= 64 else (lambda q, q_ids: nearest(q, q_ids, x[rows], members, exclusion))  # noqa: B023
        if level and probes:  # one search gave the scores and the next grouping
            nn, d = again[2][rows], again[3][rows]
        else:
            _, _, nn, d = near(x[rows], members)
        if (nn < 0).any():
            why = "no neighbour"
            break
        if level == 0 and include_l0 and start is None:
            scores.append((0, d, nn))
        k, to, root = group(members, nn, tie)
        levels.append(Level(members, nn, d, k, to, root))
        members = choose(members, x[rows], root, k, select)
        rows = np.searchsorted(ids, members)
        level += 1
        if probes:
            again = probed(x, ids, lists_of(members, x[rows]), probes, exclusion)[0] if len(members) >= 64 else nearest(x, ids, x[rows], members, exclusion)
            ref, q = again[:2]
        else:
            ref, q, _, _ = nearest(x, ids, x[rows], members)
        scores.append((level, q, ref))
    return levels, scores, why
