"""The choice of a nearest-window strategy from the sizes of both sides."""

from __future__ import annotations

from dataclasses import dataclass

#: Windows of a series that one task finishes by itself; bytes of references that are broadcast.
LOCAL_WINDOWS, BROADCAST_BYTES = 20_000, 256 << 20


@dataclass(frozen=True)
class Strategy:
    name: str
    exact: bool
    why: str


APPROXIMATE = ("approx", "pivot", "lsh", "graph")


def plan(n: int, refs: int, m: int, nn: str = "auto", local: int = LOCAL_WINDOWS) -> Strategy:
    """Strategy for n windows of width m against refs references. Only those asked for by name are approximate: "auto" and "exact" are exact at any size."""
    fits = refs * m * 8 <= BROADCAST_BYTES
    if nn in APPROXIMATE:
        return Strategy("pivot" if nn == "approx" else nn, False, "asked for")
    if nn in ("broadcast", "blocks", "join"):
        return Strategy(nn, True, "asked for")
    if nn == "auto" and n <= local:
        return Strategy("local", True, "a task finishes the whole series")
    return Strategy("broadcast" if fits else "blocks", True, "references fit into a broadcast" if fits else "references are too large to broadcast")
