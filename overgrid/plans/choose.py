"""Which store answers a batch of queries with the least work, from counts that are known before."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Stats:
    """Objects, occupied cells, cells of the grid, classes (None if not built), whether the cube is stored."""

    objects: int
    occupied: int
    cells: int
    classes: int | None = None
    cube_stored: bool = False


def costs(stats: Stats, queries: int, kind: str) -> dict[str, int]:
    """Rows compared or read: ``cells`` reads one row a lookup from a stored cube (a plane reads them all),
    ``classes`` compares every class, ``scan`` every occupied cell or object."""
    build = 0 if stats.cube_stored else stats.cells
    out = {"cells": build + (stats.cells * queries if kind == "plane" else 2 * queries if kind == "subspace" else stats.occupied * queries)}
    if stats.classes is not None:
        out["classes"] = stats.classes * queries
    out["scan"] = min(stats.objects, stats.occupied) * queries * (stats.cells if kind == "plane" else 1)
    return out


def choose(stats: Stats, queries: int, kind: str) -> str:
    if kind not in ("plane", "subspace", "group"):
        raise ValueError(f"no kind {kind}")
    got = costs(stats, queries, kind)
    return min(got, key=got.get)


def explain(stats: Stats, queries: int, kind: str) -> str:
    got = costs(stats, queries, kind)
    return f"{choose(stats, queries, kind)}: " + ", ".join(f"{k} {v} rows" for k, v in sorted(got.items(), key=lambda x: x[1]))
