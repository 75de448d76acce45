"""Leg and box: slab clipping, a second test by separating axes, and the same in SQL."""

from __future__ import annotations

import numpy as np

Span = tuple[np.ndarray | float, np.ndarray | float]


def slab_hits(start: tuple[np.ndarray, ...], end: tuple[np.ndarray, ...], limits: tuple[Span, ...]) -> np.ndarray:
    """Whether closed straight legs meet closed boxes: the axes' allowed parameters and [0, 1] have a common point."""
    first, last = np.zeros(len(start[0])), np.ones(len(start[0]))
    for s, e, (lo, hi) in zip(start, end, limits, strict=True):
        s = s.astype(np.float64)
        d = e.astype(np.float64) - s
        still = d == 0
        step = np.where(still, 1.0, d)
        a, b = (lo - s) / step, (hi - s) / step
        inside = (s >= lo) & (s <= hi)
        first = np.maximum(first, np.where(still, np.where(inside, 0.0, 2.0), np.minimum(a, b)))
        last = np.minimum(last, np.where(still, np.where(inside, 1.0, -1.0), np.maximum(a, b)))
    return first <= last


def separating_hits(start: tuple[np.ndarray, ...], end: tuple[np.ndarray, ...], limits: tuple[Span, ...]) -> np.ndarray:
    """The same by separating axes: the box's normals and their cross products with the leg."""
    half = [(np.asarray(hi) - np.asarray(lo)) / 2 for lo, hi in limits]
    middle = [(s.astype(np.float64) + e.astype(np.float64)) / 2 - (np.asarray(hi) + np.asarray(lo)) / 2 for s, e, (lo, hi) in zip(start, end, limits, strict=True)]
    reach = [(e.astype(np.float64) - s.astype(np.float64)) / 2 for s, e in zip(start, end, strict=True)]
    hit = np.ones(len(start[0]), dtype=bool)
    for m, h, r in zip(middle, half, reach, strict=True):
        hit &= np.abs(m) <= h + np.abs(r)
    for i, j in ((1, 2), (2, 0), (0, 1)):
        hit &= np.abs(middle[i] * reach[j] - middle[j] * reach[i]) <= half[i] * np.abs(reach[j]) + half[j] * np.abs(reach[i])
    return hit


def slab_sql(box: dict[str, str], legs: dict[str, tuple[str, str]] | None = None) -> str:
    """The slab test as SQL text for both engines; ``box`` maps x_lo.. to expressions of doubles, ``legs`` axes to start and end."""
    legs = legs or {a: (f"{a}1", f"cast({a}2 as double)") for a in ("x", "y", "t")}
    first, last = ["cast(0 as double)"], ["cast(1 as double)"]
    for a, (s, e) in legs.items():
        s = f"cast({s} as double)"
        d, lo, hi = f"({e} - {s})", box[f"{a}_lo"], box[f"{a}_hi"]
        inside = f"{s} >= {lo} and {s} <= {hi}"
        p, q = f"({lo} - {s}) / nullif({d}, 0)", f"({hi} - {s}) / nullif({d}, 0)"
        first.append(f"case when {d} = 0 then (case when {inside} then cast(0 as double) else cast(2 as double) end) else least({p}, {q}) end")
        last.append(f"case when {d} = 0 then (case when {inside} then cast(1 as double) else cast(-1 as double) end) else greatest({p}, {q}) end")
    return f"(greatest({', '.join(first)}) <= least({', '.join(last)}))"
