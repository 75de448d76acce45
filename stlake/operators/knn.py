"""Nearest movers to a place within a time window, by growing boxes (an extension of the box query)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stlake.model import Box, GridSpec
from stlake.operators.rangeq import prefilter, refine


def _squared(x: float, y: float) -> Column:
    """Squared distance of a place to a leg's trace in the plane."""
    dx, dy = F.col("x2") - F.col("x1"), F.col("y2") - F.col("y1")
    size = dx * dx + dy * dy
    at = ((x - F.col("x1")) * dx + (y - F.col("y1")) * dy) / F.nullif(size, F.lit(0.0))
    at = F.greatest(F.lit(0.0), F.least(F.lit(1.0), F.coalesce(at, F.lit(0.0))))
    ex, ey = F.col("x1") + at * dx - x, F.col("y1") + at * dy - y
    return ex * ex + ey * ey


def nearest_movers(df: DataFrame, grid: GridSpec, x: float, y: float, t_lo: float, t_hi: float, k: int, start: float = 0.05, rounds: int = 20) -> DataFrame:
    """mover, rank, squared distance of the k movers nearest to (x, y) among legs that meet the time window.

    Each round asks for a square of half-width r; the k-th distance is final once it is at most r, since
    whatever is nearer lies in the square. Then r doubles, and at last the whole plane is asked. Ties by mover.
    """
    wide = max(grid.x_hi - grid.x_lo, grid.y_hi - grid.y_lo) or 1.0
    r = wide * start
    for n in range(rounds + 1):
        if n == rounds or r > 2 * wide + abs(x) + abs(y):
            box = Box(float("-inf"), float("inf"), float("-inf"), float("inf"), t_lo, t_hi)
            found = prefilter(df, box, axes=("t",))
            legs = refine(found, Box(-1e300, 1e300, -1e300, 1e300, t_lo, t_hi), "packed")
        else:
            box = Box(x - r, x + r, y - r, y + r, t_lo, t_hi)
            legs = refine(prefilter(df, box), Box(-1e300, 1e300, -1e300, 1e300, t_lo, t_hi), "packed")
        best = legs.groupBy("mover").agg(F.min(_squared(x, y)).alias("d2")).orderBy("d2", "mover").limit(k).collect()
        if n == rounds or r > 2 * wide + abs(x) + abs(y) or (len(best) == k and best[-1]["d2"] <= r * r):
            rows = [(b["mover"], i + 1, b["d2"]) for i, b in enumerate(best)]
            return df.sparkSession.createDataFrame(rows, "mover string, rank long, d2 double")
        r *= 2
    raise AssertionError("unreachable")
