"""Uniform space-time grid: domain fit, cells, and what each precision would cost."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from stlake.model import GridSpec


def extents(fixes: DataFrame) -> DataFrame:
    """The six extents of a feed in one row."""
    return fixes.agg(*[f(c).alias(f"{a}_{s}") for a, c in (("x", "x"), ("y", "y"), ("t", "t_us")) for s, f in (("lo", F.min), ("hi", F.max))])


def fit_domain(fixes: DataFrame, bits: int) -> GridSpec:
    """Grid over the extents; six numbers come to the driver."""
    row = extents(fixes).collect()[0]
    if row["x_lo"] is None:
        return GridSpec(0.0, 0.0, 0.0, 0.0, 0, 0, bits)
    return GridSpec(**row.asDict(), bits=bits)


def _space(value: Column, lo: float, hi: float, bits: int) -> Column:
    if lo == hi:
        return F.lit(0)
    n = 1 << bits
    return F.greatest(F.lit(0), F.least(F.lit(n - 1), F.floor((value - lo) / (hi - lo) * n))).cast("int")


def _time(value: Column, lo: int, hi: int, bits: int) -> Column:
    if lo == hi:
        return F.lit(0)
    n = 1 << bits
    # clamp before scaling, so that times outside a given domain cannot overflow
    inside = F.greatest(F.lit(lo), F.least(F.lit(hi), value)) - F.lit(lo)
    return F.least(F.lit(n - 1), F.call_function("div", inside * F.lit(n), F.lit(hi - lo))).cast("int")


def cell(x: Column, y: Column, t: Column, g: GridSpec) -> list[Column]:
    """Half-open cells, the last one closed; values outside the domain belong to border cells."""
    bx, by, bt = g.of_axes
    return [_space(x, g.x_lo, g.x_hi, bx).alias("cx"), _space(y, g.y_lo, g.y_hi, by).alias("cy"), _time(t, g.t_lo, g.t_hi, bt).alias("ct")]


def cell_arrays(x: np.ndarray, y: np.ndarray, t: np.ndarray, g: GridSpec) -> list[np.ndarray]:
    """The same of column batches, by the same operations in the same order."""
    (*plane, bt), out = g.of_axes, []
    for v, lo, hi, b in ((x, g.x_lo, g.x_hi, plane[0]), (y, g.y_lo, g.y_hi, plane[1])):
        n = 1 << b
        out.append(np.zeros(len(v)) if lo == hi else np.clip(np.floor((v - lo) / (hi - lo) * n), 0, n - 1))
    n, inside = 1 << bt, np.clip(t, g.t_lo, g.t_hi) - g.t_lo
    out.append(np.zeros(len(t)) if g.t_lo == g.t_hi else np.minimum(n - 1, inside * n // (g.t_hi - g.t_lo)))
    return out


def with_cell(fixes: DataFrame, g: GridSpec) -> DataFrame:
    return fixes.select("*", *cell(F.col("x"), F.col("y"), F.col("t_us"), g))


def cell_counts(fixes: DataFrame, g: GridSpec) -> DataFrame:
    """Fixes of each occupied cell."""
    return with_cell(fixes, g).groupBy("cx", "cy", "ct").agg(F.count(F.lit(1)).alias("n"))


def advise_bits(fixes: DataFrame, g: GridSpec, candidates: list[int]) -> DataFrame:
    """bits, pieces, carried fixes and fixes for each precision, from one pass.

    ``g`` has the finest precision; a coarser cell is the finest one's index shifted right.
    """
    w = Window.partitionBy("mover").orderBy("t_us", "fix_no")
    df = with_cell(fixes, g).select("mover", *[c for a in ("cx", "cy", "ct") for c in (F.col(a), F.lag(a).over(w).alias(f"p{a}"))])
    counts = [F.count(F.lit(1)).alias("fixes"), F.count_if(F.col("pcx").isNull()).alias("movers")]
    for b in candidates:
        differs = F.lit(False)
        for a in ("cx", "cy", "ct"):
            differs = differs | (F.shiftright(a, g.bits - b) != F.shiftright(f"p{a}", g.bits - b))
        counts.append(F.count_if(F.col("pcx").isNull() | differs).alias(f"b{b}"))
    row = df.agg(*counts)
    found = F.explode(F.array(*[F.struct(F.lit(b).alias("bits"), F.col(f"b{b}").alias("pieces")) for b in candidates])).alias("r")
    return row.select("fixes", "movers", found).select("r.bits", "r.pieces", (F.col("r.pieces") - F.col("movers")).alias("carried"), "fixes")
