"""Box workloads and result-size classes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from stlake.model import Box, GridSpec

#: Multiplier, shift and modulus of each axis: a portable stand-in for random places.
STRIDES = {"x": (7919, 13, 10007), "y": (6101, 577, 10009), "t": (4409, 3571, 10037)}
COLUMNS = ("box_id", "x_lo", "x_hi", "y_lo", "y_hi", "t_lo", "t_hi")


def boxes(spark: SparkSession, grid: GridSpec, n: int = 1000, frac: float = 0.2) -> DataFrame:
    """``n`` boxes whose edge is the fraction ``frac`` of the domain on every axis, at scattered places."""
    i = F.col("id")
    cols = [i.alias("box_id")]
    for a, (m, s, q) in STRIDES.items():
        lo, hi = float(getattr(grid, f"{a}_lo")), float(getattr(grid, f"{a}_hi"))
        u = ((i * m + s) % q).cast("double") / float(q)
        start = F.lit(lo) + u * (1.0 - frac) * (hi - lo)
        cols += [start.alias(f"{a}_lo"), (start + frac * (hi - lo)).alias(f"{a}_hi")]
    return spark.range(1, n + 1, numPartitions=1).select(*cols)


def box(spark: SparkSession, grid: GridSpec, number: int, frac: float = 0.2) -> Box:
    """One box of the workload."""
    row = boxes(spark, grid, number, frac).where(F.col("box_id") == number).collect()[0].asDict()
    return Box(**{k: v for k, v in row.items() if k != "box_id"})


def boxes_at_fixes(fixes: DataFrame, grid: GridSpec, n: int, frac: float) -> DataFrame:
    """Boxes centred at fixes, picked by a hash of their key, so none is empty; for sparse data."""
    half = {a: frac * float(getattr(grid, f"{a}_hi") - getattr(grid, f"{a}_lo")) / 2 for a in STRIDES}
    picked = fixes.orderBy(F.xxhash64("mover", "fix_no"), "mover", "fix_no").limit(n)
    at = {"x": F.col("x"), "y": F.col("y"), "t": F.col("t_us").cast("double")}
    named = picked.withColumn("box_id", F.row_number().over(Window.orderBy(F.xxhash64("mover", "fix_no"), "mover", "fix_no")).cast("long"))
    return named.select("box_id", *[c for a in STRIDES for c in ((at[a] - half[a]).alias(f"{a}_lo"), (at[a] + half[a]).alias(f"{a}_hi"))])


def classify(counts: DataFrame) -> DataFrame:
    """Classes by result size: A the first fifth, B the third, C the last; the others have none. Ties by box."""
    fifth = F.ntile(5).over(Window.orderBy("n_legs", "box_id"))
    return counts.select("box_id", "n_legs", F.when(fifth == 1, "A").when(fifth == 3, "B").when(fifth == 5, "C").alias("class"))


def classify_by_value(counts: DataFrame) -> DataFrame:
    """Classes by the values at the percentiles: A up to the 20th, B from the 40th to the 60th, C above the 80th."""
    cuts = counts.agg(*[F.expr(f"percentile_disc({p}) within group (order by n_legs)").alias(f"p{int(100 * p)}") for p in (0.2, 0.4, 0.6, 0.8)])
    n = F.col("n_legs")
    named = F.when(n <= F.col("p20"), "A").when((n >= F.col("p40")) & (n <= F.col("p60")), "B").when(n > F.col("p80"), "C")
    return counts.join(F.broadcast(cuts)).select("box_id", "n_legs", named.alias("class"))


def class_summary(classified: DataFrame) -> DataFrame:
    """Boxes and legs of each class."""
    return classified.where(F.col("class").isNotNull()).groupBy("class").agg(F.count(F.lit(1)).alias("boxes"), F.sum("n_legs").alias("legs"))


def boxes_sql(n: int, frac: float, dom: str = "dom") -> str:
    cols = ["i as box_id"]
    d = lambda v: f"cast({v} as double)"
    for a, (m, s, q) in STRIDES.items():
        lo, hi = d(f"{a}_lo"), d(f"{a}_hi")
        start = f"{lo} + {d(f'(i * {m} + {s}) % {q}')} / {d(q)} * ({d(1)} - {d(frac)}) * ({hi} - {lo})"
        cols += [f"{start} as {a}_lo", f"{start} + {d(frac)} * ({hi} - {lo}) as {a}_hi"]
    return f"select {', '.join(cols)} from (select unnest(range(1, {n + 1})) as i), {dom}"
