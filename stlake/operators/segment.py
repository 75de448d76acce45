"""Cutting tracks into pieces.

A piece is a run of a mover's successive fixes in one cell. With carrying, each
later piece begins with the last fix of the one before, so that every leg of a track lies
in exactly one piece. One shuffle by mover serves both the runs and the pieces.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from stlake.model import GridSpec
from stlake.operators.grid import cell, cell_arrays, with_cell

_ORDER = ("t_us", "fix_no")


def _track() -> Window:
    return Window.partitionBy("mover").orderBy(*_ORDER)


def _point() -> Column:
    return F.struct("x", "y", F.col("t_us").alias("t"))


#: Fixes of its own that a piece has at most. A longer run is split like a change of cell, so that no row grows with a mover's rest.
MOST_FIXES = 1 << 16


def _capped(df: DataFrame, w: Window, most: int) -> DataFrame:
    """Sets ``new`` at every ``most``-th fix of a run as well; all windows share one sort."""
    df = df.withColumn("_row", F.row_number().over(w))
    df = df.withColumn("_begin", F.max(F.when(F.col("new"), F.col("_row"))).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return df.withColumn("new", (F.col("_row") - F.coalesce("_begin", F.lit(1))) % most == 0).drop("_row", "_begin")


def number_runs(fixes: DataFrame, grid: GridSpec, most: int = MOST_FIXES) -> DataFrame:
    """Adds the cell, ``new`` (a piece begins), ``piece_no`` and ``prev`` (the fix before)."""
    here = F.struct("cx", "cy", "ct")
    df = with_cell(fixes, grid).withColumns({"prev": F.lag(_point()).over(_track()), "_before": F.lag(here).over(_track())})
    df = df.withColumn("new", F.col("_before").isNull() | (F.col("_before") != here)).drop("_before")
    df = _capped(df, _track(), most)
    return df.withColumn("piece_no", F.sum(F.col("new").cast("long")).over(_track().rowsBetween(Window.unboundedPreceding, 0)))


def assemble(runs: DataFrame, carry: bool = True, keep_lone: bool = True) -> DataFrame:
    """Pieces from numbered runs: mover, piece_no, cell, n_fixes, pts and the six bounds over all stored fixes."""
    own = F.sort_array(F.collect_list(F.struct("t_us", "fix_no", "x", "y")))
    cells = [c for c in ("cx", "cy", "ct") if c in runs.columns]
    carried = F.max(F.when(F.col("new") & F.col("prev").isNotNull(), F.col("prev"))) if carry else F.lit(None).cast("struct<x:double,y:double,t:bigint>")
    df = runs.groupBy("mover", "piece_no").agg(own.alias("_own"), carried.alias("_carried"), *[F.first(c).alias(c) for c in cells])
    points = F.transform("_own", lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y"), p["t_us"].alias("t")))
    df = df.withColumn("pts", F.when(F.col("_carried").isNull(), points).otherwise(F.concat(F.array("_carried"), points)))
    bounds = {f"{a}_{s}": f(F.col(f"pts.{a}")) for a in ("x", "y", "t") for s, f in (("lo", F.array_min), ("hi", F.array_max))}
    out = df.withColumn("n_fixes", F.size("pts").cast("long")).withColumns(bounds)
    if not keep_lone:
        out = _without_lone(out)
    return out.select("mover", "piece_no", *cells, "n_fixes", "pts", "x_lo", "x_hi", "y_lo", "y_hi", "t_lo", "t_hi")


def _without_lone(pieces: DataFrame) -> DataFrame:
    """A first piece of one fix is carried into the second, so it holds nothing of its own; a lone mover's stays."""
    last = F.max("piece_no").over(Window.partitionBy("mover"))
    return pieces.withColumn("_last", last).where(~((F.col("n_fixes") == 1) & (F.col("piece_no") == 1) & (F.col("_last") > 1))).drop("_last")


_WALKED = "mover string, piece_no long, cx int, cy int, ct int, n_fixes long, pts array<struct<x:double,y:double,t:bigint>>, x_lo double, x_hi double, y_lo double, y_hi double, t_lo long, t_hi long"


def walk(fixes: DataFrame, grid: GridSpec, carry: bool = True, most: int = MOST_FIXES) -> DataFrame:
    """The pieces of ``assemble(number_runs(...))`` from one shuffle by mover and one sort.

    A piece and the fix before it are one slice of the ordered columns, so a batch's pieces are cut by offsets alone. Between
    batches only the open piece is held.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None  # the open piece, after the fix before it if it has one
        no, has_before = 0, False
        for batch in itertools.chain(batches, [None]):
            if batch is None:
                if held is not None:
                    yield _cut_rows(held, grid, carry, most, no, has_before, True)[0]
                return
            if not batch.num_rows:
                continue
            t = pa.Table.from_batches([batch])
            t = pa.concat_tables([held, t]).combine_chunks() if held is not None else t
            made, at, no, has_before = _cut_rows(t, grid, carry, most, no, has_before, False)
            if made.num_rows:
                yield made
            held = t.slice(at)

    ordered = fixes.select("mover", "x", "y", "t_us", "fix_no").repartition("mover").sortWithinPartitions("mover", *_ORDER)
    return ordered.select("mover", "x", "y", "t_us").mapInArrow(run, _WALKED)


def _cut_rows(rows: pa.Table, grid: GridSpec, carry: bool, most: int, no: int, has_before: bool, last: bool) -> tuple[pa.RecordBatch, int, int, bool]:
    """Pieces of ordered rows; all but the last unless it is the end. Then the row from which to go on, that piece's number, and whether that row is the fix before it.

    ``no`` and ``has_before`` say the same of the first row (0: a mover begins).
    """
    mover = rows.column("mover").combine_chunks()
    x, y, t = (rows.column(c).to_numpy() for c in ("x", "y", "t_us"))
    code = mover.dictionary_encode().indices.to_numpy(zero_copy_only=False)
    cells = cell_arrays(x, y, t, grid)
    other = np.concatenate([[True], code[1:] != code[:-1]])
    moved = other.copy()
    for c in cells:
        moved[1:] |= c[1:] != c[:-1]
    first = int(has_before)
    moved[0] = True
    if has_before:
        moved[1], other[1] = True, False  # the open piece begins behind the fix before it
    starts = np.flatnonzero(moved[first:]) + first
    lengths = np.diff(np.append(starts, len(x)))
    if (lengths > most).any():
        n = -(-lengths // most)
        starts = np.repeat(starts, n) + most * (np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n))
    ends = np.append(starts[1:], len(x))
    fresh = other[starts]
    if no:
        fresh[0] = False
    place = np.arange(len(starts))
    group = np.maximum.accumulate(np.where(fresh, place, -1))
    numbers = np.where(group >= 0, place - group + 1, place + max(no, 1))
    before = ~fresh & (starts > 0)
    if not has_before:
        before[0] = False
    m = len(starts) if last else len(starts) - 1
    begin = starts - before if carry else starts
    size = (ends - begin)[:m]
    offsets = np.concatenate([[0], np.cumsum(size)])
    take = np.repeat(begin[:m] - offsets[:-1], size) + np.arange(offsets[-1])
    values = [v[take] for v in (x, y, t)]
    bounds = [f.reduceat(v, offsets[:-1]) if m else v for v in values for f in (np.minimum, np.maximum)]
    points = pa.StructArray.from_arrays([pa.array(v) for v in values], ["x", "y", "t"])
    cols = [
        mover.take(pa.array(starts[:m])),
        pa.array(numbers[:m].astype(np.int64)),
        *[pa.array(c[starts[:m]].astype(np.int32)) for c in cells],
        pa.array(size.astype(np.int64)),
        pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), points),
        *map(pa.array, bounds),
    ]
    made = pa.RecordBatch.from_arrays(cols, [c.split()[0] for c in _WALKED.split(", ")])
    return made, int(starts[-1] - before[-1]), int(numbers[-1]), bool(before[-1])


#: Fixes of one mover that one task may order.
MOST_IN_TASK = 5_000_000


def cut(fixes: DataFrame, grid: GridSpec, carry: bool = True, keep_lone: bool = True, plan: str = "window", most: int = MOST_FIXES) -> DataFrame:
    """Pieces by the grid, of at most ``most`` own fixes.

    ``plan='arrow'`` walks each mover's ordered fixes in column batches, without windows and lists of structs; it is the fastest where
    a mover fits a task. ``plan='chunked'`` bounds every window by a slab of time, for movers too long for one task; ``auto`` counts the
    longest mover's fixes first (one number) and chooses the slabs so that one holds some ``MOST_IN_TASK`` of them.
    """
    slab_bits = grid.bits
    if plan == "auto":
        longest = fixes.groupBy("mover").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).collect()[0][0] or 0
        plan, slab_bits = ("arrow", 0) if longest <= MOST_IN_TASK else ("chunked", min(20, (longest // MOST_IN_TASK).bit_length() + 2))
    if plan == "arrow":
        pieces = walk(fixes, grid, carry, most)
        return pieces if keep_lone else _without_lone(pieces)
    runs = number_runs(fixes, grid, most) if plan == "window" else number_runs_by_slab(fixes, grid, slab_bits, most)
    return assemble(runs, carry, keep_lone)


def number_runs_by_slab(fixes: DataFrame, grid: GridSpec, slab_bits: int | None = None, most: int = MOST_FIXES) -> DataFrame:
    """The runs of ``number_runs`` in two levels.

    Runs are numbered within (mover, slab), a slab being one of ``2^slab_bits`` intervals of time; a summary of one row per slab
    gives each slab its offset and the last fix before it, and only the summary is ordered by mover. A run ends where its slab does:
    with no more slabs than the grid has intervals of time that is so anyway, with more of them long runs are
    split there as well.
    """
    slabbed = with_cell(fixes, grid).withColumn("_slab", cell(F.col("x"), F.col("y"), F.col("t_us"), grid.with_bits(slab_bits or grid.bits))[2])
    slab = Window.partitionBy("mover", "_slab").orderBy(*_ORDER)
    here = F.struct("cx", "cy", "ct")
    df = slabbed.withColumns({"_prev": F.lag(_point()).over(slab), "_before": F.lag(here).over(slab)})
    df = df.withColumn("new", F.col("_before").isNull() | (F.col("_before") != here)).drop("_before")
    df = _capped(df, slab, most)
    df = df.withColumn("_run", F.sum(F.col("new").cast("long")).over(slab.rowsBetween(Window.unboundedPreceding, 0)))
    last = F.max_by(_point(), F.struct("t_us", "fix_no"))
    slabs = df.groupBy("mover", "_slab").agg(F.max("_run").alias("_n"), last.alias("_last"))
    by_mover = Window.partitionBy("mover").orderBy("_slab")
    offset = F.coalesce(F.sum("_n").over(by_mover.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    slabs = slabs.select("mover", "_slab", offset.alias("_offset"), F.lag("_last").over(by_mover).alias("_carried"))
    df = df.join(slabs, ["mover", "_slab"])
    first = F.col("_prev").isNull()
    df = df.withColumn("prev", F.when(first, F.col("_carried")).otherwise(F.col("_prev")))
    return df.withColumn("piece_no", F.col("_offset") + F.col("_run")).drop("_prev", "_run", "_offset", "_carried", "_slab")


def _by_flag(fixes: DataFrame, new: Column) -> DataFrame:
    df = fixes.withColumns({"prev": F.lag(_point()).over(_track()), "_no": F.row_number().over(_track()), "new": new})
    return assemble(df.withColumn("piece_no", F.sum(F.col("new").cast("long")).over(_track().rowsBetween(Window.unboundedPreceding, 0))))


def cut_none(fixes: DataFrame) -> DataFrame:
    """Whole tracks, the grouping that cutting avoids; rows grow with the mover."""
    return _by_flag(fixes, F.row_number().over(_track()) == 1)


def cut_every(fixes: DataFrame, n: int) -> DataFrame:
    """A piece every ``n`` own fixes."""
    return _by_flag(fixes, (F.row_number().over(_track()) - 1) % n == 0)


def cut_gap(fixes: DataFrame, dt_us: int, dist: float | None = None) -> DataFrame:
    """A new piece after more than ``dt_us`` without a fix, or after a leg longer than ``dist`` in the plane. The connecting leg is carried like any other."""
    new = F.col("t_us") - F.lag("t_us").over(_track()) > dt_us
    if dist is not None:
        new = new | (F.hypot(F.col("x") - F.lag("x").over(_track()), F.col("y") - F.lag("y").over(_track())) > dist)
    return _by_flag(fixes, F.coalesce(new, F.lit(True)))


def pieces_sql(feed_sql: str, bits: int | tuple[int, int, int], name: str = "pieces") -> str:
    """DuckDB CTEs ``fixes``, ``dom``, ``cells``, ``runs`` and ``{name}`` (mover, piece_no, n_fixes, bounds)."""
    bx, by, bt = bits if isinstance(bits, tuple) else (bits,) * 3

    def space(a: str, b: int) -> str:
        n = 1 << b
        return f"case when {a}_hi = {a}_lo then 0 else cast(greatest(0, least({n - 1}, floor(({a} - {a}_lo) / ({a}_hi - {a}_lo) * cast({n} as double)))) as integer) end"

    n = 1 << bt
    time = f"case when t_hi = t_lo then 0 else cast(least({n - 1}, ((t_us - t_lo) * {n}) // (t_hi - t_lo)) as integer) end"
    w = "partition by mover order by t_us, fix_no"
    return f"""fixes as ({feed_sql}),
    dom as (select min(x) as x_lo, max(x) as x_hi, min(y) as y_lo, max(y) as y_hi, min(t_us) as t_lo, max(t_us) as t_hi from fixes),
    cells as (select mover, fix_no, x, y, t_us, {space('x', bx)} as cx, {space('y', by)} as cy, {time} as ct from fixes, dom),
    steps as (select *, lag(x) over (w) as px, lag(y) over (w) as py, lag(t_us) over (w) as pt,
              coalesce(lag(cx) over (w) <> cx or lag(cy) over (w) <> cy or lag(ct) over (w) <> ct, true) as new from cells window w as ({w})),
    runs as (select *, cast(sum(case when new then 1 else 0 end) over ({w} rows between unbounded preceding and current row) as bigint) as piece_no from steps),
    {name} as (select mover, piece_no, min(cx) as cx, min(cy) as cy, min(ct) as ct,
               count(*) + max(case when new and px is not null then 1 else 0 end) as n_fixes,
               min(case when new and px is not null then least(x, px) else x end) as x_lo, max(case when new and px is not null then greatest(x, px) else x end) as x_hi,
               min(case when new and px is not null then least(y, py) else y end) as y_lo, max(case when new and px is not null then greatest(y, py) else y end) as y_hi,
               min(case when new and px is not null then least(t_us, pt) else t_us end) as t_lo, max(case when new and px is not null then greatest(t_us, pt) else t_us end) as t_hi
               from runs group by mover, piece_no)"""
