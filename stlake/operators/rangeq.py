"""Space-time box queries: filter by bounds, refine leg by leg, join up into trails."""

from __future__ import annotations

import functools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from stlake.functions import codec
from stlake.functions.geom import slab_hits, slab_sql
from stlake.model import LEG, Box
from stlake.operators.layouts import COORDINATES, HAS_BOUNDS, points_of, with_points

_LIMITS = ("x_lo", "x_hi", "y_lo", "y_hi", "t_lo", "t_hi")
_LEG_COLUMNS = [f.name for f in LEG.fields]


def prefilter(df: DataFrame, box: Box, axes: tuple[str, ...] = ("x", "y", "t")) -> DataFrame:
    """Rows whose bounds meet the box: interval tests of columns with literals of their own type, so that Parquet gets them. An infinite limit needs no test."""
    limits, tests = {"x": (box.x_lo, box.x_hi), "y": (box.y_lo, box.y_hi), "t": (box.t_first, box.t_last)}, []
    for a in axes:
        lo, hi = limits[a]
        tests += [F.col(f"{a}_lo") <= F.lit(hi)] if math.isfinite(hi) else []
        tests += [F.col(f"{a}_hi") >= F.lit(lo)] if math.isfinite(lo) else []
    return df.where(functools.reduce(lambda p, q: p & q, tests)) if tests else df


def _near(df: DataFrame, box: Box, layout: str) -> DataFrame:
    """Rows that can hold an answer. Where the layout stores no bounds, every piece is read and its bounds come from its points, before any row goes to Python.

    There the limits are one-field structs: code generated for a plain number holds it, and would be compiled anew for every box.
    """
    if layout in HAS_BOUNDS:
        return prefilter(df, box)
    coords = F.expr("if(size(parts) = 1, parts[0].coords, flatten(parts.coords))")
    held, tests = lambda c: F.struct(c.alias("v")), []
    for a, lo, hi in (("t", box.t_first, box.t_last), ("x", box.x_lo, box.x_hi), ("y", box.y_lo, box.y_hi)):  # times drop the most
        tests += [held(F.array_min(coords[a])) <= held(_limit(a, hi))] if math.isfinite(hi) else []
        tests += [held(F.array_max(coords[a])) >= held(_limit(a, lo))] if math.isfinite(lo) else []
    return df.where(functools.reduce(lambda p, q: p & q, tests)) if tests else df


def _limit(axis: str, value: float) -> Column:
    """A limit as a literal of its axis's own type. A time that no long holds becomes the end it lies beyond."""
    return F.lit(max(-(1 << 63), min((1 << 63) - 1, value))).cast("long") if axis == "t" else F.lit(float(value))


def prefilter_any(df: DataFrame, boxes: list[Box]) -> DataFrame:
    """Rows whose bounds meet one of a few boxes: a disjunction, which Parquet gets as a whole."""
    either = F.lit(False)
    for box in boxes:
        tests = [F.lit(True)]
        for a, lo, hi in (("x", box.x_lo, box.x_hi), ("y", box.y_lo, box.y_hi), ("t", box.t_first, box.t_last)):
            tests += [F.col(f"{a}_lo") <= F.lit(hi)] if math.isfinite(hi) else []
            tests += [F.col(f"{a}_hi") >= F.lit(lo)] if math.isfinite(lo) else []
        either = either | functools.reduce(lambda p, q: p & q, tests)
    return df.where(either)


def range_legs_any(df: DataFrame, boxes: list[Box], layout: str = "packed") -> DataFrame:
    """Legs that meet one of a few boxes, each once. Many boxes belong in a table: see ``range_batch``."""
    found = refine(prefilter_any(df, boxes) if layout in HAS_BOUNDS else df, Box(*(s * math.inf for s in (-1, 1) * 3)), layout)
    return found.where(" or ".join(slab_sql(_limits(b)) for b in boxes) if boxes else "false")


def _legs(batch: pa.RecordBatch, layout: str) -> tuple[np.ndarray, ...]:
    """Index of each leg's piece, its number in it, the pieces' numbers of legs, and index of its first point; and x, y, t."""
    bounds, x, y, t = points_of(batch, layout)
    n = np.maximum(np.diff(bounds) - 1, 0)
    piece = np.repeat(np.arange(len(n)), n)
    first = np.repeat(bounds[:-1] - (np.cumsum(n) - n), n) + np.arange(n.sum())
    return piece, first - bounds[piece] + 1, n, first, x, y, t


def refine(df: DataFrame, box: Box | None, layout: str, engine: str = "arrow", keep: tuple[str, ...] = ()) -> DataFrame:
    """Surviving legs of pieces.

    ``box=None``: each row has its own box in columns ``b_x_lo`` and so on. ``keep``: columns
    that go along. The Arrow engine tests all legs of a batch at once; the SQL engine
    stays in the JVM and suits small results.
    """
    if engine == "sql":
        return _refine_sql(df, box, layout, keep)
    # Arrow steps are opaque to column pruning, so what they don't need is left out here
    own_box = [] if box is not None else [f"b_{c}" for c in _LIMITS]
    df = df.select("mover", "piece_no", *COORDINATES[layout], *keep, *own_box)
    types = [f"{c} {df.schema[c].dataType.simpleString()}" for c in keep]
    schema = ", ".join([*types, *[f"{f.name} {f.dataType.simpleString()}" for f in LEG.fields]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            col = lambda n: b.column(b.schema.get_field_index(n))  # noqa: B023, E731
            piece, no, n, i, x, y, t = _legs(b, layout)
            if box is not None:
                limits = ((box.x_lo, box.x_hi), (box.y_lo, box.y_hi), (box.t_lo, box.t_hi))
            else:
                own = [col(f"b_{c}").to_numpy(zero_copy_only=False)[piece] for c in _LIMITS]
                limits = tuple(zip(own[::2], own[1::2], strict=True))
            hit = np.flatnonzero(slab_hits((x[i], y[i], t[i]), (x[i + 1], y[i + 1], t[i + 1]), limits))
            piece, no, i = piece[hit], no[hit], i[hit]
            row = pa.array(piece)
            ends = [pa.array(v[k]) for k in (i, i + 1) for v in (x, y, t)]
            cols = [*[col(c).take(row) for c in keep], col("mover").take(row), col("piece_no").take(row), pa.array(no), pa.array(n[piece]), *ends]
            yield pa.RecordBatch.from_arrays(cols, [*keep, *_LEG_COLUMNS])

    return df.mapInArrow(run, schema)


def _limits(box: Box | None) -> dict[str, str]:
    return {c: f"b_{c}" if box is None else f"cast('{float(getattr(box, c))!r}' as double)" for c in _LIMITS}


def _refine_sql(df: DataFrame, box: Box | None, layout: str, keep: tuple[str, ...]) -> DataFrame:
    own = [f"b_{c}" for c in _LIMITS] if box is None else []
    df = with_points(df, layout).select("mover", "piece_no", "pts", *keep, *own)
    legs = F.zip_with(F.slice("pts", F.lit(1), F.greatest(F.size("pts") - 1, F.lit(0))), F.slice("pts", F.lit(2), F.greatest(F.size("pts") - 1, F.lit(0))), lambda a, b: F.struct(a.alias("a"), b.alias("b")))
    out = df.select("mover", "piece_no", *keep, *own, (F.size("pts") - 1).cast("long").alias("n_legs"), F.posexplode(legs).alias("i", "l"))
    ends = [F.col(f"l.{s}.{c}").alias(f"{c}{n}") for s, n in (("a", "1"), ("b", "2")) for c in ("x", "y", "t")]
    out = out.select(*keep, *own, "mover", "piece_no", (F.col("i") + 1).cast("long").alias("leg_no"), "n_legs", *ends)
    return out.where(slab_sql(_limits(box))).drop(*own)


def range_legs(df: DataFrame, box: Box, layout: str = "packed", engine: str = "arrow") -> DataFrame:
    """Legs that meet the box. The nested baseline has no stored bounds to filter by, so all its pieces are read."""
    return refine(_near(df, box, layout), box, layout, engine)


def range_pieces(df: DataFrame, box: Box, layout: str = "packed") -> DataFrame:
    """Pieces with a leg that meets the box, and how many."""
    return range_legs(df, box, layout).groupBy("mover", "piece_no").agg(F.count(F.lit(1)).alias("n_hits"))


def _goes_on(mode: str) -> Column:
    """Whether a leg continues the one whose numbers are in the columns with an underscore."""
    if mode == "runs":
        same = (F.col("piece_no") == F.col("_piece_no")) & (F.col("leg_no") == F.col("_leg_no") + 1)
        over = (F.col("piece_no") == F.col("_piece_no") + 1) & (F.col("leg_no") == 1) & (F.col("_leg_no") == F.col("_n_legs"))
        return F.coalesce(same | over, F.lit(False))
    if mode == "chain":
        return F.coalesce(F.col("piece_no") <= F.col("_piece_no") + 1, F.lit(False))
    raise ValueError(f"unknown mode: {mode}")


_NUMBERS = ("piece_no", "leg_no", "n_legs")


def number_trails(legs: DataFrame, mode: str = "runs", chunk: int | None = None) -> DataFrame:
    """Legs with their ``trail_no``.

    With ``chunk``, windows are over that many successive pieces of a mover at most; a summary of one row per chunk
    says how many trails begin in the chunks before, and whether the first leg goes on from there. For answers in which one mover has more
    legs than a task should order.
    """
    keys = ["mover"] if chunk is None else ["mover", "_chunk"]
    df = legs if chunk is None else legs.withColumn("_chunk", F.floor(F.col("piece_no") / chunk))
    w = Window.partitionBy(*keys).orderBy("piece_no", "leg_no")
    df = df.withColumns({f"_{c}": F.lag(c).over(w) for c in _NUMBERS})
    begins = F.sum(F.when(_goes_on(mode), 0).otherwise(1)).over(w.rowsBetween(Window.unboundedPreceding, 0)).cast("long")
    df = df.withColumn("trail_no", begins).drop(*[f"_{c}" for c in _NUMBERS])
    if chunk is None:
        return df
    at, all_ = F.struct("piece_no", "leg_no"), F.struct(*_NUMBERS)
    chunks = df.groupBy(*keys).agg(F.max("trail_no").alias("_n"), F.min_by(all_, at).alias("_first"), F.max_by(all_, at).alias("_last"))
    by_mover = Window.partitionBy("mover").orderBy("_chunk")
    chunks = chunks.select("mover", "_chunk", "_n", "_first.*", F.lag("_last").over(by_mover).alias("_l")).withColumns({f"_{c}": F.col(f"_l.{c}") for c in _NUMBERS})
    chunks = chunks.withColumn("_joined", _goes_on(mode).cast("long"))
    offset = F.sum(F.col("_n") - F.col("_joined")).over(by_mover.rowsBetween(Window.unboundedPreceding, 0)) - F.col("_n")
    chunks = chunks.select("mover", "_chunk", offset.alias("_offset"))
    return df.join(chunks, keys).withColumn("trail_no", F.col("trail_no") + F.col("_offset")).drop("_chunk", "_offset")


def stitch(legs: DataFrame, mode: str = "runs") -> DataFrame:
    """Trails: legs joined up.

    ``runs`` breaks wherever legs are not successive; ``chain`` joins the surviving
    parts of consecutive pieces, whatever lies between. Shuffles the answer only. A trail is one row; where that may be too much,
    take ``number_trails``, whose rows are legs.
    """
    df = number_trails(legs, mode)
    ordered = F.sort_array(F.collect_list(F.struct("piece_no", "leg_no", "x1", "y1", "t1", "x2", "y2", "t2")))
    out = df.groupBy("mover", "trail_no").agg(F.count(F.lit(1)).alias("n_legs"), F.min("t1").alias("t_first"), F.max("t2").alias("t_last"), ordered.alias("_l"))
    head = F.struct(F.col("_l")[0]["x1"].alias("x"), F.col("_l")[0]["y1"].alias("y"), F.col("_l")[0]["t1"].alias("t"))
    ends = F.transform("_l", lambda q: F.struct(q["x2"].alias("x"), q["y2"].alias("y"), q["t2"].alias("t")))
    # in chain mode a gap's far side begins anew, so its own start is put in
    starts = F.transform("_l", lambda q: F.struct(q["x1"].alias("x"), q["y1"].alias("y"), q["t1"].alias("t")))
    joined = F.concat(F.array(head), ends)
    if mode == "chain":
        joined = F.flatten(F.zip_with(starts, ends, lambda a, b: F.array(a, b)))
        joined = F.filter(joined, lambda p, i: (i == 0) | (p != F.get(joined, i - 1)))
    return out.select("mover", "trail_no", "n_legs", "t_first", "t_last", joined.alias("pts"))


#: Successive legs of a piece that meet the box: the numbers of the first and the last, the piece's number of legs, times and points.
_RUN = "mover string, piece_no long, leg_no long, last_no long, n_legs long, t_first long, t_last long, pts array<struct<x:double,y:double,t:bigint>>"


def _runs(df: DataFrame, box: Box, layout: str) -> DataFrame:
    """Surviving legs of pieces, successive ones as one row; a piece's legs are bounded, so a row is."""
    limits = ((box.x_lo, box.x_hi), (box.y_lo, box.y_hi), (box.t_lo, box.t_hi))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            piece, no, n, i, x, y, t = _legs(b, layout)
            hit = np.flatnonzero(slab_hits((x[i], y[i], t[i]), (x[i + 1], y[i + 1], t[i + 1]), limits))
            if not len(hit):
                continue
            piece, no, i = piece[hit], no[hit], i[hit]
            at = np.flatnonzero(np.concatenate([[True], (piece[1:] != piece[:-1]) | (no[1:] != no[:-1] + 1)]))
            last = np.append(at[1:], len(hit)) - 1
            offsets = np.concatenate([[0], np.cumsum(last - at + 2)])
            k = np.repeat(i[at] - offsets[:-1], np.diff(offsets)) + np.arange(offsets[-1])
            points = pa.StructArray.from_arrays([pa.array(v[k]) for v in (x, y, t)], ["x", "y", "t"])
            row = pa.array(piece[at])
            own = [b.column(b.schema.get_field_index(c)).take(row) for c in ("mover", "piece_no")]
            times = [np.minimum.reduceat(np.minimum(t[i], t[i + 1]), at), np.maximum.reduceat(np.maximum(t[i], t[i + 1]), at)]
            cols = [*own, *map(pa.array, (no[at], no[last], n[piece[at]], *times)), pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), points)]
            yield pa.RecordBatch.from_arrays(cols, ["mover", "piece_no", "leg_no", "last_no", "n_legs", "t_first", "t_last", "pts"])

    return df.select("mover", "piece_no", *COORDINATES[layout]).mapInArrow(run, _RUN)


_RUN_GOES_ON = {"runs": "piece_no = _p.piece_no + 1 and leg_no = 1 and _p.last_no = _p.n_legs", "chain": "piece_no <= _p.piece_no + 1"}


def range_trails(df: DataFrame, box: Box, layout: str = "packed", mode: str = "runs") -> DataFrame:
    """What ``stitch`` makes of the box's legs. Successive legs of a piece are joined where they are found, so that runs of them are shuffled, not legs."""
    if mode not in _RUN_GOES_ON:
        raise ValueError(f"unknown mode: {mode}")
    w = "over (partition by mover order by piece_no, leg_no"
    runs = _runs(_near(df, box, layout), box, layout)
    runs = runs.selectExpr("*", f"lag(struct(piece_no, last_no, n_legs)) {w}) as _p")
    begins = f"case when coalesce({_RUN_GOES_ON[mode]}, false) then 0 else 1 end"
    runs = runs.selectExpr("*", f"cast(sum({begins}) {w} rows between unbounded preceding and current row) as bigint) as trail_no")
    sums = ("sum(last_no - leg_no + 1) as n_legs", "min(t_first) as t_first", "max(t_last) as t_last", "sort_array(collect_list(struct(piece_no, leg_no, pts))) as _r")
    out = runs.groupBy("mover", "trail_no").agg(*map(F.expr, sums))
    if mode == "runs":
        # a run begins with the point that the one before ends with
        pts = "concat(slice(_r[0].pts, 1, 1), flatten(transform(_r, r -> slice(r.pts, 2, size(r.pts) - 1))))"
        return out.selectExpr("mover", "trail_no", "n_legs", "t_first", "t_last", f"{pts} as pts")
    # a repeated point is left out; the places before are a column, so that they are not made anew for each point
    out = out.selectExpr("*", "flatten(transform(_r, r -> r.pts)) as _j")
    return out.selectExpr("mover", "trail_no", "n_legs", "t_first", "t_last", "filter(_j, (p, i) -> i = 0 or p != get(_j, i - 1)) as pts")


def legs_of(fixes: DataFrame) -> DataFrame:
    """All legs of a feed without any pieces: successive fixes of a mover."""
    w = Window.partitionBy("mover").orderBy("t_us", "fix_no")
    prev = {f"{c}1": F.lag(s).over(w) for c, s in (("x", "x"), ("y", "y"), ("t", "t_us"))}
    df = fixes.withColumns({**prev, "leg_no": (F.row_number().over(w) - 1).cast("long")})
    return df.where("leg_no > 0").select("mover", "leg_no", "x1", "y1", "t1", F.col("x").alias("x2"), F.col("y").alias("y2"), F.col("t_us").alias("t2"))


def brute_legs(fixes: DataFrame, box: Box) -> DataFrame:
    """The exact answer without pieces, filter or decoding."""
    return legs_of(fixes).where(slab_sql(_limits(box)))


def range_static(df: DataFrame, layout: str, x_lo: float, x_hi: float, y_lo: float, y_hi: float) -> DataFrame:
    """Pieces of a static store with a leg or single point in a rectangle; there is no time to ask for."""
    if layout == "static_wkb":
        df = df.where((F.col("x_lo") <= x_hi) & (F.col("x_hi") >= x_lo) & (F.col("y_lo") <= y_hi) & (F.col("y_hi") >= y_lo))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            col = lambda n: b.column(b.schema.get_field_index(n))  # noqa: B023, E731
            if layout == "static_wkb":
                bounds, x, y = codec.from_wkb(col("line"))
            else:
                coords = col("parts").flatten().field(0)
                bounds = codec.list_bounds(coords)[codec.list_bounds(col("parts"))]
                x, y = (coords.flatten().field(k).to_numpy(zero_copy_only=False) for k in range(2))
            n = np.diff(bounds)
            one = np.flatnonzero(n == 1)
            m = np.maximum(n - 1, 0)
            piece = np.concatenate([np.repeat(np.arange(len(n)), m), one])
            a = np.concatenate([np.repeat(bounds[:-1] - (np.cumsum(m) - m), m) + np.arange(m.sum()), bounds[one]])
            z = np.concatenate([a[: m.sum()] + 1, bounds[one]])
            hit = slab_hits((x[a], y[a]), (x[z], y[z]), ((x_lo, x_hi), (y_lo, y_hi)))
            row = pa.array(np.unique(piece[hit]))
            yield pa.RecordBatch.from_arrays([col("mover").take(row), col("piece_no").take(row)], ["mover", "piece_no"])

    return df.mapInArrow(run, "mover string, piece_no long")


def false_positives(df: DataFrame, boxes: DataFrame, layout: str = "packed") -> DataFrame:
    """box_id, candidates of the filter, and hits among them (pieces)."""
    cand = box_candidates(df, boxes)
    hits = refine(cand, None, layout, keep=("box_id",)).select("box_id", "mover", "piece_no").distinct().groupBy("box_id").agg(F.count(F.lit(1)).alias("hits"))
    counts = cand.groupBy("box_id").agg(F.count(F.lit(1)).alias("candidates"))
    out = boxes.select("box_id").join(counts, "box_id", "left").join(hits, "box_id", "left")
    return out.select("box_id", F.coalesce("candidates", F.lit(0)).alias("candidates"), F.coalesce("hits", F.lit(0)).alias("hits"))


def _meets() -> Column:
    tests = [(F.col(f"{a}_lo") <= F.col(f"b_{a}_hi")) & (F.col(f"{a}_hi") >= F.col(f"b_{a}_lo")) for a in ("x", "y", "t")]
    return tests[0] & tests[1] & tests[2]


#: Boxes that may be sent to every task at once.
MOST_BROADCAST_BOXES = 10_000


def _named(boxes: DataFrame) -> DataFrame:
    return boxes.select("box_id", *[F.col(c).alias(f"b_{c}") for c in _LIMITS])


def box_candidates(df: DataFrame, boxes: DataFrame, strategy: str = "bnl", coarse: tuple | None = None, most_cells: int = 32) -> DataFrame:
    """Pieces joined with the boxes that their bounds meet.

    ``bnl``: boxes (at most ``MOST_BROADCAST_BOXES``, checked) go to every task. ``grid``: an equi join on cells of several levels,
    each twice as fine as the one before. A piece or box belongs to the finest level at which it covers at most ``most_cells``
    cells (8 or more). A pair meets at the coarser of its two levels: pieces at their own level with boxes listed there, and pieces listed at
    coarser levels that boxes belong to with those boxes. It counts in the cell of the larger low corners only, so it appears
    once. Nothing is listed under more than ``most_cells`` cells of a level.
    """
    named = _named(boxes)
    if strategy == "bnl":
        if boxes.limit(MOST_BROADCAST_BOXES + 1).count() > MOST_BROADCAST_BOXES:
            raise ValueError("too many boxes to broadcast: use strategy='grid'")
        return df.join(F.broadcast(named), _meets())
    grid, bits = coarse
    from stlake.operators.grid import cell

    g = grid.with_bits(bits)

    def levelled(d: DataFrame, p: str, tag: str) -> DataFrame:
        """Cell spans at the finest level, and the finest level at which few enough cells are covered."""
        lo = cell(F.col(f"{p}x_lo"), F.col(f"{p}y_lo"), _whole(f"{p}t_lo"), g)
        hi = cell(F.col(f"{p}x_hi"), F.col(f"{p}y_hi"), _whole(f"{p}t_hi"), g)
        d = d.select("*", *[c.alias(f"{tag}l{a}") for c, a in zip(lo, "xyt", strict=True)], *[c.alias(f"{tag}h{a}") for c, a in zip(hi, "xyt", strict=True)])
        level = F.lit(1)
        for k in range(2, bits + 1):
            covered = F.lit(1).cast("long")
            for a in "xyt":
                covered = covered * (F.shiftright(f"{tag}h{a}", bits - k) - F.shiftright(f"{tag}l{a}", bits - k) + 1)
            level = F.when(covered <= most_cells, F.lit(k)).otherwise(level)
        return d.withColumn(f"{tag}level", level)

    def listed(d: DataFrame, tag: str, levels: Column) -> DataFrame:
        """A row per given level and cell covered there."""
        d = d.withColumn(f"{tag}at", F.explode(levels))
        shift = bits - F.col(f"{tag}at")
        for a in "xyt":
            d = d.withColumns({f"{tag}f{a}": F.call_function("shiftright", f"{tag}l{a}", shift), f"{tag}e{a}": F.call_function("shiftright", f"{tag}h{a}", shift)})
        for a in "xyt":
            d = d.withColumn(f"{tag}c{a}", F.explode(F.sequence(f"{tag}f{a}", f"{tag}e{a}")))
        at = F.col(f"{tag}cx").cast("long")
        for a in "yt":
            at = at * (1 << bits) + F.col(f"{tag}c{a}")
        return d.withColumn(f"{tag}cell", at)

    p, b = levelled(df, "", "p_"), levelled(named, "b_", "q_")
    used = sorted(r[0] for r in b.select("q_level").distinct().collect())  # at most ``bits`` numbers
    coarser = F.filter(F.array(*[F.lit(k) for k in used]).cast("array<int>"), lambda k: k < F.col("p_level"))
    meet = (F.col("p_at") == F.col("q_at")) & (F.col("p_cell") == F.col("q_cell")) & _meets()
    for a in "xyt":
        meet = meet & (F.col(f"p_c{a}") == F.greatest(f"p_f{a}", f"q_f{a}"))
    keep = [*df.columns, *named.columns]
    at_pieces = listed(p, "p_", F.array("p_level")).join(listed(b, "q_", F.sequence(F.lit(1), F.col("q_level"))), meet).select(*keep)
    at_boxes = listed(p, "p_", coarser).join(listed(b, "q_", F.array("q_level")), meet).select(*keep)
    return at_pieces.unionByName(at_boxes)


def _whole(c: str) -> Column:
    """A time limit as whole microseconds; infinities and what a long can't hold become its ends."""
    return F.floor(F.greatest(F.lit(-9.2e18), F.least(F.lit(9.2e18), F.col(c).cast("double")))).cast("long") if c.startswith("b_") else F.col(c)


def range_batch(df: DataFrame, boxes: DataFrame, layout: str = "packed", strategy: str = "bnl", coarse: tuple | None = None) -> DataFrame:
    """Legs of many boxes in one job: box_id and the leg."""
    return refine(box_candidates(df, boxes, strategy, coarse), None, layout, keep=("box_id",))


def batch_counts(df: DataFrame, boxes: DataFrame, layout: str = "packed", strategy: str = "bnl", coarse: tuple | None = None) -> DataFrame:
    """Result size of every box, zeros included."""
    if strategy == "bnl":
        legs = _counted(df, boxes, layout).groupBy("box_id").agg(F.sum("n_legs").alias("n_legs"))
    else:
        legs = range_batch(df, boxes, layout, strategy, coarse).groupBy("box_id").agg(F.count(F.lit(1)).alias("n_legs"))
    return boxes.select("box_id").join(legs, "box_id", "left").select("box_id", F.coalesce("n_legs", F.lit(0)).alias("n_legs"))


def _counted(df: DataFrame, boxes: DataFrame, layout: str) -> DataFrame:
    """Hit legs of every box (at most ``MOST_BROADCAST_BOXES``, checked) in every task: box_id and n_legs.

    A piece goes to Python once, whatever number of boxes it meets. Its bounds, and then those of its legs, say which legs need the slab test.
    """
    rows = boxes.select(F.col("box_id").cast("long"), *[F.col(c).cast("double") for c in _LIMITS]).limit(MOST_BROADCAST_BOXES + 1).collect()
    if len(rows) > MOST_BROADCAST_BOXES:
        raise ValueError("too many boxes to broadcast: use strategy='grid'")
    asked = [(r[0], tuple(r[1 + 2 * k : 3 + 2 * k] for k in range(3))) for r in rows]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = np.zeros(len(asked), dtype=np.int64)
        for b in batches:
            _, _, n, i, *axes = _legs(b, layout)
            n = n[n > 0]
            if not len(n):
                continue
            at = np.cumsum(n) - n
            ends = [(v[i].astype(np.float64), v[i + 1].astype(np.float64)) for v in axes]
            low, high = [np.minimum(*e) for e in ends], [np.maximum(*e) for e in ends]
            p_low, p_high = [np.minimum.reduceat(v, at) for v in low], [np.maximum.reduceat(v, at) for v in high]
            for k, (_, limits) in enumerate(asked):
                near = np.flatnonzero(np.logical_and.reduce([(p <= hi) & (q >= lo) for p, q, (lo, hi) in zip(p_low, p_high, limits, strict=True)]))
                within = np.logical_and.reduce([(p[near] >= lo) & (q[near] <= hi) for p, q, (lo, hi) in zip(p_low, p_high, limits, strict=True)])
                found[k] += n[near[within]].sum()
                near = near[~within]
                m = n[near]
                leg = np.repeat(at[near] - (np.cumsum(m) - m), m) + np.arange(m.sum())
                for p, q, (lo, hi) in zip(low[::-1], high[::-1], limits[::-1], strict=True):  # times drop the most
                    leg = leg[(p[leg] <= hi) & (q[leg] >= lo)]
                found[k] += np.count_nonzero(slab_hits(tuple(s[leg] for s, _ in ends), tuple(e[leg] for _, e in ends), limits))
        k = np.flatnonzero(found)
        ids = np.array([q[0] for q in asked], dtype=np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(ids[k]), pa.array(found[k])], ["box_id", "n_legs"])

    return df.select("mover", "piece_no", *COORDINATES[layout]).mapInArrow(run, "box_id long, n_legs long")
