"""Registered queries of the trajectory engine and their DuckDB oracles.

Range oracles never use pieces: they come from successive fixes by brute force.
"""

from __future__ import annotations

import functools
import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from stlake import scratch
from stlake.functions import curve, sqlapi
from stlake.functions.geom import separating_hits, slab_sql
from stlake.model import Box, GridSpec
from stlake.operators import grid as grids
from stlake.operators import knn, layouts, rangeq, segment
from stlake.operators import store as stores
from stlake.plans import measure, workload
from stlake.sources import connector, feeds
from stlake.streaming import cutter, windows

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}
FRAC = 0.2
#: Boxes of the workload that the single-box queries ask: (feed, number).
ASKED = {"walk": 2, "supply": 1, "jumps": 5, "buyers": 1}


def register(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        _QUERIES[name] = f
        if sql is not None:
            _SQL[name] = sql
        return f

    return add


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)


# ---- shared parts

_STORES: dict[tuple, tuple[GridSpec, stores.Store]] = {}


def grid_of(spark: SparkSession, sf_dir: str, feed: str, bits: int | None = None) -> tuple[DataFrame, GridSpec]:
    f = feeds.fixes(spark, sf_dir, feed)
    return f, grids.fit_domain(f, bits or feeds.BITS[feed])


def held(spark: SparkSession, sf_dir: str, feed: str, layout: str = "packed", order: str = "hilbert", page_rows: int | None = 1000) -> tuple[GridSpec, stores.Store]:
    """A store of the feed, built once per application."""
    key = (spark.sparkContext.applicationId, sf_dir, feed, layout, order, page_rows)
    if key not in _STORES:
        g, pieces = _cut(spark, sf_dir, feed)
        _STORES[key] = g, stores.save(stores.keyed(pieces, g, order), scratch.fresh(spark, f"{feed}-{layout}-{order}"), layout, page_rows=page_rows)
    return _STORES[key]


#: Files that the stores of the timed experiments have for every core, where there are fixes enough.
FILES_A_CORE = 8


def held_in(spark: SparkSession, sf_dir: str, feed: str, names: tuple[str, ...]) -> tuple[GridSpec, dict[str, stores.Store]]:
    """Stores of the feed in several layouts, without a limit of rows on a page: cut and arranged once for all of them."""
    key = lambda n: (spark.sparkContext.applicationId, sf_dir, feed, n, "hilbert", None)
    missing = [n for n in names if key(n) not in _STORES]
    if missing:
        g, pieces = _cut(spark, sf_dir, feed)
        arranged = scratch.stage(stores.arrange(stores.keyed(pieces, g)), "arranged")
        most = stores.rows_a_file(arranged, FILES_A_CORE)
        for n in missing:
            _STORES[key(n)] = g, stores.write(arranged, scratch.fresh(spark, f"{feed}-{n}-hilbert"), n, most_rows=most)
    return _STORES[key(names[0])][0], {n: _STORES[key(n)][1] for n in names}


def _cut(spark: SparkSession, sf_dir: str, feed: str) -> tuple[GridSpec, DataFrame]:
    """Grid and pieces of the feed, once per application; its running sums are computed once for both."""
    key = (spark.sparkContext.applicationId, sf_dir, feed, "pieces")
    if key not in _STORES:
        f = scratch.stage(feeds.fixes(spark, sf_dir, feed), "fixes")
        g = grids.fit_domain(f, feeds.BITS[feed])
        _STORES[key] = g, scratch.stage(segment.cut(f, g, plan="auto"), "pieces")
    return _STORES[key]


def pieces_of(spark: SparkSession, sf_dir: str, feed: str) -> tuple[GridSpec, DataFrame]:
    held(spark, sf_dir, feed)
    return _cut(spark, sf_dir, feed)


def asked(spark: SparkSession, g: GridSpec, feed: str) -> Box:
    return workload.box(spark, g, ASKED[feed], FRAC)


_LEGS = ("mover", "x1", "y1", "t1", "x2", "y2", "t2")
_BOUNDS = ("x_lo", "x_hi", "y_lo", "y_hi", "t_lo", "t_hi")
_PIECE = ("mover", "piece_no", "n_fixes", *_BOUNDS)


def with_pieces(feed: str, bits: int | None = None) -> str:
    return "with " + segment.pieces_sql(feeds.feed_sql(feed), bits or feeds.BITS[feed])


def with_legs(feed: str) -> str:
    """CTEs up to ``legs``: successive fixes of every mover with their number and piece."""
    return f"""{with_pieces(feed)},
    legs as (select * from (select mover, piece_no, row_number() over (w) - 1 as leg_no, lag(x) over (w) as x1, lag(y) over (w) as y1, lag(t_us) over (w) as t1, x as x2, y as y2, t_us as t2
             from runs window w as (partition by mover order by t_us, fix_no)) where leg_no > 0)"""


def hit_sql(box: str = "b") -> str:
    """Leg meets box: its own bounds first, then the slab test."""
    near = " and ".join(f"least({a}1, {a}2) <= {box}.{a}_hi and greatest({a}1, {a}2) >= {box}.{a}_lo" for a in ("x", "y", "t"))
    return f"{near} and {slab_sql({c: f'{box}.{c}' for c in _BOUNDS})}"


def with_hits(feed: str, number: int | None = None) -> str:
    number = number or ASKED[feed]
    return f"""{with_legs(feed)},
    b as (select * from ({workload.boxes_sql(number, FRAC)}) where box_id = {number}),
    hits as (select legs.* from legs, b where {hit_sql()})"""


def batch_sql(feed: str, n: int) -> str:
    return f"""{with_legs(feed)},
    b as ({workload.boxes_sql(n, FRAC)}),
    found as (select box_id, mover, leg_no from b, legs where {hit_sql()}),
    counts as (select b.box_id, count(found.mover) as n_legs from b left join found using (box_id) group by b.box_id)"""


# ---- feeds, grid, curve

for _f in feeds.FEEDS:
    register(f"feed_{_f}", feeds.feed_sql(_f))(lambda s, d, f=_f: feeds.fixes(s, d, f))
    register(f"domain_{_f}", f"select min(x) as x_lo, max(x) as x_hi, min(y) as y_lo, max(y) as y_hi, min(t_us) as t_lo, max(t_us) as t_hi from ({feeds.feed_sql(_f)})")(
        lambda s, d, f=_f: grids.extents(feeds.fixes(s, d, f))
    )


@register("dropped_fixes", "select cast(0 as bigint) as dropped")
def dropped_fixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return feeds.dropped(feeds.raw(spark, sf_dir, "jumps"))


@register("cells_walk_b4", f"{with_pieces('walk', 4)} select cx, cy, ct, count(*) as n from cells group by all")
def cells_walk_b4(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grids.cell_counts(*grid_of(spark, sf_dir, "walk", 4))


@register("occupied_cells_supply", f"{with_pieces('supply')} select cast(4096 as bigint) as cells, count(distinct (cx, cy, ct)) as occupied from cells")
def occupied_cells_supply(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, g = grid_of(spark, sf_dir, "supply")
    return grids.cell_counts(f, g).agg(F.lit(g.cells).cast("long").alias("cells"), F.count(F.lit(1)).alias("occupied"))


@register("approx_cells", "select true as close")
def approx_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, g = grid_of(spark, sf_dir, "supply")
    cells = grids.with_cell(f, g)
    here = F.struct("cx", "cy", "ct")
    counts = cells.agg(F.approx_count_distinct(here, 0.02).alias("a"), F.count_distinct(here).alias("e"))
    return counts.select((F.abs(F.col("a") - F.col("e")) <= 0.1 * F.col("e") + 5).alias("close"))


_FULL3 = f"""{with_pieces('supply', 3)},
    occ as (select * from (select distinct cx from cells), (select distinct cy from cells), (select distinct ct from cells)),
    k as ({curve.hilbert_sql('occ', 3)}),
    s as (select key, abs(cx - lag(cx) over (w)) + abs(cy - lag(cy) over (w)) + abs(ct - lag(ct) over (w)) as step from k window w as (order by key))
    select count(distinct key) as keys, count(*) filter (where step = 1) as unit_steps, min(key) as least, max(key) as most from s"""


@register("hilbert_full_grid_b3", _FULL3)
def hilbert_full_grid_b3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The whole grid over the feed's domain: every x, y and time slice of its cells with every other. At most 512 cells are ordered."""
    cells = scratch.stage(grids.cell_counts(*grid_of(spark, sf_dir, "supply", 3)), "cells")
    full = cells.select("cx").distinct().crossJoin(cells.select("cy").distinct()).crossJoin(cells.select("ct").distinct())
    df = full.withColumn("key", curve.hilbert_key(F.col("cx"), F.col("cy"), F.col("ct"), 3))
    w = Window.orderBy("key")
    step = sum((F.abs(F.col(c) - F.lag(c).over(w)) for c in ("cx", "cy", "ct")), F.lit(0))
    return df.withColumn("step", step).agg(F.count_distinct("key").alias("keys"), F.count_if(F.col("step") == 1).alias("unit_steps"), F.min("key").alias("least"), F.max("key").alias("most"))


@register("hilbert_roundtrip", "select cast(0 as bigint) as mismatches")
def hilbert_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, g = grid_of(spark, sf_dir, "supply")
    back = curve.hilbert_cell(curve.hilbert_key(F.col("cx"), F.col("cy"), F.col("ct"), g.bits), g.bits)
    cells = grids.cell_counts(f, g).withColumn("back", back)
    return cells.agg(F.count_if(F.col("back") != F.struct("cx", "cy", "ct")).alias("mismatches"))


_CELLS4 = f"{with_pieces('walk', 4)}, occ as (select distinct cx, cy, ct from cells)"
_MORTON = " + ".join(f"((cast({c} as bigint) >> {b}) & 1) * {1 << (3 * b + s)}" for b in range(4) for c, s in (("cx", 2), ("cy", 1), ("ct", 0)))
for _n, _sql in (
    ("hilbert", f"{_CELLS4} {curve.hilbert_sql('occ', 4)}"),
    ("zorder", f"{_CELLS4} select cx, cy, ct, cast({_MORTON} as bigint) as key from occ"),
    ("rowmajor", f"{_CELLS4} select cx, cy, ct, cast(cx * 256 + cy * 16 + ct as bigint) as key from occ"),
):
    register(f"{_n}_keys_walk_b4", _sql)(
        lambda s, d, n=_n: grids.cell_counts(*grid_of(s, d, "walk", 4)).select("cx", "cy", "ct", curve.KEYS[n](F.col("cx"), F.col("cy"), F.col("ct"), 4).alias("key"))
    )


# ---- cutting

for _f in feeds.FEEDS:
    register(f"pieces_{_f}_b{feeds.BITS[_f]}", f"{with_pieces(_f)} select {', '.join(_PIECE)} from pieces")(lambda s, d, f=_f: segment.cut(*grid_of(s, d, f)).select(*_PIECE))


_AXES = (5, 3, 2)


@register("pieces_walk_axis_bits", f"{with_pieces('walk', _AXES)} select {', '.join(_PIECE)} from pieces")
def pieces_walk_axis_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, g = grid_of(spark, sf_dir, "walk")
    return segment.cut(f, g.with_bits(_AXES)).select(*_PIECE)


@register("pieces_gap_in_plane")
def pieces_gap_in_plane(spark: SparkSession, sf_dir: str) -> DataFrame:
    return segment.cut_gap(feeds.fixes(spark, sf_dir, "supply"), 30 * _DAY, 2_000_000.0).select(*_PIECE)


@register(
    "pieces_nocarry_supply_b4",
    f"{with_pieces('supply')} select count(*) - (select count(*) from pieces) as kept, (select count(*) from pieces) - count(distinct mover) as lost from runs",
)
def pieces_nocarry_supply_b4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Negative control: without carrying, legs between pieces are lost."""
    f, g = grid_of(spark, sf_dir, "supply")
    bare = segment.cut(f, g, carry=False).agg(F.sum(F.col("n_fixes") - 1).alias("kept"))
    all_ = f.agg((F.count(F.lit(1)) - F.count_distinct("mover")).alias("legs"))
    return bare.join(all_).select("kept", (F.col("legs") - F.col("kept")).alias("lost"))


for _f in feeds.FEEDS:
    register(f"pieces_{_f}_column_batches", f"{with_pieces(_f)} select {', '.join(_PIECE)} from pieces")(lambda s, d, f=_f: segment.cut(*grid_of(s, d, f), plan="arrow").select(*_PIECE))


@register("pieces_chunked_equals_window", "select cast(0 as bigint) as missing, cast(0 as bigint) as extra")
def pieces_chunked_equals_window(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, g = grid_of(spark, sf_dir, "supply")
    a, b = (segment.cut(f, g, plan=p).select(*_PIECE, F.to_json("pts").alias("pts")) for p in ("chunked", "window"))
    return measure.differences(a, b)


def _flagged_sql(new: str, feed: str = "walk") -> str:
    return f"""with fixes as ({feeds.feed_sql(feed)}),
    steps as (select *, lag(x) over (w) as px, lag(y) over (w) as py, lag(t_us) over (w) as pt, row_number() over (w) as rn from fixes window w as (partition by mover order by t_us, fix_no)),
    runs as (select *, {new} as new from steps),
    named as (select *, cast(sum(case when new then 1 else 0 end) over (partition by mover order by t_us, fix_no rows between unbounded preceding and current row) as bigint) as piece_no from runs)
    select mover, piece_no, count(*) + max(case when new and px is not null then 1 else 0 end) as n_fixes,
      min(case when new and px is not null then least(x, px) else x end) as x_lo, max(case when new and px is not null then greatest(x, px) else x end) as x_hi,
      min(case when new and px is not null then least(y, py) else y end) as y_lo, max(case when new and px is not null then greatest(y, py) else y end) as y_hi,
      min(case when new and px is not null then least(t_us, pt) else t_us end) as t_lo, max(case when new and px is not null then greatest(t_us, pt) else t_us end) as t_hi
    from named group by mover, piece_no"""


_DAY = 86_400_000_000
register("pieces_whole", _flagged_sql("rn = 1"))(lambda s, d: segment.cut_none(feeds.fixes(s, d, "walk")).select(*_PIECE))
register("pieces_every_50", _flagged_sql("(rn - 1) % 50 = 0"))(lambda s, d: segment.cut_every(feeds.fixes(s, d, "walk"), 50).select(*_PIECE))
_SQL["pieces_gap_in_plane"] = _flagged_sql(f"coalesce(t_us - pt > {30 * _DAY} or sqrt((x - px) * (x - px) + (y - py) * (y - py)) > 2000000.0, true)", "supply")
register("pieces_gap", _flagged_sql(f"coalesce(t_us - pt > {_DAY}, true)"))(lambda s, d: segment.cut_gap(feeds.fixes(s, d, "walk"), _DAY).select(*_PIECE))


@register(
    "lone_pieces",
    f"{with_pieces('walk')}, m as (select mover, max(piece_no) as last from pieces group by mover) select count(*) as all_pieces, count(*) - sum(case when n_fixes = 1 and piece_no = 1 and last > 1 then 1 else 0 end)::bigint as without_lone from pieces join m using (mover)",
)
def lone_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, g = grid_of(spark, sf_dir, "walk")
    a = segment.cut(f, g).agg(F.count(F.lit(1)).alias("all_pieces"))
    return a.join(segment.cut(f, g, keep_lone=False).agg(F.count(F.lit(1)).alias("without_lone")))


_SWEEP = (2, 3, 4, 5, 8)


def _sweep_sql() -> str:
    w = "(partition by mover order by t_us, fix_no)"
    parts = []
    for b in _SWEEP:
        differs = " or ".join(f"({c} >> {8 - b}) <> (p{c} >> {8 - b})" for c in ("cx", "cy", "ct"))
        parts.append(f"select cast({b} as integer) as bits, count(*) filter (where pcx is null or {differs}) as pieces, count(*) filter (where pcx is null or {differs}) - count(*) filter (where pcx is null) as carried, count(*) as fixes from s")
    return f"{with_pieces('supply', 8)}, s as (select *, lag(cx) over {w} as pcx, lag(cy) over {w} as pcy, lag(ct) over {w} as pct from cells) " + " union all ".join(parts)


@register("replication_by_bits", _sweep_sql())
def replication_by_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, g = grid_of(spark, sf_dir, "supply", 8)
    return grids.advise_bits(f, g, list(_SWEEP))


@register("replication_supply", f"{with_pieces('supply')} select (select count(*) from fixes) as fixes, count(*) as pieces, count(distinct mover) as movers, count(*) - count(distinct mover) as carried, cast(sum(n_fixes) as bigint) as stored from pieces")
def replication_supply(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure.replication(segment.cut(*grid_of(spark, sf_dir, "supply")))


# ---- layouts

_STORED = f"""{with_pieces('supply')},
    stored as (select mover, piece_no, fix_no * 2 as o, x, y, t_us as t from runs union all select mover, piece_no, fix_no * 2 - 1 as o, px, py, pt from runs where new and px is not null)
    select mover, piece_no, row_number() over (partition by mover, piece_no order by o) - 1 as i, x, y, t from stored"""
for _l in layouts.ENCODERS:
    register(f"pack_roundtrip_{_l}", _STORED)(lambda s, d, n=_l: layouts.decode(stores.open_store(s, held(s, d, "supply", n)[1]), n))
register("pack_roundtrip_packed_sql", _STORED)(lambda s, d: layouts.decode(stores.open_store(s, held(s, d, "supply")[1]), "packed", engine="sql"))


@register("packed_buffer_lengths", f"{with_pieces('walk')} select mover, piece_no, 8 * n_fixes as xs, 8 * n_fixes as ys, 8 * n_fixes as ts from pieces")
def packed_buffer_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = stores.open_store(spark, held(spark, sf_dir, "walk")[1])
    return df.select("mover", "piece_no", *[F.octet_length(c).cast("long").alias(c) for c in ("xs", "ys", "ts")])


@register("wkb_line_lengths", f"{with_pieces('walk')} select mover, piece_no, 9 + 16 * n_fixes as line, n_fixes as times from pieces")
def wkb_line_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = stores.open_store(spark, held(spark, sf_dir, "walk", "wkb_bounds")[1])
    return df.select("mover", "piece_no", F.octet_length("line").cast("long").alias("line"), F.size("times").cast("long").alias("times"))


# ---- range queries


def _hits(feed: str) -> str:
    return f"{with_hits(feed)} select {', '.join(_LEGS)} from hits"


def _range(feed: str, layout: str, engine: str = "arrow", order: str = "hilbert", pruned: bool = False) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, s = held(spark, sf_dir, feed, layout, order)
        box = asked(spark, g, feed)
        df = stores.open_for(spark, s, box) if pruned else stores.open_store(spark, s)
        return rangeq.range_legs(df, box, layout, engine).select(*_LEGS)

    return run


for _f in ("supply", "walk"):
    for _l in layouts.ENCODERS:
        register(f"range_legs_{_f}_{_l}", _hits(_f))(_range(_f, _l))
for _f in ("jumps", "buyers"):
    register(f"range_legs_{_f}_packed", _hits(_f))(_range(_f, "packed"))
for _l in ("packed", "nested", "arrays"):
    register(f"range_legs_sql_engine_{_l}", _hits("walk"))(_range("walk", _l, engine="sql"))
for _o in ("zorder", "rowmajor", "time", "random", "input", "str"):
    register(f"range_legs_order_{_o}", _hits("walk"))(_range("walk", "packed", order=_o))
register("range_legs_manifest", _hits("walk"))(_range("walk", "packed", pruned=True))


@register("range_legs_after_append", _hits("walk"))
def range_legs_after_append(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Half of the movers stored, the others appended; the manifest must name both."""
    g, pieces = pieces_of(spark, sf_dir, "walk")
    late = F.pmod(F.xxhash64("mover"), F.lit(2)) == 0
    s = stores.save(stores.keyed(pieces.where(~late), g), scratch.fresh(spark, "grown"))
    stores.append(layouts.to_packed(pieces.where(late)), s)
    box = asked(spark, g, "walk")
    return rangeq.range_legs(stores.open_for(spark, s, box), box).select(*_LEGS)


_OPEN = f"{with_legs('walk')}, b as (select cast('-inf' as double) as x_lo, cast('inf' as double) as x_hi, y_lo, y_hi, cast('-inf' as double) as t_lo, t_hi from ({workload.boxes_sql(2, FRAC)}) where box_id = 2) select {', '.join(_LEGS)} from legs, b where {hit_sql()}"


def _open_box(engine: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, s = held(spark, sf_dir, "walk")
        box = asked(spark, g, "walk")
        box = Box(-math.inf, math.inf, box.y_lo, box.y_hi, -math.inf, box.t_hi)
        return rangeq.range_legs(stores.open_for(spark, s, box), box, engine=engine).select(*_LEGS)

    return run


for _e in ("arrow", "sql"):
    register(f"range_legs_open_{_e}", _OPEN)(_open_box(_e))


@register("range_legs_either_box", f"{with_legs('walk')}, bb as ({workload.boxes_sql(7, FRAC)}) select {', '.join(_LEGS)} from legs where exists (select 1 from bb as b where box_id in (2, 7) and {hit_sql()})")
def range_legs_either_box(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, s = held(spark, sf_dir, "walk")
    return rangeq.range_legs_any(stores.open_store(spark, s), [workload.box(spark, g, k, FRAC) for k in (2, 7)]).select(*_LEGS)


@register("range_legs_brute", _hits("walk"))
def range_legs_brute(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, g = grid_of(spark, sf_dir, "walk")
    return rangeq.brute_legs(f, asked(spark, g, "walk")).select(*_LEGS)


@register("trail_legs_chunked", "select cast(0 as bigint) as missing, cast(0 as bigint) as extra")
def trail_legs_chunked(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trail numbers by chunks of three pieces against those by whole movers, both modes."""
    g, s = held(spark, sf_dir, "supply")
    legs = rangeq.range_legs(stores.open_store(spark, s), asked(spark, g, "supply"))
    a, b = (functools.reduce(DataFrame.unionByName, [rangeq.number_trails(legs, m, c).select(F.lit(m).alias("mode"), "mover", "piece_no", "leg_no", "trail_no") for m in ("runs", "chain")]) for c in (3, None))
    return measure.differences(a, b)


@register("connector_legs", _hits("walk"))
def connector_legs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The box query by ``format('stlake')``."""
    connector.register(spark)
    g, s = held(spark, sf_dir, "walk")
    box = asked(spark, g, "walk")
    return spark.read.format("stlake").options(path=s.path, **{c: repr(float(getattr(box, c))) for c in _BOUNDS}).load().select(*_LEGS)


@register("range_legs_one_axis", _hits("walk"))
def range_legs_one_axis(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Single-attribute pruning: time alone is pushed, the rest is left to refinement."""
    g, s = held(spark, sf_dir, "walk")
    box = asked(spark, g, "walk")
    return rangeq.refine(rangeq.prefilter(stores.open_store(spark, s), box, axes=("t",)), box, "packed").select(*_LEGS)


@register("range_pieces_supply", f"{with_hits('supply')} select mover, piece_no, count(*) as n_hits from hits group by all")
def range_pieces_supply(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, s = held(spark, sf_dir, "supply")
    return rangeq.range_pieces(stores.open_store(spark, s), asked(spark, g, "supply"))


_MEETS = " and ".join(f"p.{a}_lo <= b.{a}_hi and p.{a}_hi >= b.{a}_lo" for a in ("x", "y", "t"))


@register("range_candidates_supply", f"{with_hits('supply')} select p.mover, p.piece_no from pieces p, b where {_MEETS}")
def range_candidates_supply(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, s = held(spark, sf_dir, "supply")
    return rangeq.prefilter(stores.open_store(spark, s), asked(spark, g, "supply")).select("mover", "piece_no")


def _trails_sql(feed: str, goes_on: str) -> str:
    return f"""{with_hits(feed)},
    o as (select *, lag(leg_no) over (w) as pl, lag(piece_no) over (w) as pp from hits window w as (partition by mover order by leg_no)),
    r as (select *, cast(sum(case when {goes_on} then 0 else 1 end) over (partition by mover order by leg_no rows between unbounded preceding and current row) as bigint) as trail_no from o)
    select mover, trail_no, count(*) as n_legs, min(t1) as t_first, max(t2) as t_last from r group by mover, trail_no"""


def _trails(feed: str, mode: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, s = held(spark, sf_dir, feed)
        return rangeq.range_trails(stores.open_store(spark, s), asked(spark, g, feed), mode=mode).select("mover", "trail_no", "n_legs", "t_first", "t_last")

    return run


for _f in ("walk", "supply"):
    register(f"range_trails_runs_{_f}", _trails_sql(_f, "leg_no = pl + 1"))(_trails(_f, "runs"))
    register(f"range_trails_chain_{_f}", _trails_sql(_f, "piece_no <= pp + 1"))(_trails(_f, "chain"))


@register("range_whole_domain", f"{with_legs('walk')} select count(*) as n_legs from legs")
def range_whole_domain(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, s = held(spark, sf_dir, "walk")
    box = Box(g.x_lo, g.x_hi, g.y_lo, g.y_hi, g.t_lo, g.t_hi)
    return rangeq.range_legs(stores.open_store(spark, s), box).agg(F.count(F.lit(1)).alias("n_legs"))


@register("range_outside", "select cast(0 as bigint) as n_legs")
def range_outside(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, s = held(spark, sf_dir, "walk")
    box = Box(g.x_hi + 1, g.x_hi + 2, g.y_lo, g.y_hi, g.t_lo, g.t_hi)
    return rangeq.range_legs(stores.open_store(spark, s), box).agg(F.count(F.lit(1)).alias("n_legs"))


_RECT = {"x_lo": -0.05, "x_hi": 0.1, "y_lo": -0.1, "y_hi": 0.05}


def _static_points(layout: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        p = feeds.points(spark, sf_dir)
        pt = F.struct("x", "y", F.lit(0).cast("long").alias("t"))
        lone = p.select(F.col("vec_id").cast("string").alias("mover"), F.lit(1).cast("long").alias("piece_no"), F.array(pt).alias("pts"), F.col("x").alias("x_lo"), F.col("x").alias("x_hi"), F.col("y").alias("y_lo"), F.col("y").alias("y_hi"))
        made = layouts.to_static_wkb(lone) if layout == "static_wkb" else layouts.to_static_nested(lone)
        return rangeq.range_static(made, layout, **_RECT).select(F.col("mover").alias("vec_id"))

    return run


_RECT_SQL = f"select cast(vec_id as varchar) as vec_id from (select vec_id, cast(embedding[1] as double) as x, cast(embedding[2] as double) as y from embeddings) where x between {_RECT['x_lo']}::double and {_RECT['x_hi']}::double and y between {_RECT['y_lo']}::double and {_RECT['y_hi']}::double"
for _l in ("static_wkb", "static_nested"):
    register(f"range_{_l}_points", _RECT_SQL)(_static_points(_l))


def _static_lines(layout: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, p = pieces_of(spark, sf_dir, "walk")
        box = asked(spark, g, "walk")
        made = layouts.to_static_wkb(p) if layout == "static_wkb" else layouts.to_static_nested(p)
        found = rangeq.range_static(made, layout, box.x_lo, box.x_hi, box.y_lo, box.y_hi)
        return found.join(p.where("n_fixes > 1").select("mover", "piece_no"), ["mover", "piece_no"])

    return run


_FLAT = f"least(x1, x2) <= b.x_hi and greatest(x1, x2) >= b.x_lo and least(y1, y2) <= b.y_hi and greatest(y1, y2) >= b.y_lo and {slab_sql({c: f'b.{c}' for c in _BOUNDS}, {'x': ('x1', 'cast(x2 as double)'), 'y': ('y1', 'cast(y2 as double)')})}"
for _l in ("static_wkb", "static_nested"):
    register(f"range_{_l}_lines", f"{with_hits('walk')} select distinct mover, piece_no from legs, b where {_FLAT}")(_static_lines(_l))


# ---- measures and workloads


@register("filter_false_positives", f"{batch_sql('jumps', 1000)}, c as (select box_id, count(*) as candidates from b, pieces p where {_MEETS} group by box_id), h as (select box_id, count(distinct (legs.mover, piece_no)) as hits from b, legs where {hit_sql()} group by box_id) select b.box_id, coalesce(candidates, 0) as candidates, coalesce(hits, 0) as hits from b left join c using (box_id) left join h using (box_id)")
def filter_false_positives(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, s = held(spark, sf_dir, "jumps")
    return rangeq.false_positives(stores.open_store(spark, s), workload.boxes(spark, g, 1000, FRAC))


@register("leg_test_agreement", "select cast(0 as bigint) as disagreements")
def leg_test_agreement(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, g = grid_of(spark, sf_dir, "jumps")
    box = asked(spark, g, "jumps")
    limits = ((box.x_lo, box.x_hi), (box.y_lo, box.y_hi), (box.t_lo, box.t_hi))

    def run(frames):
        for p in frames:
            ends = [tuple(p[f"{c}{n}"].to_numpy() for c in ("x", "y", "t")) for n in ("1", "2")]
            p["sat"] = separating_hits(*ends, limits)
            yield p[["slab", "sat"]]

    legs = rangeq.legs_of(f).withColumn("slab", F.expr(slab_sql({c: f"cast({getattr(box, c)!r} as double)" for c in _BOUNDS})))
    return legs.mapInPandas(run, "slab boolean, sat boolean").agg(F.count_if(F.col("slab") != F.col("sat")).alias("disagreements"))


@register("box_workload", f"with dom as (select min(x) as x_lo, max(x) as x_hi, min(y) as y_lo, max(y) as y_hi, min(t_us) as t_lo, max(t_us) as t_hi from ({feeds.feed_sql('walk')})) {workload.boxes_sql(1000, FRAC)}")
def box_workload(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workload.boxes(spark, grid_of(spark, sf_dir, "walk")[1], 1000, FRAC)


@register("boxes_at_fixes_hit", "select cast(50 as bigint) as boxes, cast(0 as bigint) as empty")
def boxes_at_fixes_hit(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, s = held(spark, sf_dir, "supply")
    boxes = workload.boxes_at_fixes(feeds.fixes(spark, sf_dir, "supply"), g, 50, 0.05)
    counts = rangeq.batch_counts(stores.open_store(spark, s), boxes)
    return counts.agg(F.count(F.lit(1)).alias("boxes"), F.count_if(F.col("n_legs") == 0).alias("empty"))


def _batch(feed: str, n: int, strategy: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, s = held(spark, sf_dir, feed)
        return rangeq.batch_counts(stores.open_store(spark, s), workload.boxes(spark, g, n, FRAC), strategy=strategy, coarse=(g, 3))

    return run


for _f in ("walk", "buyers"):
    for _s in ("bnl", "grid"):
        register(f"range_batch_{_s}_{_f}", f"{batch_sql(_f, 1000)} select * from counts")(_batch(_f, 1000, _s))

_CLASSED = f"{batch_sql('buyers', 1000)}, k as (select box_id, n_legs, ntile(5) over (order by n_legs, box_id) as f from counts), named as (select box_id, n_legs, case f when 1 then 'A' when 3 then 'B' when 5 then 'C' end as class from k)"


@register("box_classes", f"{_CLASSED} select * from named")
def box_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workload.classify(_batch("buyers", 1000, "bnl")(spark, sf_dir))


@register(
    "box_classes_by_value",
    f"{batch_sql('buyers', 1000)}, q as (select quantile_disc(n_legs, 0.2) as p20, quantile_disc(n_legs, 0.4) as p40, quantile_disc(n_legs, 0.6) as p60, quantile_disc(n_legs, 0.8) as p80 from counts) select box_id, n_legs, case when n_legs <= p20 then 'A' when n_legs between p40 and p60 then 'B' when n_legs > p80 then 'C' end as class from counts, q",
)
def box_classes_by_value(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workload.classify_by_value(_batch("buyers", 1000, "bnl")(spark, sf_dir))


@register("class_summary", f"{_CLASSED} select class, count(*) as boxes, cast(sum(n_legs) as bigint) as legs from named where class is not null group by class")
def class_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workload.class_summary(box_classes(spark, sf_dir))


def _compact_sql() -> str:
    n = 16

    def index(c: str, a: str) -> str:
        if a == "t":
            return f"least({n - 1}, ((p.{c} - t_lo_) * {n}) // (t_hi_ - t_lo_))"
        return f"cast(least({n - 1}, floor((p.{c} - {a}_lo_) / ({a}_hi_ - {a}_lo_) * cast({n} as double))) as bigint)"

    dom = "(select " + ", ".join(f"{c} as {c}_" for c in _BOUNDS) + " from dom) q"
    cells = ", ".join(f"{index(c, c[0])} as {c}" for c in _BOUNDS)
    volume = " * ".join(f"(max({a}_hi) - min({a}_lo) + 1)" for a in ("x", "y", "t"))
    keys = {"hilbert": "h.key", "zorder": f"cast({_MORTON} as bigint)", "rowmajor": "p.cx * 256 + p.cy * 16 + p.ct", "time": "p.t_lo"}
    parts = [
        f"select '{name}' as sorted_by, count(*) as groups, cast(sum(v) as bigint) as cells from (select {volume} as v from (select {cells}, (row_number() over (order by {key}, p.mover, p.piece_no) - 1) // 50 as g from pieces p join h using (cx, cy, ct), {dom}) group by g)"
        for name, key in keys.items()
    ]
    return f"{with_pieces('supply')}, occ as (select distinct cx, cy, ct from pieces), h as ({curve.hilbert_sql('occ', 4)}) " + " union all ".join(parts)


@register("page_compactness_by_order", _compact_sql())
def page_compactness_by_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, p = pieces_of(spark, sf_dir, "supply")
    return measure.compactness(g, {o: stores.keyed(p, g, o) for o in ("hilbert", "zorder", "rowmajor", "time")})


@register("hilbert_pages_more_compact_than_random", "select true as holds")
def hilbert_pages_more_compact_than_random(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, p = pieces_of(spark, sf_dir, "supply")
    by = measure.compactness(g, {o: stores.keyed(p, g, o) for o in ("hilbert", "random")}).groupBy().pivot("sorted_by", ["hilbert", "random"]).agg(F.first("cells"))
    return by.select((F.col("hilbert") < F.col("random")).alias("holds"))


@register("store_sizes")
def store_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for feed in ("supply", "walk"):
        sizes = measure.store_sizes(spark, {n: held(spark, sf_dir, feed, n)[1] for n in layouts.ENCODERS}).select(F.lit(feed).alias("feed"), "*")
        out = sizes if out is None else out.unionByName(sizes)
    return out


@register("scan_rows_by_layout")
def scan_rows_by_layout(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = {n: held(spark, sf_dir, "supply", n) for n in layouts.ENCODERS}
    g = found["packed"][0]
    return measure.scan_rows(spark, {n: s for n, (_, s) in found.items()}, asked(spark, g, "supply"))


@register("scan_rows_by_order")
def scan_rows_by_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = {o: held(spark, sf_dir, "supply", order=o) for o in stores.ORDERS}
    g = found["hilbert"][0]
    return measure.scan_rows(spark, {o: s for o, (_, s) in found.items()}, asked(spark, g, "supply"))


COMPARED = ("packed", "wkb_bounds", "nested")


#: The two sets of the timed experiments.
TIMED = ("supply", "walk")


def classed_boxes(spark: SparkSession, s: stores.Store, g: GridSpec, n: int = 1000, each: int | None = None) -> dict[str, list[Box]]:
    """Boxes of classes A, B and C of a workload of ``n``: all of them, or ``each`` of a class at equal steps of its order by result size."""
    boxes = workload.boxes(spark, g, n, FRAC)
    named = workload.classify(rangeq.batch_counts(stores.open_store(spark, s), boxes)).where("class is not null")
    rows = named.join(boxes, "box_id").orderBy("class", "n_legs", "box_id").collect()  # three fifths of n
    out = {}
    for k in "ABC":
        own = [Box(**{c: r[c] for c in _BOUNDS}) for r in rows if r["class"] == k]
        m = len(own) if each is None else min(each, len(own))
        out[k] = [own[(2 * i + 1) * len(own) // (2 * m)] for i in range(m)]
    return out


def experiment(spark: SparkSession, sf_dir: str, feed: str, each: int | None = None, repeats: int = 3) -> DataFrame:
    """Mean seconds and their standard error by layout and class, and the gain of ``packed`` over the best competitor in percent.

    Classes come from 1,000 boxes in one batch; ``each`` boxes of a class are timed (all, if not given).
    """
    g, found = held_in(spark, sf_dir, feed, COMPARED)
    picked = classed_boxes(spark, found["packed"], g, each=each)
    times = measure.time_boxes(spark, found, picked, repeats=repeats)
    gain = measure.gains(times)
    rows = [(feed, t.layout, t.kind, len(picked[t.kind]), len(t.seconds), t.mean, t.error, 100 * gain[t.kind]) for t in times]
    return spark.createDataFrame(rows, "feed string, layout string, class string, boxes long, timings long, seconds double, error double, packed_gain double")


for _f in TIMED:
    register(f"fig2_{_f}")(lambda s, d, f=_f: experiment(s, d, f, each=20))


@register("experiment_ingest_times")
def experiment_ingest_times(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds by set and layout: reading, fitting, cutting and arranging, which all layouts share, and encoding and writing."""
    rows = []
    for feed in TIMED:

        def pieces(feed: str = feed) -> DataFrame:
            f, g = grid_of(spark, sf_dir, feed)
            return scratch.stage(stores.keyed(segment.cut(f, g, plan="auto"), g), "pieces")

        shared, own = measure.time_ingest(pieces, COMPARED, scratch.fresh(spark, f"timed-{feed}"))
        rows += [(feed, n, shared, t) for n, t in own]
    return spark.createDataFrame(rows, "feed string, layout string, shared_seconds double, own_seconds double")


@register("experiment_precision")
def experiment_precision(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sweep of the grid's precision: pieces, rows and bytes that a box's filter reads, and seconds of five boxes of classes B and C."""
    f, g = grid_of(spark, sf_dir, "supply")
    f, made, rows = scratch.stage(f, "fixes"), {}, []
    for bits in (2, 3, 4, 5, 8):
        pieces = scratch.stage(stores.keyed(segment.cut(f, g.with_bits(bits), plan="arrow"), g.with_bits(bits)), "pieces")
        made[bits] = pieces, stores.save(pieces, scratch.fresh(spark, f"bits{bits}"))
    box = asked(spark, g, "supply")
    # boxes follow from the domain and result sizes from the legs, so classes are those of every precision
    picked = {k: v for k, v in classed_boxes(spark, made[g.bits][1], g, each=5).items() if k != "A"}
    for bits, (pieces, s) in made.items():
        m, rg = measure.scan_metrics(rangeq.prefilter(stores.open_store(spark, s), box)), measure.row_groups(spark, s, box)
        times = {t.kind: t.mean for t in measure.time_boxes(spark, {"packed": s}, picked, warmup=1, repeats=1)}
        rows.append((bits, pieces.count(), m["rows"], measure.store_bytes(spark, s.path), rg["bytes_met"], times["B"], times["C"]))
    return spark.createDataFrame(rows, "bits int, pieces long, scanned long, bytes long, bytes_met long, seconds_b double, seconds_c double")


@register("experiment_repeated_fields")
def experiment_repeated_fields(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ablation of repeated fields: five boxes of each class over all five layouts, filter and refinement alone and with joining up."""
    found = {n: held(spark, sf_dir, "supply", n, page_rows=None) for n in layouts.ENCODERS}
    g, s = found["packed"]
    times = measure.time_boxes(spark, {n: s for n, (_, s) in found.items()}, classed_boxes(spark, s, g, each=5), warmup=1, repeats=1, steps=("legs", "trails"))
    return spark.createDataFrame([(t.layout, t.kind, t.step, t.mean, t.error) for t in times], "layout string, class string, step string, seconds double, error double")


# ---- what the measures must show at any size


@register("scan_bounds_by_layout", f"{with_pieces('supply')} select l as store, count(*) as stored, l <> 'nested' as skips from pieces, (select unnest(['packed', 'wkb_bounds', 'nested', 'nested_bounds', 'arrays']) as l) group by l")
def scan_bounds_by_layout(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Only the layout without bounds reads every piece."""
    return scan_rows_by_layout(spark, sf_dir).select("store", "stored", (F.col("scanned") < F.col("stored")).alias("skips"))


@register("scan_bounds_by_order", "select true as within, true as hilbert_best_of_both")
def scan_bounds_by_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows read lie between the candidates and all; Hilbert order reads no more than random order."""
    g, s = held(spark, sf_dir, "supply")
    n = rangeq.prefilter(stores.open_store(spark, s), asked(spark, g, "supply")).count()
    by = scan_rows_by_order(spark, sf_dir)
    read = lambda o: F.max(F.when(F.col("store") == o, F.col("scanned")))
    return by.agg(F.min((F.col("scanned") >= n) & (F.col("scanned") <= F.col("stored"))).alias("within"), (read("hilbert") <= read("random")).alias("hilbert_best_of_both"))


@register("size_bounds", "select f as feed, true as near_wkb, true as under_raw from (select unnest(['supply', 'walk']) as f)")
def size_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The packed store is within a fifth of the size of the WKB one, and under the raw 24 bytes a stored fix and 150 a piece."""
    rows = []
    for feed in TIMED:
        size = {n: measure.store_bytes(spark, held(spark, sf_dir, feed, n)[1].path) for n in ("packed", "wkb_bounds")}
        fixes, pieces = pieces_of(spark, sf_dir, feed)[1].agg(F.sum("n_fixes"), F.count(F.lit(1))).collect()[0]
        rows.append((feed, abs(size["packed"] / size["wkb_bounds"] - 1) <= 0.2, size["packed"] <= 24 * fixes + 150 * pieces + 20_000))
    return spark.createDataFrame(rows, "feed string, near_wkb boolean, under_raw boolean")


@register("refinement_drops", f"{with_hits('walk')}, c as (select p.* from pieces p, b where {' and '.join(f'p.{a}_lo <= b.{a}_hi and p.{a}_hi >= b.{a}_lo' for a in ('x', 'y', 't'))}), n as (select cast(sum(n_fixes - 1) as bigint) as decoded from c) select decoded, (select count(*) from hits) as hits, decoded - (select count(*) from hits) as dropped from n")
def refinement_drops(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, s = held(spark, sf_dir, "walk")
    return measure.dropped_legs(stores.open_store(spark, s), asked(spark, g, "walk"))


# ---- around the methods


def _knn_sql() -> str:
    return f"""{with_legs('walk')},
    q as (select (x_lo + x_hi) / 2 as qx, (y_lo + y_hi) / 2 as qy, cast(t_lo as double) + cast(t_hi - t_lo as double) / 4 as a, cast(t_lo as double) + 2 * (cast(t_hi - t_lo as double) / 4) as z from dom),
    s as (select mover, x1, y1, x2 - x1 as dx, y2 - y1 as dy, qx, qy from legs, q where cast(t1 as double) <= z and cast(t2 as double) >= a),
    u as (select *, greatest(cast(0 as double), least(cast(1 as double), coalesce(((qx - x1) * dx + (qy - y1) * dy) / nullif(dx * dx + dy * dy, 0), cast(0 as double)))) as f from s),
    d as (select mover, min((x1 + f * dx - qx) * (x1 + f * dx - qx) + (y1 + f * dy - qy) * (y1 + f * dy - qy)) as d2 from u group by mover)
    select mover, row_number() over (order by d2, mover) as rank, d2 from d order by d2, mover limit 10"""


@register("knn_movers", _knn_sql())
def knn_movers(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, s = held(spark, sf_dir, "walk")
    mid = lambda a: (getattr(g, f"{a}_lo") + getattr(g, f"{a}_hi")) / 2
    quarter = (g.t_hi - g.t_lo) / 4
    return knn.nearest_movers(stores.open_store(spark, s), g, mid("x"), mid("y"), g.t_lo + quarter, g.t_lo + 2 * quarter, 10)


def _hit_movers(spark: SparkSession, sf_dir: str, number: int | None = None) -> DataFrame:
    g, s = held(spark, sf_dir, "walk")
    box = workload.box(spark, g, number or ASKED["walk"], FRAC)
    return rangeq.range_legs(stores.open_store(spark, s), box)


def _described(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hit legs with the segment and nation of their mover; dimensions are broadcast only if Spark finds them small."""
    c = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").cast("string").alias("mover"), "c_mktsegment", "c_nationkey")
    n = spark.read.parquet(f"{sf_dir}/nation.parquet").select("n_nationkey", "n_name", "n_regionkey")
    r = spark.read.parquet(f"{sf_dir}/region.parquet").select("r_regionkey", "r_name")
    df = _hit_movers(spark, sf_dir).join(c, "mover").join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    return df.select("mover", "c_mktsegment", "n_name", "r_name")


_DESCRIBED = f"{with_hits('walk')}, d as (select hits.mover, c_mktsegment, n_name, r_name from hits join customer on hits.mover = cast(c_custkey as varchar) join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey)"


@register("moves_by_segment", f"{_DESCRIBED} select c_mktsegment, r_name, count(*) as n_legs, count(distinct mover) as movers from d group by all")
def moves_by_segment(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _described(spark, sf_dir).groupBy("c_mktsegment", "r_name").agg(F.count(F.lit(1)).alias("n_legs"), F.count_distinct("mover").alias("movers"))


@register("hits_rollup", f"{_DESCRIBED} select r_name, n_name, count(*) as n_legs from d group by rollup (r_name, n_name)")
def hits_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _described(spark, sf_dir).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n_legs"))


@register("hits_cube", f"{_DESCRIBED} select c_mktsegment, r_name, count(*) as n_legs from d group by cube (c_mktsegment, r_name)")
def hits_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _described(spark, sf_dir).cube("c_mktsegment", "r_name").agg(F.count(F.lit(1)).alias("n_legs"))


@register("hits_grouping_sets", f"{_DESCRIBED} select c_mktsegment, r_name, count(*) as n_legs from d group by grouping sets ((c_mktsegment), (r_name), ())")
def hits_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _described(spark, sf_dir).groupingSets([[F.col("c_mktsegment")], [F.col("r_name")], []], "c_mktsegment", "r_name").agg(F.count(F.lit(1)).alias("n_legs"))


@register("bounds_by_mover", f"with f as ({feeds.feed_sql('walk')}) select mover, min(x) as x_lo, max(x) as x_hi, min(y) as y_lo, max(y) as y_hi, min(t_us) as t_lo, max(t_us) as t_hi from f group by mover")
def bounds_by_mover(spark: SparkSession, sf_dir: str) -> DataFrame:
    return feeds.fixes(spark, sf_dir, "walk").groupBy("mover").agg(*sqlapi.bounds_agg())


@register("track_lengths", f"{with_legs('walk')} select mover, cast(round(sum(sqrt((x2 - x1) * (x2 - x1) + (y2 - y1) * (y2 - y1)))) as bigint) as length, true as alike from legs group by mover")
def track_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """By the grouped Arrow aggregate and by the expression."""
    legs = rangeq.legs_of(feeds.fixes(spark, sf_dir, "walk"))
    both = legs.groupBy("mover").agg(sqlapi.track_length("x1", "y1", "x2", "y2").alias("a"))
    both = both.join(legs.groupBy("mover").agg(sqlapi.leg_lengths().alias("b")), "mover")
    return both.select("mover", F.round("a").cast("long").alias("length"), (F.abs(F.col("a") - F.col("b")) < 1e-6).alias("alike"))


@register("boxes_by_layout", f"with dom as (select min(x) as x_lo, max(x) as x_hi, min(y) as y_lo, max(y) as y_hi, min(t_us) as t_lo, max(t_us) as t_hi from ({feeds.feed_sql('walk')})), b as ({workload.boxes_sql(1000, FRAC)}) select box_id, layout from b cross join (select unnest(['packed', 'wkb_bounds', 'nested']) as layout)")
def boxes_by_layout(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The runs of the timed experiment: every box with each of three layouts, from a constant list."""
    names = F.explode(F.array(*map(F.lit, COMPARED))).alias("layout")
    return workload.boxes(spark, grid_of(spark, sf_dir, "walk")[1], 1000, FRAC).select("box_id", names)


@register("semi_movers", f"{with_hits('walk')} select distinct mover from hits")
def semi_movers(spark: SparkSession, sf_dir: str) -> DataFrame:
    movers = feeds.fixes(spark, sf_dir, "walk").select("mover").distinct()
    return movers.join(_hit_movers(spark, sf_dir), "mover", "left_semi")


@register("anti_movers", f"{with_hits('walk')} select distinct mover from fixes where mover not in (select mover from hits)")
def anti_movers(spark: SparkSession, sf_dir: str) -> DataFrame:
    movers = feeds.fixes(spark, sf_dir, "walk").select("mover").distinct()
    return movers.join(_hit_movers(spark, sf_dir), "mover", "left_anti")


@register("fixes_asof_box_entry", f"{with_hits('walk')} select mover, max(t_us) as t_us from fixes, b where t_us < b.t_lo group by mover")
def fixes_asof_box_entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Last fix of each mover before the box opens: an as-of join by union and a running last value."""
    f, g = grid_of(spark, sf_dir, "walk")
    box = asked(spark, g, "walk")
    marks = f.select("mover").distinct().select("mover", F.lit(box.t_first).cast("long").alias("t"), F.lit(None).cast("long").alias("t_us"), F.lit(0).alias("side"))
    both = f.select("mover", F.col("t_us").alias("t"), "t_us", F.lit(1).alias("side")).unionByName(marks)
    seen = F.last("t_us", ignorenulls=True).over(Window.partitionBy("mover").orderBy("t", "side").rowsBetween(Window.unboundedPreceding, 0))
    return both.withColumn("seen", seen).where((F.col("side") == 0) & F.col("seen").isNotNull()).select("mover", F.col("seen").alias("t_us"))


@register("topk_busiest_cells", f"{with_pieces('supply')} select cx, cy, ct, count(*) as n from cells group by all order by n desc, cx, cy, ct limit 20")
def topk_busiest_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grids.cell_counts(*grid_of(spark, sf_dir, "supply")).orderBy(F.desc("n"), "cx", "cy", "ct").limit(20)


@register("topk_legs_per_mover", f"{with_hits('walk')} select mover, leg_no from (select mover, leg_no, row_number() over (partition by mover order by t2 - t1 desc, leg_no) as r from hits) where r <= 2")
def topk_legs_per_mover(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, g = grid_of(spark, sf_dir, "walk")
    hits = rangeq.brute_legs(f, asked(spark, g, "walk"))
    r = F.row_number().over(Window.partitionBy("mover").orderBy((F.col("t2") - F.col("t1")).desc(), "leg_no"))
    return hits.withColumn("r", r).where("r <= 2").select("mover", "leg_no")


_TWO = f"{with_legs('walk')}, bb as ({workload.boxes_sql(7, FRAC)}), h as (select distinct box_id, mover from bb as b, legs where {hit_sql()}), m2 as (select mover from h where box_id = 2), m7 as (select mover from h where box_id = 7)"
for _n, _op, _m in (("common_movers", "intersect", "intersect"), ("either_movers", "union", "union"), ("only_movers", "except", "subtract")):
    register(_n, f"{_TWO} select mover from m2 {_op} select mover from m7")(
        lambda s, d, m=_m: getattr(_hit_movers(s, d, 2).select("mover").distinct(), m)(_hit_movers(s, d, 7).select("mover").distinct()).distinct()
    )


@register(
    "speed_window_stats",
    f"{with_legs('walk')} select mover, leg_no, cast(sum(t2 - t1) over (partition by mover order by leg_no rows between 4 preceding and current row) as bigint) as last_five, rank() over (partition by mover order by t2 - t1) as place, cast(ntile(4) over (partition by mover order by t2 - t1, leg_no) as integer) as quarter, count(*) over (partition by mover order by t2 range between 86400000000 preceding and current row) as in_day from legs",
)
def speed_window_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    legs = rangeq.legs_of(feeds.fixes(spark, sf_dir, "walk")).withColumn("dt", F.col("t2") - F.col("t1"))
    w = Window.partitionBy("mover")
    return legs.select(
        "mover",
        "leg_no",
        F.sum("dt").over(w.orderBy("leg_no").rowsBetween(-4, 0)).alias("last_five"),
        F.rank().over(w.orderBy("dt")).cast("long").alias("place"),
        F.ntile(4).over(w.orderBy("dt", "leg_no")).alias("quarter"),
        F.count(F.lit(1)).over(w.orderBy("t2").rangeBetween(-_DAY, 0)).alias("in_day"),
    )


@register("sql_function_legs", _hits("walk"))
def sql_function_legs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The box query in SQL: pushed filter by a SQL function, legs by the table function's test as a SQL function."""
    sqlapi.register(spark)
    g, s = held(spark, sf_dir, "walk", "arrays")
    box = asked(spark, g, "walk")
    stores.open_store(spark, s).createOrReplaceTempView("stlake_pieces")
    lim = {c: f"cast({getattr(box, c)!r} as double)" for c in _BOUNDS}
    own = ", ".join(lim[c] for c in _BOUNDS)
    return spark.sql(f"""
        with cand as (select mover, xs, ys, ts from stlake_pieces where meets(x_lo, x_hi, {lim['x_lo']}, {lim['x_hi']}) and meets(y_lo, y_hi, {lim['y_lo']}, {lim['y_hi']}) and meets(t_lo, t_hi, {lim['t_lo']}, {lim['t_hi']})),
        legs as (select mover, i, xs, ys, ts from cand lateral view explode(sequence(0, greatest(size(xs) - 2, 0))) e as i where size(xs) > 1),
        ends as (select mover, get(xs, i) as x1, get(ys, i) as y1, get(ts, i) as t1, get(xs, i + 1) as x2, get(ys, i + 1) as y2, get(ts, i + 1) as t2 from legs)
        select mover, x1, y1, t1, x2, y2, t2 from ends where leg_hits(x1, y1, cast(t1 as double), x2, y2, cast(t2 as double), {own})""")


@register("sql_table_function_legs", _hits("walk"))
def sql_table_function_legs(spark: SparkSession, sf_dir: str) -> DataFrame:
    sqlapi.register_table_function(spark)
    g, s = held(spark, sf_dir, "walk")
    box = asked(spark, g, "walk")
    rangeq.prefilter(stores.open_store(spark, s), box).createOrReplaceTempView("stlake_candidates")
    own = ", ".join(f"cast({getattr(box, c)!r} as double)" for c in _BOUNDS)
    return spark.sql(f"select mover, x1, y1, t1, x2, y2, t2 from box_legs(table(stlake_candidates), {own})")


@register("sql_hilbert_keys", f"{_CELLS4} {curve.hilbert_sql('occ', 4)}")
def sql_hilbert_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    sqlapi.register(spark)
    grids.cell_counts(*grid_of(spark, sf_dir, "walk", 4)).createOrReplaceTempView("stlake_cells")
    return spark.sql("select cx, cy, ct, hilbert3(cx, cy, ct, 4) as key from stlake_cells")


# ---- streams


def _with_far_fix(f: DataFrame) -> DataFrame:
    """One more mover whose fix far ahead lets the watermark pass all others."""
    return f.unionByName(f.sparkSession.sql("select '-' as mover, 1L as fix_no, 0D as x, 0D as y, 7258118400000000L as t_us"))


def _closed_against_batch(spark: SparkSession, f: DataFrame, g: GridSpec, stream: DataFrame, late: str) -> DataFrame:
    """Closed pieces of a replayed feed against all but each mover's last piece of the batch."""
    done = cutter.drain(cutter.cut_stream(stream, g, idle="73000 days", late=late), scratch.fresh(spark, "out"), scratch.fresh(spark, "log"))
    a = done.where("closed").select(*_PIECE)
    batch = segment.cut(f, g).select(*_PIECE)
    last = batch.groupBy("mover").agg(F.max("piece_no").alias("last"))
    return measure.differences(a, batch.join(last, "mover").where("piece_no < last").select(*_PIECE))


@register("stream_pieces_equals_batch", "select cast(0 as bigint) as missing, cast(0 as bigint) as extra")
def stream_pieces_equals_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, g = grid_of(spark, sf_dir, "walk")
    return _closed_against_batch(spark, f, g, cutter.replay(_with_far_fix(f), scratch.fresh(spark, "replay"), 3), "10 minutes")


@register("stream_pieces_out_of_order", "select cast(0 as bigint) as missing, cast(0 as bigint) as extra")
def stream_pieces_out_of_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same where fixes come up to two days late, in five triggers."""
    f, g = grid_of(spark, sf_dir, "walk")
    shaken = _with_far_fix(f).withColumn("sent", F.col("t_us") + F.pmod(F.xxhash64("mover", "fix_no"), F.lit(2 * _DAY)))
    return _closed_against_batch(spark, f, g, cutter.replay(shaken, scratch.fresh(spark, "replay"), 5, order="sent").drop("sent"), "2 days")


@register(
    "stream_late_fixes",
    f"with fixes as ({feeds.feed_sql('walk')}), c as (select t_us from fixes order by t_us limit 1 offset (select count(*) // 2 from fixes)) select 'late' as side, count(*) as n from fixes, c where fix_no % 7 = 0 and fixes.t_us < c.t_us and fixes.t_us <= ((select max(f.t_us) from fixes f, c where not (f.fix_no % 7 = 0) and f.t_us < c.t_us) // 1000 - 600000) * 1000 union all select 'taken', count(*) from fixes, c where not (fix_no % 7 = 0 and fixes.t_us < c.t_us and fixes.t_us <= ((select max(f.t_us) from fixes f, c where not (f.fix_no % 7 = 0) and f.t_us < c.t_us) // 1000 - 600000) * 1000)",
)
def stream_late_fixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two triggers, split at the median time; every seventh fix of the earlier half comes in the second, mostly too late."""
    f, _ = grid_of(spark, sf_dir, "walk")
    f = scratch.stage(f, "fixes")
    middle = f.orderBy("t_us").offset(f.count() // 2).limit(1).collect()[0]["t_us"]
    second = (F.col("t_us") >= middle) | (F.col("fix_no") % 7 == 0)
    path = scratch.fresh(spark, "replay")
    for part in (~second, second):
        f.where(part).coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(f.schema).option("maxFilesPerTrigger", 1).parquet(path)
    taken, late = cutter.route_late(stream, scratch.fresh(spark, "routed"), scratch.fresh(spark, "log"))
    sides = taken.select(F.lit("taken").alias("side")).unionByName(late.select(F.lit("late").alias("side")))
    return sides.groupBy("side").agg(F.count(F.lit(1)).alias("n"))


@register("stream_box_alerts", _hits("walk"))
def stream_box_alerts(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, g = grid_of(spark, sf_dir, "walk")
    stream = cutter.replay(rangeq.legs_of(f), scratch.fresh(spark, "replay"), 2, order="t2")
    return cutter.drain(cutter.box_alerts(stream, asked(spark, g, "walk")), scratch.fresh(spark, "out"), scratch.fresh(spark, "log")).select(*_LEGS)


def _stream_windows(by: Callable) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Several triggers in append mode, so every window comes once, when it is final; a closing event far ahead ends the last ones."""
        path = scratch.fresh(spark, "events")
        events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "ts", "user_id")
        cutter.replay(events.unionByName(_far_event(spark)), path, 4, order="event_id")
        counts = windows.windowed(windows.events(spark, path), by(), late="1 day")
        done = cutter.drain(counts, scratch.fresh(spark, "out"), scratch.fresh(spark, "log"))
        return done.where(F.col("start_us") < 7258032000000000).select("start_us", "end_us", "n")

    return run


def _far_event(spark: SparkSession) -> DataFrame:
    return spark.sql("select cast(9000000000000000 as bigint) as event_id, timestamp_ntz'2200-01-01 00:00:00' as ts, cast(-1 as bigint) as user_id")


register("stream_tumbling", "select epoch_us(date_trunc('day', ts)) as start_us, epoch_us(date_trunc('day', ts)) + 86400000000 as end_us, count(*) as n from events group by all")(_stream_windows(windows.tumbling))
register(
    "stream_sliding",
    "select s as start_us, s + 86400000000 as end_us, count(*) as n from (select unnest([epoch_us(ts) // 43200000000 * 43200000000, epoch_us(ts) // 43200000000 * 43200000000 - 43200000000]) as s from events) group by all",
)(_stream_windows(windows.sliding))


@register(
    "stream_session",
    "with e as (select user_id, epoch_us(ts) as t, lag(epoch_us(ts)) over (partition by user_id order by ts) as p from events), g as (select *, sum(case when p is null or t - p >= 21600000000 then 1 else 0 end) over (partition by user_id order by t) as s from e) select user_id, min(t) as start_us, max(t) + 21600000000 as end_us, count(*) as n from g group by user_id, s",
)
def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch.fresh(spark, "events")
    spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "ts", "user_id").coalesce(1).write.parquet(path)
    # one closing event far ahead lets the watermark pass every session; it has no user and is taken out
    _far_event(spark).coalesce(1).write.mode("append").parquet(path)
    counts = windows.windowed(windows.events(spark, path), windows.session(), keys=("user_id",))
    return cutter.drain(counts, scratch.fresh(spark, "out"), scratch.fresh(spark, "log")).where("user_id >= 0")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trails of one box over the packed store of the walk feed."""
    g, s = held(spark, sf_dir, "walk")
    return rangeq.range_trails(stores.open_for(spark, s, workload.box(spark, g, 3, FRAC)), workload.box(spark, g, 3, FRAC)).select("mover", "trail_no", "n_legs", "t_first", "t_last")
