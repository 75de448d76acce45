"""Hand-made tracks and invariants."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from stlake.functions import codec, curve
from stlake.functions.geom import separating_hits, slab_hits
from stlake.model import FIX, Box, GridSpec
from stlake.operators import layouts, rangeq, segment, store
from stlake.plans import workload
from stlake.sources import feeds

GRID = GridSpec(0.0, 4.0, 0.0, 4.0, 0, 4_000_000, 2)


def track(spark, *fixes, mover="m"):
    rows = [(mover, k + 1, float(x), float(y), round(t * 1e6)) for k, (x, y, t) in enumerate(fixes)]
    return spark.createDataFrame(rows, FIX)


WORKED = [(0.2, 0.5, 0.2), (0.7, 0.5, 0.6), (1.2, 0.5, 0.7), (1.5, 0.6, 0.8), (1.8, 0.7, 0.9), (2.2, 0.8, 1.2), (2.5, 0.8, 1.5), (2.8, 0.9, 1.8)]


def sizes(df):
    return [r["n_fixes"] for r in df.orderBy("piece_no").collect()]


@pytest.mark.parametrize("plan", ["window", "chunked", "arrow"])
def test_worked_example(spark, plan):
    p = segment.cut(track(spark, *WORKED), GRID, plan=plan)
    assert sizes(p) == [2, 4, 4]
    firsts = [r["pts"] for r in p.orderBy("piece_no").collect()]
    assert firsts[1][0] == firsts[0][-1] and firsts[2][0] == firsts[1][-1]


def test_reentry_makes_a_new_piece(spark):
    assert sizes(segment.cut(track(spark, (0.5, 0.5, 0.1), (1.5, 0.5, 0.2), (0.5, 0.5, 0.3)), GRID)) == [1, 2, 2]


def test_lone_first_piece(spark):
    t = track(spark, (0.5, 0.5, 0.1), (1.5, 0.5, 0.2), (1.6, 0.5, 0.3))
    assert sizes(segment.cut(t, GRID)) == [1, 3]
    assert sizes(segment.cut(t, GRID, keep_lone=False)) == [3]
    assert sizes(segment.cut(track(spark, (0.5, 0.5, 0.1)), GRID, keep_lone=False)) == [1]


def test_edges_of_the_domain_and_flat_axes(spark):
    from stlake.operators.grid import fit_domain, with_cell

    cells = with_cell(track(spark, (4, 4, 4), (-1, 5, 0)), GRID).select("cx", "cy", "ct").collect()
    assert [tuple(r) for r in cells] == [(3, 3, 3), (0, 3, 0)]
    g = fit_domain(track(spark, (1, 7, 0), (2, 7, 1)), 3)
    assert [r["cy"] for r in with_cell(track(spark, (1, 7, 0)), g).collect()] == [0]


def legs(spark, fixes, box, layout="packed", **cut):
    p = segment.cut(track(spark, *fixes), GRID, **cut)
    return rangeq.range_legs(layouts.ENCODERS[layout](p), box, layout)


def test_leg_through_a_cell_without_fix_needs_the_carried_fix(spark):
    jump, middle = [(0.5, 0.5, 0.5), (2.5, 0.5, 0.5)], Box(1.2, 1.8, 0, 1, 0, 1e6)
    assert legs(spark, jump, middle).count() == 1
    assert legs(spark, jump, middle, carry=False).count() == 0


@pytest.mark.parametrize("layout", list(layouts.ENCODERS))
def test_leg_cases(spark, layout):
    through = [(0.5, 0.5, 0.5), (2.5, 0.5, 0.5)]
    assert legs(spark, through, Box(1, 2, 0, 1, 0, 1e6), layout).count() == 1
    diagonal = [(0, 1, 0.5), (1, 0, 0.5)]
    near = Box(0, 0.4, 0, 0.4, 0, 1e6)
    assert legs(spark, diagonal, near, layout).count() == 0
    assert legs(spark, diagonal, Box(0, 0.5, 0, 0.5, 0, 1e6), layout).count() == 1  # touches a corner
    assert legs(spark, [(0.5, 0.5, 0.5), (0.5, 0.5, 0.6)], Box(0, 1, 0, 1, 0, 1e6), layout).count() == 1  # stands inside
    assert legs(spark, [(0.5, 0.5, 0.5), (0.9, 0.5, 0.5)], Box(0.6, 0.7, 0, 1, 5e5, 5e5), layout).count() == 1  # no time passes


def test_trails_leave_and_return(spark):
    out_and_back = [(0.5, 0.5, 0.1), (0.9, 0.5, 0.2), (0.9, 0.95, 0.3), (0.5, 0.95, 0.4), (0.5, 0.5, 0.5)]
    found = legs(spark, out_and_back, Box(0, 1, 0, 0.6, 0, 1e6))
    assert found.count() == 3
    runs, chain = rangeq.stitch(found), rangeq.stitch(found, "chain")
    assert sorted(r["n_legs"] for r in runs.collect()) == [1, 2]
    assert [r["n_legs"] for r in chain.collect()] == [3]
    for r in runs.collect():
        assert len(r["pts"]) == r["n_legs"] + 1
    assert len(chain.collect()[0]["pts"]) == 5


def test_inverted_box_is_refused():
    with pytest.raises(ValueError):
        Box(1, 0, 0, 1, 0, 1)


def test_bad_fixes_are_dropped_and_counted(spark):
    raw = spark.createDataFrame([("m", 1, 0.0, 0.0, 0), ("m", 2, float("nan"), 0.0, 1), ("m", 3, None, 0.0, 2), ("m", 4, 1.0, 1.0, None)], "mover string, fix_no long, x double, y double, t_us long")
    assert feeds.clean(raw).count() == 1
    assert feeds.dropped(raw).collect()[0][0] == 3


def test_plan_shape(spark, sf_dir, tmp_path):
    from stlake.operators.grid import fit_domain

    f = feeds.fixes(spark, sf_dir, "walk").withColumn("mover", F.col("mover"))
    g = fit_domain(f, 3)
    plan = segment.assemble(segment.number_runs(f, g))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("hashpartitioning(mover") == 1
    s = store.save(store.keyed(segment.cut(f, g), g), str(tmp_path / "p"), page_rows=200)
    found = rangeq.prefilter(store.open_store(spark, s), Box(-10, 10, -10, 10, 1704067798778549, 1705067798778549))
    text = spark._jvm.PythonSQLUtils.explainString(found._jdf.queryExecution(), "formatted").split("PushedFilters")[1].split("\n")[0]
    assert all(f"({c}" in text for c in ("x_lo", "x_hi", "y_lo", "y_hi", "t_lo", "t_hi"))


def test_open_store_refuses_other_schemas(spark, tmp_path):
    spark.range(3).write.parquet(str(tmp_path / "x"))
    with pytest.raises(ValueError):
        store.open_store(spark, store.Store(str(tmp_path / "x"), "packed"))


def test_compact_and_append(spark, tmp_path):
    p = layouts.to_packed(segment.cut(track(spark, *WORKED), GRID))
    s = store.Store(str(tmp_path / "live"), "packed")
    store.append(p, s)
    store.append(p, s)
    done = store.compact(spark, s, str(tmp_path / "done"), GRID, 6, files=2)
    assert store.open_store(spark, done).count() == 6
    assert store.open_for(spark, done, Box(0, 4, 0, 4, 0, 4e6)).count() == 6
    assert store.open_for(spark, done, Box(9, 10, 0, 4, 0, 4e6)).count() == 0


@pytest.mark.parametrize("codec_name", ["snappy", "zstd", "gzip"])
def test_stores_in_other_codecs(spark, tmp_path, codec_name):
    pieces = store.keyed(segment.cut(track(spark, *WORKED), GRID), GRID)
    s = store.save(pieces, str(tmp_path / "s"), codec=codec_name)
    assert store.open_for(spark, s, Box(0, 4, 0, 4, 0, 4e6)).count() == 3
    assert any(codec_name in f.name.replace(".gz.", ".gzip.") for f in (tmp_path / "s").glob("*.parquet"))


def test_file_counts_follow_the_fixes(spark, monkeypatch):
    pieces = store.keyed(segment.cut(track(spark, *WORKED), GRID), GRID)
    assert store.arrange(pieces).rdd.getNumPartitions() <= 4
    monkeypatch.setattr(store, "FILE_BYTES", 24)
    plan = store.arrange(pieces)._jdf.queryExecution().toString()
    assert "rangepartitioning" in plan and ", 10)" in plan


def test_appended_rows_are_found_at_once(spark, tmp_path):
    p = layouts.to_packed(segment.cut(track(spark, *WORKED), GRID))
    base = store.save(store.keyed(segment.cut(track(spark, *WORKED), GRID), GRID), str(tmp_path / "base"), files=1)
    store.append(p, base)
    everything = Box(-math.inf, math.inf, -math.inf, math.inf, -math.inf, math.inf)
    assert store.open_store(spark, base).count() == store.open_for(spark, base, everything).count() == 6
    # a file that no manifest row names is named by repair
    p.write.parquet(f"{base.path}/added-by-hand")
    assert store.open_for(spark, base, everything).count() == 6
    store.repair(spark, base)
    store.repair(spark, base)
    assert store.open_for(spark, base, everything).count() == 9


@pytest.mark.parametrize("engine", ["arrow", "sql"])
def test_open_boxes(spark, engine):
    p = layouts.to_packed(segment.cut(track(spark, *WORKED), GRID))
    assert rangeq.range_legs(p, Box(-math.inf, math.inf, -math.inf, math.inf, -math.inf, math.inf), engine=engine).count() == 7
    assert rangeq.range_legs(p, Box(2.5, math.inf, -math.inf, math.inf, -math.inf, 1.5e6), engine=engine).count() == 2


def test_infinite_positions_are_left_out(spark):
    rows = spark.createDataFrame([("a", 1, math.inf, 0.0, 1), ("a", 2, 0.0, -math.inf, 2), ("a", 3, 1.0, 1.0, 3)], FIX)
    assert feeds.clean(rows).count() == 1 and feeds.dropped(rows).collect()[0][0] == 2


@pytest.mark.parametrize("plan", ["window", "chunked", "arrow", "auto"])
def test_pieces_are_bounded(spark, plan):
    """A mover at rest: pieces of at most three own fixes that lose no leg."""
    rows = spark.createDataFrame([("a", k, 0.5, 0.5, 1000 * k) for k in range(1, 9)], FIX)
    pieces = segment.cut(rows, GRID, plan=plan, most=3).orderBy("piece_no").collect()
    assert [len(r["pts"]) for r in pieces] == [3, 4, 3]
    assert [r["pts"][0]["t"] for r in pieces[1:]] == [r["pts"][-1]["t"] for r in pieces[:-1]]


@pytest.mark.parametrize("carry", [True, False])
@pytest.mark.parametrize("most", [4, 1 << 16])
def test_column_batches_cut_alike(spark, carry, most):
    """Pieces that span batches, cells met again, many movers in a task: the same rows as by windows."""
    rows = spark.createDataFrame([(f"m{m}", k, 2 + 2 * math.sin(k / (2 + m)), 2 + 2 * math.cos(k / 9), 1000 * k * (m + 1)) for m in range(7) for k in range(m * 40 + 1)], FIX)
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        a = segment.cut(rows, GRID, carry, plan="arrow", most=most)
        a, b = (d.withColumn("pts", F.to_json("pts")).collect() for d in (a, segment.cut(rows, GRID, carry, most=most)))
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    assert sorted(map(tuple, a)) == sorted(map(tuple, b))


@pytest.mark.parametrize("mode", ["runs", "chain"])
def test_trails_over_small_batches(spark, mode):
    """Trails that span batches, and movers with several: numbers as by windows, every leg once, points in order."""
    rows = spark.createDataFrame([(f"m{m}", k, 2 + 2 * math.sin(k / (2 + m)), 2 + 2 * math.cos(k / 9), 1000 * k) for m in range(6) for k in range(m * 60 + 1)], FIX)
    legs = rangeq.range_legs(layouts.to_packed(segment.cut(rows, GRID)), Box(1, 3.2, 0.5, 3.9, 0, math.inf))
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "5")
    try:
        got = {(r["mover"], r["trail_no"]): r for r in rangeq.stitch(legs, mode).collect()}
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    want = {}
    for r in rangeq.number_trails(legs, mode).orderBy("mover", "piece_no", "leg_no").collect():
        want.setdefault((r["mover"], r["trail_no"]), []).append(r)
    assert got.keys() == want.keys() and len(got) > 10
    for k, own in want.items():
        ends = [p for r in own for p in ((r["x1"], r["y1"], r["t1"]), (r["x2"], r["y2"], r["t2"]))]
        points = [p for i, p in enumerate(ends) if not i or p != ends[i - 1]] if mode == "chain" else [ends[0], *ends[1::2]]
        assert [tuple(p) for p in got[k]["pts"]] == points
        assert (got[k]["n_legs"], got[k]["t_first"], got[k]["t_last"]) == (len(own), own[0]["t1"], own[-1]["t2"])


def test_fine_slabs_lose_no_leg(spark):
    """More slabs than cells: one mover holds most fixes, and pieces end at slab ends."""
    rows = spark.createDataFrame([("a", k, 2 + math.sin(k), 2 + math.cos(k / 3), 4000 * k) for k in range(1000)] + [("b", k, 0.5, 0.5, 40_000 * k) for k in range(100)], FIX)
    runs = segment.assemble(segment.number_runs_by_slab(rows, GRID, 7))
    box = Box(-math.inf, math.inf, -math.inf, math.inf, -math.inf, math.inf)
    legs = rangeq.range_legs(layouts.to_packed(runs), box).select("mover", "t1", "t2")
    want = rangeq.brute_legs(rows, box).select("mover", "t1", "t2")
    assert legs.exceptAll(want).isEmpty() and want.exceptAll(legs).isEmpty()


def test_gaps_in_the_plane(spark):
    rows = spark.createDataFrame([("a", 1, 0.0, 0.0, 1), ("a", 2, 3.0, 4.0, 2), ("a", 3, 3.0, 4.5, 3), ("a", 4, 3.0, 4.6, 9)], FIX)
    assert [r["n_fixes"] for r in segment.cut_gap(rows, 100, 4.9).orderBy("piece_no").collect()] == [1, 4]
    assert [r["n_fixes"] for r in segment.cut_gap(rows, 5, 4.9).orderBy("piece_no").collect()] == [1, 3, 2]


def test_large_boxes_and_pieces_meet_once(spark):
    """Boxes and pieces of all sizes, many boxes: the grid join gives what the broadcast gives."""
    rows = spark.createDataFrame([(str(m), k, (m * 37 + k * k) % 41 / 10, (m * 11 + k * 7) % 40 / 10, 1000 * (k * 53 % 4000)) for m in range(12) for k in range(60)], FIX)
    pieces = segment.cut_every(rows, 5).unionByName(segment.cut_none(rows).withColumn("mover", F.concat(F.lit("w"), "mover")))
    p = layouts.to_packed(pieces)
    boxes = workload.boxes(spark, GRID, 60, 0.05).unionByName(workload.boxes(spark, GRID, 40, 0.9).withColumn("box_id", F.col("box_id") + 1000))
    boxes = boxes.unionByName(spark.createDataFrame([(5000, *(s * math.inf for s in (-1.0, 1.0) * 3))], boxes.schema))
    a, b = (rangeq.box_candidates(p, boxes, how, (GRID, 6)).select("box_id", "mover", "piece_no") for how in ("bnl", "grid"))
    assert a.count() == b.count() and a.exceptAll(b).isEmpty()


# ---- curve


@pytest.mark.parametrize("bits", [1, 2, 3, 4])
def test_curve_is_a_bijection_of_unit_steps(bits):
    n = 1 << bits
    cells = {curve.transform_key((x, y, t), bits): (x, y, t) for x in range(n) for y in range(n) for t in range(n)}
    assert sorted(cells) == list(range(n**3))
    assert all(sum(abs(a - b) for a, b in zip(cells[k], cells[k + 1], strict=True)) == 1 for k in range(n**3 - 1))


def test_curve_goldens_and_states():
    assert [curve.transform_key(c, 4) for c in ((0, 0, 0), (15, 15, 15), (1, 2, 3), (7, 8, 9), (15, 0, 0))] == [0, 2925, 36, 1532, 4095]
    assert [curve.transform_key(c, 8) for c in ((1, 2, 3), (255, 255, 255), (128, 64, 32))] == [22, 11983725, 16106642]
    assert len(curve.automaton()[0]) == 192


@given(st.integers(0, 255), st.integers(0, 255), st.integers(0, 255))
def test_prefix_property(x, y, t):
    assert curve.transform_key((x, y, t), 8) >> 3 == curve.transform_key((x >> 1, y >> 1, t >> 1), 7)


# ---- geometry and codecs

_UNIT = st.integers(-8, 8).map(lambda v: v / 4)


@given(st.lists(_UNIT, min_size=6, max_size=6), st.lists(_UNIT, min_size=6, max_size=6))
@settings(max_examples=300)
def test_both_leg_tests_agree(ends, box):
    a, b = [np.array([v]) for v in ends[:3]], [np.array([v]) for v in ends[3:]]
    limits = [(min(box[2 * k : 2 * k + 2]), max(box[2 * k : 2 * k + 2])) for k in range(3)]
    slab, sat = slab_hits(tuple(a), tuple(b), tuple(limits))[0], separating_hits(tuple(a), tuple(b), tuple(limits))[0]
    if slab != sat:  # only rounding at the boundary may tell them apart
        grown = [(lo - 1e-9, hi + 1e-9) for lo, hi in limits]
        shrunk = [(lo + 1e-9, hi - 1e-9) for lo, hi in limits]
        assert slab_hits(tuple(a), tuple(b), tuple(grown))[0] and (any(lo > hi for lo, hi in shrunk) or not slab_hits(tuple(a), tuple(b), tuple(shrunk))[0])


@given(st.lists(st.lists(st.tuples(st.floats(allow_nan=False), st.floats(allow_nan=False)), max_size=5), min_size=1, max_size=5))
def test_wkb_round_trip(lines):
    n = [len(line) for line in lines]
    x, y = (np.array([p[k] for line in lines for p in line], dtype=float) for k in range(2))
    bounds = np.concatenate([[0], np.cumsum(n)])
    made = codec.to_wkb(x, y, bounds)
    assert [len(b.as_py()) for b in made] == [9 + 16 * k for k in n]
    got, gx, gy = codec.from_wkb(made)
    assert (got == bounds).all() and gx.tobytes() == x.tobytes() and gy.tobytes() == y.tobytes()


def test_sql_doubles_are_exact(spark):
    import struct

    values = [0.0, -0.0, 1.5, -2.25, 1e-310, 5e-324, 1.7976931348623157e308, math.pi, -math.e]
    row = spark.createDataFrame([(bytearray(b"".join(struct.pack(">d", v) for v in values)),)], "b binary")
    assert row.select(codec.sql_doubles(F.col("b"))).collect()[0][0] == values


@pytest.mark.parametrize("layout", ["packed", "wkb_bounds", "nested"])
@pytest.mark.parametrize("mode", ["runs", "chain"])
def test_box_trails_shuffle_runs_of_legs(spark, layout, mode):
    """The trails of ``stitch``, repeated fixes and movers with several trails included; a row of the shuffle is a run of legs."""
    rows = spark.createDataFrame([(f"m{m}", k, 2 + 2 * math.sin(k // 2 / (2 + m)), 2 + 2 * math.cos(k // 2 / 9), 1000 * (k // 2)) for m in range(6) for k in range(m * 60 + 1)], FIX)
    pieces, box = layouts.ENCODERS[layout](segment.cut(rows, GRID)), Box(1, 3.2, 0.5, 3.9, 0, math.inf)
    got, want = rangeq.range_trails(pieces, box, layout, mode), rangeq.stitch(rangeq.range_legs(pieces, box, layout), mode)
    assert got.schema.simpleString() == want.schema.simpleString()
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) and got.count() > 5
    assert "last_no" in got._jdf.queryExecution().optimizedPlan().toString()
    assert rangeq.range_trails(pieces, Box(8, 9, 8, 9, 0, 1), layout, mode).count() == 0
    with pytest.raises(ValueError):
        rangeq.range_trails(pieces, box, layout, "other")


@pytest.mark.parametrize("box", [Box(1.1, 1.4, 2, 3, 0, 9e4), Box(1, 3, 1, 3, 20_000, 50_000), Box(-math.inf, math.inf, 1.9, 2, 0, math.inf), Box(*(s * math.inf for s in (-1, 1) * 3)), Box(8, 9, 8, 9, 0, 1), Box(-9, 9, -9, 9, -1e30, 1e30)])
def test_pieces_without_stored_bounds_are_dropped_before_python(spark, box):
    """Also of lines in several parts and without points; the exact test of legs comes after."""
    rows = spark.createDataFrame([(f"m{m}", k, 2 + 2 * math.sin(k / (2 + m)), 2 + 2 * math.cos(k / 9), 1000 * k) for m in range(6) for k in range(m * 60 + 1)], FIX)
    made = segment.cut(rows, GRID, plan="arrow")
    nested, tests = layouts.to_nested(made), {"x": (box.x_lo, box.x_hi), "y": (box.y_lo, box.y_hi), "t": (box.t_lo, box.t_hi)}
    meets = sum(all(r[f"{a}_lo"] <= hi and r[f"{a}_hi"] >= lo for a, (lo, hi) in tests.items()) for r in made.collect())
    want = sorted(map(tuple, rangeq.refine(nested, box, "nested").collect()))
    empty = "named_struct('coords', slice(parts[0].coords, 1, 0))"
    split = f"array(named_struct('coords', slice(parts[0].coords, 1, 1)), {empty}, named_struct('coords', slice(parts[0].coords, 2, size(parts[0].coords))))"
    for df in (nested, nested.withColumn("parts", F.expr(split))):
        assert rangeq._near(df, box, "nested").count() == meets
        assert sorted(map(tuple, rangeq.range_legs(df, box, "nested").collect())) == want
    none = nested.withColumn("parts", F.expr(f"array({empty})"))
    assert rangeq.range_legs(none, box, "nested").count() == rangeq.range_trails(none, box, "nested").count() == 0


def test_boxes_share_the_code_that_drops_pieces_without_stored_bounds(spark, tmp_path):
    """A limit isn't written into generated code, which would be compiled again for each box."""
    rows = spark.createDataFrame([("m", k, 2 + 2 * math.sin(k / 5), 2 + 2 * math.cos(k / 9), 1000 * k) for k in range(90)], FIX)
    layouts.to_nested(segment.cut(rows, GRID)).write.parquet(f"{tmp_path}/nested")
    stored, codes = spark.read.parquet(f"{tmp_path}/nested"), []
    for box in (Box(1.1, 1.4, 2, 3, 0, 9e4), Box(1.5, 3.5, 1, 3, 20_000, 50_000)):
        made = rangeq._near(stored, box, "nested")._jdf.queryExecution().debug().codegenToSeq()
        codes.append(sorted(made.apply(k)._2() for k in range(made.size())))
    assert codes[0] == codes[1] and codes[0]


def test_boxes_are_counted_without_pairs_of_pieces_and_boxes(spark):
    rows = spark.createDataFrame([(f"m{m}", k, 2 + 2 * math.sin(k / (2 + m)), 2 + 2 * math.cos(k / 9), 1000 * k) for m in range(6) for k in range(m * 60 + 1)], FIX)
    pieces = layouts.to_packed(segment.cut(rows, GRID))
    limits = [(1, 3.2, 0.5, 3.9, 0, math.inf), (-math.inf, math.inf) * 3, (8, 9, 8, 9, 0, 1), (2, 2, 0, 4, 0, 1e6), (1.5, 1.8, 1.5, 1.8, 1e4, 9e4)]
    boxes = spark.createDataFrame([(k, *map(float, b)) for k, b in enumerate(limits)], "box_id long, x_lo double, x_hi double, y_lo double, y_hi double, t_lo double, t_hi double")
    got = rangeq.batch_counts(pieces, boxes)
    want = [(k, rangeq.brute_legs(rows.withColumn("fix_no", F.col("fix_no").cast("long")), Box(*b)).count()) for k, b in enumerate(limits)]
    assert sorted(map(tuple, got.collect())) == want and want[1][1] > want[0][1] > 0 and want[2][1] == 0
    assert "NestedLoop" not in got._jdf.queryExecution().executedPlan().toString()
