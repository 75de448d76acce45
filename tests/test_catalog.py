import pytest
from compare import assert_same, tables
from pyspark.sql import functions as F

from stlake.plans import catalog
from stlake.plans.measure import Timing

ORACLES = catalog.oracle_sql()


@pytest.fixture(scope="module")
def con(sf_dir):
    return tables(sf_dir)


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_sql(spark, sf_dir, con, name):
    assert_same(catalog.queries()[name](spark, sf_dir), ORACLES[name], con)


def test_measures_without_sql(spark, sf_dir):
    sizes = catalog.queries()["store_sizes"](spark, sf_dir).collect()
    assert len(sizes) == 10 and all(r["bytes"] > 0 for r in sizes)
    scanned = {r["store"]: r for r in catalog.queries()["scan_rows_by_layout"](spark, sf_dir).collect()}
    assert scanned["nested"]["scanned"] == scanned["nested"]["stored"]
    assert scanned["packed"]["scanned"] < scanned["packed"]["stored"]


def test_experiments_take_every_class(spark, sf_dir, monkeypatch):
    seen = []

    def timed(spark, held, boxes, repeats):
        seen.append((len(held), repeats, {k: len(set(v)) for k, v in boxes.items()}))
        return [Timing(n, k, "trails", (1.0, 1.0) if n == "packed" else (2.0, 4.0)) for n in held for k in boxes]

    monkeypatch.setattr(catalog.measure, "time_boxes", timed)
    rows = catalog.queries()["fig2_walk"](spark, sf_dir).collect() + catalog.experiment(spark, sf_dir, "supply").collect()
    assert seen == [(3, 3, {"A": 20, "B": 20, "C": 20}), (3, 3, {"A": 200, "B": 200, "C": 200})]
    assert {(r["feed"], r["layout"], r["class"]) for r in rows} == {(f, n, k) for f in ("supply", "walk") for n in catalog.COMPARED for k in "ABC"}
    assert all(r["packed_gain"] == pytest.approx(200 / 3) for r in rows) and {r["error"] for r in rows} == {0.0, 1.0}


def test_precision_sweep_classes_its_boxes_once(spark, sf_dir, monkeypatch):
    asked, counts, seen = [], catalog.rangeq.batch_counts, []
    monkeypatch.setattr(catalog.rangeq, "batch_counts", lambda *a: asked.append(1) or counts(*a))
    monkeypatch.setattr(catalog.measure, "time_boxes", lambda spark, held, boxes, **k: seen.append((held["packed"], boxes)) or [Timing("packed", c, "trails", (1.0,)) for c in boxes])
    rows = catalog.queries()["experiment_precision"](spark, sf_dir).collect()
    assert [r["bits"] for r in rows] == [2, 3, 4, 5, 8] and len(asked) == 1
    g = catalog.grid_of(spark, sf_dir, "supply")[1]
    for bits, (s, boxes) in zip((2, 8), (seen[0], seen[4]), strict=True):
        own = catalog.classed_boxes(spark, s, g.with_bits(bits), each=5)
        assert boxes == {k: own[k] for k in "BC"}


def test_layouts_take_turns(spark, sf_dir, monkeypatch):
    g, s = catalog.held(spark, sf_dir, "walk")
    asked = []
    monkeypatch.setattr(catalog.measure, "seconds", lambda df: asked.append(df) or 1.0)
    monkeypatch.setitem(catalog.measure.STEPS, "trails", lambda df, box, layout: layout)
    other = {n: catalog.stores.Store(s.path, s.layout) for n in ("a", "b", "c")}
    boxes = catalog.classed_boxes(spark, s, g, each=2)
    times = catalog.measure.time_boxes(spark, other, boxes, warmup=0, repeats=2)
    assert len(asked) == 2 * 3 * 2 * 3 and all(len(t.seconds) == 4 for t in times)


def test_ingest_is_timed_from_the_feed(spark, sf_dir, monkeypatch):
    read = []
    raw = catalog.feeds.fixes
    monkeypatch.setattr(catalog.feeds, "fixes", lambda s, d, f: read.append(f) or raw(s, d, f))
    rows = catalog.queries()["experiment_ingest_times"](spark, sf_dir).collect()
    assert read == ["supply", "walk"]
    assert len(rows) == 6 and all(r["shared_seconds"] > 0 and r["own_seconds"] > 0 for r in rows)


def test_row_groups_by_footers(spark, sf_dir):
    g, s = catalog.held(spark, sf_dir, "supply")
    box = catalog.asked(spark, g, "supply")
    n = catalog.measure.row_groups(spark, s, box)
    all_ = catalog.measure.row_groups(spark, s, catalog.Box(*(k * float("inf") for k in (-1, 1) * 3)))
    assert 0 < n["groups_met"] <= n["groups"] == all_["groups_met"] and n["bytes_met"] <= n["bytes"] == all_["bytes_met"]
    assert catalog.measure.row_groups(spark, s, catalog.Box(1e9, 2e9, 0, 1, 0, 1))["groups_met"] == 0


def test_dropped_fixes_are_counted_in_the_feed(spark, tmp_path):
    rows = "(1, timestamp'2024-01-01', 7, 1.5D, '{\"k\": 3}'), (2, timestamp'2024-01-02', 7, null, '{\"k\": 3}'), (3, timestamp'2024-01-03', 7, double('NaN'), '{\"k\": 3}'), (4, null, 7, 1.5D, '{\"k\": 3}'), (5, timestamp'2024-01-05', 7, 1.5D, '{}'), (6, timestamp'2024-01-06', null, 1.5D, '{\"k\": 3}')"
    events = spark.sql(f"select * from values {rows} as e(event_id, ts, user_id, value, props)")
    events.write.parquet(f"{tmp_path}/events.parquet")
    sql = f"select count(*) as dropped from ({catalog.feeds.feed_sql('jumps')}) where mover is null or t_us is null or x is null or y is null or isnan(x) or isnan(y)"
    con = tables(str(tmp_path))
    assert con.execute(sql).fetchall() == [(5,)]
    assert_same(catalog.queries()["dropped_fixes"](spark, str(tmp_path)), sql, con)


def test_flagship(spark, sf_dir):
    rows = catalog.flagship(spark, sf_dir).collect()
    assert len(rows) == 11 and sum(r["n_legs"] for r in rows) == 49


def test_whole_grid_comes_from_a_feed(spark, sf_dir, monkeypatch):
    read, raw = [], catalog.feeds.fixes
    monkeypatch.setattr(catalog.feeds, "fixes", lambda s, d, f: read.append(f) or raw(s, d, f))
    assert catalog.queries()["hilbert_full_grid_b3"](spark, sf_dir).collect() == [(512, 511, 0, 511)]
    assert read == ["supply"]


def test_settings_are_no_query():
    assert "session_settings" not in catalog.queries()


def test_experiment_arranges_once_and_makes_each_query_once(spark, sf_dir, monkeypatch):
    arranged, made, arrange, trails = [], [], catalog.stores.arrange, catalog.measure.STEPS["trails"]
    monkeypatch.setattr(catalog.stores, "arrange", lambda *a: arranged.append(1) or arrange(*a))
    monkeypatch.setitem(catalog.measure.STEPS, "trails", lambda df, box, layout: made.append((layout, box)) or trails(df, box, layout))
    rows = catalog.experiment(spark, sf_dir, "jumps", each=1, repeats=2).collect()
    assert len(arranged) == 1 and len(made) == len(set(made)) == 9
    assert len(rows) == 9 and {r["timings"] for r in rows} == {2}


def test_a_store_with_enough_fixes_has_a_file_for_every_core(spark, monkeypatch):
    points = spark.sql("select 'm' as mover, id as piece_no, id as key, array_repeat(named_struct('x', 0d, 'y', 0d, 't', id), 10) as pts from range(240)")
    files = lambda: catalog.stores.arrange(points).rdd.getNumPartitions()
    assert files() == 4
    monkeypatch.setattr(catalog.stores, "SHARE_BYTES", 24 * 10)
    monkeypatch.setattr(type(spark.sparkContext), "defaultParallelism", 7)
    assert files() == 7


def test_stores_of_the_experiment_have_several_files_a_core(spark, sf_dir, monkeypatch):
    monkeypatch.setattr(catalog.stores, "SHARE_BYTES", 24 * 10)
    monkeypatch.setattr(catalog, "_STORES", {})
    _, found = catalog.held_in(spark, sf_dir, "walk", catalog.COMPARED)
    pieces = catalog.pieces_of(spark, sf_dir, "walk")[1]
    want, n = sorted(map(tuple, pieces.select("mover", "piece_no").collect())), 8 * spark.sparkContext.defaultParallelism
    for s in found.values():
        df = catalog.stores.open_store(spark, s)
        assert n <= df.select("_metadata.file_path").distinct().count() <= n + spark.sparkContext.defaultParallelism
        assert sorted(map(tuple, df.select("mover", "piece_no").collect())) == want
