"""Logs, exports, late fixes, live cutting across restarts, and the Arrow functions."""

import json

import pytest
from pyspark.sql import functions as F

from stlake import scratch
from stlake.functions import sqlapi
from stlake.model import FIX, Box, GridSpec
from stlake.operators import layouts, rangeq, segment, store
from stlake.sources import connector, feeds
from stlake.streaming import cutter

GRID = GridSpec(0.0, 4.0, 0.0, 4.0, 0, 4_000_000, 2)
ROWS = [("a", 1, 0.5, 0.5, 100_000), ("a", 2, 0.9, 0.5, 200_000), ("a", 3, 1.5, 0.5, 300_000), ("b", 1, 0.5, 3.5, 100_000), ("b", 2, 0.6, 3.4, 900_000), ("a", 4, 2.5, 0.5, 1_200_000)]


def test_logs(spark, tmp_path):
    fixes = spark.createDataFrame(ROWS, FIX)
    fixes.drop("fix_no").write.csv(str(tmp_path / "c"), header=True)
    fixes.drop("fix_no").write.json(str(tmp_path / "j"))
    want = sorted(map(tuple, fixes.collect()))
    for kind in ("csv", "json"):
        assert sorted(map(tuple, feeds.read_log(spark, str(tmp_path / kind[0]), kind).select(*fixes.columns).collect())) == want


def test_export(spark, tmp_path):
    p = layouts.to_packed(segment.cut(spark.createDataFrame(ROWS, FIX), GRID))
    trails = rangeq.range_trails(p, Box(0, 4, 0, 1, 0, 4e6))
    sqlapi.export_json(trails, str(tmp_path / "out"))
    rows = [json.loads(line) for f in (tmp_path / "out").glob("*.json") for line in f.read_text().splitlines()]
    assert [len(r["geometry"]["coordinates"]) for r in rows] == [4]


def test_arrow_functions(spark):
    df = spark.createDataFrame([([1.0, 4.0, 4.0], [0.0, 4.0, 5.0]), ([7.0], [7.0]), ([], [])], "xs array<double>, ys array<double>")
    assert [r[0] for r in df.select(sqlapi.trail_length("xs", "ys")).collect()] == [6.0, 0.0, 0.0]
    assert [r[0] for r in df.select(sqlapi.unpack_doubles(sqlapi.pack_doubles("xs"))).collect()] == [r["xs"] for r in df.collect()]


def test_connector_reads_open_boxes_and_appended_files(spark, tmp_path):
    pieces = segment.cut(spark.createDataFrame(ROWS, FIX), GRID)
    s = store.save(store.keyed(pieces, GRID), str(tmp_path / "s"))
    store.append(layouts.to_packed(pieces), s)
    connector.register(spark)
    read = lambda **limits: spark.read.format("stlake").options(path=s.path, **limits).load()
    assert read().count() == 8 and read(x_lo="2.0").count() == 2 and read(t_hi="250000").count() == 6
    assert read(x_lo="9").count() == 0


def test_staging_is_refused_without_a_shared_folder():
    class Conf:
        def get(self, name, default=None):
            return default

    class Context:
        applicationId, master = "app-unshared", "spark://host:7077"

    class Session:
        conf, sparkContext = Conf(), Context()

    with pytest.raises(RuntimeError, match="checkpoint"):
        scratch.shared_root(Session())
    Context.master = "local[2]"
    assert scratch.shared_root(Session()) == scratch.shared_root(Session())


def test_late_fixes(spark):
    assert cutter.late_fixes(spark.createDataFrame(ROWS, FIX), 150_000).count() == 2


def _cut(spark, parts, tmp_path, **options):
    """Pieces of the parts, each a file that comes in a trigger of its own."""
    live, out, log = (str(tmp_path / n) for n in ("live", "out", "log"))
    for rows in parts:
        spark.createDataFrame(rows, FIX).coalesce(1).write.mode("append").parquet(live)
    stream = spark.readStream.schema(FIX).option("maxFilesPerTrigger", 1).parquet(live)
    done = cutter.drain(cutter.cut_stream(stream, GRID, **{"idle": "3650 days", **options}), out, log)
    return sorted((r["mover"], r["piece_no"], tuple(r["ts"]), r["closed"]) for r in done.collect())


FAR = ("z", 1, 0.5, 0.5, 2_000_000_000)


def test_live_cutting_goes_on_after_a_restart(spark, tmp_path):
    _cut(spark, [[r for r in ROWS if r[4] < 250_000]], tmp_path, late="1 second")
    done = _cut(spark, [[*(r for r in ROWS if r[4] >= 250_000), FAR]], tmp_path, late="1 second")
    batch = segment.cut(spark.createDataFrame(ROWS, FIX), GRID).select("mover", "piece_no", F.col("pts.t").alias("ts"))
    want = sorted((r["mover"], r["piece_no"], tuple(r["ts"]), True) for r in batch.where("mover = 'a' and piece_no < 3").collect())
    assert done == want


def test_late_fixes_take_their_place(spark, tmp_path):
    """A fix that comes a trigger late, but in time, lies between its neighbours."""
    first = [("a", 1, 0.5, 0.5, 100_000), ("a", 3, 0.7, 0.5, 300_000)]
    second = [("a", 2, 0.6, 0.5, 200_000), ("a", 4, 1.5, 0.5, 400_000), ("a", 5, 2.5, 0.5, 500_000)]
    assert _cut(spark, [first, second, [FAR]], tmp_path, late="1 second") == [("a", 1, (100_000, 200_000, 300_000), True), ("a", 2, (300_000, 400_000), True)]


def test_live_pieces_are_bounded(spark, tmp_path):
    rows = [("a", k, 0.5, 0.5, 1000 * k) for k in range(1, 8)]
    assert [p[2] for p in _cut(spark, [rows, [FAR]], tmp_path, late="1 second", most=3)] == [(1000, 2000, 3000), (3000, 4000, 5000, 6000)]


def test_silent_movers_are_closed_and_forgotten(spark, tmp_path):
    rows = [("a", 1, 0.5, 0.5, 100_000), ("a", 2, 0.6, 0.5, 200_000)]
    again = [("a", 3, 0.5, 0.5, 3_000_000_000)]
    later = [[FAR], [("z", 2, 0.5, 0.5, 2_000_500_000)], again, [("z", 3, 0.5, 0.5, 9_000_000_000)], [("z", 4, 0.5, 0.5, 9_100_000_000)]]
    done = _cut(spark, [rows, *later], tmp_path, late="1 second", idle="1 minute", forget="10 minutes")
    assert [p for p in done if p[0] == "a"] == [("a", 1, (100_000, 200_000), False), ("a", 1, (3_000_000_000,), False)]


def test_late_fixes_are_routed(spark, tmp_path):
    live = str(tmp_path / "live")
    for rows in ([("a", 1, 0.5, 0.5, 100_000_000)], [("a", 2, 0.5, 0.5, 90_000_000), ("a", 3, 0.5, 0.5, 99_500_000)]):
        spark.createDataFrame(rows, FIX).coalesce(1).write.mode("append").parquet(live)
    stream = spark.readStream.schema(FIX).option("maxFilesPerTrigger", 1).parquet(live)
    taken, late = cutter.route_late(stream, str(tmp_path / "out"), str(tmp_path / "log"), late="1 second")
    assert sorted(r["fix_no"] for r in taken.collect()) == [1, 3] and [r["fix_no"] for r in late.collect()] == [2]
