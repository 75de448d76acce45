"""Cost and accuracy measures: time, size, data touched, false positives, replication, compactness."""

from __future__ import annotations

import functools
import math
import time
from collections.abc import Callable
from dataclasses import dataclass
from statistics import mean, stdev

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stlake.model import Box, GridSpec
from stlake.operators import store as stores
from stlake.operators.layouts import HAS_BOUNDS
from stlake.operators.rangeq import prefilter, range_legs, range_trails, refine
from stlake.operators.store import Store
from stlake.scratch import stage


def seconds(df: DataFrame) -> float:
    """Wall time of computing every row."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


@dataclass(frozen=True)
class Timing:
    """Seconds of a layout's queries of one class: of filter and refinement alone (``legs``) or with joining up (``trails``)."""

    layout: str
    kind: str
    step: str
    seconds: tuple[float, ...]

    @property
    def mean(self) -> float:
        return mean(self.seconds)

    @property
    def error(self) -> float:
        """Standard error of the mean."""
        return stdev(self.seconds) / len(self.seconds) ** 0.5 if len(self.seconds) > 1 else 0.0


STEPS = {"legs": range_legs, "trails": range_trails}


def time_boxes(spark: SparkSession, held: dict[str, Store], boxes: dict[str, list[Box]], warmup: int = 3, repeats: int = 3, steps: tuple[str, ...] = ("trails",), budget: float = float("inf")) -> list[Timing]:
    """Timings of box queries. Every round asks each box of each layout once.

    Layouts take turns, and the one that begins changes from box to box and round to round, so that none always finds things cold. No round
    begins after ``budget`` seconds but the first. A query's frame is made once, off the clock; its plan is optimised and its rows are computed every time.
    """
    open_ = {name: stores.open_store(spark, s) for name, s in held.items()}
    taken: dict[tuple[str, str, str], list[float]] = {}
    names = list(open_)

    @functools.cache
    def asked(name: str, kind: str, i: int, step: str) -> DataFrame:
        return STEPS[step](open_[name], boxes[kind][i], held[name].layout)

    for k in range(warmup):
        for kind in boxes:
            for step in steps:
                for name in names:
                    seconds(asked(name, kind, k % len(boxes[kind]), step))
    began = time.perf_counter()
    for turn in range(repeats):
        if turn and time.perf_counter() - began > budget:
            break
        for kind, chosen in boxes.items():
            for i in range(len(chosen)):
                for step in steps:
                    for k in range(len(names)):
                        name = names[(turn + i + k) % len(names)]
                        taken.setdefault((name, kind, step), []).append(seconds(asked(name, kind, i, step)))
    return [Timing(*key, tuple(v)) for key, v in sorted(taken.items())]


def time_ingest(pieces: Callable[[], DataFrame], layouts: tuple[str, ...], to: str) -> tuple[float, list[tuple[str, float]]]:
    """Seconds of making and arranging keyed pieces by ``pieces``, which starts from the feed, once for all layouts; and (layout, seconds) of encoding and writing them."""
    began = time.perf_counter()
    arranged = stage(stores.arrange(pieces()), "arranged")
    shared, out = time.perf_counter() - began, []
    for layout in layouts:
        began = time.perf_counter()
        stores.write(arranged, f"{to}/{layout}", layout)
        out.append((layout, time.perf_counter() - began))
    return shared, out


def gains(times: list[Timing], ours: str = "packed", step: str = "trails") -> dict[str, float]:
    """Per class, the share of the best competitor's mean time that ours saves."""
    out = {}
    for kind in sorted({t.kind for t in times}):
        by = {t.layout: t.mean for t in times if t.kind == kind and t.step == step}
        best = min(v for n, v in by.items() if n != ours)
        out[kind] = (best - by[ours]) / best
    return out


def store_bytes(spark: SparkSession, path: str) -> int:
    """Bytes of all files of a store, asked from its file system."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(p).getLength()


def store_sizes(spark: SparkSession, held: dict[str, Store]) -> DataFrame:
    rows = []
    for name, s in sorted(held.items()):
        files = spark.read.parquet(s.path).select("_metadata.file_path").distinct().count()
        rows.append((name, files, store_bytes(spark, s.path)))
    return spark.createDataFrame(rows, "layout string, files long, bytes long")


def scan_metrics(df: DataFrame) -> dict[str, int]:
    """Rows and files that the scans of a plan without shuffles read, after page skipping."""
    plan = df._jdf.queryExecution()
    plan.toRdd().count()
    leaves, out = plan.executedPlan().collectLeaves(), {"rows": 0, "files": 0}
    for k in range(leaves.size()):
        metrics = leaves.apply(k).metrics()
        for name, key in (("rows", "numOutputRows"), ("files", "numFiles")):
            if metrics.contains(key):
                out[name] += metrics.apply(key).value()
    return out


def row_groups(spark: SparkSession, store: Store, box: Box) -> dict[str, int]:
    """Row groups and compressed bytes of a store, all and those whose bounds meet the box, by the files' footers.

    Reads a footer per file, one after the other: a measure of layouts, not a step of queries.
    """
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    limits = {"x": (box.x_lo, box.x_hi), "y": (box.y_lo, box.y_hi), "t": (box.t_lo, box.t_hi)}
    out = dict.fromkeys(("groups", "groups_met", "bytes", "bytes_met"), 0)
    for path in spark.read.option("recursiveFileLookup", True).parquet(store.path).inputFiles():
        reader = jvm.org.apache.parquet.hadoop.ParquetFileReader.open(jvm.org.apache.parquet.hadoop.util.HadoopInputFile.fromPath(jvm.org.apache.hadoop.fs.Path(path), conf))
        for block in reader.getFooter().getBlocks():
            met = True
            for column in block.getColumns():
                axis, _, side = column.getPath().toDotString().partition("_")
                if axis in limits and side in ("lo", "hi"):
                    stats = column.getStatistics()
                    lo, hi = limits[axis]
                    met &= stats.genericGetMin() <= hi if side == "lo" else stats.genericGetMax() >= lo
            size = block.getCompressedSize()
            for name, n in (("groups", 1), ("bytes", size)):
                out[name] += n
                out[f"{name}_met"] += n * met
        reader.close()
    return out


def scan_rows(spark: SparkSession, held: dict[str, Store], box: Box) -> DataFrame:
    """Stored pieces, and those that the filter phase reads, by store; files, row groups and bytes that it can't skip."""
    rows = []
    for name, s in sorted(held.items()):
        df = stores.open_store(spark, s)
        found = prefilter(df, box) if s.layout in HAS_BOUNDS else df
        m, g = scan_metrics(found), row_groups(spark, s, box)
        rows.append((name, df.count(), m["rows"], m["files"], g["groups"], g["groups_met"], g["bytes"], g["bytes_met"]))
    return spark.createDataFrame(rows, "store string, stored long, scanned long, files long, groups long, groups_met long, bytes long, bytes_met long")


def dropped_legs(df: DataFrame, box: Box, layout: str = "packed") -> DataFrame:
    """Legs that are decoded after the filter, those that meet the box, and those that refinement drops."""
    found = prefilter(df, box) if layout in HAS_BOUNDS else df
    everywhere = Box(*(s * math.inf for s in (-1, 1) * 3))
    asked = refine(found, everywhere, layout).agg(F.count(F.lit(1)).alias("decoded"))
    return asked.join(refine(found, box, layout).agg(F.count(F.lit(1)).alias("hits"))).select("decoded", "hits", (F.col("decoded") - F.col("hits")).alias("dropped"))


def replication(pieces: DataFrame) -> DataFrame:
    """Fixes, pieces, movers and carried fixes."""
    out = pieces.agg(F.sum("n_fixes").alias("stored"), F.count(F.lit(1)).alias("pieces"), F.count_if(F.col("piece_no") == 1).alias("movers"))
    carried = F.col("pieces") - F.col("movers")
    return out.select((F.col("stored") - carried).alias("fixes"), "pieces", "movers", carried.alias("carried"), "stored")


def ranked(df: DataFrame, *order: str) -> DataFrame:
    """Adds ``rank`` (from 0) in a total order, without bringing all rows to one task.

    Rows are range-partitioned and sorted; a row's place in its partition is known from its generated id, and the
    partitions' sizes (one number each) give the offsets.
    """
    spark = df.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    placed = stage(df.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn("_id", F.monotonically_increasing_id()), "ranked")
    part = F.shiftright("_id", 33)
    sizes = sorted((r["p"], r["n"]) for r in placed.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).collect())
    rows, at = [], 0
    for p, size in sizes:
        rows.append((p, at))
        at += size
    offsets = spark.createDataFrame(rows, "_p long, _offset long")
    return placed.withColumn("_p", part).join(F.broadcast(offsets), "_p").withColumn("rank", F.col("_offset") + F.col("_id").bitwiseAND(F.lit((1 << 33) - 1))).drop("_id", "_p", "_offset")


def compactness(grid: GridSpec, keyed: dict[str, DataFrame], group: int = 50) -> DataFrame:
    """By order: groups of ``group`` successive pieces and their joint bounds' summed volume, in grid cells.

    Bounds are counted in whole cells, so sums are of integers.
    """
    out, n = None, 1 << grid.bits
    for name, df in keyed.items():
        cells = []
        for a in ("x", "y", "t"):
            lo, hi = getattr(grid, f"{a}_lo"), getattr(grid, f"{a}_hi")
            for s in ("lo", "hi"):
                c = F.col(f"{a}_{s}")
                i = F.lit(0) if lo == hi else F.least(F.lit(n - 1), F.floor((c - lo) / (hi - lo) * n) if a != "t" else F.call_function("div", (c - lo) * n, F.lit(hi - lo)))
                cells.append(i.cast("long").alias(f"{a}_{s}"))
        bounds = df.select("key", "mover", "piece_no", "x_lo", "x_hi", "y_lo", "y_hi", "t_lo", "t_hi")
        groups = ranked(bounds, "key", "mover", "piece_no").select(*cells, F.floor(F.col("rank") / group).alias("g"))
        joint = groups.groupBy("g").agg(*[f(c).alias(c) for c, f in (("x_lo", F.min), ("x_hi", F.max), ("y_lo", F.min), ("y_hi", F.max), ("t_lo", F.min), ("t_hi", F.max))])
        volume = (F.col("x_hi") - F.col("x_lo") + 1) * (F.col("y_hi") - F.col("y_lo") + 1) * (F.col("t_hi") - F.col("t_lo") + 1)
        row = joint.agg(F.count(F.lit(1)).alias("groups"), F.sum(volume).alias("cells")).select(F.lit(name).alias("sorted_by"), "groups", "cells")
        out = row if out is None else out.unionByName(row)
    return out


def differences(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows missing from and extra in ``a`` against ``b``, repeats counted."""
    missing = b.exceptAll(a).agg(F.count(F.lit(1)).alias("missing"))
    extra = a.exceptAll(b).agg(F.count(F.lit(1)).alias("extra"))
    return missing.join(extra)
