"""Stores: encoded pieces in Parquet, grouped by a curve key, with a manifest of joint bounds."""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from stlake import model
from stlake.functions import curve
from stlake.model import Box, GridSpec
from stlake.operators import layouts
from stlake.operators.grid import cell
from stlake.scratch import stage

ORDERS = ("hilbert", "zorder", "rowmajor", "time", "random", "input", "str")


@dataclass(frozen=True)
class Store:
    path: str
    layout: str
    manifest: str | None = None


def order_key(grid: GridSpec, order: str, sort_bits: int | None = None) -> Column:
    """Sort key of a piece. With ``sort_bits`` the cell is that of its bounds' centre on a grid of its own precision."""
    if order in curve.KEYS:
        if sort_bits is None:
            return curve.KEYS[order](F.col("cx"), F.col("cy"), F.col("ct"), grid.bits)
        centre = cell((F.col("x_lo") + F.col("x_hi")) / 2, (F.col("y_lo") + F.col("y_hi")) / 2, F.floor((F.col("t_lo") + F.col("t_hi")) / 2), grid.with_bits(sort_bits))
        return curve.KEYS[order](*centre, sort_bits)
    if order == "time":
        return F.col("t_lo")
    if order == "random":
        return F.xxhash64("mover", "piece_no")
    if order == "input":
        return F.xxhash64("mover")  # pieces stay with their mover, in time order
    raise ValueError(f"unknown order: {order}")


def keyed(pieces: DataFrame, grid: GridSpec, order: str = "hilbert", sort_bits: int | None = None, tiles: int = 8) -> DataFrame:
    """Pieces with their ``key``. ``str`` packs by bounds: slices of equal count in x, in them slices in y, then by time."""
    if order != "str":
        return pieces.withColumn("key", order_key(grid, order, sort_bits).cast("long"))
    share = [k / tiles for k in range(1, tiles)]
    x, y = (F.col("x_lo") + F.col("x_hi")) / 2, (F.col("y_lo") + F.col("y_hi")) / 2
    rank = lambda v, cuts: sum((F.when(v > c, 1).otherwise(0) for c in cuts), F.lit(0))
    x_cuts = pieces.agg(F.percentile_approx(x, share)).collect()[0][0] or []
    df = pieces.withColumn("_sx", rank(x, x_cuts))
    y_cuts = {r["_sx"]: r["c"] for r in df.groupBy("_sx").agg(F.percentile_approx(y, share).alias("c")).collect()}
    sy = F.lit(0)
    for s, cuts in y_cuts.items():
        sy = F.when(F.col("_sx") == s, rank(y, cuts)).otherwise(sy)
    time = F.floor((F.col("t_lo") - grid.t_lo) / max(1, grid.t_hi - grid.t_lo) * (1 << 30)).cast("long")
    return df.withColumn("key", F.shiftleft((F.col("_sx") * tiles + sy).cast("long"), 32).bitwiseOR(time)).drop("_sx")


def save(
    keyed_pieces: DataFrame, path: str, layout: str = "packed", files: int | None = None, page_rows: int | None = None, block_bytes: int | None = None, codec: str = "snappy", manifest: bool = True
) -> Store:
    """``arrange``, encode and write. To store several layouts, arrange once and ``write`` each."""
    return write(arrange(keyed_pieces, files), path, layout, page_rows, block_bytes, codec, manifest)


#: Bytes of coordinates that a file is meant to hold at most, and those from which on every core gets a file.
FILE_BYTES, SHARE_BYTES = 128 << 20, 4 << 20


def arrange(keyed_pieces: DataFrame, files: int | None = None) -> DataFrame:
    """Range-partition and sort by key, mover and piece, so that a busy cell is dealt over several files.

    The range partitioner samples its input first, so hand in staged pieces. Without ``files`` their number follows from the fixes;
    a file is read by one task, so where there is enough for that, there are as many as cores.
    """
    if files is None:
        n = 24 * (keyed_pieces.agg(F.sum(F.size("pts"))).collect()[0][0] or 0)
        files = max(4, min(keyed_pieces.sparkSession.sparkContext.defaultParallelism, n // SHARE_BYTES), -(-n // FILE_BYTES))
    return keyed_pieces.repartitionByRange(files, "key", "mover", "piece_no").sortWithinPartitions("key", "mover", "piece_no")


def rows_a_file(arranged: DataFrame, a_core: int) -> int:
    """Rows that a file may have so that there are ``a_core`` files for every core, or as many as get ``SHARE_BYTES`` of coordinates each.

    A box's answers lie in neighbouring files; with one file for a core, few cores have work.
    """
    rows, fixes = arranged.agg(F.count(F.lit(1)), F.sum(F.size("pts"))).collect()[0]
    return max(1, -(-rows // max(1, min(a_core * arranged.sparkSession.sparkContext.defaultParallelism, 24 * (fixes or 0) // SHARE_BYTES))))


def write(
    arranged: DataFrame, path: str, layout: str = "packed", page_rows: int | None = None, block_bytes: int | None = None, codec: str = "snappy", manifest: bool = True, most_rows: int | None = None
) -> Store:
    """Encodes partition by partition, in the order that the pieces have, and writes; no shuffle. A file has ``most_rows`` at most; the next takes up from there."""
    placed = layouts.ENCODERS[layout](arranged)
    writer = placed.write.option("compression", codec)
    if page_rows:
        writer = writer.option("parquet.page.row.count.limit", str(page_rows))
    if most_rows:
        writer = writer.option("maxRecordsPerFile", str(most_rows))
    if block_bytes:
        writer = writer.option("parquet.block.size", str(block_bytes))
    writer.parquet(path)
    spark = arranged.sparkSession
    if manifest and layout in layouts.HAS_BOUNDS:
        write_manifest(spark, path, f"{path}_manifest")
        return Store(path, layout, f"{path}_manifest")
    return Store(path, layout)


def append(encoded: DataFrame, store: Store) -> None:
    """Adds encoded rows in a folder of their own, and their manifest rows; ``compact`` re-sorts later.

    Only the new files are read for the manifest. If the job ends between the two writes, ``repair`` names the files.
    """
    to = f"{store.path}/added-{uuid.uuid4().hex}"
    encoded.write.option("compression", "snappy").parquet(to)
    if store.manifest is not None:
        bounds_by_file(_files(encoded.sparkSession, to)).write.mode("append").parquet(store.manifest)


def repair(spark: SparkSession, store: Store) -> None:
    """Names the files that the manifest lacks."""
    named = spark.read.parquet(store.manifest).select("file")
    rows = bounds_by_file(_files(spark, store.path)).join(named, "file", "left_anti")
    stage(rows, "unnamed").write.mode("append").parquet(store.manifest)


def _files(spark: SparkSession, *paths: str) -> DataFrame:
    """Rows of all files below, in whatever folder they were added."""
    return spark.read.option("recursiveFileLookup", True).parquet(*paths)


def open_store(spark: SparkSession, store: Store) -> DataFrame:
    """The store's rows; anything but the layout's columns and types is refused."""
    found, want = _files(spark, store.path).schema, model.LAYOUTS[store.layout]
    plain = lambda s: [(f.name, f.dataType.simpleString()) for f in s.fields]
    if plain(found) != plain(want):
        raise ValueError(f"{store.path} is not a {store.layout} store: {found.simpleString()}")
    return spark.read.schema(want).option("recursiveFileLookup", True).parquet(store.path)


def write_manifest(spark: SparkSession, path: str, to: str) -> None:
    """One row per file, ordered by its place in time."""
    bounds_by_file(_files(spark, path)).orderBy("t_lo", "file").write.mode("overwrite").parquet(to)


def bounds_by_file(df: DataFrame) -> DataFrame:
    """One row per file: its rows, bytes and joint bounds. Reads bounds columns only."""
    joint = [f(c).alias(c) for c, f in (("x_lo", F.min), ("x_hi", F.max), ("y_lo", F.min), ("y_hi", F.max), ("t_lo", F.min), ("t_hi", F.max))]
    return df.groupBy(F.col("_metadata.file_path").alias("file")).agg(F.count(F.lit(1)).alias("n_rows"), F.max("_metadata.file_size").alias("n_bytes"), *joint)


def files_for(spark: SparkSession, store: Store, box: Box) -> list[str]:
    """Files whose joint bounds meet the box; the list is no longer than the store's files."""
    from stlake.operators.rangeq import prefilter

    return [r["file"] for r in prefilter(spark.read.parquet(store.manifest), box).select("file").collect()]


def open_for(spark: SparkSession, store: Store, box: Box) -> DataFrame:
    """Only the files that can hold answers; without a manifest, all."""
    if store.manifest is None:
        return open_store(spark, store)
    files = files_for(spark, store, box)
    schema = model.LAYOUTS[store.layout]
    return spark.read.schema(schema).parquet(*files) if files else spark.createDataFrame([], schema)


def compact(spark: SparkSession, store: Store, to: str, grid: GridSpec, sort_bits: int, files: int = 4) -> Store:
    """Re-sorts a store of appended files by the curve key of the bounds' centres."""
    df = open_store(spark, store).withColumn("key", order_key(grid, "hilbert", sort_bits))
    df.repartitionByRange(files, "key", "mover", "piece_no").sortWithinPartitions("key", "mover", "piece_no").drop("key").write.option("compression", "snappy").parquet(to)
    write_manifest(spark, to, f"{to}_manifest")
    return Store(to, store.layout, f"{to}_manifest")
