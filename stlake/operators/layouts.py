"""Stored layouts: the packed one, the two baselines, their static forms, and two ablations.

Every encoder takes pieces (mover, piece_no, pts, bounds) and carries extra columns
named in ``keep`` along, such as the sort key.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from stlake import model
from stlake.functions import codec

_BOUNDS = ["x_lo", "x_hi", "y_lo", "y_hi", "t_lo", "t_hi"]


def _arrow(pieces: DataFrame, schema: T.StructType, keep: list[str], made: Callable[[pa.Array], dict[str, pa.Array]]) -> DataFrame:
    fields = [*schema.fields, *(pieces.schema[c] for c in keep)]
    names = [f.name for f in fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            new = made(b.column(b.schema.get_field_index("pts")))
            cols = [new[n] if n in new else b.column(b.schema.get_field_index(n)) for n in names]
            yield pa.RecordBatch.from_arrays(cols, names)

    need = ["mover", "piece_no", "pts", *[n for n in names if n in _BOUNDS], *keep]
    return pieces.select(*need).mapInArrow(run, T.StructType(fields))


def to_packed(pieces: DataFrame, keep: list[str] | None = None) -> DataFrame:
    """Three big-endian buffers and bounds."""

    def made(pts: pa.Array) -> dict[str, pa.Array]:
        bounds, x, y, t = codec.flat_points(pts)
        return {"xs": codec.pack(x, bounds, ">f8"), "ys": codec.pack(y, bounds, ">f8"), "ts": codec.pack(t, bounds, ">i8")}

    return _arrow(pieces, model.PACKED, keep or [], made)


def to_wkb_bounds(pieces: DataFrame, keep: list[str] | None = None) -> DataFrame:
    """A WKB line, a repeated time field, and bounds."""

    def made(pts: pa.Array) -> dict[str, pa.Array]:
        bounds, x, y, t = codec.flat_points(pts)
        return {"line": codec.to_wkb(x, y, bounds), "times": pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(t))}

    return _arrow(pieces, model.WKB_BOUNDS, keep or [], made)


def to_nested(pieces: DataFrame, keep: list[str] | None = None, bounds: bool = False) -> DataFrame:
    """Coordinates in nested repeated groups; with ``bounds`` as an ablation."""
    parts = F.array(F.struct(F.col("pts").alias("coords")))
    return pieces.select("mover", "piece_no", F.lit(codec.KIND_LINE).cast("int").alias("kind"), parts.alias("parts"), *(_BOUNDS if bounds else []), *(keep or []))


def to_arrays(pieces: DataFrame, keep: list[str] | None = None) -> DataFrame:
    """Three flat repeated fields and bounds: an ablation."""
    return pieces.select("mover", "piece_no", F.col("pts.x").alias("xs"), F.col("pts.y").alias("ys"), F.col("pts.t").alias("ts"), *_BOUNDS, *(keep or []))


ENCODERS: dict[str, Callable[..., DataFrame]] = {
    "packed": to_packed,
    "wkb_bounds": to_wkb_bounds,
    "nested": to_nested,
    "nested_bounds": lambda p, keep=None: to_nested(p, keep, bounds=True),
    "arrays": to_arrays,
}
#: Columns that hold a layout's points.
COORDINATES = {"packed": ["xs", "ys", "ts"], "wkb_bounds": ["line", "times"], "nested": ["parts"], "nested_bounds": ["parts"], "arrays": ["xs", "ys", "ts"]}
HAS_BOUNDS = {"packed", "wkb_bounds", "nested_bounds", "arrays"}


def to_static_wkb(pieces: DataFrame) -> DataFrame:
    """The un-extended baseline: a WKB line and its rectangle, no time."""
    schema = T.StructType([f for f in model.WKB_BOUNDS.fields if f.name != "times" and not f.name.startswith("t_")])

    def made(pts: pa.Array) -> dict[str, pa.Array]:
        bounds, x, y, _ = codec.flat_points(pts)
        return {"line": codec.to_wkb(x, y, bounds)}

    return _arrow(pieces, schema, [], made)


def to_static_nested(pieces: DataFrame) -> DataFrame:
    """The other un-extended baseline: nested x and y only."""
    coords = F.transform("pts", lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y")))
    return pieces.select("mover", "piece_no", F.lit(codec.KIND_LINE).cast("int").alias("kind"), F.array(F.struct(coords.alias("coords"))).alias("parts"))


def points_of(batch: pa.RecordBatch, layout: str) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Bounds and x, y, t of a batch of stored pieces."""
    col = lambda n: batch.column(batch.schema.get_field_index(n))
    if layout == "packed":
        bounds, x = codec.unpack(col("xs"), ">f8")
        return bounds, x, codec.unpack(col("ys"), ">f8")[1], codec.unpack(col("ts"), ">i8")[1]
    if layout == "wkb_bounds":
        bounds, x, y = codec.from_wkb(col("line"))
        return bounds, x, y, col("times").flatten().to_numpy(zero_copy_only=False)
    if layout == "arrays":
        bounds = codec.list_bounds(col("xs"))
        return bounds, *(col(c).flatten().to_numpy(zero_copy_only=False) for c in ("xs", "ys", "ts"))
    parts = col("parts")
    coords = parts.flatten().field(0)
    inner, x, y, t = codec.flat_points(coords)
    return inner[codec.list_bounds(parts)], x, y, t


def decode(df: DataFrame, layout: str, engine: str = "arrow") -> DataFrame:
    """Stored pieces as points: mover, piece_no, i (from 0), x, y, t."""
    if engine == "arrow":

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                bounds, x, y, t = points_of(b, layout)
                n = np.diff(bounds)
                row = pa.array(np.repeat(np.arange(len(n)), n))
                i = np.arange(bounds[-1]) - np.repeat(bounds[:-1], n)
                own = [b.column(b.schema.get_field_index(c)).take(row) for c in ("mover", "piece_no")]
                yield pa.RecordBatch.from_arrays([*own, pa.array(i), pa.array(x), pa.array(y), pa.array(t)], ["mover", "piece_no", "i", "x", "y", "t"])

        return df.mapInArrow(run, "mover string, piece_no long, i long, x double, y double, t long")
    return with_points(df, layout).select("mover", "piece_no", F.posexplode("pts").alias("i", "p")).select("mover", "piece_no", F.col("i").cast("long").alias("i"), "p.x", "p.y", "p.t")


def with_points(df: DataFrame, layout: str) -> DataFrame:
    """Adds ``pts`` by JVM functions alone (not for WKB, whose points the JVM functions don't read)."""
    if layout == "packed":
        xs, ys, ts = codec.sql_doubles(F.col("xs")), codec.sql_doubles(F.col("ys")), codec.sql_longs(F.col("ts"))
    elif layout == "arrays":
        xs, ys, ts = F.col("xs"), F.col("ys"), F.col("ts")
    elif layout.startswith("nested"):
        return df.withColumn("pts", F.flatten(F.col("parts.coords")))
    else:
        raise ValueError(f"no JVM decoder for {layout}")
    df = df.withColumns({"_x": xs, "_y": ys, "_t": ts})
    return df.withColumn("pts", F.transform("_x", lambda x, i: F.struct(x.alias("x"), F.get("_y", i).alias("y"), F.get("_t", i).alias("t")))).drop("_x", "_y", "_t")
