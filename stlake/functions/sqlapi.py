"""SQL surface: functions for filters, keys and leg tests, and a table function for box queries."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, DoubleType

from stlake.functions import codec
from stlake.functions.curve import automaton
from stlake.functions.geom import slab_sql

_BOX = "x_lo double, x_hi double, y_lo double, y_hi double, t_lo double, t_hi double"


def register(spark: SparkSession) -> None:
    """``meets``, ``hilbert3`` and ``leg_hits``: SQL functions that Catalyst inlines, so filters made of them are still pushed down."""
    spark.sql("create or replace temporary function meets(lo double, hi double, a double, b double) returns boolean return lo <= b and hi >= a")
    table = ", ".join(map(str, automaton()[0]))
    spark.sql(f"""
        create or replace temporary function hilbert3(cx bigint, cy bigint, ct bigint, bits int) returns bigint return
        aggregate(sequence(bits - 1, 0, -1), named_struct('key', 0L, 'state', 0),
          (acc, b) -> named_struct(
            'key', acc.key * 8 + element_at(array({table}), acc.state * 8 + cast(4 * (shiftright(cx, b) & 1) + 2 * (shiftright(cy, b) & 1) + (shiftright(ct, b) & 1) as int) + 1) % 8,
            'state', cast(element_at(array({table}), acc.state * 8 + cast(4 * (shiftright(cx, b) & 1) + 2 * (shiftright(cy, b) & 1) + (shiftright(ct, b) & 1) as int) + 1) div 8 as int)),
          acc -> acc.key)""")
    limits = {c.split()[0]: c.split()[0] for c in _BOX.split(", ")}
    legs = "x1 double, y1 double, t1 double, x2 double, y2 double, t2 double"
    spark.sql(f"create or replace temporary function leg_hits({legs}, {_BOX}) returns boolean return {slab_sql(limits)}")


@F.arrow_udf(BinaryType())
def pack_doubles(values: pa.Array) -> pa.Array:
    """Array of doubles to a big-endian buffer."""
    return codec.pack(values.flatten().to_numpy(zero_copy_only=False), codec.list_bounds(values), ">f8")


@F.arrow_udf(ArrayType(DoubleType()))
def unpack_doubles(buffers: pa.Array) -> pa.Array:
    bounds, flat = codec.unpack(buffers, ">f8")
    return pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(flat))


@F.arrow_udf(DoubleType())
def trail_length(xs: pa.Array, ys: pa.Array) -> pa.Array:
    """Plane length of each trail."""
    bounds = codec.list_bounds(xs)
    x, y = (a.flatten().to_numpy(zero_copy_only=False) for a in (xs, ys))
    step = np.hypot(np.diff(x), np.diff(y)) if len(x) else np.empty(0)
    total = np.concatenate([[0.0], np.cumsum(step)])
    ends = np.maximum(bounds[1:] - 1, bounds[:-1])
    ends, starts = np.minimum(ends, len(total) - 1), np.minimum(bounds[:-1], len(total) - 1)
    return pa.array(total[ends] - total[starts])


class BoxLegs:
    """Table function: legs of packed pieces that meet a box, batch by batch.

    ``select * from box_legs(table(pieces), x_lo, x_hi, y_lo, y_hi, t_lo, t_hi)``
    """

    def eval(self, pieces: pa.RecordBatch, *limits: pa.Array) -> Iterator[pa.Table]:
        from stlake.functions.geom import slab_hits

        if not pieces.num_rows:
            return
        col = lambda n: pieces.column(pieces.schema.get_field_index(n))
        (bounds, x), (_, y), (_, t) = codec.unpack(col("xs"), ">f8"), codec.unpack(col("ys"), ">f8"), codec.unpack(col("ts"), ">i8")
        n = np.maximum(np.diff(bounds) - 1, 0)
        piece = np.repeat(np.arange(len(n)), n)
        i = np.repeat(bounds[:-1] - (np.cumsum(n) - n), n) + np.arange(n.sum())
        box = [v[0].as_py() for v in limits]
        hit = np.flatnonzero(slab_hits((x[i], y[i], t[i]), (x[i + 1], y[i + 1], t[i + 1]), tuple(zip(box[::2], box[1::2], strict=True))))
        piece, i = piece[hit], i[hit]
        row = pa.array(piece)
        ends = [pa.array(v[k]) for k in (i, i + 1) for v in (x, y, t)]
        names = [c.split()[0] for c in _LEG.split(", ")]
        yield pa.table([col("mover").take(row), col("piece_no").take(row), pa.array(i - bounds[piece] + 1), *ends], names)


_LEG = "mover string, piece_no long, leg_no long, x1 double, y1 double, t1 long, x2 double, y2 double, t2 long"


def register_table_function(spark: SparkSession) -> None:
    spark.udtf.register("box_legs", F.arrow_udtf(BoxLegs, returnType=_LEG))


@F.pandas_udf(DoubleType())
def track_length(x1: pd.Series, y1: pd.Series, x2: pd.Series, y2: pd.Series) -> float:
    """Aggregate: summed plane length of a group's legs. A group comes to one task whole; ``leg_lengths`` sums in parts."""
    return float(np.hypot(x2 - x1, y2 - y1).sum())


def leg_lengths() -> Column:
    """The same as an expression, which combines before it shuffles."""
    return F.sum(F.hypot(F.col("x2") - F.col("x1"), F.col("y2") - F.col("y1")))


def bounds_agg(x: str = "x", y: str = "y", t: str = "t_us") -> list[Column]:
    """Aggregate expressions of a group's six bounds."""
    return [f(c).alias(f"{a}_{s}") for a, c in zip("xyt", (x, y, t), strict=True) for s, f in (("lo", F.min), ("hi", F.max))]


def export_json(trails: DataFrame, path: str) -> None:
    """Trails as JSON lines in the form of line-string features."""
    coords = F.transform("pts", lambda p: F.array(p["x"], p["y"], p["t"].cast("double")))
    shape = F.struct(F.lit("LineString").alias("type"), coords.alias("coordinates"))
    props = F.struct("mover", "trail_no", "n_legs")
    trails.select(F.lit("Feature").alias("type"), shape.alias("geometry"), props.alias("properties")).write.mode("overwrite").json(path)
