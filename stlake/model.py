"""Data model: boxes, grids and the fixed schemas of the stored layouts."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

from pyspark.sql import types as T

AXES = ("x", "y", "t")


@dataclass(frozen=True)
class Box:
    """Closed space-time box; times in microseconds, possibly fractional. Limits may be infinite: the box is open there."""

    x_lo: float
    x_hi: float
    y_lo: float
    y_hi: float
    t_lo: float
    t_hi: float

    def __post_init__(self) -> None:
        if not (self.x_lo <= self.x_hi and self.y_lo <= self.y_hi and self.t_lo <= self.t_hi):
            raise ValueError(f"inverted box: {self}")

    @property
    def t_first(self) -> int | float:
        """First whole microsecond inside, or minus infinity."""
        return math.ceil(self.t_lo) if math.isfinite(self.t_lo) else self.t_lo

    @property
    def t_last(self) -> int | float:
        return math.floor(self.t_hi) if math.isfinite(self.t_hi) else self.t_hi


@dataclass(frozen=True)
class GridSpec:
    """Regular grid of ``2^bits`` intervals per axis over a domain; ``axis_bits`` sets the axes' own precisions, of which ``bits`` is the greatest."""

    x_lo: float
    x_hi: float
    y_lo: float
    y_hi: float
    t_lo: int
    t_hi: int
    bits: int
    axis_bits: tuple[int, int, int] | None = None

    def __post_init__(self) -> None:
        if self.axis_bits is not None and (max(self.axis_bits) != self.bits or min(self.axis_bits) < 0):
            raise ValueError("bits must be the greatest of axis_bits")
        if not 1 <= self.bits <= 20:
            raise ValueError("bits must be 1 to 20")
        if self.bits + (self.t_hi - self.t_lo).bit_length() > 62:
            raise ValueError("time range times cells must fit 62 bits")

    @property
    def cells(self) -> int:
        return 1 << sum(self.of_axes)

    @property
    def of_axes(self) -> tuple[int, int, int]:
        return self.axis_bits or (self.bits,) * 3

    def with_bits(self, bits: int | tuple[int, int, int]) -> GridSpec:
        return replace(self, bits=max(bits), axis_bits=bits) if isinstance(bits, tuple) else replace(self, bits=bits, axis_bits=None)


def _field(name: str, kind: T.DataType) -> T.StructField:
    return T.StructField(name, kind, nullable=False)


_ID = [_field("mover", T.StringType()), _field("piece_no", T.LongType())]
_BOUNDS = [_field(f"{a}_{s}", T.LongType() if a == "t" else T.DoubleType()) for a in AXES for s in ("lo", "hi")]
_POINT = T.StructType([_field("x", T.DoubleType()), _field("y", T.DoubleType()), _field("t", T.LongType())])
#: Order of sorting; kept beside the piece until it is stored.
KEY = _field("key", T.LongType())

FIX = T.StructType([_field("mover", T.StringType()), _field("fix_no", T.LongType()), _field("x", T.DoubleType()), _field("y", T.DoubleType()), _field("t_us", T.LongType())])
PACKED = T.StructType([*_ID, *(_field(c, T.BinaryType()) for c in ("xs", "ys", "ts")), *_BOUNDS])
WKB_BOUNDS = T.StructType([*_ID, _field("line", T.BinaryType()), _field("times", T.ArrayType(T.LongType(), False)), *_BOUNDS])
NESTED = T.StructType([*_ID, _field("kind", T.IntegerType()), _field("parts", T.ArrayType(T.StructType([_field("coords", T.ArrayType(_POINT, False))]), False))])
NESTED_BOUNDS = T.StructType([*NESTED.fields, *_BOUNDS])
ARRAYS = T.StructType([*_ID, _field("xs", T.ArrayType(T.DoubleType(), False)), _field("ys", T.ArrayType(T.DoubleType(), False)), _field("ts", T.ArrayType(T.LongType(), False)), *_BOUNDS])
LAYOUTS = {"packed": PACKED, "wkb_bounds": WKB_BOUNDS, "nested": NESTED, "nested_bounds": NESTED_BOUNDS, "arrays": ARRAYS}

#: A surviving leg: its piece, its number in it, how many legs the piece has, and its two fixes.
LEG = T.StructType(
    [*_ID, _field("leg_no", T.LongType()), _field("n_legs", T.LongType())]
    + [_field(c + n, T.LongType() if c == "t" else T.DoubleType()) for n in ("1", "2") for c in AXES]
)
