"""Coordinate buffers, WKB lines and their inverses, on whole Arrow batches.

No loop runs per row: a batch's points are one flat array, and offsets say
which of them belong to which piece.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Fixed values of the OGC layout: big-endian order byte, line-string type, bytes before the points.
WKB_BIG, WKB_LINE, WKB_HEAD = 0, 2, 9
#: Geometry kind of a line string in the nested layout.
KIND_LINE = 2


def list_bounds(a: pa.Array) -> np.ndarray:
    """Offsets of a list array, relative to its flattened values."""
    offsets = a.offsets.to_numpy().astype(np.int64)
    return offsets - offsets[0]


def binary_bounds(a: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Offsets and bytes of a binary array."""
    width = np.dtype(np.int64 if pa.types.is_large_binary(a.type) else np.int32)
    _, offsets, data = a.buffers()
    off = np.frombuffer(offsets, dtype=width, count=len(a) + 1, offset=a.offset * width.itemsize).astype(np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.empty(0, dtype=np.uint8)
    return off - off[0], raw[off[0] : off[-1]]


def binaries(data: np.ndarray, offsets: np.ndarray) -> pa.Array:
    return pa.Array.from_buffers(pa.binary(), len(offsets) - 1, [None, pa.py_buffer(offsets.astype(np.int32).tobytes()), pa.py_buffer(data.tobytes())])


def flat_points(pts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Bounds and x, y, t of ``array<struct<x, y, t>>``."""
    bounds, flat = list_bounds(pts), pts.flatten()
    return bounds, *(flat.field(k).to_numpy(zero_copy_only=False) for k in range(3))


def pack(values: np.ndarray, bounds: np.ndarray, kind: str) -> pa.Array:
    """One buffer per piece of its values, big-endian."""
    return binaries(values.astype(kind).view(np.uint8), bounds * 8)


def unpack(a: pa.Array, kind: str) -> tuple[np.ndarray, np.ndarray]:
    """Bounds in values, and the values in native order."""
    off, raw = binary_bounds(a)
    return off // 8, raw.view(kind).astype(kind[1:])


def to_wkb(x: np.ndarray, y: np.ndarray, bounds: np.ndarray) -> pa.Array:
    n = np.diff(bounds)
    off = np.concatenate([[0], np.cumsum(WKB_HEAD + 16 * n)])
    out = np.zeros(int(off[-1]), dtype=np.uint8)
    head = off[:-1, None] + np.arange(WKB_HEAD)
    out[head[:, 0]] = WKB_BIG
    out[head[:, 1:5]] = np.frombuffer(np.array([WKB_LINE], dtype=">u4").tobytes(), dtype=np.uint8)
    out[head[:, 5:9]] = n.astype(">u4").view(np.uint8).reshape(-1, 4)
    at = np.repeat(off[:-1] + WKB_HEAD - 16 * bounds[:-1], n) + 16 * np.arange(bounds[-1])
    out[at[:, None] + np.arange(16)] = np.stack([x, y], 1).astype(">f8").view(np.uint8).reshape(-1, 16)
    return binaries(out, off)


def from_wkb(a: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bounds in points, x and y. Every line's own header is read, as byte order and count may differ."""
    off, raw = binary_bounds(a)
    if not len(a):
        return off, np.empty(0), np.empty(0)
    order = raw[off[:-1]]
    words = raw[off[:-1, None] + np.arange(1, 9)].reshape(-1, 2, 4).copy()
    words[order == 1] = words[order == 1][:, :, ::-1]
    kind, n = words.reshape(-1, 8).view(">u4").T.astype(np.int64)
    if (kind != WKB_LINE).any() or (off[1:] - off[:-1] != WKB_HEAD + 16 * n).any():
        raise ValueError("not a line string")
    bounds = np.concatenate([[0], np.cumsum(n)])
    at = np.repeat(off[:-1] + WKB_HEAD - 16 * bounds[:-1], n) + 16 * np.arange(bounds[-1])
    points = raw[at[:, None] + np.arange(16)].reshape(-1, 2, 8)
    little = np.repeat(order == 1, n)
    points[little] = points[little][:, :, ::-1]
    xy = points.reshape(-1, 16).view(">f8").astype(np.float64)
    return bounds, xy[:, 0], xy[:, 1]


def sql_longs(buffer: Column) -> Column:
    """Array of the 64-bit integers of a buffer, by JVM functions alone."""
    n = (F.octet_length(buffer) / 8).cast("int")
    value = lambda i: F.conv(F.hex(F.substring(buffer, i * 8 + 1, F.lit(8))), 16, -10).cast("long")
    return F.when(n > 0, F.transform(F.sequence(F.lit(0), n - 1), value)).otherwise(F.array().cast("array<bigint>"))


def sql_doubles(buffer: Column) -> Column:
    """Array of the doubles of a buffer: each rebuilt from sign, exponent and fraction, which is exact."""

    def value(b: Column) -> Column:
        fraction = b.bitwiseAND(F.lit((1 << 52) - 1))
        exponent = F.shiftright(b, 52).bitwiseAND(F.lit(2047).cast("long"))
        size = F.when(exponent == 0, fraction.cast("double") * F.pow(F.lit(2.0), F.lit(-1074.0))).otherwise((fraction + F.lit(1 << 52)).cast("double") * F.pow(F.lit(2.0), exponent.cast("double") - 1075))
        return F.when(b < 0, -size).otherwise(size)

    return F.transform(sql_longs(buffer), value)
