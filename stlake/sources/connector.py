"""``spark.read.format("stlake")``: the legs of a packed store that meet a box, for SQL and options alone.

A convenience for stores on file systems that Arrow reads by itself (local, HDFS, S3): a task per file, bounds pushed into
Arrow's Parquet reader. Spark's own scan (``open_for``, ``range_legs``) is the fast path and reaches whatever Spark reaches.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.dataset as ds
import pyarrow.fs as pafs
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

from stlake.functions import codec
from stlake.functions.geom import slab_hits
from stlake.model import LEG, Box

_LIMITS = ("x_lo", "x_hi", "y_lo", "y_hi", "t_lo", "t_hi")


@dataclass
class _File(InputPartition):
    path: str


class BoxReader(DataSourceReader):
    def __init__(self, path: str, box: Box):
        self.path, self.box = path, box

    def _opened(self) -> tuple[pafs.FileSystem, str]:
        return pafs.FileSystem.from_uri(self.path) if ":" in self.path else (pafs.LocalFileSystem(), self.path)

    def partitions(self) -> list[InputPartition]:
        fs, root = self._opened()
        found = fs.get_file_info(pafs.FileSelector(root, recursive=True))
        return [_File(f.path) for f in sorted(found, key=lambda f: f.path) if f.path.endswith(".parquet")] or [_File("")]

    def read(self, partition: _File) -> Iterator[pa.RecordBatch]:
        if not partition.path:
            return
        met = None
        for a in "xyt":
            lo, hi = getattr(self.box, f"{a}_lo"), getattr(self.box, f"{a}_hi")
            tests = [ds.field(f"{a}_lo") <= hi] * math.isfinite(hi) + [ds.field(f"{a}_hi") >= lo] * math.isfinite(lo)
            for test in tests:
                met = test if met is None else met & test
        b = self.box
        limits = ((b.x_lo, b.x_hi), (b.y_lo, b.y_hi), (b.t_lo, b.t_hi))
        source = ds.dataset(partition.path, format="parquet", filesystem=self._opened()[0])
        for batch in source.to_batches(columns=["mover", "piece_no", "xs", "ys", "ts"], filter=met):
            (bounds, x), (_, y), (_, t) = (codec.unpack(batch.column(c), k) for c, k in (("xs", ">f8"), ("ys", ">f8"), ("ts", ">i8")))
            n = np.maximum(np.diff(bounds) - 1, 0)
            piece = np.repeat(np.arange(len(n)), n)
            i = np.repeat(bounds[:-1] - (np.cumsum(n) - n), n) + np.arange(n.sum())
            hit = np.flatnonzero(slab_hits((x[i], y[i], t[i]), (x[i + 1], y[i + 1], t[i + 1]), limits))
            piece, i = piece[hit], i[hit]
            row = pa.array(piece)
            ends = [pa.array(v[k]) for k in (i, i + 1) for v in (x, y, t)]
            yield pa.RecordBatch.from_arrays([batch.column("mover").take(row), batch.column("piece_no").take(row), pa.array(i - bounds[piece] + 1), pa.array(n[piece]), *ends], [f.name for f in LEG.fields])


class BoxSource(DataSource):
    """Options: ``path`` of a packed store, and any of the box's six limits (``x_lo`` to ``t_hi``); missing ones are open."""

    @classmethod
    def name(cls) -> str:
        return "stlake"

    def schema(self) -> StructType:
        return LEG

    def reader(self, schema: StructType) -> DataSourceReader:
        limits = {c: float(self.options.get(c, math.inf if c.endswith("hi") else -math.inf)) for c in _LIMITS}
        return BoxReader(self.options["path"], Box(**limits))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(BoxSource)
