"""Cutting a live stream of fixes into pieces, and watching boxes on it."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from stlake.functions.geom import slab_hits
from stlake.model import Box, GridSpec
from stlake.operators.grid import cell
from stlake.operators.segment import MOST_FIXES

_STATE = "piece_no long, cell array<int>, xs array<double>, ys array<double>, ts array<long>, waiting array<struct<t:bigint, n:bigint, x:double, y:double, cx:int, cy:int, ct:int>>"
_PIECE = "mover string, piece_no long, n_fixes long, xs array<double>, ys array<double>, ts array<long>, x_lo double, x_hi double, y_lo double, y_hi double, t_lo long, t_hi long, closed boolean"


class _Track:
    """A live mover: its open piece, and the fixes that wait for the watermark."""

    def __init__(self, mover: str, state: tuple | None, most: int):
        self.mover, self.most, self.made = mover, most, []
        no, cell_, xs, ys, ts, waiting = state or (0, [], [], [], [], [])
        self.no, self.cell, self.xs, self.ys, self.ts = int(no), tuple(cell_), list(xs), list(ys), list(ts)
        self.waiting = [tuple(w) for w in waiting]
        self.own = len(self.ts) - (self.no > 1)

    def _emit(self, closed: bool) -> None:
        xs, ys, ts = self.xs, self.ys, self.ts
        self.made.append((self.mover, self.no, len(xs), xs, ys, ts, min(xs), max(xs), min(ys), max(ys), min(ts), max(ts), closed))
        self.no, self.xs, self.ys, self.ts, self.own = self.no + 1, xs[-1:], ys[-1:], ts[-1:], 0

    def settle(self, until: int) -> None:
        """Takes the waiting fixes up to a time behind which none can come any more, in order."""
        self.waiting.sort()
        k = 0
        while k < len(self.waiting) and self.waiting[k][0] <= until:
            t, _, x, y, *here = self.waiting[k]
            if not self.no:
                self.no = 1
            elif self.cell and (self.cell != tuple(here) or self.own >= self.most):
                self._emit(True)
            self.cell = tuple(here)
            self.xs.append(x)
            self.ys.append(y)
            self.ts.append(t)
            self.own += 1
            k += 1
        del self.waiting[:k]

    def rest(self) -> None:
        """Ends the open piece, as nothing has come for long."""
        if self.cell and self.own:
            self._emit(False)
        self.cell = ()

    def state(self) -> tuple:
        return (self.no, list(self.cell), self.xs, self.ys, self.ts, self.waiting)


def cut_stream(fixes: DataFrame, grid: GridSpec, idle: str = "1 hour", late: str = "10 minutes", forget: str | None = None, most: int = MOST_FIXES) -> DataFrame:
    """Pieces of a streaming ``fixes`` (mover, fix_no, x, y, t_us) on a given grid.

    Fixes may come up to ``late`` behind the newest one, in any order and trigger: they wait until the watermark has passed
    them and are then taken in order of time, as in a batch. Later ones are left out (see ``route_late``).
    A piece is emitted when its mover changes cell, or has ``most`` own fixes; the next one begins with its last fix. After ``idle``
    of event time without a fix the open piece is emitted as well (``closed`` false, as the mover may go on in
    the same cell with the next piece number). State per mover is the open piece and the waiting fixes; after ``forget`` more
    of silence it is removed, and the mover, should it come back, begins anew with piece 1.
    """
    timed = fixes.select("*", *cell(F.col("x"), F.col("y"), F.col("t_us"), grid), F.timestamp_micros("t_us").alias("at")).withWatermark("at", late)
    wait = int(pd.Timedelta(idle).total_seconds() * 1000)
    gone = None if forget is None else wait + int(pd.Timedelta(forget).total_seconds() * 1000)

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        mark = state.getCurrentWatermarkMs()
        track = _Track(key[0], state.get if state.exists else None, most)
        if not state.hasTimedOut:
            for f in frames:
                track.waiting += [(int(t), int(n), float(x), float(y), int(a), int(b), int(c)) for t, n, x, y, a, b, c in zip(f["t_us"], f["fix_no"], f["x"], f["y"], f["cx"], f["cy"], f["ct"], strict=True)]
        track.settle(mark * 1000)
        seen = track.ts[-1] // 1000 if track.ts else None
        due = []
        if track.waiting:
            due.append(min(w[0] for w in track.waiting) // 1000 + 1)
        elif seen is not None:
            if seen + wait <= mark:
                track.rest()
            else:
                due.append(seen + wait)
            if gone is not None:
                due.append(seen + gone)
        if not track.waiting and seen is not None and gone is not None and seen + gone <= mark:
            state.remove()
        else:
            state.update(track.state())
            if due:
                state.setTimeoutTimestamp(max(mark + 1, min((d for d in due if d > mark), default=0)))
        if track.made:
            yield pd.DataFrame(track.made, columns=[c.split()[0] for c in _PIECE.split(", ")])

    return timed.groupBy("mover").applyInPandasWithState(run, _PIECE, _STATE, "append", GroupStateTimeout.EventTimeTimeout)


def route_late(fixes: DataFrame, path: str, checkpoint: str, late: str = "10 minutes") -> tuple[DataFrame, DataFrame]:
    """Runs a stream of fixes over what is there and writes it in two: what the cutter would take, and the fixes behind the watermark.

    The watermark of a trigger is the newest time of the triggers before it, less ``late``. Each trigger keeps its newest time (one
    row) beside its rows, so a repeated trigger decides alike.
    """
    spark, delay = fixes.sparkSession, int(pd.Timedelta(late).total_seconds() * 1000)

    def write(batch: DataFrame, number: int) -> None:
        before = [k for k in _batches(spark, f"{path}/newest") if k < number] if number else []
        newest = spark.read.parquet(*[f"{path}/newest/batch={k}" for k in before]).agg(F.max("t_us")).collect()[0][0] if before else None
        behind = F.lit(False) if newest is None else F.col("t_us") <= (newest // 1000 - delay) * 1000
        batch.where(~behind).write.mode("overwrite").parquet(f"{path}/taken/batch={number}")
        batch.where(behind).write.mode("overwrite").parquet(f"{path}/late/batch={number}")
        batch.agg(F.max("t_us").alias("t_us")).write.mode("overwrite").parquet(f"{path}/newest/batch={number}")

    fixes.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    out = [spark.read.schema(fixes.schema).parquet(*[f"{path}/{side}/batch={k}" for k in _batches(spark, f"{path}/{side}")]) for side in ("taken", "late")]
    return out[0], out[1]


def late_fixes(fixes: DataFrame, watermark_us: int) -> DataFrame:
    """Side output: fixes behind a given watermark, which the cutter would not take."""
    return fixes.where(F.col("t_us") < watermark_us)


def box_alerts(legs: DataFrame, box: Box) -> DataFrame:
    """Stateless filter of a stream of legs (x1 .. t2)."""
    limits = ((box.x_lo, box.x_hi), (box.y_lo, box.y_hi), (box.t_lo, box.t_hi))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            ends = [tuple(f[f"{c}{n}"].to_numpy() for c in ("x", "y", "t")) for n in ("1", "2")]
            yield f[slab_hits(*ends, limits)] if len(f) else f

    return legs.mapInPandas(run, legs.schema)


def replay(df: DataFrame, path: str, files: int, order: str = "t_us") -> DataFrame:
    """Writes a batch as ``files`` files in the order of a column and reads them as a stream, one file a trigger."""
    spark = df.sparkSession
    cuts = df.agg(F.percentile_approx(order, [k / files for k in range(1, files)])).collect()[0][0] if files > 1 else []
    low = None
    for high in [*cuts, None]:
        part = df
        if low is not None:
            part = part.where(F.col(order) > low)
        if high is not None:
            part = part.where(F.col(order) <= high)
        part.coalesce(1).write.mode("append").parquet(path)
        low = high
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def drain(stream: DataFrame, path: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there and gives the written rows; each trigger's rows are written once, by batch id. Made for append mode: rows of other modes may repeat."""
    spark = stream.sparkSession

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(*[f"{path}/batch={k}" for k in _batches(spark, path)])


def _batches(spark, path: str) -> list[int]:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    listed = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).listStatus(p)
    return sorted(int(s.getPath().getName().split("=")[1]) for s in listed if s.getPath().getName().startswith("batch="))

