"""Plumbing shared by the corpus operators: tables, folds, staging, batches."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from stlake.scratch import stage

__all__ = ["fold", "grouped", "hash_sample", "labelled_sample", "map_batches", "sifted", "stage", "table", "tidy"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fold(doc_id: Column, modulus: int, remainder: int) -> Column:
    """True where crc32 of the id's text leaves the remainder; a null id is never held out."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % modulus == remainder, F.lit(False))


def tidy() -> None:
    """Hands freed memory back, as Python workers live on between tasks and share their executor's limit."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def map_batches(df: DataFrame, fn: Callable[[pa.RecordBatch], pa.RecordBatch], schema: str, rows: int = 2048) -> DataFrame:
    """``mapInArrow`` of a batch-to-batch function, in slices of bounded row count."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, rows):
                yield fn(batch.slice(at, rows))
        tidy()

    return df.mapInArrow(run, schema)


def hash_sample(df: DataFrame, rows: int, by: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``rows`` rows that differ in ``by`` (all, if there are fewer), those of least hash, so the choice is the same at every partitioning.

    Sketches of the distinct hashes in 4,096 ranges tell how much of the hash space holds somewhat more than that; what
    is sorted and sent then grows with ``rows`` and not with the table, however often values repeat. Of rows equal in ``by`` one is taken.
    """
    width = 1 << 18
    place = F.pmod(F.xxhash64(*by), F.lit(width << 12))
    ranges = df.groupBy((place / width).cast("int").alias("r")).agg(F.approx_count_distinct(place, 0.1).alias("n"))
    need, seen, bar = 1.5 * rows + 100, 0, width << 12
    for r, n in sorted(tuple(x) for x in ranges.collect()):  # at most 4,096 numbers
        if seen + n >= need:
            bar = r * width + int(width * min(1.0, 1.3 * (need - seen) / n)) + 1
            break
        seen += n
    return df.where(place < bar).dropDuplicates(list(by)).orderBy(place, *by).limit(rows)


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, usable: Column, rows: int) -> DataFrame:
    """At most ``rows`` labelled documents by ``hash_sample``.

    ``usable`` says which ids may be learned from. Only ids (at most ``rows``) are broadcast.
    """
    marked = (
        labels.select("doc_id", F.col(label).cast("int").alias("label"))
        .where(F.col("doc_id").isNotNull() & F.col("label").isNotNull() & usable)
        .groupBy("doc_id")
        .agg(F.max("label").alias("label"))
    )
    return docs.select("doc_id", "text").where(F.col("text").isNotNull()).join(F.broadcast(hash_sample(marked, rows)), "doc_id")


#: Bits of a sieve at most: 16 MB, whatever the number of ids.
MOST_BITS = 1 << 27


def sifted(df: DataFrame, key: str, ids: DataFrame) -> DataFrame:
    """``df`` with ``_maybe``: false where ``key`` is surely not among the one column of ``ids``.

    A bitmap of hashed ids, of bounded size, goes to every task, so that rows which a join would
    throw away need not be shuffled for it. Rows in ``_maybe`` still have to be joined. Beyond the bound
    the sieve lets more rows through, and results stay the same.
    """
    name, spark = ids.columns[0], df.sparkSession
    bits = min(MOST_BITS, max(1 << 16, 1 << (16 * ids.count()).bit_length()))
    at = F.pmod(F.xxhash64(F.col(name).cast("long")), F.lit(bits))
    blocks = ids.select((at / 32768).cast("long").alias("block"), (at % 32768).alias("bit")).groupBy("block").agg(F.bitmap_construct_agg("bit").alias("bitmap"))
    sieve = np.zeros(bits // 8, dtype=np.uint8)
    for block, bitmap in blocks.collect():  # at most MOST_BITS / 8 bytes
        sieve[block * 4096 : (block + 1) * 4096] = np.frombuffer(bytes(bitmap), dtype=np.uint8)
    sent = spark.sparkContext.broadcast(sieve)
    schema = T.StructType([*df.schema.fields, T.StructField("_maybe", T.BooleanType(), False)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = sent.value
        for b in batches:
            h = b.column(b.num_columns - 1).to_numpy()
            maybe = held[h >> 3] >> (h & 7).astype(np.uint8) & 1
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(maybe.astype(bool))], names=[*b.schema.names[:-1], "_maybe"])
        tidy()

    place = F.pmod(F.xxhash64(F.col(key).cast("long")), F.lit(bits)).alias("_place")
    return df.select("*", place).mapInArrow(run, schema)


def grouped(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[pa.Table]:
    """Groups of rows that agree in the first ``keys`` columns, of a stream sorted by them; bounded groups only."""
    held: pa.Table | None = None
    for batch in batches:
        if not batch.num_rows:
            continue
        t = pa.Table.from_batches([batch])
        t = pa.concat_tables([held, t]).combine_chunks() if held is not None else t
        change = np.zeros(t.num_rows - 1, dtype=bool)
        for k in range(keys):
            c = t.column(k)
            c = c.dictionary_encode().combine_chunks().indices if pa.types.is_binary(c.type) else c.combine_chunks()
            v = c.to_numpy(zero_copy_only=False)
            change |= v[1:] != v[:-1]
        starts = np.concatenate([[0], np.flatnonzero(change) + 1])
        for a, b in zip(starts[:-1], starts[1:], strict=True):
            yield t.slice(a, b - a)
        held = t.slice(starts[-1])
    if held is not None and held.num_rows:
        yield held
    tidy()
