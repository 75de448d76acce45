"""Feeds: how ordinary tables carry tracks of movers.

Running sums are of integers and divided once, so every engine gets the same bits.
Each feed also has its DuckDB text, on which the oracles build.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

FEEDS = ("jumps", "walk", "supply", "buyers")
#: Default grids of tests and bench.
BITS = {"jumps": 4, "walk": 3, "supply": 4, "buyers": 2}


def micros(ts: str) -> Column:
    """Microseconds of a zone-less timestamp's wall clock, whatever the session's zone."""
    return F.unix_micros(F.from_utc_timestamp(F.col(ts).cast("timestamp"), F.current_timezone()))


def _running(value: Column, mover: str, order: list[str]) -> Column:
    return F.sum(value).over(Window.partitionBy(mover).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0))


def _numbered(df: DataFrame, mover: str, order: list[str], x: Column, y: Column, ts: str) -> DataFrame:
    n = F.row_number().over(Window.partitionBy(mover).orderBy(*order)).cast("long")
    return df.select(F.col(mover).cast("string").alias("mover"), n.alias("fix_no"), x.alias("x"), y.alias("y"), micros(ts).alias("t_us"))


def cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("long")


def fixes(spark: SparkSession, sf_dir: str, feed: str) -> DataFrame:
    """mover, fix_no, x, y, t_us of a feed; fixes without a finite position or a time are left out (see ``dropped``)."""
    return clean(raw(spark, sf_dir, feed))


def raw(spark: SparkSession, sf_dir: str, feed: str) -> DataFrame:
    """The feed before unusable fixes are left out."""
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    if feed in ("jumps", "walk"):
        df = read("events").select("event_id", "ts", "user_id", "value", F.get_json_object("props", "$.k").cast("long").alias("k"))
        order = ["ts", "event_id"]
        if feed == "jumps":
            return _numbered(df, "user_id", order, F.col("k").cast("double"), F.col("value"), "ts")
        x = _running(F.col("k") - 50, "user_id", order).cast("double")
        y = _running(cents("value") - 4963, "user_id", order).cast("double") / 100
        return _numbered(df, "user_id", order, x, y, "ts")
    if feed == "supply":
        order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice"]
        df = read("lineitem").select("l_suppkey", "l_quantity", *order)
        x = _running(F.col("l_quantity").cast("long") - 25, "l_suppkey", order).cast("double")
        y = _running(cents("l_extendedprice") - 3_800_000, "l_suppkey", order).cast("double") / 100
        return _numbered(df, "l_suppkey", order, x, y, "l_shipdate")
    if feed == "buyers":
        df = read("orders").select("o_custkey", "o_orderkey", "o_totalprice", "o_orderdate", "o_orderpriority")
        y = F.substring("o_orderpriority", 1, 1).cast("double")
        return _numbered(df, "o_custkey", ["o_orderdate", "o_orderkey"], F.col("o_totalprice"), y, "o_orderdate")
    raise ValueError(f"unknown feed: {feed}")


def _usable() -> Column:
    bad = F.col("mover").isNull() | F.col("t_us").isNull()
    for c in ("x", "y"):
        bad = bad | F.col(c).isNull() | F.isnan(c) | (F.abs(c) == float("inf"))
    return ~F.coalesce(bad, F.lit(True))


def clean(raw: DataFrame) -> DataFrame:
    return raw.where(_usable())


def dropped(raw: DataFrame) -> DataFrame:
    """How many fixes ``clean`` leaves out."""
    return raw.agg(F.count_if(~_usable()).alias("dropped"))


def points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Static points: the first two dimensions of the vectors."""
    df = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return df.select("vec_id", F.col("embedding")[0].cast("double").alias("x"), F.col("embedding")[1].cast("double").alias("y"))


def read_log(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """Fixes from CSV (with header) or JSON-lines logs of mover, x, y, t_us; numbered in time order."""
    schema = "mover string, x double, y double, t_us long"
    raw = spark.read.schema(schema).csv(path, header=True) if kind == "csv" else spark.read.schema(schema).json(path)
    n = F.row_number().over(Window.partitionBy("mover").orderBy("t_us", "x", "y")).cast("long")
    return clean(raw.where(F.col("mover").isNotNull())).select("mover", n.alias("fix_no"), "x", "y", "t_us")


def feed_sql(feed: str) -> str:
    """The feed as a DuckDB SELECT."""
    frame = "rows between unbounded preceding and current row"
    if feed in ("jumps", "walk"):
        base = "(select event_id, ts, user_id, value, cast(json_extract_string(props, '$.k') as bigint) as k from events)"
        w = "partition by user_id order by ts, event_id"
        x, y = "cast(k as double)", "value"
        if feed == "walk":
            x = f"cast(cast(sum(k - 50) over ({w} {frame}) as bigint) as double)"
            y = f"cast(cast(sum(cast(round(value * 100) as bigint) - 4963) over ({w} {frame}) as bigint) as double) / cast(100 as double)"
        return f"select cast(user_id as varchar) as mover, row_number() over ({w}) as fix_no, {x} as x, {y} as y, epoch_us(ts) as t_us from {base}"
    if feed == "supply":
        w = "partition by l_suppkey order by l_shipdate, l_orderkey, l_linenumber, l_partkey, l_extendedprice"
        x = f"cast(cast(sum(cast(l_quantity as bigint) - 25) over ({w} {frame}) as bigint) as double)"
        y = f"cast(cast(sum(cast(round(l_extendedprice * 100) as bigint) - 3800000) over ({w} {frame}) as bigint) as double) / cast(100 as double)"
        return f"select cast(l_suppkey as varchar) as mover, row_number() over ({w}) as fix_no, {x} as x, {y} as y, epoch_us(l_shipdate) as t_us from lineitem"
    w = "partition by o_custkey order by o_orderdate, o_orderkey"
    return f"select cast(o_custkey as varchar) as mover, row_number() over ({w}) as fix_no, o_totalprice as x, cast(substr(o_orderpriority, 1, 1) as double) as y, epoch_us(o_orderdate) as t_us from orders"
