"""Connected components of an edge table by alternating large and small stars."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from stlake.llm.common import stage


#: Nodes with more than ``1 / MOST_HUBS`` of all edge ends, and 100 at least, are hubs; so there are no more hubs than this.
MOST_HUBS = 2000


def _with_least(edges: DataFrame, least: DataFrame, ends: int) -> DataFrame:
    """Joins ``m`` to the edges by ``a``.

    ``least``: a, m and d, the number of edges of ``a``. The edges of hubs meet a broadcast table of hubs, whose number is bounded
    as degrees sum up to ``ends``; only the others are dealt by node.
    """
    bar = max(100, -(-ends // MOST_HUBS))
    hubs = least.where(F.col("d") > bar).select("a", "m")
    near = edges.join(F.broadcast(hubs), "a", "left")
    rest = near.where(F.col("m").isNull()).drop("m").join(least.where(F.col("d") <= bar).select("a", "m"), "a")
    return near.where(F.col("m").isNotNull()).select("a", "b", "m").unionByName(rest.select("a", "b", "m"))


def components(edges: DataFrame, most_rounds: int = 50) -> DataFrame:
    """(node, comp) for every node of ``edges`` (a, b); comp is the least node.

    Each round joins the edges with the least neighbour of their ends, so it
    shuffles as many rows as there are edges; rounds grow with the logarithm of
    their number. Rounds are cut by staging. Self-loops only name their node;
    nulls are left out; no edges, no rows.
    """
    edges = edges.where(F.col("a").isNotNull() & F.col("b").isNotNull())
    edges, seen = _staged(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
    if not seen[0]:
        return edges.select(F.col("a").alias("node"), F.col("b").alias("comp"))
    loops = edges.where(F.col("a") == F.col("b")).select(F.col("a").alias("node"))
    e = edges.where(F.col("a") != F.col("b"))
    for k in range(most_rounds):
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        degree = F.count(F.lit(1)).alias("d")
        least = both.groupBy("a").agg(F.min("b").alias("m"), degree).withColumn("m", F.least("a", "m"))
        large = _with_least(both.where(F.col("b") > F.col("a")), least, 2 * seen[0]).select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"), degree)
        small = _with_least(large, least, 2 * seen[0]).select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("x")).select("x.*")
        before = seen
        e, seen = _staged(small.where(F.col("a") != F.col("b")).distinct(), f"round{k}")
        if before == seen:
            break
    else:
        raise RuntimeError("components did not settle")
    members = e.select(F.col("a").alias("node"), F.col("b").alias("comp"))
    heads = e.select(F.col("b").alias("node"), F.col("b").alias("comp")).distinct()
    found = members.unionByName(heads)
    alone = loops.join(found, "node", "left_anti").select("node", F.col("node").alias("comp"))
    return found.unionByName(alone)


def _staged(e: DataFrame, name: str) -> tuple[DataFrame, tuple]:
    """Staged edges, and their number and an order-free hash of them, taken while they are written."""
    h, seen = F.xxhash64("a", "b"), Observation()
    low = F.sum(h.bitwiseAND(F.lit(0xFFFFFFFF)))
    out = stage(e.observe(seen, F.count(F.lit(1)).alias("n"), F.bit_xor(h).alias("x"), low.alias("s")), name)
    return out, (seen.get["n"], seen.get["x"], seen.get["s"])
