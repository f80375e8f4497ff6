"""Connected components of a table of links, by turns of large and small stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, stored


def components(edges: DataFrame, most_turns: int = 60) -> DataFrame:
    """cid, label for each end of edges(a, b): label is the least number that its links reach.

    A large star hangs each larger neighbour of a node on the least of its neighbourhood, a small star does so with the
    smaller ones; after a number of turns that grows with the logarithm of the size only stars are left. Each step
    groups with partial sums and joins, so that a node with many links is not gathered in one place."""
    now = stored(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "star")
    state = None
    for _ in range(most_turns):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        hung = large.join(least, "u")
        small = hung.select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").unionByName(least.select("u", F.col("m").alias("v"))).distinct()
        last, now = now, stored(small, "star")
        discard(last)
        new = now.agg(F.count("*"), F.expr("bit_xor(xxhash64(u, v))")).first()
        if new == state:
            break
        state = new
    else:
        raise RuntimeError("components did not settle")
    ends = now.select(F.col("v").alias("cid"), F.col("v").alias("label")).distinct()
    out = stored(now.select(F.col("u").alias("cid"), F.col("v").alias("label")).unionByName(ends), "labels")
    discard(now)
    return out
