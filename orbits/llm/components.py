"""Connected components by alternating star contractions; every round is joins and aggregates on edges alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbits.storage import Stored

MAX_ROUNDS = 60


def _mark(edges: DataFrame) -> tuple[int, int]:
    """Count and an order-free mix of distinct edges, which no number of them overflows: equal marks end the rounds."""
    row = edges.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b"))).first()
    return row[0], row[1] or 0


def components(edges: DataFrame) -> DataFrame:
    """edges: (a, b) longs in any order, repeats and loops allowed. Returns (a, root) for every node that stands in an
    edge with another: root is the smallest node that it can reach, itself included.

    A large star hangs a node's larger neighbours on the smallest it knows, a small star its smaller ones; the number
    of rounds grows with the logarithm of the longest chain. Least neighbours come by partial aggregation and a join
    back, never by gathering a node's neighbours."""
    low, high = F.least("a", "b"), F.greatest("a", "b")
    held = Stored(edges.where("a <> b").select(high.alias("a"), low.alias("b")).distinct(), "edges")
    mark = _mark(held.df)
    for _ in range(MAX_ROUNDS):
        if not mark[0]:
            break
        e = held.df
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        middle = Stored(large, "edges")
        e = middle.df.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        least = e.groupBy("a").agg(F.min("b").alias("m"))
        small = e.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").unionByName(least.select("a", F.col("m").alias("b"))).distinct()
        after = Stored(small, "edges")
        new = _mark(after.df)
        middle.drop()
        held.drop()
        held = after
        if new == mark:
            break
        mark = new
    else:
        raise RuntimeError(f"components did not settle in {MAX_ROUNDS} rounds")
    found = held.df.select("a", F.col("b").alias("root"))
    return found.unionByName(found.select(F.col("root").alias("a"), "root").distinct())
