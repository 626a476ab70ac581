"""Permutations: cycles, inverses by a swapped table, and inverses by sampled shortcuts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbits.operators import cycles
from orbits.storage import store


def is_permutation(fn: DataFrame) -> DataFrame:
    """One row: rows, images, permutation."""
    one = fn.agg(F.count(F.lit(1)).alias("rows"), F.count_distinct("f").alias("images"))
    return one.withColumn("permutation", F.col("rows") == F.col("images"))


def inverse(pi: DataFrame, probes: DataFrame) -> DataFrame:
    """probes: x. (x, inv) with pi(inv) = x: the same rows, joined by their image."""
    return probes.join(pi.select(F.col("f").alias("x"), F.col("i").alias("inv")), "x")


def shortcuts(pi: DataFrame, t: int) -> DataFrame:
    """(i, back): from every t-th element of each cycle to the sampled one before it (from the first: to the last)."""
    if t < 1:
        raise ValueError("t must be at least 1")
    ring = cycles.decompose(pi)
    sample = ring.where(F.pmod("pos", F.lit(t)) == 0)
    before = F.when(F.col("pos") > 0, F.col("pos") - t).otherwise(F.floor((F.col("c") - 1) / t) * t)
    back = sample.select("comp", F.col("pos").alias("p"), F.col("i").alias("back"))
    return sample.withColumn("p", before.cast("long")).join(back, ["comp", "p"]).select("i", "back")


def inverse_sampled(pi: DataFrame, jumps: DataFrame, probes: DataFrame, t: int) -> DataFrame:
    """probes: x. (x, inv, steps): forward to the next sampled element, back by its shortcut, and forward to the element
    before x. At most t steps forward, so at most t + 1 rounds; answered probes leave them."""
    step = pi.select(F.col("i").alias("at"), "f").join(jumps.select(F.col("i").alias("at"), "back"), "at", "left")
    now = probes.select("x", F.col("x").alias("at"), F.lit(False).alias("jumped"), F.lit(0).alias("steps"))
    ahead = pi.select(F.col("i").alias("at2"), F.col("f").alias("f2"))
    done = None
    for _ in range(t + 2):
        rows = now.join(step, "at")
        leap = ~F.col("jumped") & F.col("back").isNotNull()
        rows = rows.withColumn("at2", F.when(leap, F.col("back")).otherwise(F.col("at"))).withColumn("jumped", F.col("jumped") | leap)
        rows = store(rows.select("x", "at2", "jumped", "steps").join(ahead, "at2"), "inverse")
        hit = rows.where("jumped and f2 = x").select("x", F.col("at2").alias("inv"), "steps")
        done = hit if done is None else done.unionByName(hit)
        now = rows.where("not (jumped and f2 = x)").select("x", F.col("f2").alias("at"), "jumped", (F.col("steps") + 1).alias("steps"))
        if now.isEmpty():
            return done
    raise RuntimeError("a probe took more than t steps")
