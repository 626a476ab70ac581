"""Cycles, tails and jumps of a function by pointer doubling.

Rows carry the element that lies 2^j steps ahead; a round joins a table to
itself. Tables shrink as they go: the image of 2^j steps loses what lies off the
cycles, and walks that have reached a cycle leave the rounds.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbits.functions.columns import power_of_two
from orbits.storage import Stored, store

MAX_ROUNDS = 64


def cycle_nodes(fn: DataFrame) -> DataFrame:
    """(i, f) of the elements on cycles: the image of ever more steps, until the function permutes it."""
    held = Stored(fn.select("i", "f", F.col("f").alias("g")), "image", F.lit(True))
    for _ in range(MAX_ROUNDS):
        # what stays is an image of as many steps as g leads, and so are its own images: both joins keep every row of it
        image = held.df.select(F.col("g").alias("i")).distinct()
        ahead = held.df.select(F.col("i").alias("g"), F.col("g").alias("h"))
        new = Stored(held.df.join(image, "i").join(ahead, "g").select("i", "f", F.col("h").alias("g")), "image", F.lit(True))
        held.drop()
        if new.seen == held.seen:
            return new.df.select("i", "f")
        held = new
    raise RuntimeError("the image did not settle")


def decompose(fn: DataFrame) -> DataFrame:
    """(i, comp, c, pos) of cycle elements: comp is the cycle's smallest element, which stands at pos 0; the function
    adds 1 to pos modulo c. Rows know the least element within 2^j steps and its distance; windows may overlap."""
    held = Stored(cycle_nodes(fn).select("i", "f", F.col("f").alias("g"), F.col("i").alias("m"), F.lit(0).cast("long").alias("d")), "orbit")
    for j in range(MAX_ROUNDS):
        ahead = held.df.select(F.col("i").alias("g"), F.col("g").alias("h"), F.col("m").alias("m2"), (F.col("d") + (1 << j)).alias("d2"))
        both = held.df.join(ahead, "g")
        take = F.col("m2") < F.col("m")
        row = both.select("i", "f", F.col("h").alias("g"), F.when(take, F.col("m2")).otherwise(F.col("m")).alias("m"), F.when(take, F.col("d2")).otherwise(F.col("d")).alias("d"), take.alias("took"))
        new = Stored(row, "orbit", F.col("took"))
        held.drop()
        held = new
        if not held.seen:  # where no window grew by a smaller element, each holds its whole cycle's least one
            break
    sizes = held.df.groupBy(F.col("m").alias("comp")).agg(F.count(F.lit(1)).alias("c"))
    return held.df.select("i", F.col("m").alias("comp"), "d").join(sizes, "comp").select("i", "comp", "c", F.pmod(F.col("c") - F.col("d"), F.col("c")).alias("pos"))


def tails(fn: DataFrame, on_cycle: DataFrame) -> DataFrame:
    """(i, entry, tail): the first cycle element each element reaches, and after how many steps."""
    ring = on_cycle.select("i").withColumn("__on", F.lit(True))
    start = fn.select("i", "f").join(ring, "i", "left")
    row = start.select(
        "i", F.when(F.col("__on"), F.col("i")).otherwise(F.col("f")).alias("g"), F.when(F.col("__on"), 0).otherwise(1).cast("long").alias("d"), F.coalesce("__on", F.lit(False)).alias("done")
    )
    ends = row.where("done").select(F.col("i").alias("g")).withColumn("__end", F.lit(True))
    row = row.join(ends, "g", "left").select("i", "g", "d", F.coalesce("__end", F.lit(False)).alias("done"))
    held = Stored(row, "tails", ~F.col("done"))
    for _ in range(MAX_ROUNDS):
        if not held.seen:
            break
        going = held.df.where("not done")
        ahead = held.df.select(F.col("i").alias("g"), F.col("g").alias("h"), F.col("d").alias("d2"), F.col("done").alias("done2"))
        moved = going.join(ahead, "g").select("i", F.col("h").alias("g"), (F.col("d") + F.col("d2")).alias("d"), F.col("done2").alias("done"))
        new = Stored(held.df.where("done").unionByName(moved), "tails", ~F.col("done"))
        held.drop()
        held = new
    return held.df.select("i", F.col("g").alias("entry"), F.col("d").alias("tail"))


def jumps(fn: DataFrame, levels: int) -> list[DataFrame]:
    """For j = 0..levels-1 a table (i, g, least, most, mask): where 2^j steps lead, and over the 2^j elements from i
    on the least and greatest (label, element) and a bit per label modulo 64. Greatest: ties go to the smaller
    element."""
    least = F.struct("label", "i")
    most = F.struct("label", (-F.col("i")).alias("n"))
    mask = power_of_two(F.pmod("label", F.lit(64)))
    table = store(fn.select("i", F.col("f").alias("g"), least.alias("least"), most.alias("most"), mask.alias("mask")), "jump")
    out = [table]
    for _ in range(1, levels):
        a = out[-1]
        b = a.select(F.col("i").alias("g"), F.col("g").alias("h"), F.col("least").alias("l2"), F.col("most").alias("m2"), F.col("mask").alias("k2"))
        joined = a.join(b, "g").select("i", F.col("h").alias("g"), F.least("least", "l2").alias("least"), F.greatest("most", "m2").alias("most"), F.col("mask").bitwiseOR(F.col("k2")).alias("mask"))
        out.append(store(joined, "jump"))
    return out
