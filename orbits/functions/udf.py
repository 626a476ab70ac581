"""Python functions for SQL users; the indexed methods use none of them."""

from __future__ import annotations

import sys

import numpy as np
import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orbits.storage import Stored, store

cloudpickle.register_pickle_by_value(sys.modules[__name__])

#: Rows up to which a function may be held by every worker, and elements in a block of a larger one.
MOST_ROWS, BLOCK_ROWS = 1_000_000, 1 << 18


def _table(fn: DataFrame) -> np.ndarray:
    n = fn.count()
    if n > MOST_ROWS:
        raise ValueError(f"only functions of at most {MOST_ROWS} elements are broadcast")
    out = np.zeros(n + 1, np.int64)
    for i, f in fn.select("i", "f").toLocalIterator():
        out[i] = f
    return out


def walk_series(spark: SparkSession, fn: DataFrame):
    """A column function of (i, k): where k steps lead."""
    held = spark.sparkContext.broadcast(_table(fn))

    def walk(i: pd.Series, k: pd.Series) -> pd.Series:
        step, x, left = held.value, i.to_numpy(np.int64, copy=True), k.to_numpy()
        for done in range(int(left.max()) if len(left) else 0):
            on = left > done
            x[on] = step[x[on]]
        return pd.Series(x)

    return F.pandas_udf(walk, "long")


def _through_block(walkers: pd.DataFrame, block: pd.DataFrame) -> pd.DataFrame:
    """Walks on until k is used up or the block is left."""
    x, left = walkers["x"].to_numpy(copy=True), walkers["left"].to_numpy(copy=True)
    order = np.argsort(block["i"].to_numpy())
    keys, to = block["i"].to_numpy()[order], block["f"].to_numpy()[order]
    going = np.flatnonzero(left > 0)
    while len(going) and len(keys):
        at = np.minimum(np.searchsorted(keys, x[going]), len(keys) - 1)
        inside = keys[at] == x[going]
        going = going[inside]
        x[going] = to[at[inside]]
        left[going] -= 1
        going = going[left[going] > 0]
    return pd.DataFrame({"i": walkers["i"], "x": x, "left": left})


def walks(spark: SparkSession, fn: DataFrame, rows: DataFrame, block: int = BLOCK_ROWS) -> DataFrame:
    """rows: i, k. (i, elem): where k steps lead, for a function of any size.

    One that every worker can hold is broadcast. Of a larger one, walkers meet a block of elements in one task, walk in it
    as far as they can and go to the next block in the next round, so that no task holds the function; a block that many
    walkers stand in is given to several tasks."""
    if fn.count() <= MOST_ROWS:
        return rows.select("i", walk_series(spark, fn)("i", "k").alias("elem"))
    steps = store(fn.select("i", "f", F.floor(F.col("i") / block).alias("blk")), "steps")
    front = rows.select("i", F.col("i").alias("x"), F.col("k").cast("long").alias("left"))
    held = Stored(front, "walkers", F.col("left") > 0)
    done = held.df.where("left <= 0")
    while held.seen:
        at = held.df.where("left > 0").withColumn("blk", F.floor(F.col("x") / block))
        shares = store(at.groupBy("blk").agg(F.ceil(F.count(F.lit(1)) / block).alias("shares")), "shares")
        mine = at.join(shares, "blk").select("i", "x", "left", "blk", F.pmod(F.xxhash64("i"), F.col("shares")).alias("share"))
        parts = shares.select("blk", F.explode(F.sequence(F.lit(0).cast("long"), F.col("shares") - 1)).alias("part"))
        theirs = steps.join(parts, "blk").select("i", "f", F.col("blk").alias("at"), "part")
        moved = mine.groupBy("blk", "share").cogroup(theirs.groupBy("at", "part")).applyInPandas(_through_block, "i long, x long, left long")
        held = Stored(moved, "walkers", F.col("left") > 0)
        done = done.unionByName(held.df.where("left <= 0"))
    return done.select("i", F.col("x").alias("elem"))


def register_walk(spark: SparkSession, fn: DataFrame, name: str = "walk") -> None:
    """A table function name(i, k1, k2) for SQL: (k, elem) of every step from k1 to k2."""
    table = _table(fn)

    class Walk:
        def eval(self, i: int, k1: int, k2: int):
            x = i
            for k in range(k2 + 1):
                if k >= k1:
                    yield k, x
                x = int(table[x])

    spark.udtf.register(name, F.udtf(Walk, returnType="k long, elem long"))


def misra_gries(counters: int):
    """A grouped aggregate: at most ``counters`` candidates, among them every label with over 1 / (counters + 1) of the
    group, as a comma-joined text. Candidates are to be counted exactly afterwards."""

    def run(labels: pd.Series) -> str:
        held: dict[int, int] = {}
        for x in labels:
            if x in held:
                held[x] += 1
            elif len(held) < counters:
                held[x] = 1
            else:
                held = {k: v - 1 for k, v in held.items() if v > 1}
        return ",".join(map(str, sorted(held)))

    run.__annotations__ = {"labels": pd.Series, "return": str}
    return F.pandas_udf(run, "string")
