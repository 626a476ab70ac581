"""Functions made from functions, and counts about them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def compose(outer: DataFrame, inner: DataFrame) -> DataFrame:
    """i to outer(inner(i)), labels of inner."""
    step = outer.select(F.col("i").alias("f"), F.col("f").alias("g"))
    return inner.join(step, "f").select("i", F.col("g").alias("f"), "label")


def power(fn: DataFrame, j: int) -> DataFrame:
    """2^j steps as a function."""
    for _ in range(j):
        fn = compose(fn, fn)
    return fn


def preimage(fn: DataFrame) -> DataFrame:
    """(i, size) for every element: how many elements go to it."""
    counts = fn.groupBy(F.col("f").alias("i")).agg(F.count(F.lit(1)).alias("size"))
    return fn.select("i").join(counts, "i", "left").select("i", F.coalesce("size", F.lit(0)).alias("size"))


def image(fn: DataFrame) -> DataFrame:
    return fn.select(F.col("f").alias("i")).distinct()


def restrict(fn: DataFrame, l1: int, l2: int) -> DataFrame:
    """The part of a function on elements with labels in l1..l2 whose values are such elements too."""
    kept = fn.where(F.col("label").between(l1, l2))
    return kept.join(kept.select(F.col("i").alias("f")), "f", "left_semi").select("i", "f", "label")


def fixed_points(fn: DataFrame) -> DataFrame:
    return fn.where("i = f").select("i")


def indegree_histogram(fn: DataFrame) -> DataFrame:
    """(size, elements): how many elements have so many before them."""
    return preimage(fn).groupBy("size").agg(F.count(F.lit(1)).alias("elements"))


def cycle_histogram(coords: DataFrame) -> DataFrame:
    """(c, cycles): how many cycles have so many elements."""
    return coords.where("on_cycle and pos = 0").groupBy("c").agg(F.count(F.lit(1)).alias("cycles"))
