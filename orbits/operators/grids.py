"""Summaries over rectangles of points (pos, value), each with an element and a label.

A wavelet matrix over values turns a rectangle into a few stretches of its levels.
All levels, with the points' labels, stand one after another in one array, whose
summaries then answer for rectangles, and for several rectangles of one query at
once.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orbits.operators import arrays
from orbits.operators.summaries import summarise
from orbits.plans import prefix
from orbits.storage import Stored, store


class Grid:
    """points: pos (1..n, unique), value (from 0), i, label. first: the place of the levels in a shared array."""

    def __init__(self, points: DataFrame, values: int, first: int = 0):
        array = points.select("pos", "i", F.col("value").cast("long").alias("label"), F.col("label").alias("payload"))
        self.matrix = arrays.Wavelet(array, values, ("payload",))
        self.n, self.first = self.matrix.n, first
        self.payload = None
        for k, level in enumerate(self.matrix.orders):
            rows = level.select((F.col("pos") + (first + k * self.n)).alias("pos"), "i", F.col("payload").alias("label"))
            self.payload = rows if self.payload is None else self.payload.unionByName(rows)
        self.end = first + self.n * (self.matrix.bits + 1)

    def ranges(self, boxes: DataFrame) -> DataFrame:
        """boxes: qid, p1, p2, v1, v2. Stretches (qid, lo, hi) of the array of levels, stored. Every level's boxes are
        written before the next level reads them, and go after it: no plan holds more than one level's joins."""
        bits = self.matrix.bits
        top = F.lit((1 << bits) - 1).cast("long")
        f = boxes.where("p1 <= p2 and v1 <= v2 and v2 >= 0").select(
            "qid", (F.col("p1") - 1).alias("lo"), F.col("p2").alias("hi"), F.greatest("v1", F.lit(0)).cast("long").alias("v1"), F.least("v2", top).cast("long").alias("v2"), F.lit(0).cast("long").alias("label")
        )
        out, before = None, None
        for k in range(bits + 1):
            rest = bits - k
            low, high = F.shiftleft("label", rest), F.shiftleft(F.col("label") + 1, rest) - 1
            held = Stored(f.where((low <= F.col("v2")) & (high >= F.col("v1"))), "boxes")
            if before is not None:
                before.drop()
            inside = (low >= F.col("v1")) & (high <= F.col("v2"))
            got = store(held.df.where(inside).select("qid", (F.col("lo") + (self.first + k * self.n + 1)).alias("lo"), (F.col("hi") + (self.first + k * self.n)).alias("hi")), "ranges")
            out = got if out is None else out.unionByName(got)
            if k < bits:
                f = self.matrix.split(held.df.where(~inside), k)
            before = held
        before.drop()
        return out


class GridIndex:
    """Rectangle summaries on one grid."""

    def __init__(self, points: DataFrame, values: int, sigma: int):
        self.grid = Grid(points, values)
        self.index = arrays.ArrayIndex(self.grid.payload, sigma)

    def answer(self, boxes: DataFrame, queries: DataFrame, summary) -> DataFrame:
        """queries: qid and the summary's parameters; boxes: disjoint rectangles of each."""
        return summarise(self.index, queries, self.grid.ranges(boxes), summary)


def dominance_sum(points: DataFrame, probes: DataFrame, weight: Column | None = None) -> DataFrame:
    """points: x, y (from 0). probes: qid, x, y. (qid, total): the weight of points with both coordinates at most the
    probe's: a rectangle of the points in order of x, whose stretches are differences of prefix sums."""
    w = (weight if weight is not None else F.lit(1)).cast("long")
    rows = prefix.ranked(points.select("x", "y", w.alias("label")), ["x", "y", "label"], "pos").withColumn("i", F.col("pos"))
    n, most = rows.agg(F.count(F.lit(1)), F.max("y")).first()
    grid = Grid(rows.withColumn("value", F.col("y")), max(1, most or 0))
    ends = rows.groupBy("x").agg(F.max("pos").alias("p2")).withColumn("one", F.lit(1))
    asked = prefix.last_before(probes.withColumn("one", F.lit(1)), ends, ["one"], "x", "p2", n, "p2")
    boxes = asked.where("p2 is not null").select("qid", F.lit(1).cast("long").alias("p1"), "p2", F.lit(0).cast("long").alias("v1"), F.col("y").alias("v2"))
    sums = store(prefix.before(grid.payload, [], "pos", F.col("label"), grid.end, "before"), "sums")
    spans = grid.ranges(boxes)
    low = spans.join(sums.select(F.col("pos").alias("lo"), F.col("before").alias("a")), "lo")
    both = low.join(sums.select(F.col("pos").alias("hi"), (F.col("before") + F.col("label")).alias("b")), "hi")
    parts = both.groupBy("qid").agg(F.sum(F.col("b") - F.col("a")).alias("total"))
    return probes.select("qid").join(parts, "qid", "left").select("qid", F.coalesce("total", F.lit(0)).cast("long").alias("total"))
