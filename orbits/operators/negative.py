"""Negative paths: the elements from which an element is reached.

Those at exactly k steps are one stretch of the level array. Those at k1..k2 steps
are at most three rectangles on two grids: preorder by depth for what hangs below
the element, and the level array by laps of the cycle for what also goes around.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbits.operators import arrays, layout
from orbits.operators.grids import Grid
from orbits.operators.summaries import summarise
from orbits.plans import prefix
from orbits.storage import store

RHO = ("stored", "sampled", "hashed")


def point_ranges(coords: DataFrame, queries: DataFrame, rho: str = "stored", t: int = 8) -> DataFrame:
    """queries: qid, i, k > 0. (qid, lo, hi, steps): the stretch of the level array, empty as hi < lo.

    Off the cycle it is the part of level depth+k below the element. On it, it starts with the residue group of that
    level and ends with the last node below the element there; where the level has none below it, with the last node
    of the group a lap or more before. rho: how places in a level are found - from the stored level array, from every
    t-th entry of each level and fewer than t steps from it, or by a hash join of (comp, depth, pre)."""
    n = coords.count()
    own = coords.select("i", "comp", "c", "on_cycle", "depth", "pre", "pre_end", "height")
    rows = queries.select("qid", "i", F.col("k").cast("long").alias("k")).join(own, "i").withColumn("depth", F.col("depth") + F.col("k")).drop("k")
    levels = store(layout.level_directory(coords), "levels")
    points = coords.select("comp", "depth", "pre", "lvl_pos")
    rows = rows.join(levels.select("comp", "depth", "low"), ["comp", "depth"], "left")
    # the last node of the level at or before the subtree's end, and the last before its start
    ends = rows.select("qid", "comp", "depth", F.col("pre_end").alias("pre"))
    starts = rows.select("qid", "comp", "depth", (F.col("pre") - 1).alias("pre"))
    both = starts.withColumn("side", F.lit(0)).unionByName(ends.withColumn("side", F.lit(1)))
    both = store(_place(coords, both, points, levels, n, rho, t), "places")
    side = lambda s: both.where(F.col("side") == s).select("qid", F.col("at").alias(f"at{s}"), F.col("steps").alias(f"steps{s}"))
    rows = rows.join(side(0), "qid").join(side(1), "qid")
    groups = levels.groupBy("comp", "residue").agg(F.min("low").alias("group_low"), F.max("depth").alias("deepest"))
    rows = rows.withColumn("residue", F.pmod("depth", "c")).join(groups, ["comp", "residue"])
    lap = levels.select(F.col("comp").alias("l_comp"), F.col("depth").alias("lap_depth"), F.col("high").alias("lap_high"))
    rows = rows.withColumn("lap", F.least(F.col("depth") - F.col("c"), F.col("deepest")))
    rows = rows.join(lap, (F.col("comp") == F.col("l_comp")) & (F.col("lap") == F.col("lap_depth")), "left")
    after = F.coalesce("at0", F.col("low") - 1)
    below = F.col("at1").isNotNull() & (F.col("at1") > after)
    lo = F.when(F.col("on_cycle"), F.col("group_low")).otherwise(F.when(below, after + 1).otherwise(1))
    hi = F.when(below, F.col("at1")).when(F.col("on_cycle"), F.coalesce("lap_high", F.col("group_low") - 1)).otherwise(0)
    return rows.select("qid", lo.cast("long").alias("lo"), hi.cast("long").alias("hi"), (F.coalesce("steps0", F.lit(0)) + F.coalesce("steps1", F.lit(0))).alias("steps"))


def _place(coords: DataFrame, asked: DataFrame, points: DataFrame, levels: DataFrame, n: int, rho: str, t: int) -> DataFrame:
    """Adds at, the level-array place of the last node of (comp, depth) at or before pre, and the level steps used."""
    if rho == "stored":
        return prefix.last_before(asked, points, ["comp", "depth"], "pre", "lvl_pos", n, "at").withColumn("steps", F.lit(0))
    if rho == "hashed":
        keys = points.withColumn("key", F.col("pre"))
        found = prefix.last_before(asked, keys, ["comp", "depth"], "pre", "key", n, "key")
        hashed = points.select(F.col("comp").alias("hc"), F.col("depth").alias("hd"), F.col("pre").alias("key"), F.col("lvl_pos").alias("at"))
        joined = found.join(hashed, (F.col("comp") == F.col("hc")) & (F.col("depth") == F.col("hd")) & (found["key"] == hashed["key"]), "left")
        return joined.select(*asked.columns, "at", F.lit(0).alias("steps"))
    if rho != "sampled":
        raise ValueError(f"rho must be one of {RHO}")
    found = prefix.last_before(asked, layout.sampled_levels(coords, t), ["comp", "depth"], "pre", "nth", n, "nth")
    found = found.join(levels.select("comp", "depth", "low", "high"), ["comp", "depth"], "left")
    walked = layout.walk_level(found.select(*asked.columns, (F.col("low") + F.col("nth")).alias("place"), "high"), coords, t)
    return walked.select(*asked.columns, (F.col("place") + F.col("steps")).alias("at"), "steps")


class LevelArray:
    """The level array with its summaries."""

    def __init__(self, coords: DataFrame, sigma: int):
        self.coords = coords
        self.index = arrays.ArrayIndex(coords.select(F.col("lvl_pos").alias("pos"), "i", "label"), sigma)

    def answer(self, queries: DataFrame, summary, rho: str = "stored", t: int = 8) -> DataFrame:
        ranges = store(point_ranges(self.coords, queries, rho, t).select("qid", "lo", "hi"), "ranges")
        return summarise(self.index, queries, ranges, summary)


def regions(coords: DataFrame, queries: DataFrame) -> DataFrame:
    """queries: qid, i, k1, k2 with 0 < k1 <= k2. (qid, kind, p1, p2, v1, v2), disjoint rectangles: kind ``tree`` on
    preorder by depth, kind ``lap`` on the level array by depth div c."""
    own = coords.select("i", "comp", "c", "on_cycle", "depth", "pre", "pre_end")
    whole = coords.where("depth = 0").select("comp", F.col("pre").alias("comp_pre"), F.col("pre_end").alias("comp_end"))
    rows = queries.select("qid", "i", F.col("k1").cast("long").alias("k1"), F.col("k2").cast("long").alias("k2")).join(own, "i").join(whole, "comp")
    rows = rows.withColumns({"d1": F.col("depth") + F.col("k1"), "d2": F.col("depth") + F.col("k2")})
    rows = rows.withColumn("wide", F.col("on_cycle") & (F.col("k2") - F.col("k1") >= F.col("c") - 1)).withColumn("e", F.col("d2") - F.col("c"))
    tree = rows.select("qid", F.lit("tree").alias("kind"), F.col("pre").alias("p1"), F.col("pre_end").alias("p2"), F.when(F.col("wide"), F.greatest("d1", F.col("e") + 1)).otherwise(F.col("d1")).alias("v1"), F.col("d2").alias("v2"))
    around = rows.where("wide and e >= 0").select("qid", F.lit("tree").alias("kind"), F.col("comp_pre").alias("p1"), F.col("comp_end").alias("p2"), F.lit(0).cast("long").alias("v1"), F.col("e").alias("v2"))
    narrow = rows.where("on_cycle and not wide and e >= 0").withColumns({"r1": F.pmod("d1", "c"), "r2": F.pmod("d2", "c"), "q": F.floor(F.col("e") / F.col("c"))})
    box = lambda a, b, q: F.struct(a.alias("a"), b.alias("b"), q.cast("long").alias("q"))
    split = F.array(box(F.lit(0).cast("long"), F.col("r2"), F.col("q")), box(F.col("r1"), F.col("c") - 1, F.col("q") - 1))
    one = F.array(box(F.col("r1"), F.col("r2"), F.col("q")))
    laps = narrow.withColumn("x", F.explode(F.when(F.col("r1") <= F.col("r2"), one).otherwise(split))).where("x.q >= 0")
    groups = coords.groupBy("comp", F.pmod("depth", "c").alias("residue")).agg(F.min("lvl_pos").alias("low"), F.max("lvl_pos").alias("high"))
    low = groups.select(F.col("comp").alias("c1"), F.col("residue").alias("g1"), "low")
    high = groups.select(F.col("comp").alias("c2"), F.col("residue").alias("g2"), "high")
    laps = laps.join(low, (F.col("comp") == F.col("c1")) & (F.col("x.a") == F.col("g1"))).join(high, (F.col("comp") == F.col("c2")) & (F.col("x.b") == F.col("g2")))
    laps = laps.select("qid", F.lit("lap").alias("kind"), F.col("low").alias("p1"), F.col("high").alias("p2"), F.lit(0).cast("long").alias("v1"), F.col("x.q").alias("v2"))
    return tree.unionByName(around).unionByName(laps)


class TwoGrids:
    """Both grids of negative paths, their levels in one array."""

    def __init__(self, coords: DataFrame, sigma: int):
        self.coords = coords
        deepest, laps = coords.agg(F.max("depth"), F.max(F.floor(F.col("depth") / F.col("c")))).first()
        self.tree = Grid(coords.select(F.col("pre").alias("pos"), F.col("depth").alias("value"), "i", "label"), max(1, deepest or 0))
        lap = F.floor(F.col("depth") / F.col("c")).cast("long").alias("value")
        self.lap = Grid(coords.select(F.col("lvl_pos").alias("pos"), lap, "i", "label"), max(1, laps or 0), self.tree.end)
        self.index = arrays.ArrayIndex(self.tree.payload.unionByName(self.lap.payload), sigma)

    def ranges(self, queries: DataFrame) -> DataFrame:
        boxes = store(regions(self.coords, queries), "boxes")
        return self.tree.ranges(boxes.where("kind = 'tree'")).unionByName(self.lap.ranges(boxes.where("kind = 'lap'")))

    def answer(self, queries: DataFrame, summary) -> DataFrame:
        return summarise(self.index, queries, self.ranges(queries), summary)
