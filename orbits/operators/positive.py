"""Positive paths: the distinct elements met in k1..k2 steps forward.

A path is brought to one walk without repeats, lo..hi steps from its start. Its
part off the cycle climbs heavy paths, each a stretch of one array; its part on
the cycle is one or two stretches of the same array (one, on the array whose
cycles are laid out twice).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from orbits.functions.columns import power_of_two
from orbits.operators import arrays
from orbits.operators.summaries import DECOMPOSABLE, Count, Elements, Max, Min, Report, Size, TopR, summarise
from orbits.plans import prefix
from orbits.storage import store

PLANS = ("walk", "pieces", "pieces2", "unrolled", "jump", "extraction", "iterate")


def normalise(queries: DataFrame, coords: DataFrame) -> DataFrame:
    """queries: qid, i, k1, k2. Adds the start's coordinates and lo, hi: the walk of lo..hi steps meets every element of
    the path once. Steps beyond the tail are taken modulo the cycle, so k may exceed the domain by far."""
    own = coords.select("i", "comp", "c", "tail", "entry", "depth", F.pmod(F.col("phase") + F.col("tail"), "c").alias("entry_pos"))
    rows = queries.select("qid", "i", F.col("k1").cast("long").alias("k1"), F.col("k2").cast("long").alias("k2")).join(own, "i")
    lo = F.when(F.col("k1") < F.col("tail"), F.col("k1")).otherwise(F.col("tail") + F.pmod(F.col("k1") - F.col("tail"), "c"))
    rows = rows.withColumn("lo", lo)
    return rows.withColumn("hi", F.least(F.col("lo") + F.col("k2") - F.col("k1"), F.greatest("lo", "tail") + F.col("c") - 1))


class HeavyArray:
    """The array of heavy paths, with and without a second lap of the cycles."""

    def __init__(self, heavy: DataFrame, sigma: int, unrolled: bool = False):
        self.heavy, self.unrolled = heavy, unrolled
        n = heavy.count()
        shift = F.lit(0).cast("long")
        if unrolled:  # cycles' copies stand above the cut: each component's path grows by c-1 places
            lap = heavy.where("on_cycle and pos = c - 1").select("comp", "c", F.col("heavy_pos").alias("top"))
            lap = prefix.before(lap.withColumn("one", F.lit(1)), ["one"], "top", F.col("c") - 1, n, "grown").select("comp", F.col("top"), (F.col("grown") + F.col("c") - 1).alias("shift"), "grown")
            marks = lap.withColumn("one", F.lit(1)).select("one", "top", "shift")
            heavy = prefix.last_before(heavy.withColumn("one", F.lit(1)).withColumn("top", F.col("heavy_pos")), marks, ["one"], "top", "shift", n, "shift").drop("one", "top")
            shift = F.coalesce("shift", F.lit(0))
        self.nodes = store(heavy.withColumn("at", F.col("heavy_pos") + shift), "heavy")
        rows = self.nodes.select(F.col("at").alias("pos"), "i", "label")
        cyc = self.nodes.where("on_cycle").select("comp", "pos", "at", "i", "label", "c")
        if unrolled:
            top = self.nodes.where("on_cycle and pos = c - 1").select("comp", F.col("at").alias("top"))
            copies = cyc.where("pos < c - 1").join(top, "comp").select((F.col("top") - 1 - F.col("pos")).alias("pos"), "i", "label")
            rows = rows.unionByName(copies)
        self.index = arrays.ArrayIndex(rows, sigma)
        self.bottoms = cyc.where("pos = 0").select("comp", F.col("at").alias("bottom"))
        # where a heavy path goes on above its head
        own = self.nodes.select(F.col("i").alias("up"), F.col("head").alias("up_head"), F.col("at").alias("up_at"), F.col("depth").alias("up_depth"), F.col("head_depth").alias("up_head_depth"))
        heads = self.nodes.where("i = head and not on_cycle").select("head", F.col("f").alias("up")).join(own, "up")
        self.above = store(heads, "above")

    def tail_ranges(self, walks: DataFrame) -> DataFrame:
        """Stretches (qid, lo, hi) of the part of each walk before its cycle. A round climbs one heavy path; walks that
        are through leave the rounds."""
        at = self.nodes.select("i", "head", "at", "head_depth", F.col("depth").alias("now_depth"))
        steps = walks.where("lo < tail").select("qid", "i", "lo", F.least(F.col("hi"), F.col("tail") - 1).alias("last")).join(at, "i")
        front = store(steps.select("qid", "lo", "last", "head", "at", "head_depth", "now_depth", F.lit(0).cast("long").alias("done")), "climb")
        out = None
        for _ in range(64):
            reach = F.col("done") + F.col("now_depth") - F.col("head_depth")
            hit = front.where((reach >= F.col("lo")) & (F.col("done") <= F.col("last")))
            got = hit.select("qid", (F.col("at") - (F.least("last", reach) - F.col("done"))).alias("lo"), (F.col("at") - (F.greatest("lo", "done") - F.col("done"))).alias("hi"))
            out = got if out is None else out.unionByName(got)
            going = front.where(reach < F.col("last")).withColumn("done", reach + 1).drop("at", "now_depth", "head_depth")
            front = store(going.join(self.above, "head").select("qid", "lo", "last", F.col("up_head").alias("head"), F.col("up_at").alias("at"), F.col("up_head_depth").alias("head_depth"), F.col("up_depth").alias("now_depth"), "done"), "climb")
            if front.isEmpty():
                return out
        raise RuntimeError("a tail has more heavy paths than the logarithm of any domain")

    def cycle_ranges(self, walks: DataFrame) -> DataFrame:
        """Stretches of the part of each walk on its cycle, with piece 1 or, past the cut, 2; one on the unrolled array."""
        on = walks.where("hi >= tail").join(self.bottoms, "comp")
        on = on.withColumn("p1", F.pmod(F.col("entry_pos") + F.greatest("lo", "tail") - F.col("tail"), "c"))
        on = on.withColumn("p2", F.col("p1") + F.col("hi") - F.greatest("lo", "tail"))
        piece = lambda k, a, b: F.struct(F.lit(k).alias("piece"), (F.col("bottom") - b).alias("lo"), (F.col("bottom") - a).alias("hi"))
        if self.unrolled:
            return on.select("qid", F.lit(1).alias("piece"), (F.col("bottom") - F.col("p2")).alias("lo"), (F.col("bottom") - F.col("p1")).alias("hi"))
        last = F.col("c") - 1
        parts = F.array(piece(1, F.col("p1"), F.least(F.col("p2"), last)), piece(2, F.lit(0).cast("long"), F.col("p2") - F.col("c")))
        return on.select("qid", F.explode(parts).alias("x")).select("qid", "x.piece", "x.lo", "x.hi").where("lo <= hi")

    def ranges(self, walks: DataFrame) -> DataFrame:
        """(qid, piece, lo, hi): piece 0 off the cycle, 1 and 2 on it."""
        return self.tail_ranges(walks).select("qid", F.lit(0).alias("piece"), "lo", "hi").unionByName(self.cycle_ranges(walks))


def answer(array: HeavyArray, queries: DataFrame, coords: DataFrame, summary, plan: str = "walk") -> DataFrame:
    """A summary of positive paths.

    plan ``walk``: all stretches at once. ``pieces``: up to three pieces answered apart and merged, for summaries that
    allow it; ``pieces2``: the piece off the cycle joined to the first on it. ``unrolled``: the same as walk over the
    array with two laps, on which a path's cycle part is one stretch."""
    walks = store(normalise(queries, coords), "walks")
    ranges = store(array.ranges(walks), "ranges")
    if plan not in ("pieces", "pieces2"):
        return summarise(array.index, queries, ranges.drop("piece"), summary)
    if not isinstance(summary, DECOMPOSABLE):
        raise ValueError(f"{type(summary).__name__} can't be merged from pieces")
    piece = F.greatest("piece", F.lit(1)) if plan == "pieces2" else F.col("piece")
    parts = ranges.withColumn("p", F.struct("qid", piece.alias("piece")))
    knobs = parts.select("p", "qid").distinct().join(queries, "qid").drop("qid").withColumnRenamed("p", "qid")
    got = summarise(array.index, knobs, parts.select(F.col("p").alias("qid"), "lo", "hi"), summary).withColumn("qid", F.col("qid.qid"))
    return merge(queries, got, summary)


def merge(queries: DataFrame, parts: DataFrame, summary) -> DataFrame:
    """Answers on disjoint pieces made into the answer on the whole."""
    ids = queries.select("qid")
    if isinstance(summary, (Min, Max)):
        key = F.struct((-F.col("label") if isinstance(summary, Max) else F.col("label")).alias("k"), "elem", "label")
        best = parts.where("elem is not null").groupBy("qid").agg(F.min(key).alias("v"))
        return ids.join(best, "qid", "left").select("qid", "v.elem", "v.label")
    if isinstance(summary, (Count, Size)):
        return ids.join(parts.groupBy("qid").agg(F.sum("cnt").alias("cnt")), "qid", "left").select("qid", F.coalesce("cnt", F.lit(0)).cast("long").alias("cnt"))
    if isinstance(summary, (Report, Elements)):
        return parts
    if isinstance(summary, TopR):
        key = F.col("label").desc() if summary.order == "largest" else F.col("label")
        r = F.col(summary.r) if isinstance(summary.r, str) else F.lit(summary.r)
        rows = parts.drop("rank").join(queries.select("qid", r.alias("r")), "qid")
        return rows.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy(key, "elem"))).where("rank <= r").select("qid", F.col("rank").cast("int").alias("rank"), "elem", "label")
    raise ValueError(f"{type(summary).__name__} can't be merged from pieces")


def jump_answer(levels: list[DataFrame], queries: DataFrame, coords: DataFrame, summary) -> DataFrame:
    """Min or Max by the doubling table: one walk to the first element, two overlapping powers of two from there."""
    if not isinstance(summary, (Min, Max)):
        raise ValueError("the doubling table holds minima and maxima")
    walks = normalise(queries, coords).select("qid", "i", "lo", (F.col("hi") - F.col("lo") + 1).alias("n"))
    power = F.floor(F.log2("n") + 1e-9).cast("int")
    walks = walks.select("qid", "i", "lo", power.alias("j"), F.col("n")).withColumn("second", F.col("n") - power_of_two(F.col("j")))
    starts = walks.select("qid", "j", F.explode(F.array(F.struct("i", F.col("lo").alias("k")), F.struct("i", (F.col("lo") + F.col("second")).alias("k")))).alias("x")).select("qid", "j", F.col("x.i").alias("at"), F.col("x.k").alias("k"))
    at = store(power_steps(levels, starts), "jumped")
    out = None
    for j, table in enumerate(levels):
        best = table.select(F.col("i").alias("at"), F.col("most" if isinstance(summary, Max) else "least").alias("v"))
        got = at.where(F.col("j") == j).join(best, "at").select("qid", "v")
        out = got if out is None else out.unionByName(got)
    out = out.groupBy("qid").agg((F.max if isinstance(summary, Max) else F.min)("v").alias("v"))
    elem = -F.col("v.n") if isinstance(summary, Max) else F.col("v.i")
    return queries.select("qid").join(out, "qid", "left").select("qid", elem.alias("elem"), F.col("v.label").alias("label"))


def count_by_extraction(extraction, queries: DataFrame, coords: DataFrame, summary: Count) -> DataFrame:
    """Count by differences of depths in extracted forests: the walk up to the cut and, past it, the one from pos 0 are
    two vertical paths whose ends are powers."""
    walks = store(normalise(queries, coords), "walks")
    to_cut = F.col("tail") + F.col("c") - 1 - F.col("entry_pos")
    cut = F.when(F.col("lo") <= to_cut, to_cut).otherwise(to_cut + F.col("c"))  # the step onto the root that ends the first path
    first = walks.select(F.struct("qid", F.lit(0).alias("s")).alias("qid"), "i", "lo", F.least("hi", cut).alias("hi"))
    second = walks.where(F.col("hi") > cut).select(F.struct("qid", F.lit(1).alias("s")).alias("qid"), "i", (cut + 1).alias("lo"), "hi")
    spans = first.unionByName(second)
    ends = spans.select(F.struct("qid", F.lit("bottom").alias("e")).alias("qid"), "i", F.col("lo").alias("k")).unionByName(spans.select(F.struct("qid", F.lit("top").alias("e")).alias("qid"), "i", F.col("hi").alias("k")))
    at = store(power(coords, ends), "ends")
    side = lambda e: at.where(F.col("qid.e") == e).select(F.col("qid.qid").alias("qid"), F.col("elem").alias(e))
    value = lambda x: (F.col(x) if isinstance(x, str) else F.lit(x)).cast("long")
    knobs = queries.select(F.col("qid").alias("__q"), value(summary.l1).alias("l1"), value(summary.l2).alias("l2"))
    paths = side("bottom").join(side("top"), "qid").join(knobs, F.col("qid.qid") == F.col("__q")).select("qid", "bottom", "top", "l1", "l2")
    parts = extraction.count_up(paths).select("qid.qid", "cnt")
    return merge(queries, parts, summary)


def power_steps(levels: list[DataFrame], starts: DataFrame) -> DataFrame:
    """starts: at, k and others. Moves ``at`` forward by k steps, one round a bit of k."""
    for j, table in enumerate(levels):
        step = table.select(F.col("i").alias("at"), F.col("g").alias("__g"))
        bit = F.shiftright("k", j).bitwiseAND(F.lit(1)) == 1
        starts = starts.join(step, "at").withColumn("at", F.when(bit, F.col("__g")).otherwise(F.col("at"))).drop("__g")
    return starts


def power(coords: DataFrame, queries: DataFrame) -> DataFrame:
    """queries: qid, i, k. (qid, elem): where k steps lead. Off the cycle by the ancestor of that distance, on it by
    position."""
    own = coords.select("i", "comp", "c", "tail", "depth", "pre", F.pmod(F.col("phase") + F.col("tail"), "c").alias("entry_pos"))
    rows = queries.select("qid", "i", F.col("k").cast("long").alias("k")).join(own, "i")
    ring = coords.where("on_cycle").select("comp", "pos", F.col("i").alias("elem"))
    on = rows.where("k >= tail").withColumn("pos", F.pmod(F.col("entry_pos") + F.pmod(F.col("k") - F.col("tail"), "c"), "c")).join(ring, ["comp", "pos"]).select("qid", "elem")
    n = coords.count()
    asked = rows.where("k < tail").select("qid", "comp", (F.col("depth") - F.col("k")).alias("depth"), "pre")
    off = prefix.last_before(asked, coords.select("comp", "depth", "pre", "i"), ["comp", "depth"], "pre", "i", n, "elem").select("qid", "elem")
    return on.unionByName(off)
