"""Navigation: meeting points, nearest labelled successors and predecessors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbits.functions.columns import shift_left, shift_right
from orbits.operators import arrays, tree
from orbits.operators.extraction import Extraction
from orbits.operators.grids import Grid
from orbits.plans import prefix
from orbits.storage import store


def _sides(array, pairs: DataFrame) -> DataFrame:
    own = array.nodes.select("i", "comp", "c", "tail", "entry", "depth", "phase")
    side = lambda x, s: own.select(F.col("i").alias(x), *[F.col(k).alias(f"{k}{s}") for k in ("comp", "c", "tail", "entry", "depth", "phase")])
    return pairs.join(side("i", "1"), "i").join(side("i2", "2"), "i2")


def meeting(array, pairs: DataFrame) -> DataFrame:
    """pairs: qid, i, i2. (qid, elem, k, k2): the elements first reached by both that no other meeting comes before on
    both sides. One where both enter the cycle alike, two where they don't, none across components."""
    rows = store(_sides(array, pairs).where("comp1 = comp2"), "pairs")
    alike = rows.where("entry1 = entry2")
    met = tree.lca(array, alike.select("qid", F.col("i").alias("u"), F.col("i2").alias("v"))).where("anc is not null")
    depth = array.nodes.select(F.col("i").alias("anc"), F.col("depth").alias("d"))
    one = alike.join(met, "qid").join(depth, "anc").select("qid", F.col("anc").alias("elem"), (F.col("depth1") - F.col("d")).alias("k"), (F.col("depth2") - F.col("d")).alias("k2"))
    p1, p2 = F.pmod(F.col("phase1") + F.col("tail1"), F.col("c1")), F.pmod(F.col("phase2") + F.col("tail2"), F.col("c1"))
    both = F.array(
        F.struct(F.col("entry1").alias("elem"), F.col("tail1").alias("k"), (F.col("tail2") + F.pmod(p1 - p2, F.col("c1"))).alias("k2")),
        F.struct(F.col("entry2").alias("elem"), (F.col("tail1") + F.pmod(p2 - p1, F.col("c1"))).alias("k"), F.col("tail2").alias("k2")),
    )
    two = rows.where("entry1 <> entry2").select("qid", F.explode(both).alias("x")).select("qid", "x.elem", "x.k", "x.k2")
    return one.unionByName(two)


def same_time(array, pairs: DataFrame) -> DataFrame:
    """(qid, k): the fewest steps after which both stand on one element; null if never. Equal phases meet, at the
    latest when both are on the cycle; earlier only where they join at equal distances before it."""
    rows = store(_sides(array, pairs), "pairs")
    alike = rows.where("comp1 = comp2 and entry1 = entry2 and tail1 = tail2")
    met = tree.lca(array, alike.select("qid", F.col("i").alias("u"), F.col("i2").alias("v"))).where("anc is not null")
    depth = array.nodes.select(F.col("i").alias("anc"), F.col("depth").alias("d"))
    early = alike.join(met, "qid").join(depth, "anc").select("qid", (F.col("depth1") - F.col("d")).alias("early"))
    late = F.when((F.col("comp1") == F.col("comp2")) & (F.col("phase1") == F.col("phase2")), F.greatest("tail1", "tail2"))
    return rows.join(early, "qid", "left").select("qid", F.coalesce("early", late).alias("k"))


class Successors:
    """Nearest labelled successors: the lowest labelled ancestor, or past the cut that of the cycle's pos 0."""

    def __init__(self, coords: DataFrame, sigma: int):
        self.coords, self.ext = coords, Extraction(coords, sigma)
        self.bottoms = coords.where("on_cycle and pos = 0").select("comp", F.col("i").alias("bottom"), F.col("depth").alias("bottom_depth"))

    def next_labelled(self, queries: DataFrame) -> DataFrame:
        """queries: qid, i, l1, l2. (qid, elem, k): the first element in k >= 0 steps with a label in l1..l2; nulls if
        there is none."""
        q = store(queries.select("qid", "i", "l1", "l2").join(self.coords.select("i", "comp", "depth"), "i").join(self.bottoms, "comp"), "labelled")
        both = q.select(F.struct("qid", F.lit(0).alias("s")).alias("qid"), "i", "l1", "l2").unionByName(q.select(F.struct("qid", F.lit(1).alias("s")).alias("qid"), F.col("bottom").alias("i"), "l1", "l2"))
        found = self.ext.lowest(both).where("anc is not null").select("qid.*", "anc", "anc_depth")
        k = F.when(F.col("s") == 0, F.col("depth") - F.col("anc_depth")).otherwise(F.col("depth") + 1 + F.col("bottom_depth") - F.col("anc_depth"))
        best = found.join(q, "qid").groupBy("qid").agg(F.min(F.struct(k.alias("k"), "anc")).alias("b"))
        return queries.select("qid").join(best, "qid", "left").select("qid", F.col("b.anc").alias("elem"), F.col("b.k").alias("k"))

    def nth_labelled(self, queries: DataFrame) -> DataFrame:
        """queries: qid, i, a, m. (qid, elem, k): the m-th element labelled a on the endless walk from i, k >= 0, laps
        counted again; nulls if there is none. A group's depths count the labels above an element, so the place asked
        for is an ancestor of known depth in the group, after whole laps are taken off."""
        q = queries.select("qid", "i", "a", F.col("m").cast("long").alias("m")).join(self.coords.select("i", "comp", "c", "depth"), "i").join(self.bottoms, "comp")
        at = lambda col, s: q.select("qid", F.lit(s).alias("s"), F.col(col).alias("i"), F.lit(0).alias("lev"), F.col("a").alias("grp"))
        near = store(self.ext.nearest(at("i", 0).unionByName(at("bottom", 1))), "near")
        hits = near.groupBy("qid").agg(F.coalesce(F.max(F.when(F.col("s") == 0, F.col("node.gdepth"))), F.lit(0)).alias("above"), F.coalesce(F.max(F.when(F.col("s") == 1, F.col("node.gdepth"))), F.lit(0)).alias("lap"))
        q = q.join(hits, "qid")
        first = F.col("m") <= F.col("above")
        left = F.col("m") - F.col("above")
        laps = F.floor((left - 1) / F.greatest("lap", F.lit(1)))
        target = F.when(first, F.col("above") - F.col("m") + 1).when(F.col("lap") > 0, F.col("lap") - (left - 1 - laps * F.greatest("lap", F.lit(1))))
        q = q.withColumns({"first": first, "laps": laps.cast("long"), "gdepth": target.cast("long")}).withColumn("from", F.when(F.col("first"), F.col("i")).otherwise(F.col("bottom")))
        from_at = self.coords.select(F.col("i").alias("from"), tree.open_pos().alias("at"))
        asked = q.where("gdepth is not null").join(from_at, "from").select("qid", F.col("a").alias("grp"), "gdepth", "at")
        points = self.ext.built[0].where("lev = 0").select("grp", "gdepth", F.col("open").alias("at"), F.struct("i", "depth").alias("node"))
        found = prefix.last_before(asked, points, ["grp", "gdepth"], "at", "node", 2 * self.ext.n, "node").select("qid", "node.i", "node.depth")
        found = found.withColumnsRenamed({"i": "elem", "depth": "at_depth"})
        k = F.when(F.col("first"), F.col("depth") - F.col("at_depth")).otherwise(F.col("depth") + 1 + F.col("laps") * F.col("c") + F.col("bottom_depth") - F.col("at_depth"))
        return q.join(found, "qid", "left").select("qid", "elem", F.when(F.col("elem").isNotNull(), k).alias("k"))

    def nth_in_range(self, queries: DataFrame, most: int) -> DataFrame:
        """queries: qid, i, l1, l2, m with m at most ``most``: the m-th element with a label in l1..l2, by taking the
        nearest one m times."""
        now = queries.select("qid", "i", "l1", "l2", "m", F.lit(0).cast("long").alias("k0"), F.lit(1).alias("turn"))
        step, done = self.coords.select(F.col("i").alias("elem"), "f"), None
        for turn in range(1, most + 1):
            got = store(now.join(self.next_labelled(now).withColumnRenamed("k", "dk"), "qid").where("elem is not null"), "turn")
            hit = got.where(F.col("m") == turn).select("qid", "elem", (F.col("k0") + F.col("dk")).alias("k"))
            done = hit if done is None else done.unionByName(hit)
            now = got.where(F.col("m") > turn).join(step, "elem").select("qid", F.col("f").alias("i"), "l1", "l2", "m", (F.col("k0") + F.col("dk") + 1).alias("k0"), "turn")
        return queries.select("qid").join(done, "qid", "left").select("qid", "elem", "k")

    def by_masks(self, levels: list[DataFrame], queries: DataFrame, sigma: int) -> DataFrame:
        """next_labelled() for fewer than 64 labels: powers of two are taken while their labels' bits miss the range."""
        if sigma >= 64:
            raise ValueError("a bit per label needs fewer than 64 of them")
        l1, l2 = F.greatest("l1", F.lit(0)), F.least("l2", F.lit(63))
        want = F.when(l1 > l2, F.lit(0).cast("long")).otherwise(shift_left(shift_right(F.lit(-1).cast("long"), 63 - l2 + l1), l1))
        rows = queries.select("qid", F.col("i").alias("at"), want.alias("want"), F.lit(0).cast("long").alias("k"))
        for j in range(len(levels) - 1, -1, -1):
            step = levels[j].select(F.col("i").alias("at"), F.col("g").alias("__g"), "mask")
            miss = F.col("mask").bitwiseAND(F.col("want")) == 0
            rows = rows.join(step, "at").select("qid", F.when(miss, F.col("__g")).otherwise(F.col("at")).alias("at"), "want", (F.col("k") + F.when(miss, 1 << j).otherwise(0)).alias("k"))
        last = levels[0].select(F.col("i").alias("at"), "mask")
        hit = F.col("mask").bitwiseAND(F.col("want")) != 0
        return rows.join(last, "at").select("qid", F.when(hit, F.col("at")).alias("elem"), F.when(hit, F.col("k")).alias("k"))


def meeting_labelled(array, successors: Successors, queries: DataFrame) -> DataFrame:
    """queries: qid, i, i2, l1, l2. (qid, elem, k, k2): the nearest elements with a label in l1..l2 that both reach; of
    two, one that comes later on both sides is left out."""
    met = store(meeting(array, queries.select("qid", "i", "i2")), "met")
    asked = met.join(queries.select("qid", "l1", "l2"), "qid").select(F.struct("qid", "elem", "k", "k2").alias("qid"), F.col("elem").alias("i"), "l1", "l2")
    got = successors.next_labelled(asked).where("elem is not null").select("qid.qid", "elem", (F.col("qid.k") + F.col("k")).alias("k"), (F.col("qid.k2") + F.col("k")).alias("k2")).distinct()
    got = store(got, "met")
    other = got.select("qid", F.col("k").alias("o1"), F.col("k2").alias("o2"))
    worse = got.join(other, "qid").where("o1 <= k and o2 <= k2 and (o1 < k or o2 < k2)").select("qid", "elem", "k", "k2").distinct()
    return got.join(worse, ["qid", "elem", "k", "k2"], "left_anti")


class Predecessors:
    """Nearest labelled predecessors: the shallowest element in a rectangle of preorder and label."""

    def __init__(self, coords: DataFrame, sigma: int):
        self.coords = coords
        self.grid = Grid(coords.select(F.col("pre").alias("pos"), F.col("label").alias("value"), "i", F.col("depth").alias("label")), sigma)
        self.index = arrays.ArrayIndex(self.grid.payload, 1)

    def prev_labelled(self, queries: DataFrame) -> DataFrame:
        """queries: qid, i, l1, l2. (qid, elem, k): an element with a label in l1..l2 from which i is reached in the
        fewest steps k >= 0 (ties: smallest element); nulls if none. Besides those below i, on a cycle every element of
        the component comes in question, a lap later."""
        own = self.coords.select("i", "comp", "c", "on_cycle", "depth", "pre", "pre_end")
        whole = self.coords.where("depth = 0").select("comp", F.col("pre").alias("a"), F.col("pre_end").alias("b"))
        q = store(queries.select("qid", "i", "l1", "l2").join(own, "i").join(whole, "comp"), "labelled")
        box = lambda s, p1, p2: F.struct(F.lit(s).alias("s"), F.col(p1).alias("p1"), F.col(p2).alias("p2"))
        boxes = q.withColumn("x", F.explode(F.when(F.col("on_cycle"), F.array(box(0, "pre", "pre_end"), box(1, "a", "b"))).otherwise(F.array(box(0, "pre", "pre_end")))))
        boxes = boxes.select(F.struct("qid", "x.s").alias("qid"), "x.p1", "x.p2", F.col("l1").alias("v1"), F.col("l2").alias("v2"))
        found = self.index.rmq(False).ask(self.grid.ranges(boxes)).select("qid.*", "elem", F.col("label").alias("d"))
        k = F.col("d") - F.col("depth") + F.when(F.col("s") == 1, F.col("c")).otherwise(0)
        best = found.join(q, "qid").groupBy("qid").agg(F.min(F.struct(k.alias("k"), "elem")).alias("x"))
        return queries.select("qid").join(best, "qid", "left").select("qid", F.col("x.elem").alias("elem"), F.col("x.k").alias("k"))
