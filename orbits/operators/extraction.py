"""Labelled ancestors by tree extraction over a range tree of labels.

For every node of the range tree (label >> lev), the elements with such labels
form a forest of their own, in which an element hangs on its nearest ancestor of
the group. Groups come from the parentheses of the cut forest alone: inside a
group a running excess gives depths, and the enclosing element is the last one
opened one level up. A label range is a few range-tree nodes, so the lowest
ancestor in it is the deepest of a few as-of lookups.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orbits.functions.columns import shift_right
from orbits.operators.grids import dominance_sum
from orbits.operators.tree import close_pos, open_pos
from orbits.plans import prefix
from orbits.storage import store


def dyadic(l1: Column, l2: Column, bits: int) -> Column:
    """The range-tree nodes (lev, grp) that make up labels l1..l2: at most two a level."""
    kind = "array<struct<lev:int,grp:bigint>>"
    start = F.struct(l1.cast("long").alias("lo"), l2.cast("long").alias("hi"), F.array().cast(kind).alias("out"))

    def step(a: Column, lev: Column) -> Column:
        alive = a["lo"] <= a["hi"]
        low = alive & (a["lo"].bitwiseAND(F.lit(1)) == 1)
        high = alive & (a["hi"].bitwiseAND(F.lit(1)) == 0)
        node = lambda take, g: F.when(take, F.array(F.struct(lev.cast("int").alias("lev"), g.alias("grp")))).otherwise(F.array().cast(kind))
        same = low & high & (a["lo"] == a["hi"])
        out = F.concat(a["out"], node(low, a["lo"]), node(high & ~same, a["hi"]))
        lo = F.when(low, a["lo"] + 1).otherwise(a["lo"])
        hi = F.when(high, a["hi"] - 1).otherwise(a["hi"])
        up = F.when(lo <= hi, F.shiftright(lo, 1)).otherwise(F.lit(1).cast("long"))
        down = F.when(lo <= hi, F.shiftright(hi, 1)).otherwise(F.lit(0).cast("long"))
        return F.struct(up.alias("lo"), down.alias("hi"), out.alias("out"))

    return F.aggregate(F.sequence(F.lit(0), F.lit(bits)), start, step, lambda a: a["out"])


class Extraction:
    """All levels of the label range tree: (lev, grp, i, parent, gdepth) and the lookup table of lowest ancestors."""

    def __init__(self, coords: DataFrame, sigma: int):
        self.bits = max(1, int(sigma).bit_length())
        self.coords = coords.select("i", "f", "label", "comp", "c", "on_cycle", "pos", "depth", "pre", "pre_end", "size")
        self.n = coords.count()
        self._built = None

    def levels(self, only_leaves: bool = False) -> DataFrame:
        """(lev, grp, i, label, depth, open, close) of every element on every level."""
        levs = F.array(F.lit(0)) if only_leaves else F.sequence(F.lit(0), F.lit(self.bits))
        rows = self.coords.select("i", "label", "depth", open_pos().alias("open"), close_pos().alias("close"), F.explode(levs).alias("lev"))
        return rows.withColumn("grp", shift_right(F.col("label"), F.col("lev")))

    @staticmethod
    def nest(rows: DataFrame, by: list[str], n: int) -> DataFrame:
        """rows: by, i, depth, open, close. Adds gdepth (ancestors-or-self in the group) and parent (struct of i, depth
        and gdepth, null at the top)."""
        events = rows.select(*by, F.col("open").alias("at"), F.lit(1).alias("d"), "i", "depth").unionByName(rows.select(*by, F.col("close").alias("at"), F.lit(-1).alias("d"), "i", "depth"))
        run = store(prefix.before(events, by, "at", F.col("d"), 2 * n, "e"), "events").where("d = 1").withColumn("gdepth", F.col("e") + 1)
        points = run.select(*by, F.col("gdepth").alias("key"), "at", F.struct("i", "depth", "gdepth").alias("node"))
        asked = run.select(*by, (F.col("gdepth") - 1).alias("key"), "at", "i", "gdepth")
        found = prefix.last_before(asked, points, [*by, "key"], "at", "node", 2 * n, "parent")
        return rows.join(found.select(*by, "i", "gdepth", "parent"), [*by, "i"])

    @property
    def built(self) -> tuple[DataFrame, DataFrame]:
        if self._built is None:
            table = store(self.nest(self.levels(), ["lev", "grp"], self.n), "extraction")
            node = F.struct("i", "depth", "gdepth").alias("node")
            opens = table.select("lev", "grp", F.col("open").alias("at"), node)
            closes = table.select("lev", "grp", F.col("close").alias("at"), F.col("parent").alias("node"))
            self._built = table, store(opens.unionByName(closes), "lookup")
        return self._built

    def nearest(self, probes: DataFrame) -> DataFrame:
        """probes: id columns, i, lev, grp. Adds node: the lowest ancestor-or-self in the group, null if none."""
        at = self.coords.select("i", open_pos().alias("at"))
        asked = probes.join(at, "i")
        return prefix.last_before(asked, self.built[1], ["lev", "grp"], "at", "node", 2 * self.n, "node").drop("at")

    def lowest(self, probes: DataFrame) -> DataFrame:
        """probes: qid, i, l1, l2. (qid, anc, anc_depth): the lowest ancestor-or-self with a label in l1..l2; nulls if
        none. At most 2 bits lookups a query."""
        top = (1 << self.bits) - 1
        parts = probes.withColumn("d", F.explode_outer(dyadic(F.greatest("l1", F.lit(0)), F.least("l2", F.lit(top)), self.bits)))
        parts = parts.select("qid", "i", "d.lev", "d.grp")
        found = self.nearest(parts.where("lev is not null")).groupBy("qid").agg(F.max(F.when(F.col("node").isNotNull(), F.struct(F.col("node.depth").alias("depth"), F.col("node.i").alias("i")))).alias("b"))
        return probes.select("qid").join(found, "qid", "left").select("qid", F.col("b.i").alias("anc"), F.col("b.depth").alias("anc_depth"))

    def count_up(self, paths: DataFrame) -> DataFrame:
        """paths: qid, bottom, top, l1, l2, top an ancestor-or-self of bottom. (qid, cnt): elements between, both
        included, with a label in l1..l2: per range-tree node, the depth of the group at bottom less that above top."""
        above = self.coords.select(F.col("i").alias("top"), F.when(F.col("depth") > 0, F.col("f")).alias("above"))
        nodes = dyadic(F.greatest("l1", F.lit(0)), F.least("l2", F.lit((1 << self.bits) - 1)), self.bits)
        ends = F.array(F.struct(F.col("bottom").alias("i"), F.lit(1).alias("sign")), F.struct(F.col("above").alias("i"), F.lit(-1).alias("sign")))
        parts = paths.join(above, "top").withColumn("d", F.explode(nodes)).withColumn("e", F.explode(ends)).where("e.i is not null")
        found = self.nearest(parts.select("qid", "e.i", "e.sign", "d.lev", "d.grp"))
        sums = found.groupBy("qid").agg(F.sum(F.col("sign") * F.coalesce("node.gdepth", F.lit(0))).alias("cnt"))
        return paths.select("qid").distinct().join(sums, "qid", "left").select("qid", F.coalesce("cnt", F.lit(0)).cast("long").alias("cnt"))

    def parent_labelled(self, probes: DataFrame) -> DataFrame:
        """probes: qid, i, a. (qid, anc): the lowest ancestor-or-self labelled a, of any element; null if there is none."""
        found = self.nearest(probes.select("qid", "i", F.lit(0).alias("lev"), F.col("a").cast("long").alias("grp")))
        return found.select("qid", F.col("node.i").alias("anc"))

    def frontier(self, probes: DataFrame) -> DataFrame:
        """(qid, calls): lookups a query needs."""
        return probes.select("qid", F.size(dyadic(F.col("l1"), F.col("l2"), self.bits)).alias("calls"))


def extract(coords: DataFrame, l1: int, l2: int) -> DataFrame:
    """(i, parent): the forest of elements with labels in l1..l2, each on its nearest such ancestor."""
    n = coords.count()
    rows = coords.where(F.col("label").between(l1, l2)).select(F.lit(1).alias("one"), "i", "depth", open_pos().alias("open"), close_pos().alias("close"))
    return Extraction.nest(rows, ["one"], n).select("i", F.col("parent.i").alias("parent"))


def pre_rank(coords: DataFrame, probes: DataFrame) -> DataFrame:
    """probes: qid, i, a. (qid, cnt): elements labelled a that precede the element in preorder, itself not counted."""
    n = coords.count()
    ranked = prefix.before(coords.select("label", "pre"), ["label"], "pre", F.lit(1), n, "r").select(F.col("label").alias("a"), "pre", (F.col("r") + 1).alias("cnt"))
    asked = probes.join(coords.select("i", (F.col("pre") - 1).alias("pre")), "i")
    found = prefix.last_before(asked, ranked, ["a"], "pre", "cnt", n, "cnt")
    return found.select("qid", F.coalesce("cnt", F.lit(0)).cast("long").alias("cnt"))


def pre_select(coords: DataFrame, probes: DataFrame) -> DataFrame:
    """probes: qid, a, nth. (qid, elem): the nth element labelled a in preorder; null if there are fewer."""
    n = coords.count()
    ranked = prefix.before(coords.select("label", "pre", "i"), ["label"], "pre", F.lit(1), n, "r").select(F.col("label").alias("a"), (F.col("r") + 1).alias("nth"), F.col("i").alias("elem"))
    return probes.join(ranked, ["a", "nth"], "left").select("qid", "elem")


def pre_count(coords: DataFrame, probes: DataFrame) -> DataFrame:
    """probes: qid, place, beta. (qid, cnt): elements with a preorder of at most ``place`` and a label of at most beta."""
    return dominance_sum(coords.select(F.col("pre").alias("x"), F.col("label").alias("y")), probes.select("qid", F.col("place").alias("x"), F.col("beta").alias("y"))).withColumnRenamed("total", "cnt")


def clusters(coords: DataFrame, most: int) -> DataFrame:
    """(i, cluster): a cover of the cut forest by O(n / most) connected-but-for-their-root groups of at most about
    2 most elements. Elements with at least ``most`` below are large; runs of neighbouring small subtrees under one
    large parent make clusters, and large elements are cut along their heavy order by the weight they carry."""
    n = coords.count()
    big = coords.where(F.col("size") >= most).select("i", "f", "depth", "pre", "size", "comp")
    small_top = coords.where((F.col("size") < most) & (F.col("depth") > 0)).join(big.select(F.col("i").alias("f")), "f").select("i", "f", "pre", "pre_end", "size")
    runs = prefix.before(small_top, ["f"], "pre", F.col("size"), n, "w").withColumn("part", F.floor(F.col("w") / most).cast("long"))
    weight = runs.groupBy("f").agg(F.sum("size").alias("w"))
    kids = big.where("depth > 0").groupBy(F.col("f").alias("i")).agg(F.count(F.lit(1)).alias("large_kids"))
    spine = big.join(weight.select(F.col("f").alias("i"), "w"), "i", "left").join(kids, "i", "left")
    spine = spine.withColumn("own", F.least(F.lit(most), 1 + F.coalesce("w", F.lit(0)))).withColumn("one", F.lit(1))
    spine = prefix.before(spine, ["one"], "pre", F.col("own"), n, "before").withColumn("chunk", F.floor(F.col("before") / most).cast("long"))
    large = spine.select("i", "chunk", F.concat_ws("/", F.lit("large"), F.col("chunk").cast("string")).alias("cluster"), F.coalesce("w", F.lit(0)).alias("w"))
    owner = large.select(F.col("i").alias("f"), F.col("cluster").alias("parent_cluster"), F.col("w").alias("under"))
    tops = runs.join(owner, "f").select(
        F.when(F.col("under") < most, F.col("parent_cluster")).otherwise(F.concat_ws("/", F.lit("small"), F.col("f").cast("string"), F.col("part").cast("string"))).alias("cluster"), F.col("pre").alias("at"), F.col("pre_end").alias("end")
    )
    lone = coords.where((F.col("size") < most) & (F.col("depth") == 0)).select(F.concat_ws("/", F.lit("tree"), F.col("comp").cast("string")).alias("cluster"), F.col("pre").alias("at"), F.col("pre_end").alias("end"))
    marks = tops.unionByName(lone).select(F.lit(1).alias("one"), "at", F.struct("cluster", "end").alias("m"))
    rest = coords.where(F.col("size") < most).select("i", F.lit(1).alias("one"), F.col("pre").alias("at"))
    inside = prefix.last_before(rest, marks, ["one"], "at", "m", n, "m").select("i", F.col("m.cluster").alias("cluster"))
    return large.select("i", "cluster").unionByName(inside)
