"""Summaries over stretches of an array (pos, i, label) with pos 1..n.

A query is one or more disjoint stretches (qid, lo, hi); all summaries are over
their union, so that also those that can't be merged from partial answers work on
pieces. Minima come from block minima in a doubling table; everything about ranks
and label ranges from a wavelet matrix: per label bit, the number of zero bits
before every position. A round of a query is two equi-joins on positions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from orbits.functions.columns import power_of_two
from orbits.operators import shares
from orbits.plans import prefix
from orbits.storage import store

#: Bits after which a long chain of rounds is written out, so that plans stay short.
CUT_ROUNDS = 5
#: Places of one label that a query opens and sorts as they are; more of them are addressed by a second matrix.
TIES = 256
#: Unless they are few in all: so many places of a query, and so many of all queries for each position of the array, are
#: opened before the second matrix is made, which takes a row for every position and bit of an element.
OPENED, OPENED_ALL = 1 << 22, 4
#: Labels of up to so many bits are counted all at once where a query has one stretch; fewer bits make few frontier rows.
COUNTED_BITS = range(5, 9)
#: Up to so many labels stand in one row with their counts where stretches are counted; more are descended by bits.
FEW_LABELS = 31
#: Positions that are joined as one block where stretches are opened, and blocks that one row lists.
BLOCK, LISTED = 16, 4096


def opened(ranges: DataFrame, array: DataFrame, lo: Column, hi: Column) -> DataFrame:
    """The columns of ranges beside every (pos, i, label) of the array with pos in lo..hi. Stretches are cut into blocks
    in two steps, so that one of any length is listed in short rows and spreads over all tasks."""
    r = ranges.withColumns({"__lo": lo.cast("long"), "__hi": hi.cast("long")}).where("__lo <= __hi")
    r = r.withColumns({"__b1": F.floor((F.col("__lo") - 1) / BLOCK).cast("long"), "__b2": F.floor((F.col("__hi") - 1) / BLOCK).cast("long")})
    r = r.withColumn("__s", F.explode(F.sequence(F.floor(F.col("__b1") / LISTED).cast("long"), F.floor(F.col("__b2") / LISTED).cast("long"))))
    first, last = F.greatest("__b1", F.col("__s") * LISTED), F.least("__b2", F.col("__s") * LISTED + LISTED - 1)
    r = r.withColumn("__blk", F.explode(F.sequence(first, last)))
    rows = array.select("pos", "i", "label", F.floor((F.col("pos") - 1) / BLOCK).cast("long").alias("__blk"))
    return r.join(rows, "__blk").where("pos BETWEEN __lo AND __hi").drop("__lo", "__hi", "__b1", "__b2", "__s", "__blk")


class RangeMin:
    """Position-free minima: the least (label, i), or with most=True the greatest label with the smallest i."""

    def __init__(self, array: DataFrame, most: bool = False, block: int = 64):
        self.block, self.most = block, most
        key = F.struct((-F.col("label") if most else F.col("label")).alias("k"), "i", "label")
        rows = array.select("pos", key.alias("v")).withColumn("blk", F.floor((F.col("pos") - 1) / block).cast("long"))
        self.rows = store(rows, "rmq")
        table = self.rows.groupBy("blk").agg(F.min("v").alias("v"))
        self.levels = [store(table, "rmq0")]
        blocks = (self.rows.agg(F.max("blk")).first()[0] or 0) + 1
        while (1 << len(self.levels)) <= blocks:
            a, half = self.levels[-1], 1 << (len(self.levels) - 1)
            b = a.select((F.col("blk") - half).alias("blk"), F.col("v").alias("w"))
            self.levels.append(store(a.join(b, "blk").select("blk", F.least("v", "w").alias("v")), "rmq"))
        self.table = None
        for k, t in enumerate(self.levels):
            t = t.withColumn("lev", F.lit(k))
            self.table = t if self.table is None else self.table.unionByName(t)

    def ask(self, ranges: DataFrame) -> DataFrame:
        """(qid, elem, label) over each query's stretches; queries without elements have no row."""
        b = self.block
        r = ranges.where("lo <= hi").withColumns({"b1": F.floor((F.col("lo") - 1) / b).cast("long"), "b2": F.floor((F.col("hi") - 1) / b).cast("long")})
        edges = F.array_distinct(F.array("b1", "b2"))
        part = r.withColumn("blk", F.explode(edges)).join(self.rows, "blk").where("pos between lo and hi").select("qid", "v")
        inner = r.where("b2 - b1 > 1").withColumn("many", F.col("b2") - F.col("b1") - 1)
        inner = inner.withColumn("lev", F.floor(F.log2("many") + 1e-9).cast("int"))
        spots = F.array(F.col("b1") + 1, F.col("b2") - power_of_two(F.col("lev")))
        whole = inner.select("qid", "lev", F.explode(spots).alias("blk")).join(self.table, ["lev", "blk"]).select("qid", "v")
        return part.unionByName(whole).groupBy("qid").agg(F.min("v").alias("v")).select("qid", F.col("v.i").alias("elem"), F.col("v.label").alias("label"))


class Wavelet:
    """A wavelet matrix over labels 0..2^bits-1. levels[k] has (p, z): among the first p positions of level k, z have
    a zero in bit k, counted from the highest."""

    def __init__(self, array: DataFrame, sigma: int, extra: tuple[str, ...] = ()):
        """extra: columns that come along; orders[k] is then the array as it stands on level k, the last fully sorted."""
        self.bits, self.sigma = max(1, int(sigma).bit_length()), int(sigma)
        self.levels: list[DataFrame] = []
        self.zeros: list[int] = []
        self.orders: list[DataFrame] = []
        now = store(array.select("pos", "i", "label", *extra), "wavelet")
        self.n = now.count()
        self.array = now
        for k in range(self.bits):
            bit = F.shiftright("label", self.bits - 1 - k).bitwiseAND(F.lit(1))
            rows = store(prefix.before(now.withColumn("b", bit), [], "pos", 1 - F.col("b"), self.n, "z"), "wavelet")
            total = rows.agg(F.sum(1 - F.col("b"))).first()[0] or 0
            end = now.sparkSession.range(1).select(F.lit(self.n).cast("long").alias("p"), F.lit(total).cast("long").alias("z"))
            self.levels.append(rows.select((F.col("pos") - 1).alias("p"), "z").unionByName(end))
            self.zeros.append(total)
            self.orders.append(rows.select("pos", "i", "label", *extra))
            now = rows.select(F.when(F.col("b") == 0, F.col("z") + 1).otherwise(F.lit(total) + F.col("pos") - F.col("z")).alias("pos"), "i", "label", *extra)
        self.bottom, self._ties, self._blocks = store(now, "wavelet"), None, None
        self.orders.append(self.bottom)

    def _looked_up(self, frontier: DataFrame, level: int) -> DataFrame:
        """Adds zl, zh: zeros before lo and hi (half-open positions)."""
        t = self.levels[level]
        a = t.select(F.col("p").alias("lo"), F.col("z").alias("zl"))
        b = t.select(F.col("p").alias("hi"), F.col("z").alias("zh"))
        return frontier.join(a, "lo").join(b, "hi")

    def _open(self, ranges: DataFrame) -> DataFrame:
        return ranges.where("lo <= hi").withColumn("lo", F.col("lo") - 1)

    def _bit(self, value: Column, level: int) -> Column:
        return F.shiftright(value, self.bits - 1 - level).bitwiseAND(F.lit(1))

    def count(self, ranges: DataFrame) -> DataFrame:
        """ranges: qid, lo, hi, l1, l2. (qid, cnt): labels in l1..l2, as those below l2+1 less those below l1."""
        top = 1 << self.bits
        sides = F.array(*[F.struct(F.least(F.greatest(v, F.lit(0)), F.lit(top)).cast("long").alias("v"), F.lit(s).alias("sign")) for v, s in ((F.col("l2") + 1, 1), (F.col("l1"), -1))])
        f = self._open(ranges).withColumn("s", F.explode(sides)).select("qid", "lo", "hi", "s.v", "s.sign")
        done = f.where(F.col("v") == top).select("qid", (F.col("sign") * (F.col("hi") - F.col("lo"))).alias("cnt"))
        f = f.where(F.col("v") < top).withColumn("cnt", F.lit(0).cast("long"))
        for k in range(self.bits):
            f = self._looked_up(f, k)
            one = self._bit(F.col("v"), k) == 1
            z = F.lit(self.zeros[k])
            f = f.select(
                "qid", "v", "sign", F.when(one, F.col("cnt") + F.col("zh") - F.col("zl")).otherwise(F.col("cnt")).alias("cnt"),
                F.when(one, z + F.col("lo") - F.col("zl")).otherwise(F.col("zl")).alias("lo"), F.when(one, z + F.col("hi") - F.col("zh")).otherwise(F.col("zh")).alias("hi"),
            )
            if (k + 1) % CUT_ROUNDS == 0:
                f = store(f, "descent")
        parts = f.select("qid", (F.col("sign") * F.col("cnt")).alias("cnt")).unionByName(done)
        return parts.groupBy("qid").agg(F.sum("cnt").alias("cnt"))

    def select(self, ranges: DataFrame, smallest: bool = True) -> DataFrame:
        """ranges: qid, lo, hi, r. Leaves (qid, lo, hi, r, label): the stretch pieces of the label that has the r-th
        place, and the place left within that label; queries with fewer elements have none."""
        f = self._open(ranges).select("qid", "lo", "hi", F.col("r").cast("long").alias("r"), F.lit(0).cast("long").alias("label"))
        whole = Window.partitionBy("qid")
        f = f.withColumn("size", F.sum(F.col("hi") - F.col("lo")).over(whole)).where("r between 1 and size").drop("size")
        for k in range(self.bits):
            f = self._looked_up(f, k)
            low = F.sum(F.col("zh") - F.col("zl")).over(whole)
            high = F.sum(F.col("hi") - F.col("lo") - F.col("zh") + F.col("zl")).over(whole)
            f = f.withColumn("first", low if smallest else high)
            zero = (F.col("r") <= F.col("first")) if smallest else (F.col("r") > F.col("first"))
            z = F.lit(self.zeros[k])
            f = f.select(
                "qid",
                F.when(zero, F.col("zl")).otherwise(z + F.col("lo") - F.col("zl")).alias("lo"),
                F.when(zero, F.col("zh")).otherwise(z + F.col("hi") - F.col("zh")).alias("hi"),
                F.when(F.col("r") <= F.col("first"), F.col("r")).otherwise(F.col("r") - F.col("first")).alias("r"),
                (F.col("label") * 2 + F.when(zero, 0).otherwise(1)).alias("label"),
            ).where("lo < hi")
            if (k + 1) % CUT_ROUNDS == 0:
                f = store(f, "descent")
        return f

    def split(self, frontier: DataFrame, level: int) -> DataFrame:
        """Both children of every stretch (columns lo, hi, label and others), empty ones left out."""
        f = self._looked_up(frontier, level)
        z = F.lit(self.zeros[level])
        kids = F.array(
            F.struct(F.col("zl").alias("lo"), F.col("zh").alias("hi"), (F.col("label") * 2).alias("label")),
            F.struct((z + F.col("lo") - F.col("zl")).alias("lo"), (z + F.col("hi") - F.col("zh")).alias("hi"), (F.col("label") * 2 + 1).alias("label")),
        )
        keep = [c for c in frontier.columns if c not in ("lo", "hi", "label")]
        return f.select(*keep, F.explode(kids).alias("k")).select(*keep, "k.lo", "k.hi", "k.label").where("lo < hi")

    def majorities(self, ranges: DataFrame) -> DataFrame:
        """ranges: qid, lo, hi, num, den. (qid, label, freq, size) of labels with freq / size over num / den. A label
        prefix stays only while its own frequency passes, so at most den / num of them stay a level. Where that may be
        many, the labels of queries with one stretch are counted at once instead."""
        if self.bits not in COUNTED_BITS:
            return self._descend_majorities(ranges)
        whole = Window.partitionBy("qid")
        asked = ranges.where("lo <= hi").select("qid", F.col("lo").cast("long").alias("lo"), F.col("hi").cast("long").alias("hi"), "num", "den")
        held = store(asked.withColumns({"size": F.sum(F.col("hi") - F.col("lo") + 1).over(whole), "__n": F.count(F.lit(1)).over(whole)}), "stretches")
        if self._blocks is None:
            self._blocks = shares.blocks(self.array, self.n, self.sigma)
        found = shares.majorities(self._blocks, held.where("__n = 1").drop("__n"), self.n, self.sigma)
        more = held.where("__n > 1")
        return found if more.isEmpty() else found.unionByName(self._descend_majorities(more.drop("__n", "size")))

    def _descend_majorities(self, ranges: DataFrame) -> DataFrame:
        f = self._open(ranges).select("qid", "lo", "hi", "num", "den", F.lit(0).cast("long").alias("label"))
        f = f.withColumn("size", F.sum(F.col("hi") - F.col("lo")).over(Window.partitionBy("qid")))
        for k in range(self.bits):
            f = self.split(f, k)
            freq = F.sum(F.col("hi") - F.col("lo")).over(Window.partitionBy("qid", "label"))
            f = f.withColumn("freq", freq).where("freq * den > num * size").drop("freq")
            if (k + 1) % CUT_ROUNDS == 0:
                f = store(f, "descent")
        return f.groupBy("qid", "label", "size").agg(F.sum(F.col("hi") - F.col("lo")).alias("freq")).select("qid", "label", "freq", "size")

    def leaves(self, ranges: DataFrame, l1: Column, l2: Column) -> DataFrame:
        """Leaf stretches (qid, lo, hi, label) of labels in l1..l2; prefixes outside that are left at once."""
        f = self._open(ranges).withColumns({"l1": l1, "l2": l2}).select("qid", "lo", "hi", "l1", "l2", F.lit(0).cast("long").alias("label"))
        for k in range(self.bits):
            rest = self.bits - 1 - k
            f = self.split(f, k).where((F.shiftleft("label", rest) <= F.col("l2")) & (F.shiftleft(F.col("label") + 1, rest) > F.col("l1")))
            if (k + 1) % CUT_ROUNDS == 0:
                f = store(f, "descent")
        return f.select("qid", "lo", "hi", "label")

    def elements(self, leaves: DataFrame) -> DataFrame:
        """The elements (qid, elem, label, and other columns) of leaf stretches, one row each."""
        keep = [c for c in leaves.columns if c not in ("lo", "hi", "label")]
        return opened(leaves.drop("label"), self.bottom, F.col("lo") + 1, F.col("hi")).select(*keep, F.col("i").alias("elem"), "label")

    @property
    def ties(self) -> Wavelet:
        """A second matrix over the sorted array, whose labels are the elements: the r-th element within a label without
        opening the label. Made when a query first meets a label of more places than are opened."""
        if self._ties is None:
            rows = self.bottom.select("pos", "i", F.col("i").alias("label"))
            self._ties = Wavelet(rows, rows.agg(F.max("i")).first()[0] or 1)
        return self._ties

    def _sized(self, leaves: DataFrame) -> tuple[DataFrame, DataFrame | None]:
        """Leaf stretches of queries whose places are opened, and of those with too many, if there are any."""
        whole = F.sum(F.col("hi") - F.col("lo")).over(Window.partitionBy("qid"))
        held = store(leaves.withColumn("__all", whole), "leaves")
        places = held.where(F.col("__all").between(TIES + 1, OPENED)).agg(F.sum(F.col("hi") - F.col("lo"))).first()[0] or 0
        most = OPENED if places <= OPENED_ALL * self.n else TIES
        many = held.where(F.col("__all") > most).drop("__all")
        return held.where(F.col("__all") <= most).drop("__all"), None if many.isEmpty() else many.withColumn("lo", F.col("lo") + 1)

    def report(self, ranges: DataFrame) -> DataFrame:
        """ranges: qid, lo, hi, l1, l2. (qid, elem, label) of every element with a label in l1..l2."""
        return self.elements(self.leaves(ranges, F.col("l1"), F.col("l2")))

    def select_elements(self, ranges: DataFrame, smallest: bool = True) -> DataFrame:
        """(qid, elem, label) with the r-th label; within a label, elements in ascending order."""
        few, many = self._sized(self.select(ranges, smallest))
        nth = F.row_number().over(Window.partitionBy("qid").orderBy("elem"))
        found = self.elements(few).withColumn("nth", nth).where("nth = r").select("qid", "elem", "label")
        if many is None:
            return found
        label = many.groupBy("qid").agg(F.max("label").alias("label"))
        at = self.ties.select(many.drop("label")).groupBy("qid").agg(F.max("label").alias("elem"))
        return found.unionByName(at.join(label, "qid").select("qid", "elem", "label"))

    def top_r(self, ranges: DataFrame, largest: bool = True) -> DataFrame:
        """ranges: qid, lo, hi, r. (qid, rank, elem, label): the r elements with the largest labels, or all where there
        are fewer; within a label, elements in ascending order. Labels before that of the r-th place are opened, fewer
        than r elements; of that label the places left, or all where _sized has them opened."""
        whole = Window.partitionBy("qid")
        sized = ranges.where("lo <= hi").withColumn("size", F.sum(F.col("hi") - F.col("lo") + 1).over(whole))
        sized = sized.withColumn("r", F.least(F.col("r").cast("long"), F.col("size"))).drop("size")
        edge = store(self.select(sized, smallest=not largest), "edge")
        few, many = self._sized(edge)
        nth = F.row_number().over(Window.partitionBy("qid").orderBy("elem"))
        last = self.elements(few).withColumn("nth", nth).where("nth <= r").select("qid", "elem", "label")
        if many is not None:
            label = many.groupBy("qid").agg(F.max("label").alias("edge"))
            upto = self.ties.select(many.drop("label")).groupBy("qid").agg(F.max("label").alias("upto"))
            taken = self.ties.leaves(many.join(upto, "qid"), F.lit(0).cast("long"), F.col("upto"))
            last = last.unionByName(self.ties.elements(taken).join(label, "qid").select("qid", "elem", F.col("edge").alias("label")))
        top = F.lit((1 << self.bits) - 1).cast("long")
        bounded = sized.join(edge.groupBy("qid").agg(F.max("label").alias("edge")), "qid")
        l1, l2 = (F.col("edge") + 1, top) if largest else (F.lit(0).cast("long"), F.col("edge") - 1)
        rows = self.elements(self.leaves(bounded, l1, l2)).select("qid", "elem", "label").unionByName(last)
        key = F.col("label").desc() if largest else F.col("label")
        rank = F.row_number().over(Window.partitionBy("qid").orderBy(key, "elem"))
        return rows.select("qid", rank.cast("int").alias("rank"), "elem", "label")


def elements(array: DataFrame, ranges: DataFrame) -> DataFrame:
    """(qid, elem, label) of every position of every stretch."""
    return opened(ranges, array, F.col("lo"), F.col("hi")).select("qid", F.col("i").alias("elem"), "label")


def sizes(ranges: DataFrame) -> DataFrame:
    return ranges.groupBy("qid").agg(F.sum(F.greatest(F.lit(0), F.col("hi") - F.col("lo") + 1)).alias("cnt"))


class ArrayIndex:
    """An array with the structures that summaries ask for, built when first needed."""

    def __init__(self, array: DataFrame, sigma: int):
        self.array, self.sigma = store(array.select("pos", "i", "label"), "array"), sigma
        self._held: dict = {}

    def _get(self, name, make):
        if name not in self._held:
            self._held[name] = make()
        return self._held[name]

    @property
    def wavelet(self) -> Wavelet:
        return self._get("wavelet", lambda: Wavelet(self.array, self.sigma))

    def count(self, ranges: DataFrame) -> DataFrame:
        """ranges: qid, lo, hi, l1, l2. (qid, cnt): places with a label in l1..l2. Over few labels from counts at block
        ends, two lookups a stretch; otherwise by the wavelet matrix."""
        if self.sigma > FEW_LABELS:
            return self.wavelet.count(ranges)
        n = self._get("n", self.array.count)
        # null is a kind of its own, beyond all that is asked for
        held = self.array.withColumn("label", F.coalesce("label", F.lit(self.sigma + 1)))
        blocks = self._get("blocks", lambda: shares.blocks(held, n, self.sigma + 1))
        return shares.counts(blocks, ranges.withColumn("l2", F.when(F.col("l2") > self.sigma, F.lit(self.sigma)).otherwise(F.col("l2"))), n, self.sigma + 1)

    def rmq(self, most: bool) -> RangeMin:
        return self._get(("rmq", most), lambda: RangeMin(self.array, most))
