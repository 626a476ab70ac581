"""What the indexed methods are compared with: answers by iterating, by listing powers, or made in advance."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from orbits.operators import positive
from orbits.operators.summaries import Count, Elements, Majority, Max, Min, Report, Select, Size, TopR
from orbits.storage import Stored, store

#: Rounds after which the rows met so far are written out.
CUT_ROUNDS = 8
#: Queries that are walked back together.
SLICE = 1 << 24


def walk(fn: DataFrame, queries: DataFrame, most: int | None = None) -> DataFrame:
    """queries: qid, i, k1, k2. (qid, elem): distinct elements met in k1..k2 steps, by one join a step. The number of
    rounds is the largest k2."""
    step = fn.select("i", "f")
    last = most if most is not None else (queries.agg(F.max("k2")).first()[0] or 0)
    now, met = queries.select("qid", F.col("i").alias("elem"), "k1", "k2"), None
    for k in range(last + 1):
        got = now.where(F.lit(k).between(F.col("k1"), F.col("k2"))).select("qid", "elem")
        met = got if met is None else met.unionByName(got)
        if k < last:
            now = now.where(F.col("k2") > k).join(step.withColumnRenamed("i", "elem"), "elem").select("qid", F.col("f").alias("elem"), "k1", "k2")
            if (k + 1) % CUT_ROUNDS == 0:
                now, met = store(now, "walk"), store(met.distinct(), "met")
    return met.distinct()


def walk_back(fn: DataFrame, queries: DataFrame) -> DataFrame:
    """queries: qid, i, k1, k2. (qid, elem): distinct elements that reach i in k1..k2 steps, level by level over the
    reversed edges; stops where no query has elements left."""
    return _united(queries, _walked_back(fn, queries)).select("qid", "elem").distinct()


def _united(queries: DataFrame, parts: list[Stored]) -> DataFrame:
    out = queries.select("qid", F.col("i").alias("elem"), F.lit(0).cast("long").alias("label")).limit(0)
    for part in parts:
        out = part.df if part is parts[0] else out.unionByName(part.df)
    return out


def _walked_back(fn: DataFrame, queries: DataFrame, carried: tuple[str, ...] = (), hit: str = "true") -> list[Stored]:
    """(qid, elem, label) of what is met, where it is a hit by its label and the query's carried columns. An element comes
    once for every number of steps in k1..k2 that lead to i, which are many only around a cycle; in a level it comes once,
    as it reaches one element in so many steps. Levels go once what they add is written."""
    back = fn.select(F.col("f").alias("elem"), F.col("i").alias("from"), "label")
    held, k = Stored(queries.select("qid", F.col("i").alias("elem"), "k1", "k2", *carried).distinct(), "back", F.col("k2") > 0), 0
    met, past, out = None, [], []
    while held.seen:
        k += 1
        going = held.df.where(F.col("k2") >= k).select("qid", "elem", "k1", "k2", *carried)
        past.append(held)
        held = Stored(going.join(back, "elem").select("qid", F.col("from").alias("elem"), "label", "k1", "k2", *carried), "back", F.col("k2") > k)
        got = held.df.where(F.col("k1") <= k).where(hit).select("qid", "elem", "label")
        met = got if met is None else met.unionByName(got)
        if not held.seen or k % CUT_ROUNDS == 0:
            out.append(Stored(met, "met"))
            for old in past:
                old.drop()
            met, past = None, []
    held.drop()
    return out


def aggregate(listed: DataFrame, fn: DataFrame, queries: DataFrame, summary, hits: bool = False) -> DataFrame:
    """A summary of listed elements (qid, elem, or with their label) by plain grouping. hits: a summary of a label range
    finds its labels alone."""
    rows = listed if "label" in listed.columns else listed.join(fn.select(F.col("i").alias("elem"), "label"), "elem")
    ids = queries.select("qid")
    v = lambda x: F.col(x) if isinstance(x, str) else F.lit(x)
    if isinstance(summary, (Min, Max)):
        key = F.struct((-F.col("label") if isinstance(summary, Max) else F.col("label")).alias("k"), "elem", "label")
        return ids.join(rows.groupBy("qid").agg(F.min(key).alias("v")), "qid", "left").select("qid", "v.elem", "v.label")
    if isinstance(summary, Elements):
        return rows.select("qid", "elem", "label")
    if isinstance(summary, Size):
        return ids.join(rows.groupBy("qid").agg(F.count(F.lit(1)).alias("cnt")), "qid", "left").select("qid", F.coalesce("cnt", F.lit(0)).alias("cnt"))
    if isinstance(summary, (Count, Report)):
        hit = rows if hits else rows.join(queries.select("qid", v(summary.l1).alias("l1"), v(summary.l2).alias("l2")), "qid").where("label between l1 and l2")
        if isinstance(summary, Report):
            return hit.select("qid", "elem", "label")
        return ids.join(hit.groupBy("qid").agg(F.count(F.lit(1)).alias("cnt")), "qid", "left").select("qid", F.coalesce("cnt", F.lit(0)).alias("cnt"))
    if isinstance(summary, Majority):
        freq = rows.groupBy("qid", "label").agg(F.count(F.lit(1)).alias("freq")).withColumn("size", F.sum("freq").over(Window.partitionBy("qid")))
        return freq.join(queries.select("qid", v(summary.num).alias("num"), v(summary.den).alias("den")), "qid").where("freq * den > num * size").select("qid", "label", "freq", "size")
    if isinstance(summary, TopR):
        key = F.col("label").desc() if summary.order == "largest" else F.col("label")
        ranked = rows.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy(key, "elem")))
        return ranked.join(queries.select("qid", v(summary.r).alias("r")), "qid").where("rank <= r").select("qid", F.col("rank").cast("int").alias("rank"), "elem", "label")
    if isinstance(summary, Select):
        key = F.col("label") if summary.order == "smallest" else F.col("label").desc()
        ranked = rows.withColumns({"nth": F.row_number().over(Window.partitionBy("qid").orderBy(key, "elem")), "size": F.count(F.lit(1)).over(Window.partitionBy("qid"))})
        r = F.greatest(F.lit(1), F.ceil(v(summary.phi) * F.col("size"))) if summary.phi is not None else F.col("__r")
        knobs = queries.select("qid", (v(summary.r) if summary.phi is None else F.lit(0)).alias("__r"))
        return ids.join(ranked.join(knobs, "qid").where(F.col("nth") == r).select("qid", "elem", "label"), "qid", "left").select("qid", "elem", "label")
    raise TypeError(f"no summary: {summary}")


def iterate(fn: DataFrame, queries: DataFrame, summary) -> DataFrame:
    """Positive paths by walking every step."""
    return aggregate(walk(fn, queries), fn, queries, summary)


def iterate_back(fn: DataFrame, queries: DataFrame, summary) -> DataFrame:
    """Negative paths by walking back every step: a slice of the queries at a time, as all that was met of one is held.
    Label ranges go along, so that elements outside them are left where they are met."""
    ranged = isinstance(summary, (Count, Report))
    v = lambda x: F.col(x) if isinstance(x, str) else F.lit(x)
    slices, out = max(1, -(-queries.count() // SLICE)), None
    for s in range(slices):
        mine = queries if slices == 1 else store(queries.where(F.pmod(F.xxhash64("qid"), F.lit(slices)) == s), "slice")
        if ranged:
            met = _walked_back(fn, mine.select("qid", "i", "k1", "k2", v(summary.l1).alias("l1"), v(summary.l2).alias("l2")), ("l1", "l2"), "label between l1 and l2")
        else:
            met = _walked_back(fn, mine)
        # one shuffle serves what meets an element again, and the grouping
        listed = _united(mine, met).repartition("qid").distinct()
        got = store(aggregate(listed, fn, mine, summary, ranged), "answers")
        for part in met:
            part.drop()
        out = got if out is None else out.unionByName(got)
    return out


def power_then_aggregate(coords: DataFrame, queries: DataFrame, summary) -> DataFrame:
    """Positive paths by one indexed power for every step, listed and then grouped."""
    walks = positive.normalise(queries, coords).select("qid", "i", F.explode(F.sequence("lo", "hi")).alias("k"))
    rows = positive.power(coords, walks.select(F.struct("qid", "k").alias("qid"), "i", "k")).select("qid.qid", "elem")
    return aggregate(rows, coords, queries, summary)


def all_answers(levels: list[DataFrame], kmax: int) -> DataFrame:
    """(i, k, elem, least): every positive path from each element, k = 0..kmax, with its least label: as many rows as
    elements times steps. levels: the doubling table, of at least as many levels as kmax has bits."""
    if kmax >= 1 << len(levels):
        raise ValueError("the doubling table is too short for kmax")
    first = levels[0].select("i", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(kmax).cast("long"))).alias("k"))
    at = positive.power_steps(levels, first.select("i", F.col("i").alias("at"), "k")).select("i", "k", F.col("at").alias("elem"))
    label = levels[0].select(F.col("i").alias("elem"), F.col("least.label").alias("label"))
    met = at.join(label, "elem")
    return met.withColumn("least", F.min("label").over(Window.partitionBy("i").orderBy("k"))).select("i", "k", "elem", "least")
