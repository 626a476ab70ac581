"""Operations on the cut forest: ancestors, neighbours on a level, parentheses, paths between nodes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orbits.plans import prefix
from orbits.storage import store


def open_pos() -> Column:
    """The place of a node's opening parenthesis: before it stand pre-1 openings and the closings of all but its
    ancestors."""
    return 2 * F.col("pre") - 1 - F.col("depth")


def close_pos() -> Column:
    return open_pos() + 2 * F.col("size") - 1


def tour(coords: DataFrame) -> DataFrame:
    """(at, i, delta, excess): the parentheses of the forest, two rows an element."""
    opens = coords.select(open_pos().alias("at"), "i", F.lit(1).alias("delta"), (F.col("depth") + 1).alias("excess"))
    return opens.unionByName(coords.select(close_pos().alias("at"), "i", F.lit(-1).alias("delta"), F.col("depth").alias("excess")))


def excess(coords: DataFrame, probes: DataFrame) -> DataFrame:
    """probes: at. Adds the excess up to and with that place."""
    return probes.join(tour(coords).select("at", "excess"), "at")


def forward(coords: DataFrame, probes: DataFrame, d: int) -> DataFrame:
    """probes: at. Adds found: the closest later place whose excess is d above that at ``at``; null if none."""
    return _search(coords, probes, d, -1)


def backward(coords: DataFrame, probes: DataFrame, d: int) -> DataFrame:
    """probes: at. Adds found: the closest earlier place whose excess is d above that at ``at``; null if none."""
    return _search(coords, probes, d, 1)


def _search(coords: DataFrame, probes: DataFrame, d: int, sign: int) -> DataFrame:
    t = store(tour(coords), "tour")
    n = t.count()
    mirror = F.col("at") if sign > 0 else F.lit(n + 1) - F.col("at")
    asked = probes.join(t.select("at", "excess"), "at").select("at", (F.col("excess") + d).alias("excess"), (mirror - 1).alias("m"))
    points = t.select("excess", mirror.alias("m"), F.col("at").alias("found"))
    return prefix.last_before(asked, points, ["excess"], "m", "found", n, "found").select("at", "found")


def close(coords: DataFrame, probes: DataFrame) -> DataFrame:
    """probes: i. Adds the places of the element's parentheses."""
    return probes.join(coords.select("i", open_pos().alias("open"), close_pos().alias("close")), "i")


def level_ancestor(coords: DataFrame, probes: DataFrame) -> DataFrame:
    """probes: qid, i, d. (qid, i, d, anc): the ancestor d steps up in the cut forest; null above a root."""
    own = coords.select("i", "comp", "depth", "pre")
    asked = probes.join(own, "i").select("qid", "i", "d", "comp", (F.col("depth") - F.col("d")).alias("depth"), "pre")
    points = coords.select("comp", "depth", "pre", F.col("i").alias("anc"))
    return prefix.last_before(asked, points, ["comp", "depth"], "pre", "anc", coords.count(), "anc").select("qid", "i", "d", "anc")


def _beside(coords: DataFrame, step: int) -> DataFrame:
    near = coords.select((F.col("lvl_pos") - step).alias("lvl_pos"), F.col("i").alias("other"), F.col("comp").alias("c2"), F.col("depth").alias("d2"))
    rows = coords.select("i", "lvl_pos", "comp", "depth").join(near, "lvl_pos", "left")
    return rows.select("i", F.when((F.col("comp") == F.col("c2")) & (F.col("depth") == F.col("d2")), F.col("other")).alias("other"))


def prev_level(coords: DataFrame) -> DataFrame:
    """(i, other): the element before it on its level, by preorder; null for the first. An equi-join on places."""
    return _beside(coords, -1)


def next_level(coords: DataFrame) -> DataFrame:
    return _beside(coords, 1)


def leftmost(coords: DataFrame, probes: DataFrame) -> DataFrame:
    """probes: i. Adds leaf: the first leaf below each element, which is the first leaf by preorder from it on."""
    n = coords.count()
    leaves = coords.where("size = 1").select(F.lit(1).alias("one"), (n + 1 - F.col("pre")).alias("m"), F.col("i").alias("leaf"))
    asked = probes.join(coords.select("i", "pre"), "i").select("i", F.lit(1).alias("one"), (n + 1 - F.col("pre")).alias("m"))
    return prefix.last_before(asked, leaves, ["one"], "m", "leaf", n, "leaf").select("i", "leaf")


def lca(array, pairs: DataFrame) -> DataFrame:
    """pairs: qid, u, v. (qid, anc): the lowest common ancestor in the cut forest, null across components. array: a
    HeavyArray; a round lifts the node whose path starts deeper to above that path."""
    at = array.nodes.select("i", "comp", "head", "head_depth", "depth")
    named = lambda x: at.select(F.col("i").alias(x), F.col("comp").alias(f"{x}_comp"), F.col("head").alias(f"{x}_head"), F.col("head_depth").alias(f"{x}_hd"), F.col("depth").alias(f"{x}_d"))
    rows = pairs.select("qid", "u", "v").join(named("u"), "u").join(named("v"), "v").where("u_comp = v_comp").drop("u_comp", "v_comp")
    front, done = store(rows, "lca"), None
    for _ in range(130):
        met = front.where("u_head = v_head").select("qid", F.when(F.col("u_d") <= F.col("v_d"), F.col("u")).otherwise(F.col("v")).alias("anc"))
        done = met if done is None else done.unionByName(met)
        going = front.where("u_head <> v_head")
        if going.isEmpty():
            return pairs.select("qid").join(done, "qid", "left")
        turn = F.col("u_hd") >= F.col("v_hd")
        above = array.above.select(F.col("head").alias("h"), F.col("up"), "up_head", "up_head_depth", "up_depth")
        lifted = going.withColumn("h", F.when(turn, F.col("u_head")).otherwise(F.col("v_head"))).join(above, "h")
        pick = lambda new, old, mine: F.when(turn if mine else ~turn, F.col(new)).otherwise(F.col(old)).alias(old)
        cols = [pick(n, f"{x}{s}", x == "u") for x in "uv" for n, s in (("up", ""), ("up_head", "_head"), ("up_head_depth", "_hd"), ("up_depth", "_d"))]
        front = store(lifted.select("qid", *cols), "lca")
    raise RuntimeError("paths to the root have more heavy paths than the logarithm of any domain")


def between(array, pairs: DataFrame) -> DataFrame:
    """pairs: qid, u, v. Stretches (qid, lo, hi) of the heavy array that make up the path from u to v, its lowest
    common ancestor counted once; none across components."""
    at = array.nodes.select("i", "depth", "comp", "c", "entry")
    met = store(lca(array, pairs).where("anc is not null").join(pairs, "qid"), "met")
    d = lambda x: at.select(F.col("i").alias(x), F.col("depth").alias(f"{x}_d"))
    rows = met.join(d("u"), "u").join(d("v"), "v").join(d("anc"), "anc")
    legs = F.array(F.struct(F.col("u").alias("i"), (F.col("u_d") - F.col("anc_d")).alias("n")), F.struct(F.col("v").alias("i"), (F.col("v_d") - F.col("anc_d") - 1).alias("n")))
    walks = rows.select("qid", F.explode(legs).alias("x")).select("qid", "x.i", F.lit(0).cast("long").alias("lo"), F.col("x.n").alias("hi"), (F.col("x.n") + 1).alias("tail")).where("hi >= 0")
    return climb(array, walks)


def climb(array, walks: DataFrame) -> DataFrame:
    """walks: qid, i, lo, hi, tail = hi + 1. Stretches of hi + 1 ancestors-or-self each, cycle or not."""
    own = array.nodes.select(F.col("i").alias("j"), F.col("depth").alias("from_depth"), "on_cycle", "at", F.col("head").alias("h"), "head_depth")
    rows = walks.join(own, F.col("i") == F.col("j"))
    # on a cycle everything above lies on the same path
    on = rows.where("on_cycle").select("qid", (F.col("at") - F.col("hi")).alias("lo"), (F.col("at") - F.col("lo")).alias("hi"))
    off = rows.where("not on_cycle")
    ring = array.nodes.select(F.col("i").alias("e"), F.col("at").alias("e_at"))
    reach = array.nodes.select(F.col("i").alias("k"), "tail", "entry")
    off = off.select("qid", "i", "lo", "hi").join(reach, F.col("i") == F.col("k")).join(ring, F.col("entry") == F.col("e"))
    low = array.tail_ranges(off.select("qid", "i", "lo", "hi", "tail"))
    top = off.where("hi >= tail").select("qid", (F.col("e_at") - (F.col("hi") - F.col("tail"))).alias("lo"), (F.col("e_at") - F.greatest(F.lit(0), F.col("lo") - F.col("tail"))).alias("hi"))
    return on.unionByName(low).unionByName(top)
