"""Coordinates of a function's graph, and the orders its elements are laid out in.

Every cycle is cut above its element at pos c-1, so that the component becomes a
tree rooted there; the cycle runs down its first children to pos 0. Subtree sizes
and preorder numbers come from doubling along parents: sizes add up from below,
sibling offsets from above. Nothing recurses by depth.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orbits.operators import cycles
from orbits.plans import prefix
from orbits.storage import Stored, store

COORDS = "i f label comp c on_cycle pos tail entry depth size pre pre_end height lvl_pos phase".split()


#: From so many elements on, elements that nothing leads to are peeled off before the doubling rounds; in how many
#: rounds at most, and while a round takes at least this share.
PEEL_ROWS = 5_000_000
PEEL_ROUNDS = 12
PEEL_SHARE = 0.05


def peel(fn: DataFrame, rounds: int, share: float = PEEL_SHARE) -> DataFrame:
    """(i, f, label, lay, size): lay is the round in which an element had nothing left that leads to it, 0 for what
    stays. size counts an element and all that was peeled below it: for peeled ones that is all there is.

    A random function loses over a third of its elements in the first round and all but a tenth in twenty, which the
    doubling rounds then needn't carry; the peeled ones get theirs from their successors, layer by layer."""
    core = Stored(fn.select("i", "f", "label", F.lit(1).cast("long").alias("size")), "core")
    out, n = None, core.df.count()
    for lay in range(1, rounds + 1):
        fed = core.df.select(F.col("f").alias("i")).distinct()
        leaves = store(core.df.join(fed, "i", "left_anti").withColumn("lay", F.lit(lay)), "layer")
        k = leaves.count()
        if k < share * n:
            break
        more = leaves.groupBy(F.col("f").alias("i")).agg(F.sum("size").alias("more"))
        rest = core.df.join(fed, "i", "left_semi").join(more, "i", "left")
        new = Stored(rest.select("i", "f", "label", (F.col("size") + F.coalesce("more", F.lit(0))).alias("size")), "core")
        core.drop()
        core, n = new, n - k
        out = leaves if out is None else out.unionByName(leaves)
    held = core.df.withColumn("lay", F.lit(0)).select("i", "f", "label", "size", "lay")
    return held if out is None else held.unionByName(out)


def hang(known: DataFrame, rows: DataFrame, layers: list[int], values: dict) -> DataFrame:
    """Adds peeled layers, the last first, to a table (i, values): each element's values follow from those of its
    successor, whose columns are named up_<value>."""
    for lay in sorted(layers, reverse=True):
        up = known.select(F.col("i").alias("f"), *[F.col(v).alias(f"up_{v}") for v in values])
        known = store(known.unionByName(rows.where(F.col("lay") == lay).join(up, "f").select("i", *[e.alias(v) for v, e in values.items()])), "hung")
    return known


def _sizes(tree: DataFrame, n: int) -> DataFrame:
    """(i, size): nodes below and at each node, where a node counts for as many as its ``size`` says. A round adds up
    what lies 2^j steps below."""
    held = Stored(tree.select("i", F.col("parent").alias("g"), "size"), "sizes", F.col("g").isNotNull())
    for _ in range(max(1, n).bit_length() + 1):
        below = held.df.where("g is not null").groupBy(F.col("g").alias("i")).agg(F.sum("size").alias("more"))
        ahead = held.df.select(F.col("i").alias("g"), F.col("g").alias("h"))
        rows = held.df.join(below, "i", "left").join(ahead, "g", "left")
        new = Stored(rows.select("i", F.col("h").alias("g"), (F.col("size") + F.coalesce("more", F.lit(0))).alias("size")), "sizes", F.col("g").isNotNull())
        held.drop()
        held = new
        if not held.seen:
            break
    return held.df.select("i", "size")


def _path_sums(tree: DataFrame, value: str, n: int) -> DataFrame:
    """(i, total): the sum of a column over a node and all its ancestors. Finished walks leave the rounds."""
    held = Stored(tree.select("i", F.col("parent").alias("g"), F.col(value).cast("long").alias("total")), "sums", F.col("g").isNotNull())
    for _ in range(max(1, n).bit_length() + 1):
        if not held.seen:
            break
        going = held.df.where("g is not null")
        ahead = held.df.select(F.col("i").alias("g"), F.col("g").alias("h"), F.col("total").alias("more"))
        moved = going.join(ahead, "g").select("i", F.col("h").alias("g"), (F.col("total") + F.col("more")).alias("total"))
        new = Stored(held.df.where("g is null").unionByName(moved), "sums", F.col("g").isNotNull())
        held.drop()
        held = new
    return held.df.select("i", "total")


def coordinates(fn: DataFrame, peel_rounds: int | None = None) -> DataFrame:
    """The function's rows with the columns of COORDS: component, cycle, tail, depth, preorder interval, height of the
    component in levels, and rank in the level array (comp, depth modulo c, depth, pre). peel_rounds: None leaves it to
    the size."""
    fn = store(fn.select("i", "f", "label"), "fn")
    n = fn.count()
    rounds = peel_rounds if peel_rounds is not None else PEEL_ROUNDS if n >= PEEL_ROWS else 0
    fn = store(peel(fn, rounds), "peeled") if rounds else fn.select("*", F.lit(1).cast("long").alias("size"), F.lit(0).alias("lay"))
    layers = [r[0] for r in fn.where("lay > 0").select("lay").distinct().collect()] if rounds else []
    core = fn.where("lay = 0")
    ring = store(cycles.decompose(core), "ring")
    reach = hang(cycles.tails(core, ring), fn, layers, {"entry": F.col("up_entry"), "tail": F.col("up_tail") + 1})
    at = ring.select(F.col("i").alias("entry"), "comp", "c", F.col("pos").alias("entry_pos"))
    rows = fn.join(reach, "i").join(at, "entry")
    rows = rows.select(
        "i", "f", "label", "lay", "size", "comp", "c", (F.col("tail") == 0).alias("on_cycle"), F.when(F.col("tail") == 0, F.col("entry_pos")).alias("pos"), "tail", "entry",
        (F.col("tail") + F.col("c") - 1 - F.col("entry_pos")).alias("depth"), F.pmod(F.col("entry_pos") - F.col("tail"), F.col("c")).alias("phase"),
    )
    rows = store(rows.withColumn("parent", F.when(F.col("depth") > 0, F.col("f"))), "base")
    whole = _sizes(rows.where("lay = 0"), n)
    whole = whole.unionByName(rows.where("lay > 0").select("i", "size")) if layers else whole
    rows = store(rows.drop("size").join(whole, "i"), "sized")
    # a node's offset from its parent: one, and the sizes of the siblings before it; the cycle child comes first
    sibling = F.when(F.col("on_cycle"), 0).otherwise(F.col("i"))
    kids = prefix.before(rows.where("parent is not null").withColumn("nth", sibling), ["parent"], "nth", F.col("size"), n, "earlier")
    trees = rows.where("parent is null").withColumn("nth", F.col("comp"))
    trees = prefix.before(trees.withColumn("one", F.lit(1)), ["one"], "nth", F.col("size"), n, "earlier").drop("one")
    offsets = store(kids.unionByName(trees).withColumn("offset", F.col("earlier") + 1).drop("nth", "earlier"), "offsets")
    pre = hang(_path_sums(offsets.where("lay = 0"), "offset", n).withColumnRenamed("total", "pre"), offsets, layers, {"pre": F.col("up_pre") + F.col("offset")})
    rows = offsets.drop("offset").join(pre, "i").withColumn("pre_end", F.col("pre") + F.col("size") - 1)
    heights = rows.groupBy("comp").agg((F.max("depth") + 1).alias("height"))
    rows = store(rows.join(heights, "comp"), "tree")
    levels = rows.groupBy("comp", F.pmod("depth", "c").alias("residue"), "depth").agg(F.count(F.lit(1)).alias("members"))
    levels = prefix.ranked(levels, ["comp", "residue", "depth"], "nth")
    starts = prefix.before(levels.withColumn("one", F.lit(1)), ["one"], "nth", F.col("members"), n, "start").select("comp", "depth", "start")
    placed = prefix.before(rows, ["comp", "depth"], "pre", F.lit(1), n, "__within")
    return store(placed.join(starts, ["comp", "depth"]).withColumn("lvl_pos", F.col("start") + F.col("__within") + 1).select(*COORDS), "coords")


def level_directory(coords: DataFrame) -> DataFrame:
    """(comp, c, residue, depth, members, low, high): one row a level, with its stretch of the level array."""
    return coords.groupBy("comp", "c", F.pmod("depth", "c").alias("residue"), "depth").agg(
        F.count(F.lit(1)).alias("members"), F.min("lvl_pos").alias("low"), F.max("lvl_pos").alias("high")
    )


def level_array(coords: DataFrame) -> DataFrame:
    """The level array (pos, i, label, group_start): group_start marks the first element of a residue group."""
    first = coords.groupBy("comp", F.pmod("depth", "c").alias("residue")).agg(F.min("lvl_pos").alias("first"))
    rows = coords.withColumn("residue", F.pmod("depth", "c")).join(first, ["comp", "residue"])
    return rows.select(F.col("lvl_pos").alias("pos"), "i", "label", (F.col("lvl_pos") == F.col("first")).alias("group_start"))


def cut_tree(coords: DataFrame, extra_root: bool = True) -> DataFrame:
    """(node, parent, i, kind): the cut forest with a leaf below each cycle's pos 0 and, if asked for, one root above
    all trees. Nodes of elements carry the element's number; a leaf is -comp; the root is 0."""
    kind = lambda k: F.lit(k).alias("kind")
    top = F.lit(0).cast("long") if extra_root else F.lit(None).cast("long")
    nodes = coords.select(F.col("i").alias("node"), F.when(F.col("depth") > 0, F.col("f")).otherwise(top).alias("parent"), "i", kind("element"))
    leaves = coords.where("on_cycle and pos = 0").select((-F.col("comp")).alias("node"), F.col("i").alias("parent"), F.lit(None).cast("long").alias("i"), kind("leaf"))
    out = nodes.unionByName(leaves)
    if extra_root:
        out = out.unionByName(coords.sparkSession.range(1).select(F.lit(0).cast("long").alias("node"), F.lit(None).cast("long").alias("parent"), F.lit(None).cast("long").alias("i"), kind("root")))
    return out


def unrolled_tree(coords: DataFrame) -> DataFrame:
    """(i, is_copy, udepth, uparent, uparent_copy): the forest whose cycles appear twice, copies above the cut. Depths
    count from the copy of pos c-2; a copy of pos p hangs on the copy of pos p+1."""
    up = F.col("c") - 1
    own = coords.select("i", F.lit(False).alias("is_copy"), (F.col("depth") + up).alias("udepth"), F.when((F.col("depth") > 0) | (F.col("c") > 1), F.col("f")).alias("uparent"), (F.col("depth") == 0).alias("uparent_copy"))
    copies = coords.where("on_cycle and pos < c - 1").select(
        "i", F.lit(True).alias("is_copy"), (F.col("c") - 2 - F.col("pos")).alias("udepth"), F.when(F.col("pos") < F.col("c") - 2, F.col("f")).alias("uparent"), F.lit(True).alias("uparent_copy")
    )
    return own.unionByName(copies)


def heavy_paths(coords: DataFrame) -> DataFrame:
    """coords with head (of the node's heavy path), head_depth and heavy_pos, the node's place in the array of heavy
    paths, top to bottom, in order of their heads' preorder. A cycle is one path together with a tail of its pos 0; off
    cycles, the largest child (ties: smaller element) continues a path, so a tail meets at most lg n paths."""
    n = coords.count()
    child = coords.where("depth > 0").groupBy(F.col("f").alias("i")).agg(F.min(F.struct((~F.col("on_cycle")).alias("off"), (-F.col("size")).alias("s"), "i")).alias("x"))
    heavy = child.select(F.col("x.i").alias("i"), F.lit(True).alias("is_heavy"))
    rows = coords.join(heavy, "i", "left").withColumn("is_head", F.coalesce(~F.col("is_heavy"), F.lit(True))).drop("is_heavy")
    heads = rows.where("is_head").select("comp", "pre", "pre_end", F.struct("i", "depth", "pre").alias("h"))
    # the head of a node's path is its deepest ancestor-or-self that is a head: walk up the heavy edges by doubling
    held = Stored(rows.select("i", F.when(~F.col("is_head"), F.col("f")).alias("g"), F.col("i").alias("top")), "heavy", F.col("g").isNotNull())
    for _ in range(max(1, n).bit_length() + 1):
        if not held.seen:
            break
        going = held.df.where("g is not null")
        ahead = held.df.select(F.col("i").alias("g"), F.col("g").alias("h"), F.col("top").alias("t2"))
        moved = going.join(ahead, "g").select("i", F.col("h").alias("g"), F.col("t2").alias("top"))
        new = Stored(held.df.where("g is null").unionByName(moved), "heavy", F.col("g").isNotNull())
        held.drop()
        held = new
    tops = heads.select(F.col("h.i").alias("head"), F.col("h.depth").alias("head_depth"), F.col("h.pre").alias("head_pre"))
    rows = rows.join(held.df.select("i", F.col("top").alias("head")), "i").join(tops, "head")
    sizes = rows.groupBy("head", "head_pre").agg(F.count(F.lit(1)).alias("long"))
    starts = prefix.before(sizes.withColumn("one", F.lit(1)), ["one"], "head_pre", F.col("long"), n, "start").select("head", "start")
    rows = rows.join(starts, "head").withColumn("heavy_pos", F.col("start") + F.col("depth") - F.col("head_depth") + 1)
    return store(rows.select(*COORDS, "head", "head_depth", "heavy_pos"), "heavy")


def level_slot(depth: Column, c: Column, height: Column) -> Column:
    """The place of a level (depth from 0) in the order by (depth modulo c, depth), from 1."""
    r, q = F.pmod(depth, c), (depth - F.pmod(depth, c)) / c
    full, extra = F.floor(height / c), F.pmod(height, c)
    return (r * full + F.least(r, extra) + q + 1).cast("long")


def slot_level(slot: Column, c: Column, height: Column) -> Column:
    """The depth of the level at a place: residues below the remainder of height by c hold one level more."""
    full, extra = F.floor(height / c), F.pmod(height, c)
    k = slot - 1
    wide = (full + 1) * extra
    r = F.when(k < wide, F.floor(k / (full + 1))).otherwise(extra + F.floor((k - wide) / F.greatest(full, F.lit(1))))
    q = F.when(k < wide, F.pmod(k, full + 1)).otherwise(F.pmod(k - wide, F.greatest(full, F.lit(1))))
    return (q * c + r).cast("long")


def sampled_levels(coords: DataFrame, t: int) -> DataFrame:
    """(comp, depth, nth, pre, i): every t-th element of each level by preorder, the first included."""
    n = coords.count()
    nth = prefix.before(coords.select("comp", "depth", "pre", "i"), ["comp", "depth"], "pre", F.lit(1), n, "nth")
    return nth.where(F.pmod("nth", F.lit(t)) == 0)


def walk_level(found: DataFrame, coords: DataFrame, t: int) -> DataFrame:
    """found: place (of a sampled entry in the level array, or null), high (place of its level's last entry), pre, and
    columns that tell rows apart. Adds steps: the entries behind the sampled one at or before pre, fewer than t. Only the
    places that can hold them are looked up, each by an equi-join on a place that one element has."""
    tries = F.sequence(F.lit(0).cast("long"), F.least(F.lit(t - 1).cast("long"), F.col("high") - F.col("place")))
    asked = found.withColumn("__on", F.explode_outer(F.when(F.col("place").isNotNull(), tries))).withColumn("__at", F.col("place") + F.col("__on"))
    near = coords.select(F.col("lvl_pos").alias("__at"), F.col("pre").alias("__pre"))
    met = asked.join(near, "__at", "left").groupBy(*found.columns).agg(F.count_if(F.col("__pre") <= F.col("pre")).alias("__met"))
    return met.select(*found.columns, F.greatest(F.col("__met") - 1, F.lit(0)).alias("steps"))


def rho_inverse_sampled(coords: DataFrame, probes: DataFrame, t: int) -> DataFrame:
    """probes: i. Adds nth (place in its level, from 0) and steps: along its level from the nearest sampled element
    before it, fewer than t steps."""
    n = coords.count()
    ends = level_directory(coords).select("comp", "depth", "low", "high")
    own = probes.join(coords.select("i", "comp", "depth", "pre"), "i")
    found = prefix.last_before(own, sampled_levels(coords, t), ["comp", "depth"], "pre", "nth", n, "s").join(ends, ["comp", "depth"])
    walked = walk_level(found.select("i", "s", "pre", (F.col("low") + F.col("s")).alias("place"), "high"), coords, t)
    return walked.select("i", (F.col("s") + F.col("steps")).alias("nth"), "steps")


def rho_inverse_hashed(coords: DataFrame, probes: DataFrame) -> DataFrame:
    """probes: i. Adds nth: the element's place in its level by an equi-join on (comp, depth, pre)."""
    base = level_directory(coords).select("comp", "depth", "low")
    keys = coords.select("comp", "depth", "pre", "lvl_pos")
    own = probes.join(coords.select("i", "comp", "depth", "pre"), "i")
    return own.join(keys, ["comp", "depth", "pre"]).join(base, ["comp", "depth"]).select("i", (F.col("lvl_pos") - F.col("low")).alias("nth"))


def rho_sampled(coords: DataFrame, places: DataFrame, t: int) -> DataFrame:
    """places: qid, comp, depth, nth. Adds i and steps: the element at a place of a level, from the sample before it.
    Places that a level lacks give no rows."""
    n = coords.count()
    ends = level_directory(coords).select("comp", "depth", "low", "high")
    sample = sampled_levels(coords, t).withColumn("mark", F.col("nth"))
    found = prefix.last_before(places, sample, ["comp", "depth"], "nth", "mark", n, "m").join(ends, ["comp", "depth"])
    asked = found.withColumn("lvl_pos", F.col("low") + F.col("nth")).where("lvl_pos <= high").withColumn("steps", F.col("nth") - F.col("m"))
    return asked.join(coords.select("lvl_pos", "i"), "lvl_pos").select(*places.columns, "i", "steps")
