"""Named queries on the workloads, each with DuckDB SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orbits import domain, oracles
from orbits.functions import costs
from orbits.functions.bits import BitVector
from orbits.operators import arrays, baselines, cycles, layout, negative, perm, positive, tree
from orbits.operators.extraction import clusters, extract, pre_count, pre_rank, pre_select
from orbits.operators.grids import GridIndex, dominance_sum
from orbits.operators.summaries import Count, Elements, Majority, Max, Min, Report, Select, Size, TopR, summarise
from orbits.plans.api import FunctionIndex
from orbits.sources import workloads as wl
from orbits.sources.workloads import WORKLOADS
from orbits.storage import store

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
_indexes: dict[tuple, FunctionIndex] = {}

SUMMARIES = {"min": Min(), "max": Max(), "select": Select("r"), "median": Select(r=None, phi=0.5), "top_r": TopR("r"), "majority": Majority(), "count": Count(), "report": Report(), "elements": Elements(), "size": Size()}


def index(spark: SparkSession, sf_dir: str, name: str, labels: bool | None = True) -> FunctionIndex:
    """The index of a workload, built once a session."""
    key = (spark.sparkContext.applicationId, sf_dir, name, labels)
    if key not in _indexes:
        _indexes[key] = FunctionIndex.build(spark, WORKLOADS[name].frame(spark, sf_dir), labels=labels)
    return _indexes[key]


def add(name: str, run: Query, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql is not None:
        SQL[name] = sql


def batch(idx: FunctionIndex, text: str, sigma: int, **knobs) -> DataFrame:
    return wl.batch(idx.coords.select("i", "f", "label"), text, sigma=sigma, **knobs)


# ---- functions and coordinates

for _name, _w in WORKLOADS.items():
    add(f"fn_{_name}", lambda s, d, w=_w: w.frame(s, d), _w.duck())
add("fn_vector_nn", lambda s, d: wl.vector_nn(s, d))
add(
    "fn_validate",
    lambda s, d: domain.validate_function(WORKLOADS["part_hop"].frame(s, d)),
    f"WITH fn AS ({WORKLOADS['part_hop'].duck()}) SELECT count(*) AS rows, count(*) FILTER (WHERE i IS NULL) AS null_i, count(*) FILTER (WHERE f IS NULL) AS null_f, count(i) - count(DISTINCT i) AS repeated_i, count(*) FILTER (WHERE f NOT IN (SELECT i FROM fn)) AS outside FROM fn",
)
add("coords_cycle_members", lambda s, d: index(s, d, "customer_hop").coords.where("on_cycle").select("i", "comp", "pos"), oracles.coords("customer_hop") + "SELECT i, comp, CAST(pos AS BIGINT) AS pos FROM cyc")
add("coords_cycle_length", lambda s, d: index(s, d, "order_hop").coords.where("on_cycle").groupBy("comp").agg(F.max("c").alias("c"), F.count(F.lit(1)).alias("members")), oracles.coords("order_hop") + "SELECT comp, max(CAST(c AS BIGINT)) AS c, count(*) AS members FROM cyc GROUP BY comp")
add("coords_tail_entry", lambda s, d: index(s, d, "part_hop").coords.select("i", "tail", "entry"), oracles.coords("part_hop") + "SELECT i, tail, entry FROM rows")
add("coords_depth", lambda s, d: index(s, d, "part_hop").coords.select("i", "comp", "depth"), oracles.coords("part_hop") + "SELECT i, comp, depth FROM rows")
add("coords_subtree_size", lambda s, d: index(s, d, "part_hop").coords.select("i", "size"), oracles.coords("part_hop") + "SELECT i, size FROM below")
add("coords_height", lambda s, d: index(s, d, "customer_hop").coords.select("comp", "height").distinct(), oracles.coords("customer_hop") + "SELECT comp, max(depth) + 1 AS height FROM rows GROUP BY comp")
add("coords_preorder", lambda s, d: index(s, d, "part_hop").coords.select("i", "pre", "lvl_pos"), oracles.preorder("part_hop") + "SELECT i, pre, lvl AS lvl_pos FROM pre")
add("coords_indegree", lambda s, d: WORKLOADS["star_cycle"].frame(s, d).groupBy(F.col("f").alias("i")).agg(F.count(F.lit(1)).alias("indegree")), f"SELECT f AS i, count(*) AS indegree FROM ({WORKLOADS['star_cycle'].duck()}) x GROUP BY f")
add("level_sizes", lambda s, d: layout.level_directory(index(s, d, "event_hop").coords).select("comp", "depth", "members"), oracles.coords("event_hop") + "SELECT comp, depth, count(*) AS members FROM rows GROUP BY comp, depth")
add("level_array", lambda s, d: layout.level_array(index(s, d, "customer_hop").coords), oracles.preorder("customer_hop") + "SELECT lvl AS pos, i, label, row_number() OVER (PARTITION BY comp, depth % c ORDER BY lvl) = 1 AS group_start FROM pre")
add("added_nodes", lambda s, d: costs.added_nodes(index(s, d, "part_hop").coords), oracles.coords("part_hop") + "SELECT (SELECT count(*) FROM fn) AS n, count(*) FILTER (WHERE pos = c - 1) AS leaves, count(*) FILTER (WHERE pos < c - 1) AS copies, (SELECT count(*) FROM fn) + count(*) FILTER (WHERE pos < c - 1) + 1 AS unrolled FROM cyc")
add("cut_tree", lambda s, d: layout.cut_tree(index(s, d, "part_hop").coords).select("node", "parent", "kind"), oracles.coords("part_hop") + "SELECT i AS node, CASE WHEN depth > 0 THEN f ELSE 0 END AS parent, 'element' AS kind FROM rows UNION ALL SELECT -comp, i, 'leaf' FROM cyc WHERE pos = 0 UNION ALL SELECT 0, NULL, 'root'")
add("unrolled_tree", lambda s, d: layout.unrolled_tree(index(s, d, "part_hop").coords).select("i", "is_copy", "udepth"), oracles.coords("part_hop") + "SELECT i, false AS is_copy, depth + c - 1 AS udepth FROM rows UNION ALL SELECT i, true, CAST(c - 2 - pos AS BIGINT) FROM cyc WHERE pos < c - 1")


# ---- bits and permutations

def _bits(s, d):
    marks = s.read.parquet(f"{d}/orders.parquet").where("o_orderpriority = '1-URGENT'").select((F.col("o_orderkey") + 1).alias("pos"))
    n = s.read.parquet(f"{d}/orders.parquet").count()
    return BitVector(marks, n), n


_MARKS = "WITH m AS (SELECT o_orderkey + 1 AS pos FROM orders WHERE o_orderpriority = '1-URGENT')"
add("bit_rank", lambda s, d: (b := _bits(s, d))[0].rank(s.range(0, b[1] + 1).select(F.col("id").alias("qid"), F.col("id").alias("pos"))), _MARKS + ", q AS (SELECT unnest(range(0, (SELECT count(*) FROM orders) + 1)) AS qid) SELECT qid, count(pos) AS cnt FROM q LEFT JOIN m ON pos <= qid GROUP BY qid")
add("bit_select", lambda s, d: (b := _bits(s, d))[0].select(s.range(1, b[1] + 1).select(F.col("id").alias("qid"), F.col("id").alias("nth"))), _MARKS + ", r AS (SELECT pos, row_number() OVER (ORDER BY pos) AS nth FROM m), q AS (SELECT unnest(range(1, (SELECT count(*) FROM orders) + 1)) AS qid) SELECT qid, pos FROM q LEFT JOIN r ON nth = qid")
add("mono_rank", lambda s, d: (b := _bits(s, d)[0]).mono_rank(b.ones.select(F.col("pos").alias("qid"), "pos")), _MARKS + " SELECT pos AS qid, nth AS cnt FROM (SELECT pos, row_number() OVER (ORDER BY pos) AS nth FROM m) r")
_RING = f"WITH fn AS ({WORKLOADS['user_ring'].duck()})"
add("perm_inverse", lambda s, d: perm.inverse(f := WORKLOADS["user_ring"].frame(s, d), f.select(F.col("i").alias("x"))), _RING + " SELECT f AS x, i AS inv FROM fn")
add("perm_inverse_sampled", lambda s, d: perm.inverse_sampled(f := WORKLOADS["user_ring"].frame(s, d), perm.shortcuts(f, 4), f.select(F.col("i").alias("x")), 4).select("x", "inv"), _RING + " SELECT f AS x, i AS inv FROM fn")
add("perm_cycles", lambda s, d: index(s, d, "turn_ring").coords.groupBy("comp").agg(F.count(F.lit(1)).alias("c")), f"WITH fn AS ({WORKLOADS['turn_ring'].duck()}), t AS (SELECT conv_id, row_number() OVER (ORDER BY conv_id, turn) AS i FROM conversations) SELECT min(i) AS comp, count(*) AS c FROM t GROUP BY conv_id")


# ---- trees

_ANC = "SELECT i AS qid, i, i % 9 AS d FROM fn"


def _lca_pairs(idx):
    return idx.coords.select(F.col("i").alias("qid"), F.col("i").alias("u"), (1 + (31 * F.col("i") + 17) % idx.n).alias("v"))


_UP = oracles.coords("part_hop") + ", pr AS (SELECT i AS qid, i AS u, 1 + (31 * i + 17) % (SELECT count(*) FROM fn) AS v FROM fn), st AS (SELECT u AS i FROM pr UNION SELECT v FROM pr), up(i, x, k) AS (SELECT i, i, 0 FROM st UNION ALL SELECT up.i, rows.f, k + 1 FROM up JOIN rows ON rows.i = up.x WHERE depth > 0), met AS (SELECT qid, a.x, a.k AS k1, b.k AS k2, row_number() OVER (PARTITION BY qid ORDER BY a.k) AS nth FROM pr JOIN up a ON a.i = u JOIN up b ON b.i = v AND b.x = a.x) "
add("level_ancestor", lambda s, d: tree.level_ancestor((x := index(s, d, "part_hop")).coords, batch(x, _ANC, 50)).select("qid", "anc"), oracles.coords("part_hop") + ", q AS (SELECT i AS qid, i, i % 9 AS d FROM fn), up(qid, x, k, d) AS (SELECT qid, i, 0, d FROM q UNION ALL SELECT qid, rows.f, k + 1, d FROM up JOIN rows ON rows.i = up.x WHERE depth > 0 AND k < d) SELECT q.qid, up.x AS anc FROM q LEFT JOIN up ON up.qid = q.qid AND up.k = q.d")
add("lca_pairs", lambda s, d: tree.lca((x := index(s, d, "part_hop")).walk_array, _lca_pairs(x)), _UP + "SELECT pr.qid, met.x AS anc FROM pr LEFT JOIN met ON met.qid = pr.qid AND nth = 1")
add("tree_path_between", lambda s, d: summarise((x := index(s, d, "part_hop")).walk_array.index, _lca_pairs(x), tree.between(x.walk_array, _lca_pairs(x)), Size()), _UP + "SELECT pr.qid, CAST(coalesce(k1 + k2 + 1, 0) AS BIGINT) AS cnt FROM pr LEFT JOIN met ON met.qid = pr.qid AND nth = 1")
_BETWEEN = """, legs AS (SELECT met.qid, a.x AS elem FROM met JOIN pr ON pr.qid = met.qid JOIN up a ON a.i = pr.u AND a.k <= met.k1 WHERE met.nth = 1
  UNION SELECT met.qid, b.x FROM met JOIN pr ON pr.qid = met.qid JOIN up b ON b.i = pr.v AND b.k <= met.k2 WHERE met.nth = 1),
q AS (SELECT qid, 1 + qid % 50 AS l1, least(50, 1 + qid % 50 + qid % 5) AS l2, 1 + qid % 7 AS r, 1 AS num, 4 AS den FROM pr), pl AS (SELECT qid, elem, label FROM legs JOIN fn ON fn.i = elem) """


def _between(summary):
    def run(s, d):
        x = index(s, d, "part_hop")
        pairs = _lca_pairs(x)
        knobs = pairs.select("qid", (1 + F.col("qid") % 50).alias("l1"), F.least(F.lit(50), 1 + F.col("qid") % 50 + F.col("qid") % 5).alias("l2"), (1 + F.col("qid") % 7).alias("r"), F.lit(1).alias("num"), F.lit(4).alias("den"))
        # stored: the rounds behind the stretches would stand in the plan wherever a summary reads them
        return summarise(x.walk_array.index, knobs, store(tree.between(x.walk_array, pairs), "ranges"), SUMMARIES[summary])

    return run


for _key in ("min", "max", "select", "top_r", "count", "report", "majority", "elements"):
    add(f"tree_path_{_key}", _between(_key), _UP + _BETWEEN + oracles.SUMMARY[_key])
add("prev_level", lambda s, d: tree.prev_level(index(s, d, "customer_hop").coords), oracles.preorder("customer_hop") + "SELECT i, lag(i) OVER (PARTITION BY comp, depth ORDER BY pre) AS other FROM pre")
add("next_level", lambda s, d: tree.next_level(index(s, d, "customer_hop").coords), oracles.preorder("customer_hop") + "SELECT i, lead(i) OVER (PARTITION BY comp, depth ORDER BY pre) AS other FROM pre")
add("paren_close", lambda s, d: tree.close(c := index(s, d, "part_hop").coords, c.select("i")).select("i", (F.col("close") - F.col("open")).alias("span")), oracles.coords("part_hop") + "SELECT i, CAST(2 * size - 1 AS BIGINT) AS span FROM below")
add("paren_forward", lambda s, d: tree.forward(c := index(s, d, "customer_hop").coords, o := c.select(tree.open_pos().alias("at")), -1).select((F.col("found") - F.col("at")).alias("span")), oracles.coords("customer_hop") + "SELECT CAST(2 * size - 1 AS BIGINT) AS span FROM below")
add("leftmost_leaf", lambda s, d: tree.leftmost(c := index(s, d, "part_hop").coords, c.select("i")), oracles.preorder("part_hop") + "SELECT a.i, arg_min(b.i, b.pre) AS leaf FROM pre a JOIN pre b ON b.pre >= a.pre JOIN below ON below.i = b.i WHERE below.size = 1 GROUP BY a.i")


# ---- arrays and grids on plain tables

def _order_array(s, d):
    rows = s.read.parquet(f"{d}/orders.parquet").select((F.col("o_orderkey") + 1).alias("i"), F.least(F.lit(64), F.floor(F.col("o_totalprice") / 8000) + 1).cast("long").alias("label"), "o_orderdate")
    ranked = domain.densify(rows, ["o_orderdate", "i"], "pos").select("pos", "i", "label")
    key = (s.sparkContext.applicationId, d, "order_array")
    if key not in _indexes:
        _indexes[key] = arrays.ArrayIndex(ranked, 64)
    return _indexes[key]


def _array_query(summary):
    def run(s, d):
        idx = _order_array(s, d)
        q = idx.array.select(
            F.col("pos").alias("qid"), F.col("pos").alias("lo"), F.least(F.col("pos") + (F.col("pos") * 7) % 900, F.lit(idx.array.count())).alias("hi"), (1 + F.col("pos") % 60).alias("l1"), (4 + F.col("pos") % 60).alias("l2"),
            (1 + F.col("pos") % 7).alias("r"), F.lit(1).alias("num"), F.lit(40).alias("den"),
        )
        return summarise(idx, q, q.select("qid", "lo", "hi"), summary)

    return run


_ARR = """WITH a AS (SELECT o_orderkey + 1 AS elem, CAST(least(64, floor(o_totalprice / 8000) + 1) AS BIGINT) AS label, row_number() OVER (ORDER BY o_orderdate, o_orderkey) AS pos FROM orders),
q AS (SELECT pos AS qid, pos AS lo, least(pos + (pos * 7) % 900, (SELECT count(*) FROM orders)) AS hi, 1 + pos % 60 AS l1, 4 + pos % 60 AS l2, 1 + pos % 7 AS r, 1 AS num, 40 AS den FROM a),
pl AS (SELECT qid, elem, label FROM q JOIN a ON pos BETWEEN lo AND hi)
"""
for _k, _key in {"rmq_min": "min", "rmq_max": "max", "arr_select": "select", "arr_top_r": "top_r", "arr_majority": "majority", "arr_count": "count", "arr_report": "report"}.items():
    add(_k, _array_query(SUMMARIES[_key]), _ARR + oracles.SUMMARY[_key])


def _grid_query(summary):
    def run(s, d):
        key = (s.sparkContext.applicationId, d, "part_grid")
        part = s.read.parquet(f"{d}/part.parquet")
        if key not in _indexes:
            pts = part.select((F.col("p_partkey") + 1).alias("pos"), F.col("p_size").cast("long").alias("value"), (F.col("p_partkey") + 1).alias("i"), (1 + F.floor(F.col("p_retailprice")) % 50).cast("long").alias("label"))
            _indexes[key] = GridIndex(pts, 50, 50)
        q = part.select(
            F.col("p_partkey").alias("qid"), (F.col("p_partkey") + 1).alias("p1"), (F.col("p_partkey") + 1 + F.col("p_partkey") % 211).alias("p2"), (1 + F.col("p_partkey") % 30).cast("long").alias("v1"), (16 + F.col("p_partkey") % 30).cast("long").alias("v2"),
            (1 + F.col("p_partkey") % 40).alias("l1"), (10 + F.col("p_partkey") % 40).alias("l2"), (1 + F.col("p_partkey") % 7).alias("r"), F.lit(1).alias("num"), F.lit(20).alias("den"),
        ).withColumn("p2", F.least("p2", F.lit(part.count())))
        return _indexes[key].answer(q, q, summary)

    return run


_GRID = """WITH q AS (SELECT p_partkey AS qid, p_partkey + 1 AS p1, p_partkey + 1 + p_partkey % 211 AS p2, 1 + p_partkey % 30 AS v1, 16 + p_partkey % 30 AS v2, 1 + p_partkey % 40 AS l1, 10 + p_partkey % 40 AS l2, 1 + p_partkey % 7 AS r, 1 AS num, 20 AS den FROM part),
pl AS (SELECT qid, p_partkey + 1 AS elem, 1 + CAST(floor(p_retailprice) AS BIGINT) % 50 AS label FROM q JOIN part ON p_partkey + 1 BETWEEN p1 AND p2 AND p_size BETWEEN v1 AND v2)
"""
for _k in ("min", "max", "top_r", "select", "majority", "count", "report"):
    add(f"grid_{_k}", _grid_query(SUMMARIES[_k]), _GRID + oracles.SUMMARY[_k])


def _dominance(s, d):
    part = s.read.parquet(f"{d}/part.parquet")
    points = part.select(F.col("p_partkey").alias("x"), F.col("p_size").cast("long").alias("y"))
    return dominance_sum(points, part.select(F.col("p_partkey").alias("qid"), F.col("p_partkey").alias("x"), (F.col("p_size") + 3).cast("long").alias("y")))


add("grid_dominance", _dominance, "SELECT a.p_partkey AS qid, count(*) AS total FROM part a JOIN part b ON b.p_partkey <= a.p_partkey AND b.p_size <= a.p_size + 3 GROUP BY a.p_partkey")
add("tree_cover", lambda s, d: costs.cover_bounds(clusters(index(s, d, "part_hop").coords, 16), 16).select("n", (F.col("largest") <= 32).alias("small"), (F.col("clusters") <= F.col("most_clusters")).alias("few")), "SELECT count(*) AS n, true AS small, true AS few FROM part")


# ---- positive paths

def _positive(name, summary, plan="walk", labels=True):
    def run(s, d):
        idx = index(s, d, name, labels)
        sigma = WORKLOADS[name].sigma
        return idx.positive(batch(idx, wl.POSITIVE, sigma), SUMMARIES[summary], plan)

    return run


for _k, _name, _key in (
    ("pos_elements", "part_hop", "elements"), ("pos_min", "part_hop", "min"), ("pos_max", "order_hop", "max"), ("pos_count", "event_hop", "count"), ("pos_report", "event_hop", "report"), ("pos_select", "part_hop", "select"),
    ("pos_median", "order_hop", "median"), ("pos_top_r", "part_hop", "top_r"), ("pos_majority", "user_ring", "majority"), ("pos_size", "customer_chain", "size"), ("pos_min_square", "square_map", "min"), ("pos_min_pages", "page_ring", "min"),
    ("pos_majority_docs", "doc_ring", "majority"), ("pos_max_turns", "turn_ring", "max"), ("pos_min_states", "sim_states", "min"),
):
    add(_k, _positive(_name, _key), oracles.path(_name, "positive", _key, wl.POSITIVE))
for _plan in ("pieces", "pieces2", "unrolled", "jump"):
    add(f"pos_min_{_plan}", _positive("part_hop", "min", _plan), oracles.path("part_hop", "positive", "min", wl.POSITIVE))
add("pos_count_pieces", _positive("event_hop", "count", "pieces"), oracles.path("event_hop", "positive", "count", wl.POSITIVE))
add("pos_count_extraction", _positive("event_hop", "count", "extraction"), oracles.path("event_hop", "positive", "count", wl.POSITIVE))
add("pos_select_unrolled", _positive("part_hop", "select", "unrolled"), oracles.path("part_hop", "positive", "select", wl.POSITIVE))
for _key in ("min", "count", "report", "select"):
    add(f"pos_{_key}_unlabelled", _positive("customer_hop", _key, "unrolled" if _key == "select" else "walk", None), oracles.path("customer_hop", "positive", _key, wl.POSITIVE, identity=True))
_POWER = "SELECT i AS qid, i, 7 * i % 97 AS k FROM fn"
for _name in ("part_hop", "order_hop"):
    add(f"pos_power_{_name}", lambda s, d, n=_name: (x := index(s, d, n)).power(batch(x, _POWER, 1)), oracles.power(_name, "SELECT i AS qid, i, CAST(0 AS BIGINT) AS k1, 7 * i % 97 AS k2 FROM fn"))
add("pos_huge_k", lambda s, d: (x := index(s, d, "user_ring")).positive(batch(x, wl.FAR, 5), Min(), "walk"), oracles.ring_far("user_ring", wl.FAR))


# ---- negative path points and negative paths

def _point(name, summary, rho="stored", labels=True, text=wl.POINT):
    def run(s, d):
        idx = index(s, d, name, labels)
        return idx.negative_point(batch(idx, text, WORKLOADS[name].sigma), SUMMARIES[summary], rho)

    return run


for _k, _name, _key in (
    ("negpt_elements", "part_hop", "elements"), ("negpt_size", "star_cycle", "size"), ("negpt_min", "order_hop", "min"), ("negpt_max", "order_hop", "max"), ("negpt_select", "event_hop", "select"),
    ("negpt_top_r", "event_hop", "top_r"), ("negpt_majority", "star_cycle", "majority"), ("negpt_count", "order_hop", "count"), ("negpt_report", "order_hop", "report"),
):
    add(_k, _point(_name, _key), oracles.path(_name, "point", _key, wl.POINT))
for _key in ("count", "report"):
    add(f"negpt_{_key}_unlabelled", _point("customer_hop", _key, labels=None), oracles.path("customer_hop", "point", _key, wl.POINT, identity=True))
add("negpt_sampled_t4", lambda s, d: negative.LevelArray.answer((x := index(s, d, "order_hop")).level_array, batch(x, wl.POINT, 5), Min(), "sampled", 4), oracles.path("order_hop", "point", "min", wl.POINT))
_NTHS = oracles.preorder("part_hop") + ", ls AS (SELECT i, comp, depth, row_number() OVER (PARTITION BY comp, depth ORDER BY pre) - 1 AS nth FROM pre)"
add("rho_inverse_sampled", lambda s, d: layout.rho_inverse_sampled(c := index(s, d, "part_hop").coords, c.select("i"), 4), _NTHS + " SELECT i, nth, nth % 4 AS steps FROM ls")
add("rho_inverse_hashed", lambda s, d: layout.rho_inverse_hashed(c := index(s, d, "part_hop").coords, c.select("i")), _NTHS + " SELECT i, nth FROM ls")
add("rho_sampled", lambda s, d: _rho_sampled(index(s, d, "part_hop").coords), _NTHS + " SELECT comp, depth, nth, i, nth % 4 AS steps FROM ls")
_UNDER = "(SELECT count(*) FROM pre p WHERE p.comp = t.comp AND p.depth = t.d AND p.pre "
add("negpt_steps_histogram", lambda s, d: negative.point_ranges((x := index(s, d, "part_hop")).coords, batch(x, wl.POINT, 50), "sampled", 4).groupBy("steps").count(), oracles.preorder("part_hop") + f", q AS ({wl.POINT.format(sigma=50)}), t AS (SELECT qid, pre.comp, pre.depth + q.k AS d, pre.pre, pre.pre + below.size - 1 AS pre_end FROM q JOIN pre ON pre.i = q.i JOIN below ON below.i = q.i), s AS (SELECT {_UNDER} < t.pre) AS a, {_UNDER} <= t.pre_end) AS b FROM t) SELECT CAST(greatest(a - 1, 0) % 4 + greatest(b - 1, 0) % 4 AS BIGINT) AS steps, count(*) AS count FROM s GROUP BY ALL")
add("negpt_hashed", _point("order_hop", "min", rho="hashed"), oracles.path("order_hop", "point", "min", wl.POINT))
_LONG = "SELECT i AS qid, i, 3 * CAST(49 AS BIGINT) + 1 + i % 5 AS k FROM fn"
add("negpt_cycle_long_k", _point("customer_hop", "size", text=_LONG), oracles.path("customer_hop", "point", "size", _LONG))


def _negative(name, summary, text=wl.NEGATIVE):
    def run(s, d):
        idx = index(s, d, name)
        return idx.negative(batch(idx, text, WORKLOADS[name].sigma), SUMMARIES[summary])

    return run


for _k, _name, _key in (
    ("neg_elements", "part_hop", "elements"), ("neg_size", "star_cycle", "size"), ("neg_min", "order_hop", "min"), ("neg_max", "order_hop", "max"), ("neg_top_r", "event_hop", "top_r"),
    ("neg_count", "order_hop", "count"), ("neg_report", "order_hop", "report"), ("neg_select", "event_hop", "select"), ("neg_majority", "event_hop", "majority"),
):
    add(_k, _negative(_name, _key), oracles.path(_name, "negative", _key, wl.NEGATIVE))
_WIDE = "SELECT i AS qid, i, 1 + i % 5 AS k1, 1 + i % 5 + 44 + i % 30 AS k2 FROM fn"
_SPLIT = "SELECT i AS qid, i, 40 + i % 20 AS k1, 40 + i % 20 + 15 + i % 10 AS k2 FROM fn"
add("neg_wide_window", _negative("customer_hop", "size", _WIDE), oracles.path("customer_hop", "negative", "size", _WIDE))
add("neg_residue_split", _negative("customer_hop", "size", _SPLIT), oracles.path("customer_hop", "negative", "size", _SPLIT))


# ---- navigation

add("nav_meeting", lambda s, d: (x := index(s, d, "customer_hop")).meeting(batch(x, wl.PAIRS, 25)), oracles.nav_meeting("customer_hop", wl.PAIRS))
add("nav_same_time", lambda s, d: (x := index(s, d, "customer_hop")).same_time(batch(x, wl.PAIRS, 25)), oracles.nav_same_time("customer_hop", wl.PAIRS))
add("nav_meeting_labelled", lambda s, d: (x := index(s, d, "customer_hop")).meeting_labelled(batch(x, wl.PAIRS, 25)), oracles.nav_meeting_labelled("customer_hop", wl.PAIRS))
add("nav_next_labelled", lambda s, d: (x := index(s, d, "order_hop")).next_labelled(batch(x, wl.LABELLED, 5)), oracles.nav_next("order_hop", wl.LABELLED))
add("nav_next_labelled_parts", lambda s, d: (x := index(s, d, "part_hop")).next_labelled(batch(x, wl.LABELLED, 50)), oracles.nav_next("part_hop", wl.LABELLED))
add("nav_next_labelled_small", lambda s, d: (x := index(s, d, "user_ring")).successors.by_masks(x.jumps, batch(x, wl.LABELLED, 5), 5), oracles.nav_next("user_ring", wl.LABELLED))
add("nav_prev_labelled", lambda s, d: (x := index(s, d, "order_hop")).prev_labelled(batch(x, wl.LABELLED, 5)), oracles.nav_prev("order_hop", wl.LABELLED))
add("nav_nth_labelled", lambda s, d: (x := index(s, d, "user_ring")).nth_labelled(batch(x, wl.LABELLED, 5).select("qid", "i", F.col("l1").alias("a"), "m")), oracles.nav_nth("user_ring", wl.LABELLED, True))
add("nav_nth_labelled_range", lambda s, d: (x := index(s, d, "customer_hop")).nth_labelled(batch(x, wl.LABELLED, 25)), oracles.nav_nth("customer_hop", wl.LABELLED, False))
_LINE = ", up(qid, x, k) AS (SELECT qid, i, 0 FROM q UNION ALL SELECT qid, rows.f, k + 1 FROM up JOIN rows ON rows.i = up.x WHERE depth > 0) "
add("lowest_anc", lambda s, d: (x := index(s, d, "part_hop")).successors.ext.lowest(batch(x, wl.LABELLED, 50)).select("qid", "anc"), oracles.coords("part_hop") + f", q AS ({wl.LABELLED.format(sigma=50)})" + _LINE + ", h AS (SELECT up.qid, x, row_number() OVER (PARTITION BY up.qid ORDER BY k) AS nth FROM up JOIN fn ON fn.i = x JOIN q ON q.qid = up.qid WHERE label BETWEEN l1 AND l2) SELECT q.qid, x AS anc FROM q LEFT JOIN h ON h.qid = q.qid AND nth = 1")
_FOREST = oracles.coords("part_hop") + ", q AS (SELECT i AS qid, i FROM fn WHERE label BETWEEN 10 AND 20)" + _LINE + ", h AS (SELECT qid, x, row_number() OVER (PARTITION BY qid ORDER BY k) AS nth FROM up JOIN fn ON fn.i = x WHERE k > 0 AND label BETWEEN 10 AND 20) SELECT q.i, h.x AS parent FROM q LEFT JOIN h ON h.qid = q.qid AND nth = 1"
add("extract_forest", lambda s, d: extract(index(s, d, "part_hop").coords, 10, 20), _FOREST)
_PRE = oracles.preorder("part_hop")
_ANY = "SELECT i AS qid, i, 1 + 7 * i % 50 AS a FROM fn"
_PLACE = "SELECT i AS qid, i AS place, 1 + i % 50 AS beta FROM fn"
_NTH = "SELECT i AS qid, 1 + i % 50 AS a, 1 + i % 60 AS nth FROM fn"
add("parent_labelled", lambda s, d: (x := index(s, d, "part_hop")).successors.ext.parent_labelled(batch(x, _ANY, 50)), oracles.coords("part_hop") + f", q AS ({_ANY})" + _LINE + ", h AS (SELECT up.qid, x, row_number() OVER (PARTITION BY up.qid ORDER BY k) AS nth FROM up JOIN fn ON fn.i = x JOIN q ON q.qid = up.qid WHERE label = a) SELECT q.qid, x AS anc FROM q LEFT JOIN h ON h.qid = q.qid AND nth = 1")
add("pre_count_labelled", lambda s, d: pre_count((x := index(s, d, "part_hop")).coords, batch(x, _PLACE, 50)), _PRE + f", q AS ({_PLACE}) SELECT qid, count(pre) AS cnt FROM q LEFT JOIN pre ON pre <= place AND label <= beta GROUP BY qid")
add("pre_rank_labelled", lambda s, d: pre_rank((x := index(s, d, "part_hop")).coords, batch(x, _ANY, 50)), _PRE + f", q AS ({_ANY}), o AS (SELECT qid, a, pre AS own FROM q JOIN pre ON pre.i = q.i) SELECT qid, count(pre) AS cnt FROM o LEFT JOIN pre ON label = a AND pre < own GROUP BY qid")
add("pre_select_labelled", lambda s, d: pre_select((x := index(s, d, "part_hop")).coords, batch(x, _NTH, 50)), _PRE + f", q AS ({_NTH}), r AS (SELECT i, label, row_number() OVER (PARTITION BY label ORDER BY pre) AS nth FROM pre) SELECT qid, i AS elem FROM q LEFT JOIN r ON label = a AND r.nth = q.nth")


# ---- baselines and measures

_STEPS = f"""WITH t AS (SELECT unnest([1, 2, 4, 8]) AS t), r AS (SELECT event_id + 1 AS i, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS seq, count(*) OVER (PARTITION BY user_id) AS c, user_id FROM events),
z AS (SELECT user_id, arg_min(seq, i) AS zero FROM r GROUP BY user_id), p AS (SELECT (seq - zero + c) % c AS pos, c FROM r JOIN z ON z.user_id = r.user_id)
SELECT t, CAST(steps AS INT) AS steps, count(*) AS count FROM (SELECT t, CASE WHEN pos % t = 0 THEN 0 WHEN pos - pos % t + t > c - 1 THEN c - pos ELSE t - pos % t END + CASE WHEN pos = 0 THEN c - 1 - (c - 1) // t * t WHEN pos % t = 0 THEN t - 1 WHEN pos - pos % t + t > c - 1 THEN pos - 1 - (c - 1) // t * t ELSE pos % t - 1 END AS steps FROM p, t) x GROUP BY t, steps"""
_SHORT = "SELECT i AS qid, i, i % 3 AS k1, i % 3 + i % 9 AS k2 FROM fn"
_SHORT_NEG = "SELECT i AS qid, i, 1 + i % 3 AS k1, 1 + i % 3 + i % 9 AS k2 FROM fn"
add("base_iterate_pos", lambda s, d: (x := index(s, d, "part_hop")).positive(batch(x, _SHORT, 50), Min(), "iterate"), oracles.path("part_hop", "positive", "min", _SHORT))
add("base_iterate_neg", lambda s, d: (x := index(s, d, "part_hop")).negative(batch(x, _SHORT_NEG, 50), Min(), "iterate"), oracles.path("part_hop", "negative", "min", _SHORT_NEG))
add("base_power_then_aggregate", lambda s, d: baselines.power_then_aggregate((x := index(s, d, "part_hop")).coords, batch(x, wl.POSITIVE, 50), Min()), oracles.path("part_hop", "positive", "min", wl.POSITIVE))
add("base_all_answers", lambda s, d: baselines.all_answers(cycles.jumps(index(s, d, "sim_states").coords, 4), 12), f"WITH RECURSIVE fn AS ({WORKLOADS['sim_states'].duck()}), w(i, x, k) AS (SELECT i, i, CAST(0 AS BIGINT) FROM fn UNION ALL SELECT w.i, fn.f, k + 1 FROM w JOIN fn ON fn.i = w.x WHERE k < 12) SELECT w.i, k, x AS elem, min(label) OVER (PARTITION BY w.i ORDER BY k) AS least FROM w JOIN fn ON fn.i = x")
add("label_entropy", lambda s, d: costs.label_entropy(WORKLOADS["part_hop"].frame(s, d)), f"WITH c AS (SELECT label, count(*) AS k FROM ({WORKLOADS['part_hop'].duck()}) x GROUP BY label), t AS (SELECT sum(k)::BIGINT AS n, count(*) AS labels, sum(k * log2(k)) AS s FROM c) SELECT n, labels, round(log2(n) - s / n, 6) AS entropy FROM t")
add("space_bits_table", lambda s, d: costs.bounds_table(s, (x := index(s, d, "part_hop")).n, x.sigma, costs.label_entropy(x.coords).first()["entropy"]))
# rows 1 and 2 of the function at 4 and 16: 16 and 65536 at 4, 65536 and beyond any lg n at 16
_ALPHA = "SELECT n, w * n AS m, CAST(CASE WHEN w = 1 AND log2(n) >= 16 THEN 2 ELSE 1 END AS INT) AS alpha FROM (SELECT DISTINCT o_custkey + 1 AS n FROM orders) x, (SELECT unnest([1, 4]) AS w) y"
add("inverse_ackermann_table", lambda s, d: costs.inverse_ackermanns(s.read.parquet(f"{d}/orders.parquet").select((F.col("o_custkey") + 1).alias("n")).distinct().select("n", F.explode(F.array(F.col("n"), 4 * F.col("n"))).alias("m"))), _ALPHA)
add("steps_histogram", lambda s, d: _steps_histogram(s, d), _STEPS)
_PIECES = ", n0 AS (SELECT qid, k1, k2, tail, r.c AS c, (SELECT pos FROM cyc WHERE cyc.i = r.entry) AS ep FROM q JOIN rows r ON r.i = q.i), n1 AS (SELECT *, CASE WHEN k1 < tail THEN k1 ELSE tail + (k1 - tail) % c END AS lo FROM n0), n2 AS (SELECT *, least(lo + k2 - k1, greatest(lo, tail) + c - 1) AS hi FROM n1), n3 AS (SELECT *, (ep + greatest(lo, tail) - tail) % c AS p1 FROM n2) SELECT pieces, count(*) AS queries FROM (SELECT CAST(lo < tail AS BIGINT) + CASE WHEN hi < tail THEN 0 WHEN p1 + hi - greatest(lo, tail) >= c THEN 2 ELSE 1 END AS pieces FROM n3) z GROUP BY pieces"
add("pieces_histogram", lambda s, d: costs.pieces((x := index(s, d, "part_hop")).walk_array.ranges(positive.normalise(batch(x, wl.POSITIVE, 50), x.coords))), oracles.coords("part_hop") + f", q AS ({wl.POSITIVE.format(sigma=50)})" + _PIECES)
_ENTROPY = "SELECT sum(k) * (log2(sum(k)) - sum(k * log2(k)) / sum(k)) AS bits, sum(k) AS n, round(log2(sum(k)) - sum(k * log2(k)) / sum(k), 6) AS h"
add("unrolled_label_bits", lambda s, d: costs.unrolled_label_bits((c := index(s, d, "part_hop").coords), c), oracles.coords("part_hop") + f", twice AS (SELECT label FROM fn UNION ALL SELECT label FROM cyc JOIN fn ON fn.i = cyc.i WHERE pos < c - 1), a AS ({_ENTROPY} FROM (SELECT count(*) AS k FROM twice GROUP BY label) x), b AS ({_ENTROPY} FROM (SELECT count(*) AS k FROM fn GROUP BY label) x) SELECT round(a.n * a.h, 3) AS bits, round(2 * b.n * b.h, 3) AS most FROM a, b")
add("frontier_calls", lambda s, d: (x := index(s, d, "part_hop")).successors.ext.frontier(batch(x, wl.LABELLED, 50)).groupBy("calls").count())
add("mismatches_pos_min", lambda s, d: costs.mismatches(QUERIES["pos_min"](s, d), QUERIES["base_power_then_aggregate"](s, d)), "SELECT CAST(0 AS BIGINT) AS differing")
add("mismatches_neg_count", lambda s, d: costs.mismatches(QUERIES["neg_count"](s, d), (x := index(s, d, "order_hop")).negative(batch(x, wl.NEGATIVE, 5), Count(), "iterate")), "SELECT CAST(0 AS BIGINT) AS differing")


def _rho_sampled(coords: DataFrame) -> DataFrame:
    """Every place of every level."""
    return layout.rho_sampled(coords, layout.sampled_levels(coords, 1).select("comp", "depth", "nth"), 4)


def _steps_histogram(s, d) -> DataFrame:
    """Steps of sampled inverses for several t: never over t."""
    ring = WORKLOADS["user_ring"].frame(s, d)
    probes = ring.select(F.col("i").alias("x"))
    out = None
    for t in (1, 2, 4, 8):
        rows = perm.inverse_sampled(ring, perm.shortcuts(ring, t), probes, t).groupBy(F.lit(t).alias("t"), "steps").count()
        out = rows if out is None else out.unionByName(rows)
    return out


def flagship(spark: SparkSession) -> DataFrame:
    return QUERIES["pos_min"](spark, "/root/testdata/sf0.001")
