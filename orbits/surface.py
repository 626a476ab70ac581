"""Queries on the relational and streaming operations around the methods, each with DuckDB SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from orbits import oracles
from orbits.functions import udf
from orbits.operators import algebra, cycles
from orbits.operators import perm
from orbits.plans import sqlapi
from orbits.queries import QUERIES, SQL, add, index
from orbits.sources import io
from orbits.sources.workloads import WORKLOADS
from orbits.storage import shared_dir, store
from orbits.streaming import events as ev


def _t(s, d, name) -> DataFrame:
    return io.read_table(s, d, name)


def _fn(name: str) -> str:
    return f"WITH fn AS ({WORKLOADS[name].duck()})"


PART, ORDER, CUST = "part_hop", "order_hop", "customer_hop"
#: Elements that one task generates.
GENERATED = 100_000

# ---- sources and sinks


def _round_trip(fmt: str):
    def run(s, d):
        path = f"{shared_dir(s)}/orbits-{fmt}-{uuid.uuid4().hex}"
        WORKLOADS[CUST].frame(s, d).write.format(fmt).option("header", True).save(path)
        return io.read_function(s, path, fmt)

    return run


def _bucketed(s, d):
    name = f"orbits_{uuid.uuid4().hex}"
    io.save_bucketed(WORKLOADS[CUST].frame(s, d), name, "i", 4)
    a = s.table(name)
    return a.alias("a").join(a.alias("b"), F.col("a.i") == F.col("b.i")).select("a.i", F.col("b.f").alias("f"))


def _elements(s, d):
    """(i, label): orders as elements, labelled by their customers; and how many there are."""
    rows = _t(s, d, "orders").select((F.col("o_orderkey") + 1).alias("i"), (F.col("o_custkey") + 1).alias("label"))
    return rows, rows.count()


def _generated(s, d):
    s.dataSource.register(io.FunctionGeneratorSource)
    rows, n = _elements(s, d)
    values = s.read.format("quadratic_function").option("n", n).option("a", 3).option("partitions", -(-n // GENERATED)).load()
    return values.select("i", "f").join(rows, "i").select("i", "f", "label")


def _saved(s, d):
    idx, path = index(s, d, CUST), f"{shared_dir(s)}/orbits-saved-{uuid.uuid4().hex}"
    idx.save(path)
    return type(idx).load(s, path).coords.select("i", "depth")


add("scan_parquet", lambda s, d: _t(s, d, "part").select("p_partkey", "p_size").where("p_size > 40"), "SELECT p_partkey, p_size FROM part WHERE p_size > 40")
for _fmt in ("csv", "json", "orc"):
    add(f"scan_{_fmt}", _round_trip(_fmt), _fn(CUST) + " SELECT i, f, label FROM fn")
_QUADRATIC = "SELECT o_orderkey + 1 AS i, (3 * (o_orderkey + 1) * (o_orderkey + 1) + 7) % (SELECT count(*) FROM orders) + 1 AS f, o_custkey + 1 AS label FROM orders"
add("source_generator", _generated, _QUADRATIC + " WHERE o_orderkey BETWEEN 0 AND (SELECT count(*) FROM orders) - 1")
add("source_range", lambda s, d: io.quadratic(*_elements(s, d), 3, 7), _QUADRATIC)
add("sink_bucketed", _bucketed, _fn(CUST) + " SELECT i, f FROM fn")
add("index_save_load", _saved, oracles.coords(CUST) + "SELECT i, depth FROM rows")

# ---- projections, filters, cases


def _subtrees(s, d):
    """How many elements stand between each element's place and its subtree's end: counts before both places, by joins."""
    from orbits.plans import prefix

    x = index(s, d, PART)
    counts = store(prefix.before(x.coords.select("pre"), [], "pre", F.lit(1), x.n, "held"), "counts")
    first = counts.select("pre", F.col("held").alias("before"))
    last = counts.select(F.col("pre").alias("pre_end"), (F.col("held") + 1).alias("upto"))
    tops = x.coords.select(F.col("i").alias("top"), "pre", "pre_end").join(first, "pre").join(last, "pre_end")
    return tops.select("top", (F.col("upto") - F.col("before")).alias("size"))


add("proj_columns", lambda s, d: WORKLOADS[PART].frame(s, d).select(F.col("i").alias("element"), (F.col("label") * 2).alias("twice")), _fn(PART) + " SELECT i AS element, label * 2 AS twice FROM fn")
add("filter_original", lambda s, d: QUERIES["unrolled_tree"](s, d).where("not is_copy").select("i"), _fn(PART) + " SELECT i FROM fn")
add("filter_label_range", lambda s, d: WORKLOADS[PART].frame(s, d).where(F.col("label").between(10, 20)).select("i", "label"), _fn(PART) + " SELECT i, label FROM fn WHERE label BETWEEN 10 AND 20")
add("filter_subtree", _subtrees, oracles.coords(PART) + "SELECT i AS top, size FROM below")
add("filter_residue", lambda s, d: WORKLOADS[ORDER].frame(s, d).where(F.pmod(F.col("i") - 7, F.lit(5)) <= 1).groupBy("label").count(), _fn(ORDER) + " SELECT label, count(*) AS count FROM fn WHERE ((i - 7) % 5 + 5) % 5 <= 1 GROUP BY label")
add("filter_on_cycle", lambda s, d: index(s, d, CUST).coords.where("on_cycle").select("i"), oracles.coords(CUST) + "SELECT i FROM cyc")
add("filter_empty_answers", lambda s, d: QUERIES["negpt_min"](s, d).where("elem is null").select("qid"), f"SELECT qid FROM ({SQL['negpt_min']}) z WHERE elem IS NULL")
add("filter_exists", lambda s, d: (f := WORKLOADS[PART].frame(s, d)).join(f.select(F.col("f").alias("i")), "i", "left_semi").select("i"), _fn(PART) + " SELECT i FROM fn WHERE EXISTS (SELECT 1 FROM fn o WHERE o.f = fn.i)")
add(
    "case_regions",
    lambda s, d: WORKLOADS[PART].frame(s, d).withColumn("x", F.explode(F.when(F.col("i") % 2 == 0, F.array(F.col("i"))).otherwise(F.array(F.col("i"), F.col("f"))))).groupBy("x").count(),
    _fn(PART) + ", x AS (SELECT i AS x FROM fn UNION ALL SELECT f FROM fn WHERE i % 2 = 1) SELECT x, count(*) AS count FROM x GROUP BY x",
)

# ---- joins and sets

_A = "fn a JOIN fn b ON b.i = a.f"


def _hinted(hint: str | None):
    def run(s, d):
        f = WORKLOADS[ORDER].frame(s, d)
        other = f.select(F.col("i").alias("f"), F.col("f").alias("g"))
        return f.join(other.hint(hint) if hint else other, "f").select("i", "g")

    return run


for _key, _hint in (("join_equi", None), ("join_sort_merge", "merge"), ("join_shuffle_hash", "shuffle_hash"), ("join_doubling", None)):
    add(_key, _hinted(_hint), _fn(ORDER) + f" SELECT a.i, b.f AS g FROM {_A}")
add("join_broadcast", lambda s, d: _t(s, d, "customer").join(F.broadcast(_t(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").count(), "SELECT n_name, count(*) AS count FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
add("join_theta", lambda s, d: _t(s, d, "nation").alias("a").join(_t(s, d, "nation").alias("b"), F.expr("a.n_nationkey < b.n_nationkey AND a.n_regionkey = b.n_regionkey")).select(F.col("a.n_name").alias("x"), F.col("b.n_name").alias("y")), "SELECT a.n_name AS x, b.n_name AS y FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey = b.n_regionkey")


def _interval(s, d):
    """Stretches of part keys against keys: both sides cut into bins, equal bins joined, the first common bin counted."""
    part, width = _t(s, d, "part").select(F.col("p_partkey").alias("k")), 64
    spans = part.select("k", F.col("k").alias("lo"), (F.col("k") + F.col("k") % 211).alias("hi"))
    cut = spans.withColumn("bin", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor(F.col("hi") / width))))
    keys = part.select(F.col("k").alias("x"), F.floor(F.col("k") / width).alias("bin"))
    return cut.join(keys, "bin").where("x between lo and hi").groupBy("k").count()


add("join_interval", _interval, "SELECT a.p_partkey AS k, count(*) AS count FROM part a JOIN part b ON b.p_partkey BETWEEN a.p_partkey AND a.p_partkey + a.p_partkey % 211 GROUP BY a.p_partkey")


def _asof(s, d):
    from orbits.plans import prefix

    o = _t(s, d, "orders").select((F.col("o_orderkey") + 1).alias("at"), "o_orderpriority")
    urgent = o.where("o_orderpriority = '1-URGENT'").select(F.lit(1).alias("one"), "at", F.col("at").alias("hit"))
    asked = o.select(F.lit(1).alias("one"), "at")
    return prefix.last_before(asked, urgent, ["one"], "at", "hit", o.count(), "hit").select("at", "hit")


add("join_asof", _asof, "SELECT a.o_orderkey + 1 AS at, max(b.o_orderkey) + 1 AS hit FROM orders a LEFT JOIN orders b ON b.o_orderkey <= a.o_orderkey AND b.o_orderpriority = '1-URGENT' GROUP BY a.o_orderkey")
add("join_left_outer", lambda s, d: _t(s, d, "orders").join(_t(s, d, "lineitem").groupBy("l_orderkey").count(), F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_orderkey", F.coalesce("count", F.lit(0)).alias("items")), "SELECT o_orderkey, count(l_orderkey) AS items FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
add("join_semi", lambda s, d: _t(s, d, "orders").join(_t(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)")
add("join_anti", lambda s, d: _t(s, d, "orders").join(_t(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
add(
    "join_lateral",
    # a limit inside the lateral query loses its order once Spark has turned it into a join over several files' rows
    lambda s, d: s.sql("SELECT c_custkey, t.o_orderkey FROM {c}, LATERAL (SELECT o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS nth FROM {o}) WHERE o_custkey = c_custkey AND nth <= 2) t", c=_t(s, d, "customer"), o=_t(s, d, "orders")),
    "SELECT c_custkey, t.o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2) t",
)
_LOW, _HIGH = "SELECT f AS i FROM fn WHERE label <= 2", "SELECT f AS i FROM fn WHERE label >= 2"


def _sets(op: str):
    def run(s, d):
        f = WORKLOADS[ORDER].frame(s, d)
        a, b = f.where("label <= 2").select(F.col("f").alias("i")), f.where("label >= 2").select(F.col("f").alias("i"))
        return getattr(a, op)(b)

    return run


for _key, _op, _sql in (("set_union", "unionByName", "UNION ALL"), ("set_intersect", "intersect", "INTERSECT"), ("set_except", "exceptAll", "EXCEPT ALL")):
    add(_key, _sets(_op), _fn(ORDER) + f" {_LOW} {_sql} {_HIGH}")
add("set_distinct", lambda s, d: algebra.image(WORKLOADS[ORDER].frame(s, d)), _fn(ORDER) + " SELECT DISTINCT f AS i FROM fn")


def _sorted(s, d):
    from orbits.plans import prefix

    return prefix.ranked(WORKLOADS[ORDER].frame(s, d).select("i", "label"), ["label", "i"], "rank")


add("sort_levels", _sorted, _fn(ORDER) + " SELECT i, label, row_number() OVER (ORDER BY label, i) AS rank FROM fn")
add("topk_global", lambda s, d: _t(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
add("topk_per_query", lambda s, d: _t(s, d, "orders").withColumn("n", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("n <= 3").select("o_custkey", "o_orderkey", "n"), "SELECT o_custkey, o_orderkey, n FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS n FROM orders) x WHERE n <= 3")

# ---- aggregates and windows

add("agg_hash", lambda s, d: WORKLOADS[PART].frame(s, d).groupBy("label").agg(F.min_by("i", "f").alias("x"), F.sum("f").alias("s"), F.count(F.lit(1)).alias("n")).drop("x"), _fn(PART) + " SELECT label, sum(f)::BIGINT AS s, count(*) AS n FROM fn GROUP BY label")
add("agg_sort", lambda s, d: WORKLOADS[PART].frame(s, d).groupBy("label").agg(F.array_join(F.sort_array(F.collect_list("i")), ",").alias("all")), _fn(PART) + " SELECT label, string_agg(i, ',' ORDER BY i) AS \"all\" FROM fn GROUP BY label")
add("agg_distinct", lambda s, d: WORKLOADS[PART].frame(s, d).groupBy("label").agg(F.count_distinct("f").alias("n")), _fn(PART) + " SELECT label, count(DISTINCT f) AS n FROM fn GROUP BY label")
add("agg_approx_distinct", lambda s, d: WORKLOADS[ORDER].frame(s, d).groupBy("label").agg(F.approx_count_distinct("f", 0.02).alias("n")))
add("agg_median", lambda s, d: WORKLOADS[ORDER].frame(s, d).groupBy("label").agg(F.percentile("f", 0.5).alias("m")), _fn(ORDER) + " SELECT label, quantile_cont(f, 0.5) AS m FROM fn GROUP BY label")
add("agg_percentile_approx", lambda s, d: WORKLOADS[CUST].frame(s, d).groupBy("label").agg(F.percentile_approx("i", 0.5, 1000000).alias("m")), _fn(CUST) + " SELECT label, quantile_disc(i, 0.5) AS m FROM fn GROUP BY label")
add("agg_label_histogram", lambda s, d: WORKLOADS[ORDER].frame(s, d).groupBy("label").count(), _fn(ORDER) + " SELECT label, count(*) AS count FROM fn GROUP BY label")
_CUBE = "SELECT label, i % 3 AS r, count(*) AS n FROM fn GROUP BY "
add("agg_rollup_levels", lambda s, d: WORKLOADS[ORDER].frame(s, d).rollup("label", (F.col("i") % 3).alias("r")).agg(F.count(F.lit(1)).alias("n")), _fn(ORDER) + f" {_CUBE} ROLLUP (label, i % 3)")
add("agg_cube_shape", lambda s, d: WORKLOADS[ORDER].frame(s, d).cube("label", (F.col("i") % 3).alias("r")).agg(F.count(F.lit(1)).alias("n")), _fn(ORDER) + f" {_CUBE} CUBE (label, i % 3)")
add("agg_grouping_sets", lambda s, d: s.sql("SELECT label, i % 3 AS r, count(*) AS n FROM {fn} GROUP BY GROUPING SETS ((label), (i % 3))", fn=WORKLOADS[ORDER].frame(s, d)), _fn(ORDER) + f" {_CUBE} GROUPING SETS ((label), (i % 3))")
add("agg_pivot_residue", lambda s, d: WORKLOADS[ORDER].frame(s, d).withColumn("r", F.concat(F.lit("r"), (F.col("i") % 3).cast("string"))).groupBy("label").pivot("r", ["r0", "r1", "r2"]).count(), _fn(ORDER) + " SELECT label, count(*) FILTER (WHERE i % 3 = 0) AS r0, count(*) FILTER (WHERE i % 3 = 1) AS r1, count(*) FILTER (WHERE i % 3 = 2) AS r2 FROM fn GROUP BY label")
add("agg_bitmap_labels", lambda s, d: _t(s, d, "events").groupBy("user_id").agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.length("event_type"))).alias("mask")), "SELECT user_id, bit_or(CAST(1 AS BIGINT) << length(event_type)) AS mask FROM events GROUP BY user_id")
_W = "OVER (PARTITION BY label ORDER BY f, i)"
add(
    "win_rank_family",
    lambda s, d: WORKLOADS[PART].frame(s, d).select("i", F.row_number().over(w := Window.partitionBy("label").orderBy("f", "i")).alias("rn"), F.rank().over(Window.partitionBy("label").orderBy("f")).alias("rk"), F.dense_rank().over(Window.partitionBy("label").orderBy("f")).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(w), 9).alias("pr")),
    _fn(PART) + f" SELECT i, row_number() {_W} AS rn, rank() OVER (PARTITION BY label ORDER BY f) AS rk, dense_rank() OVER (PARTITION BY label ORDER BY f) AS dr, ntile(4) {_W} AS nt, round(percent_rank() {_W}, 9) AS pr FROM fn",
)
add("win_lead_lag", lambda s, d: _t(s, d, "events").select("event_id", F.lag("event_id").over(w := Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("before"), F.lead("event_id").over(w).alias("after"), F.first("event_id").over(w).alias("first")), "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, first_value(event_id) OVER w AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
add("win_running_excess", lambda s, d: _t(s, d, "events").select("event_id", F.sum(F.when(F.col("event_type") == "click", 1).otherwise(-1)).over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)).alias("excess")), "SELECT event_id, sum(CASE WHEN event_type = 'click' THEN 1 ELSE -1 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)::BIGINT AS excess FROM events")
add("win_sliding_min", lambda s, d: WORKLOADS[PART].frame(s, d).select("i", F.min("f").over(Window.partitionBy("label").orderBy("i").rowsBetween(-3, 3)).alias("m")), _fn(PART) + " SELECT i, min(f) OVER (PARTITION BY label ORDER BY i ROWS BETWEEN 3 PRECEDING AND 3 FOLLOWING) AS m FROM fn")
add("win_range_value", lambda s, d: WORKLOADS[PART].frame(s, d).select("i", F.count(F.lit(1)).over(Window.partitionBy("label").orderBy("i").rangeBetween(-50, 50)).alias("n")), _fn(PART) + " SELECT i, count(*) OVER (PARTITION BY label ORDER BY i RANGE BETWEEN 50 PRECEDING AND 50 FOLLOWING) AS n FROM fn")

# ---- functions and Python surfaces

add("fn_math", lambda s, d: WORKLOADS[PART].frame(s, d).select("i", F.pmod(F.col("i") - 50, F.lit(7)).alias("m"), F.expr("i DIV 7").alias("q"), F.bit_count("i").alias("b"), F.shiftleft("i", 2).alias("l"), F.greatest("i", "f").alias("g"), F.ceil(F.col("i") / 8).alias("c")), _fn(PART) + " SELECT i, ((i - 50) % 7 + 7) % 7 AS m, i // 7 AS q, bit_count(i)::INT AS b, i * 4 AS l, greatest(i, f) AS g, CAST(ceil(i / 8) AS BIGINT) AS c FROM fn")
add("fn_string", lambda s, d: _t(s, d, "pages").select("page_id", F.lower(F.regexp_extract("url", "://([^/]+)", 1)).alias("host"), F.length("url").alias("n"), F.concat_ws("-", F.lit("p"), F.col("page_id").cast("string")).alias("k")), "SELECT page_id, lower(regexp_extract(url, '://([^/]+)', 1)) AS host, length(url)::INT AS n, 'p-' || page_id AS k FROM pages")
add("fn_date", lambda s, d: _t(s, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count(F.lit(1)).alias("n")), "SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM orders GROUP BY 1, 2")
add("fn_array", lambda s, d: WORKLOADS[PART].frame(s, d).select("i", F.aggregate(F.transform(F.sequence(F.lit(1), F.lit(5)), lambda x: x * F.col("label")), F.lit(0).cast("long"), lambda a, x: a + x).alias("s"), F.element_at(F.array_sort(F.array("i", "f")), 1).alias("m")), _fn(PART) + " SELECT i, 15 * label AS s, least(i, f) AS m FROM fn")
add("fn_map", lambda s, d: WORKLOADS[ORDER].frame(s, d).groupBy("label").count().agg(F.map_from_entries(F.collect_list(F.struct("label", "count"))).alias("m")).select(F.explode(F.map_filter("m", lambda k, v: k > 2))), _fn(ORDER) + " SELECT label AS key, count(*) AS value FROM fn WHERE label > 2 GROUP BY label")
add("fn_json", lambda s, d: _t(s, d, "events").groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).count(), "SELECT CAST(json_extract_string(props, '$.k') AS INT) AS k, count(*) AS count FROM events GROUP BY 1")
add("fn_vector", lambda s, d: _t(s, d, "embeddings").select("vec_id", F.round(F.aggregate(F.zip_with("embedding", "embedding", lambda a, b: a.cast("double") * b), F.lit(0.0), lambda x, y: x + y), 4).alias("n")), "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS n FROM embeddings")
add("fn_conditional", lambda s, d: WORKLOADS[PART].frame(s, d).select("i", F.coalesce(F.nullif(F.col("i") % 3, F.lit(0)), F.lit(-1)).alias("c"), F.when(F.col("label") > 25, "high").otherwise("low").alias("w")), _fn(PART) + " SELECT i, coalesce(nullif(i % 3, 0), -1) AS c, CASE WHEN label > 25 THEN 'high' ELSE 'low' END AS w FROM fn")
_STEP = "WITH RECURSIVE fn AS ({fn}), w(i, x, k) AS (SELECT i, i, 0 FROM fn UNION ALL SELECT w.i, fn.f, k + 1 FROM w JOIN fn ON fn.i = w.x WHERE k < 9) "
add("udf_walk_series", lambda s, d: udf.walks(s, f := WORKLOADS[PART].frame(s, d), f.select("i", F.lit(9).alias("k"))), _STEP.format(fn=WORKLOADS[PART].duck()) + "SELECT i, x AS elem FROM w WHERE k = 9")
add("udaf_misra_gries", lambda s, d: _misra(s, d), "SELECT user_id, event_type FROM (SELECT user_id, event_type, count(*) AS n, sum(count(*)) OVER (PARTITION BY user_id) AS t FROM events GROUP BY 1, 2) x WHERE 4 * n > t")


def _misra(s, d):
    """Types with over a quarter of a user's events: three candidates a user, then counted."""
    e = _t(s, d, "events").select("user_id", "event_type")
    kinds = e.select(F.col("event_type").alias("kind")).distinct().withColumn("code", F.row_number().over(Window.orderBy("kind")).cast("long"))  # the few types alone
    e = e.join(F.broadcast(kinds), F.col("event_type").eqNullSafe(F.col("kind"))).drop("kind")
    held = F.filter(F.split("c", ","), lambda x: x != "")  # types that cancel out leave a user without candidates
    cand = e.groupBy("user_id").agg(udf.misra_gries(3)("code").alias("c")).select("user_id", F.explode(F.transform(held, lambda x: x.cast("long"))).alias("code"))
    sizes = e.groupBy("user_id").agg(F.count(F.lit(1)).alias("t"))
    return e.join(cand, ["user_id", "code"]).groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n")).join(sizes, "user_id").where("4 * n > t").select("user_id", "event_type")


def _udtf(s, d):
    f = WORKLOADS[CUST].frame(s, d)
    udf.register_walk(s, f, "orbit_walk")
    return s.sql("SELECT q.i, w.k, w.elem FROM {q} q, LATERAL orbit_walk(q.i, CAST(2 AS BIGINT), CAST(4 AS BIGINT)) w", q=f.select("i"))


def _sql_pos_min(s, d):
    idx = index(s, d, PART)
    sqlapi.register(idx, "orbits_part", answers=QUERIES["pos_min"](s, d))
    return s.sql("SELECT a.qid, a.label, c.depth FROM orbits_part_answers a JOIN orbits_part_coords c ON c.i = a.qid")


add("udtf_walk", _udtf, f"WITH RECURSIVE fn AS ({WORKLOADS[CUST].duck()}), w(i, elem, k) AS (SELECT i, i, CAST(0 AS BIGINT) FROM fn UNION ALL SELECT w.i, fn.f, k + 1 FROM w JOIN fn ON fn.i = w.elem WHERE k < 4) SELECT i, k, elem FROM w WHERE k >= 2")
add("sql_pos_min", _sql_pos_min, f"SELECT a.qid, a.label, r.depth FROM ({SQL['pos_min']}) a JOIN ({oracles.coords(PART)} SELECT i, depth FROM rows) r ON r.i = a.qid")
add("sql_recursive_walk", lambda s, d: sqlapi.recursive_walk(WORKLOADS[CUST].frame(s, d), 5, 30), f"WITH RECURSIVE fn AS ({WORKLOADS[CUST].duck()}), w(k, elem) AS (SELECT CAST(0 AS BIGINT), CAST(5 AS BIGINT) UNION ALL SELECT k + 1, f FROM w JOIN fn ON fn.i = w.elem WHERE k < 30) SELECT k, elem FROM w")

# ---- function algebra

add("alg_compose", lambda s, d: algebra.compose(f := WORKLOADS[PART].frame(s, d), f).select("i", "f"), _fn(PART) + " SELECT a.i, b.f FROM fn a JOIN fn b ON b.i = a.f")
add("alg_power", lambda s, d: algebra.power(WORKLOADS[PART].frame(s, d), 2).select("i", "f"), _fn(PART) + " SELECT a.i, e.f FROM fn a JOIN fn b ON b.i = a.f JOIN fn c ON c.i = b.f JOIN fn e ON e.i = c.f")
add("alg_preimage", lambda s, d: algebra.preimage(WORKLOADS[PART].frame(s, d)), _fn(PART) + " SELECT a.i, count(b.i) AS size FROM fn a LEFT JOIN fn b ON b.f = a.i GROUP BY a.i")
add("alg_restrict", lambda s, d: algebra.restrict(WORKLOADS[PART].frame(s, d), 5, 30), _fn(PART) + " SELECT i, f, label FROM fn WHERE label BETWEEN 5 AND 30 AND f IN (SELECT i FROM fn WHERE label BETWEEN 5 AND 30)")
add("alg_fixed_points", lambda s, d: algebra.fixed_points(WORKLOADS["customer_chain"].frame(s, d)), _fn("customer_chain") + " SELECT i FROM fn WHERE i = f")
add("alg_indegree_histogram", lambda s, d: algebra.indegree_histogram(WORKLOADS[ORDER].frame(s, d)), _fn(ORDER) + " SELECT size, count(*) AS elements FROM (SELECT a.i, count(b.i) AS size FROM fn a LEFT JOIN fn b ON b.f = a.i GROUP BY a.i) x GROUP BY size")
add("alg_cycle_histogram", lambda s, d: algebra.cycle_histogram(index(s, d, "turn_ring").coords), "SELECT c, count(*) AS cycles FROM (SELECT count(*) AS c FROM conversations GROUP BY conv_id) x GROUP BY c")
add("alg_is_permutation", lambda s, d: perm.is_permutation(WORKLOADS["user_ring"].frame(s, d)), _fn("user_ring") + " SELECT count(*) AS rows, count(DISTINCT f) AS images, count(*) = count(DISTINCT f) AS permutation FROM fn")
add("alg_eventual_image", lambda s, d: cycles.cycle_nodes(WORKLOADS[PART].frame(s, d)).select("i"), oracles.coords(PART) + "SELECT i FROM cyc")

# ---- streams

add("stream_tumbling", lambda s, d: ev.run(ev.tumbling(ev.read(s, d)), "complete"), "SELECT time_bucket(INTERVAL '7 days', ts, TIMESTAMP '1970-01-01') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
add("stream_sliding", lambda s, d: ev.run(ev.sliding(ev.read(s, d)), "complete"), "SELECT start, count(*) AS n FROM (SELECT time_bucket(INTERVAL '7 days', ts, TIMESTAMP '1970-01-01') - x * INTERVAL '7 days' AS start FROM events, (SELECT unnest([0, 1]) AS x) v) z GROUP BY start")
add("stream_session", lambda s, d: ev.run(ev.sessions(ev.read(s, d)), "complete"), "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL '2 days' THEN 0 ELSE 1 END AS fresh FROM events) a) b GROUP BY user_id, g")
add("stream_late", lambda s, d: ev.run(ev.late(ev.read(s, d))))
add("stream_transitions", lambda s, d: ev.latest(ev.run(ev.transitions(ev.read(s, d)))), "SELECT user_id, pair, count(*) AS n FROM (SELECT user_id, event_type || '>' || lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pair FROM events) x WHERE pair IS NOT NULL GROUP BY 1, 2")
add("stream_dedup", lambda s, d: ev.run(ev.dedup(ev.read(s, d))).select("event_id"), "SELECT event_id FROM events")
add("stream_static_join", lambda s, d: ev.run(ev.answer_stream(ev.read(s, d).select((F.col("event_id") + 1).alias("i")), index(s, d, "user_ring").coords)).groupBy("comp").count(), "SELECT min(event_id) + 1 AS comp, count(*) AS count FROM events GROUP BY user_id")
add("stream_stream_join", lambda s, d: ev.run(ev.pairs_within(ev.read(s, d))), "SELECT a.user_id, a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL '1 day'")


def _named(s, d):
    """Every workload's name and number of labels, beside the elements and the labels that its tables give it."""
    out = None
    for w in WORKLOADS.values():
        seen = w.frame(s, d).agg(F.lit(w.name).alias("name"), F.lit(w.sigma).alias("sigma"), F.count(F.lit(1)).alias("elements"), F.count_distinct("label").alias("labels"))
        out = seen if out is None else out.unionByName(seen)
    return out


add("workload_names", _named, " UNION ALL ".join(f"SELECT '{w.name}' AS name, {w.sigma} AS sigma, count(*) AS elements, count(DISTINCT label) AS labels FROM ({w.duck()}) f_{w.name}" for w in WORKLOADS.values()))
