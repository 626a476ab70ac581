"""Functions and query batches derived from the given tables.

Each function is one SQL text with table names in braces. Spark runs it over
DataFrames, and the same text stands in the checking SQL, so both sides ask about
the same function while the answers come by different ways.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orbits.operators import nearest
from orbits.plans import prefix
from orbits.storage import store

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@dataclass(frozen=True)
class Workload:
    """sql gives (i, f, label); sigma is the number of labels; tables those it reads."""

    name: str
    sql: str
    sigma: int
    tables: tuple[str, ...]

    def duck(self) -> str:
        return self.sql.format(**{t: t for t in self.tables})

    def frame(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return spark.sql(self.sql, **{t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in self.tables})


# Labels of few values are numbered in a list of the values alone, which is joined back: no task orders all rows.
_KINDS = "(SELECT event_type AS kind, CAST(row_number() OVER (ORDER BY event_type) AS BIGINT) AS label FROM (SELECT DISTINCT event_type FROM {events}) v) k"  # in an f-string its braces stay

_ALL = [
    Workload(
        "star_cycle",
        """WITH sizes AS (SELECT (SELECT count(*) FROM {customer}) AS nc, (SELECT count(*) FROM {supplier}) AS ns)
SELECT CAST(r_regionkey + 1 AS BIGINT) AS i, CAST((r_regionkey + 1) % 5 + 1 AS BIGINT) AS f, CAST(1 AS BIGINT) AS label FROM {region}
UNION ALL SELECT CAST(n_nationkey + 6 AS BIGINT), CAST(n_regionkey + 1 AS BIGINT), CAST(2 AS BIGINT) FROM {nation}
UNION ALL SELECT CAST(c_custkey + 31 AS BIGINT), CAST(c_nationkey + 6 AS BIGINT), CAST(3 AS BIGINT) FROM {customer}
UNION ALL SELECT CAST(s_suppkey + 31 + nc AS BIGINT), CAST(s_nationkey + 6 AS BIGINT), CAST(4 AS BIGINT) FROM {supplier}, sizes
UNION ALL SELECT CAST(o_orderkey + 31 + nc + ns AS BIGINT), CAST(o_custkey + 31 AS BIGINT), CAST(5 + o_orderkey % 4 AS BIGINT) FROM {orders}, sizes""",
        8,
        ("region", "nation", "customer", "supplier", "orders"),
    ),
    Workload(
        "part_hop",
        """SELECT CAST(p_partkey + 1 AS BIGINT) AS i, CAST(coalesce(l_partkey, p_partkey) + 1 AS BIGINT) AS f, CAST(p_size AS BIGINT) AS label
FROM {part} LEFT JOIN (
  SELECT l_orderkey, l_partkey, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS nth FROM {lineitem}
) l ON l_orderkey = p_partkey AND nth = 1""",
        50,
        ("part", "lineitem"),
    ),
    Workload(
        "order_hop",
        """SELECT CAST(o_orderkey + 1 AS BIGINT) AS i,
  CAST((10 * o_custkey + CAST(floor(o_totalprice) AS BIGINT)) % n + 1 AS BIGINT) AS f,
  label
FROM {orders} JOIN (SELECT o_orderpriority AS kind, CAST(row_number() OVER (ORDER BY o_orderpriority) AS BIGINT) AS label FROM (SELECT DISTINCT o_orderpriority FROM {orders}) v) k ON kind = o_orderpriority, (SELECT count(*) AS n FROM {orders}) s""",
        5,
        ("orders",),
    ),
    Workload(
        "user_ring",
        f"""SELECT CAST(event_id + 1 AS BIGINT) AS i,
  CAST(coalesce(lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id), first_value(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id)) + 1 AS BIGINT) AS f,
  label
FROM {{events}} JOIN {_KINDS} ON kind = event_type""",
        5,
        ("events",),
    ),
    Workload(
        "customer_chain",
        """SELECT CAST(o_orderkey + 1 AS BIGINT) AS i,
  CAST(coalesce(lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey), o_orderkey) + 1 AS BIGINT) AS f,
  least(CAST(32 AS BIGINT), CAST(floor(o_totalprice / 20000) AS BIGINT) + 1) AS label
FROM {orders}""",
        32,
        ("orders",),
    ),
    Workload(
        "customer_hop",
        """SELECT CAST(c_custkey + 1 AS BIGINT) AS i, CAST(o_custkey + 1 AS BIGINT) AS f, CAST(c_nationkey + 1 AS BIGINT) AS label
FROM {customer} JOIN {orders} ON o_orderkey = c_custkey""",
        25,
        ("customer", "orders"),
    ),
    Workload(
        "event_hop",
        f"""SELECT CAST(event_id + 1 AS BIGINT) AS i,
  CAST((37 * user_id + CAST(floor(100 * value) AS BIGINT)) % n + 1 AS BIGINT) AS f, label
FROM {{events}} JOIN {_KINDS} ON kind = event_type, (SELECT count(*) AS n FROM {{events}}) s""",
        5,
        ("events",),
    ),
    Workload(
        "sim_states",
        """WITH s AS (SELECT concat(event_type, ' ', CAST(CAST(floor(value / 10) AS BIGINT) AS STRING)) AS state, CAST(floor(value / 10) AS BIGINT) AS level, user_id, ts, event_id FROM {events}),
m AS (SELECT state, lead(state) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS next FROM s),
c AS (SELECT state, next, count(*) AS n FROM m WHERE next IS NOT NULL GROUP BY state, next),
b AS (SELECT state, next FROM (SELECT *, row_number() OVER (PARTITION BY state ORDER BY n DESC, next) AS nth FROM c) x WHERE nth = 1),
d AS (SELECT state, min(level) AS level, row_number() OVER (ORDER BY state) AS i FROM s GROUP BY state)
SELECT CAST(d.i AS BIGINT) AS i, CAST(coalesce(e.i, d.i) AS BIGINT) AS f, CAST(d.level % 32 + 1 AS BIGINT) AS label
FROM d LEFT JOIN b ON b.state = d.state LEFT JOIN d e ON e.state = b.next""",
        32,
        ("events",),
    ),
    Workload(
        "turn_ring",
        """WITH t AS (SELECT *, row_number() OVER (ORDER BY conv_id, turn) AS i, CAST(dense_rank() OVER (ORDER BY role) AS BIGINT) AS label FROM {conversations})
SELECT CAST(i AS BIGINT) AS i, CAST(coalesce(lead(i) OVER (PARTITION BY conv_id ORDER BY i), min(i) OVER (PARTITION BY conv_id)) AS BIGINT) AS f, label FROM t""",
        3,
        ("conversations",),
    ),
    Workload(
        "square_map",
        """SELECT CAST(p_partkey + 1 AS BIGINT) AS i, CAST(((p_partkey + 1) * (p_partkey + 1) + 7) % n + 1 AS BIGINT) AS f,
  label
FROM {part} JOIN (SELECT p_brand AS kind, CAST(row_number() OVER (ORDER BY p_brand) AS BIGINT) AS label FROM (SELECT DISTINCT p_brand FROM {part}) v) k ON kind = p_brand, (SELECT count(*) AS n FROM {part}) s""",
        25,
        ("part",),
    ),
    Workload(
        "doc_ring",
        """WITH q AS (SELECT doc_id, max(quality) AS quality FROM {labels} GROUP BY doc_id),
d AS (SELECT d.doc_id, source, d.doc_id + 1 AS i, coalesce(CAST(quality AS BIGINT) + 1, 3) AS label FROM {documents} d LEFT JOIN q ON q.doc_id = d.doc_id)
SELECT CAST(i AS BIGINT) AS i, CAST(coalesce(lead(i) OVER (PARTITION BY source ORDER BY i), min(i) OVER (PARTITION BY source)) AS BIGINT) AS f, CAST(label AS BIGINT) AS label FROM d""",
        3,
        ("documents", "labels"),
    ),
    Workload(
        "page_ring",
        """WITH p AS (SELECT page_id + 1 AS i, split_part(split_part(url, '://', 2), '/', 1) AS host, length(html) AS size FROM {pages})
SELECT CAST(i AS BIGINT) AS i, CAST(coalesce(lead(i) OVER (PARTITION BY host ORDER BY i), i) AS BIGINT) AS f, least(CAST(16 AS BIGINT), CAST(floor(size / 1000) AS BIGINT) + 1) AS label FROM p""",
        16,
        ("pages",),
    ),
]
WORKLOADS = {w.name: w for w in _ALL}

#: The worked function on 24 elements.
WORKED_24 = [5, 1, 23, 11, 3, 24, 18, 8, 1, 4, 23, 18, 18, 22, 9, 22, 4, 3, 2, 2, 6, 9, 1, 6]
#: The worked permutation on 7 elements.
WORKED_7 = [3, 6, 2, 7, 5, 1, 4]


def vector_nn(spark: SparkSession, sf_dir: str, block: int = nearest.BLOCK) -> DataFrame:
    """Every embedding to its nearest other by cosine (ties: smaller id), labelled by its own label plus one."""
    table = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding", "label")
    rows = prefix.ranked(table, ["vec_id"], "i").select(F.col("i").cast("long").alias("i"), "embedding", (F.col("label") + 1).cast("long").alias("label"))
    norm = F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x))
    # the work grows with the square of the rows, so that small tables are spread, too
    unit = store(rows.select("i", "label", F.transform("embedding", lambda x: x / norm).alias("u")).repartition(2 * spark.sparkContext.defaultParallelism), "unit")
    last = unit.agg(F.max("i")).first()[0] or 0
    return unit.select("i", "label").join(nearest.nearest_others(unit.select("i", "u"), last, block), "i").select("i", "f", "label")


# Query batches: one SQL text for both sides again, over a function named fn.

POSITIVE = """SELECT i AS qid, i, i % 11 AS k1, i % 11 + (7 * i) % 97 AS k2, 1 + i % {sigma} AS l1, least(CAST({sigma} AS BIGINT), 1 + i % {sigma} + i % 5) AS l2,
  1 + i % 7 AS r, CASE i % 4 WHEN 0 THEN 0 WHEN 2 THEN 1 ELSE 1 END AS num, CASE i % 4 WHEN 0 THEN 1 WHEN 1 THEN 10 WHEN 2 THEN 4 ELSE 2 END AS den
FROM fn"""
FAR = """SELECT i AS qid, i, 1000000000 + i AS k1, 1000000000 + i + i % 50 AS k2 FROM fn"""
POINT = """SELECT i AS qid, i, 1 + i % 23 AS k, 1 + i % {sigma} AS l1, least(CAST({sigma} AS BIGINT), 1 + i % {sigma} + i % 5) AS l2,
  1 + i % 7 AS r, CASE i % 4 WHEN 0 THEN 0 WHEN 2 THEN 1 ELSE 1 END AS num, CASE i % 4 WHEN 0 THEN 1 WHEN 1 THEN 10 WHEN 2 THEN 4 ELSE 2 END AS den
FROM fn"""
NEGATIVE = """SELECT i AS qid, i, 1 + i % 5 AS k1, 1 + i % 5 + (7 * i) % 23 AS k2, 1 + i % {sigma} AS l1, least(CAST({sigma} AS BIGINT), 1 + i % {sigma} + i % 5) AS l2,
  1 + i % 7 AS r, CASE i % 4 WHEN 0 THEN 0 WHEN 2 THEN 1 ELSE 1 END AS num, CASE i % 4 WHEN 0 THEN 1 WHEN 1 THEN 10 WHEN 2 THEN 4 ELSE 2 END AS den
FROM fn"""
PAIRS = """SELECT i * 3 + w AS qid, i, CASE w WHEN 0 THEN 1 + (31 * i + 17) % n WHEN 1 THEN i ELSE f END AS i2, 1 + i % {sigma} AS l1, least(CAST({sigma} AS BIGINT), 1 + i % {sigma} + i % 5) AS l2
FROM fn, (SELECT count(*) AS n FROM fn) s, (SELECT CAST(0 AS BIGINT) AS w UNION ALL SELECT CAST(1 AS BIGINT) UNION ALL SELECT CAST(2 AS BIGINT)) v"""
LABELLED = """SELECT i AS qid, i, 1 + i % {sigma} AS l1, least(CAST({sigma} AS BIGINT), 1 + i % {sigma} + i % 3) AS l2, 1 + i % 6 AS m FROM fn"""


def batch(fn: DataFrame, text: str, **knobs) -> DataFrame:
    """A batch of queries about a function."""
    return fn.sparkSession.sql(text.format(**knobs).replace("FROM fn", "FROM {fn}"), fn=fn)
