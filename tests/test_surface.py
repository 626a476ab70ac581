"""Named queries on tables made for one trap each."""

from __future__ import annotations

import duckdb
import numpy as np
import pytest

from orbits import surface  # noqa: F401  registers its queries
from orbits.functions import udf
from orbits.queries import QUERIES, SQL
from orbits.sources.workloads import TABLES, vector_nn


def test_lateral_order_is_the_windows_own(spark, tmp_path):
    spark.range(4).selectExpr("id AS c_custkey").write.parquet(f"{tmp_path}/customer.parquet")
    orders = spark.range(0, 400, 1, 8).selectExpr("id AS o_orderkey", "id % 4 AS o_custkey", "CAST(id * 79 % 40 AS DOUBLE) AS o_totalprice")
    orders.write.parquet(f"{tmp_path}/orders.parquet")
    found = QUERIES["join_lateral"](spark, str(tmp_path))
    want = []
    for c in range(4):
        mine = sorted((k for k in range(400) if k % 4 == c), key=lambda k: (-(k * 79 % 40), k))
        want += [(c, k) for k in mine[:2]]
    assert sorted(map(tuple, found.collect())) == sorted(want)
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "row_number() windowspecdefinition(o_custkey" in plan and "o_totalprice" in plan.split("row_number() windowspecdefinition(o_custkey")[1].split("specifiedwindowframe")[0]


def test_types_that_cancel_out(spark, tmp_path):
    rows = [(1, "a"), (1, "b"), (1, "c"), (1, "d"), (2, "a"), (2, None), (2, None), (3, "b")]
    spark.createDataFrame(rows, "user_id long, event_type string").coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    found = QUERIES["udaf_misra_gries"](spark, str(tmp_path))
    assert sorted(map(tuple, found.collect()), key=repr) == [(2, "a"), (2, None), (3, "b")]


def test_walks_of_functions_too_large_to_broadcast(spark, monkeypatch):
    n = 500
    f = {i: (37 * i * i + 11) % n + 1 if i % 3 else 7 for i in range(1, n + 1)}  # a third goes to one element
    fn = spark.createDataFrame(list(f.items()), "i long, f long")
    rows = fn.selectExpr("i", "i % 10 AS k")
    want = []
    for i in f:
        x = i
        for _ in range(i % 10):
            x = f[x]
        want.append((i, x))
    held = sorted(map(tuple, udf.walks(spark, fn, rows).collect()))
    monkeypatch.setattr(udf, "MOST_ROWS", 100)
    assert held == sorted(want) == sorted(map(tuple, udf.walks(spark, fn, rows, 64).collect()))


@pytest.mark.parametrize("name", ["inverse_ackermann_table", "source_generator", "source_range", "workload_names"])
def test_reads_a_given_table(name, spark):
    sf = "/root/testdata/sf0.001"
    found = QUERIES[name](spark, sf)
    assert found.inputFiles()
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    want = con.execute(SQL[name])
    at = [found.columns.index(d[0]) for d in want.description]
    assert sorted(tuple(r[k] for k in at) for r in found.collect()) == sorted(want.fetchall())


def test_subtrees_are_counted_without_comparing_all_pairs(spark):
    found = QUERIES["filter_subtree"](spark, "/root/testdata/sf0.001")
    assert "NestedLoop" not in found._jdf.queryExecution().executedPlan().toString()
    con = duckdb.connect()
    for t in ("part", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('/root/testdata/sf0.001/{t}.parquet')")
    assert sorted((r["top"], r["size"]) for r in found.collect()) == sorted(con.execute(SQL["filter_subtree"]).fetchall())


def test_paths_between_nodes_are_stored_before_they_are_summarised(spark):
    plan = QUERIES["tree_path_count"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
    assert plan.count("FileScan") < 10


def test_nearest_others_in_blocks(spark, tmp_path):
    rng = np.random.default_rng(5)
    kinds = rng.normal(size=(60, 8)).astype(np.float32)
    rows = [(3 * k, kinds[k * k % 60].tolist(), k % 4) for k in range(150)]  # copies of most
    rows += [(1000, (2 * kinds[1]).tolist(), 0), (1001, (-kinds[59]).tolist(), 1)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").repartition(3).write.parquet(f"{tmp_path}/embeddings.parquet")
    units = []
    for _, v, _ in rows:
        norm = sum(float(x) * float(x) for x in v) ** 0.5
        units.append([float(x) / norm for x in v])
    want = []
    for i, u in enumerate(units):
        near = [(-sum(x * y for x, y in zip(u, v)), j + 1) for j, v in enumerate(units) if j != i]
        want.append((i + 1, min(near)[1], rows[i][2] + 1))
    for block in (1 << 15, 47):
        assert sorted(map(tuple, vector_nn(spark, str(tmp_path), block).collect())) == want
