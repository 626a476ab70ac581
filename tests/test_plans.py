"""What plans must and must not hold."""

from __future__ import annotations

import subprocess
import sys

from orbits import queries, surface  # noqa: F401
from orbits.operators import positive
from orbits.operators.summaries import Min
from orbits.sources import io, workloads

SF = "/root/testdata/sf0.001"


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_scan_reads_and_filters_little(spark):
    text = plan(io.read_table(spark, SF, "part").select("p_partkey").where("p_size > 40"))
    assert "PushedFilters: [IsNotNull(p_size), GreaterThan(p_size,40)]" in text
    assert "ReadSchema: struct<p_partkey:bigint,p_size:int>" in text


def test_batches_join_by_keys(spark):
    idx = queries.index(spark, SF, "part_hop")
    q = workloads.batch(idx.coords.select("i", "f", "label"), workloads.POSITIVE, sigma=50)
    for df in (positive.normalise(q, idx.coords), idx.positive(q, Min(), "walk"), idx.negative(q.selectExpr("qid", "i", "k1 + 1 AS k1", "k2 + 1 AS k2"), Min())):
        text = plan(df)
        assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text and "Python" not in text


def test_results_do_not_depend_on_partitions(spark):
    held = spark.conf.get("spark.sql.shuffle.partitions")
    out = []
    try:
        for n in ("1", "7"):
            spark.conf.set("spark.sql.shuffle.partitions", n)
            idx = queries.FunctionIndex.build(spark, queries.WORKLOADS["customer_hop"].frame(spark, SF))
            out.append(sorted(map(tuple, idx.coords.collect())))
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", held)
    assert out[0] == out[1]


def test_entry_imports_without_the_corpus_operators(tmp_path):
    """The entry module works where the subpackage and the pipeline are gone."""
    code = "import sys; sys.modules['orbits.llm'] = None; sys.modules['corpus_pipeline'] = None\nimport __spark_entry__ as e; assert len(e.queries()) > 200 and not any(k.startswith('op') for k in e.queries())"
    subprocess.run([sys.executable, "-c", code], check=True, cwd=sys.path[0], env=None)
