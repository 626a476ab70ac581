"""Components of more edges than a sum of their hashes could hold as a long."""

from __future__ import annotations

from pyspark.sql import functions as F

from orbits.llm.components import components


def test_over_two_million_edges(spark):
    n = 2_100_000
    edges = spark.range(n).select((2 * F.col("id")).alias("a"), (2 * F.col("id") + 1).alias("b"))
    row = components(edges).agg(F.count(F.lit(1)), F.count_distinct("root"), F.sum((F.col("a") - F.col("root")).cast("long"))).first()
    assert tuple(row) == (2 * n, n, n)
