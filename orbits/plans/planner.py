"""Which plan answers a batch, from the index's size and the batch's steps alone."""

from __future__ import annotations

import math

from pyspark.sql import functions as F

#: A batch whose steps come to fewer than so many rows for each row of the index, over lg n, is walked step by step.
WALK_FACTOR = 20
#: Rounds that stepping may take at most: each is a job.
WALK_ROUNDS = 24


def steps(index, queries) -> tuple[int, int]:
    """The rows that stepping through a batch makes, and its rounds."""
    row = queries.agg(F.sum(F.least(F.col("k2") + 1, F.lit(index.longest))), F.max("k2")).first()
    return row[0] or 0, row[1] or 0


def positive_plan(index, queries, summary) -> str:
    """``iterate`` for few short steps, otherwise stretches of the heavy array, which serve every summary."""
    rows, rounds = steps(index, queries)
    small = rows <= WALK_FACTOR * index.n / max(1.0, math.log2(max(2, index.n)))
    return "iterate" if small and rounds <= WALK_ROUNDS else "walk"
