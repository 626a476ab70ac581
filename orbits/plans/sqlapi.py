"""An index and its batches as views for SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame

#: Steps to which recursion in SQL is limited, and rows it may make.
LEVELS, ROWS = 100, 1_000_000


def register(index, name: str, **batches: DataFrame) -> None:
    """Views <name>_coords, and <name>_<batch> for every batch or answer given."""
    index.coords.createOrReplaceTempView(f"{name}_coords")
    for key, df in batches.items():
        df.createOrReplaceTempView(f"{name}_{key}")


def recursive_walk(fn: DataFrame, start: int, steps: int) -> DataFrame:
    """(k, elem) of a walk from one element, by a recursive common table expression."""
    if steps >= LEVELS:
        raise ValueError(f"recursion in SQL is limited to {LEVELS} levels")
    return fn.sparkSession.sql(
        """WITH RECURSIVE w(k, elem) AS (
  SELECT CAST(0 AS BIGINT), CAST(:start AS BIGINT) UNION ALL SELECT k + 1, f FROM w JOIN {fn} s ON s.i = w.elem WHERE k < :steps
) SELECT k, elem FROM w""",
        args={"start": start, "steps": steps},
        fn=fn,
    )
