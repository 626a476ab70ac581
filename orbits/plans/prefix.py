"""Prefix sums, ranks and as-of lookups that never put one group into one task.

Rows carry an integer position. Positions are cut into blocks; a block's total is
summed first, the prefix over blocks is a short table, and the rest is a window
inside each block.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from orbits.storage import store

MOST_BLOCKS = 1 << 14
LEAST_BLOCK = 1 << 12


def block_width(n: int) -> int:
    """Positions in a block: blocks are short enough to sort in a task, and few enough to list."""
    return max(LEAST_BLOCK, -(-n // MOST_BLOCKS))


def before(df: DataFrame, by: list[str], order: str, value: Column, n: int, out: str) -> DataFrame:
    """Adds ``out``: the sum of value over rows of the same ``by`` with a smaller ``order`` (unique in a group, 0..n)."""
    blk = F.floor(F.col(order) / F.lit(block_width(n))).cast("long")
    rows = df.withColumn("__v", value.cast("long")).withColumn("__blk", blk)
    sums = rows.groupBy(*by, "__blk").agg(F.sum("__v").alias("__sum"))
    earlier = Window.partitionBy(*by).orderBy("__blk").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.select(*[F.col(c).alias(f"__{c}") for c in by], F.col("__blk").alias("__b"), F.coalesce(F.sum("__sum").over(earlier), F.lit(0)).alias("__start"))
    inside = Window.partitionBy(*by, "__blk").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("__in", F.coalesce(F.sum("__v").over(inside), F.lit(0)))
    on = [rows[c] == starts[f"__{c}"] for c in by] + [rows["__blk"] == starts["__b"]]
    joined = rows.join(starts, on)
    return joined.withColumn(out, F.col("__start") + F.col("__in")).select(*df.columns, out)


def ranked(df: DataFrame, order: list[str], out: str) -> DataFrame:
    """Adds ``out``: 1..n in the given order, whose columns together are unique. Rows are cut into ranges first; each
    range is ranked by itself and shifted by the rows of the ranges before it."""
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    cut = store(df.repartitionByRange(parts, *order).withColumn("__part", F.spark_partition_id()), "ranked")
    sizes = cut.groupBy("__part").count()
    shift = sizes.select(F.col("__part").alias("__p"), F.coalesce(F.sum("count").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__shift"))
    rows = cut.withColumn("__nth", F.row_number().over(Window.partitionBy("__part").orderBy(*order)))
    return rows.join(F.broadcast(shift), rows["__part"] == shift["__p"]).withColumn(out, F.col("__shift") + F.col("__nth")).select(*df.columns, out)


def last_before(probes: DataFrame, points: DataFrame, by: list[str], at: str, take: str, n: int, out: str) -> DataFrame:
    """Adds ``out`` to probes: ``take`` of the point with the greatest ``at`` not above the probe's own, among points
    of the same ``by``; null where there is none. Points' positions are unique in a group."""
    width = F.lit(block_width(n))
    blk = F.floor(F.col(at) / width).cast("long")
    p = points.select(*by, F.col(at).alias("__at"), F.col(take).alias("__take")).withColumn("__blk", F.floor(F.col("__at") / width).cast("long"))
    lasts = p.groupBy(*by, "__blk").agg(F.max_by("__take", "__at").alias("__last"))
    q = probes.withColumn("__blk", blk)
    wanted = q.select(*by, "__blk").distinct()
    marks = lasts.select(*by, "__blk", F.struct("__last").alias("__l"), F.lit(1).alias("__k"))
    asks = wanted.select(*by, "__blk", F.lit(None).cast(marks.schema["__l"].dataType).alias("__l"), F.lit(0).alias("__k"))
    w = Window.partitionBy(*by).orderBy("__blk", "__k").rowsBetween(Window.unboundedPreceding, -1)
    carried = marks.unionByName(asks).withColumn("__carry", F.last("__l", ignorenulls=True).over(w)).where("__k = 0").select(*by, "__blk", F.col("__carry.__last").alias("__carry"))
    names = {c: f"__{c}" for c in by} | {"__blk": "__b"}
    carried = carried.withColumnsRenamed(names)
    cols = probes.columns
    row = F.struct(*cols).alias("__row")
    u = q.select(*by, "__blk", F.col(at).alias("__at"), F.lit(1).alias("__side"), row, F.lit(None).cast(p.schema["__take"].dataType).alias("__take"), F.lit(False).alias("__is"))
    v = p.select(*by, "__blk", "__at", F.lit(0).alias("__side"), F.lit(None).cast(u.schema["__row"].dataType).alias("__row"), "__take", F.lit(True).alias("__is"))
    inside = Window.partitionBy(*by, "__blk").orderBy("__at", "__side").rowsBetween(Window.unboundedPreceding, 0)
    found = F.last(F.when(F.col("__is"), F.struct("__take")), ignorenulls=True).over(inside)
    both = v.unionByName(u).withColumn("__f", found).where(~F.col("__is"))
    on = [both[c] == carried[f"__{c}"] for c in by] + [both["__blk"] == carried["__b"]]
    both = both.join(carried, on, "left")
    return both.select("__row.*", F.when(F.col("__f").isNotNull(), F.col("__f.__take")).otherwise(F.col("__carry")).alias(out))
