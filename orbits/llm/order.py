"""Every row beside the next one in order of an id, without a single task that holds all rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Bytes that one range is meant to hold, and the most ranges: beyond 800 GB ranges grow with the input.
RANGE_BYTES = 12 << 20
MAX_RANGES = 1 << 16
#: Cuts by id for each range, so that ranges can be put together by their bytes.
FINE = 4


def bucket(value: Column, bounds: list) -> Column:
    """How many of the sorted bounds are at most the value, by halving; null values come first."""
    if not bounds:
        return F.lit(0)
    held = F.lit(bounds)
    steps = F.lit([1 << k for k in range(len(bounds).bit_length() - 1, -1, -1)])
    found = F.aggregate(steps, F.lit(0), lambda a, s: F.when(F.get(held, a + s - 1) <= value, a + s).otherwise(a))
    return F.when(value.isNull(), F.lit(0)).otherwise(found)


def _dealt(rows: DataFrame, key: str, tie: str, weight: str) -> tuple[DataFrame, int]:
    """Adds __range, from 0 in order of (key, tie); also the number of ranges.

    Keys are cut finely first; neighbouring cuts are put together up to RANGE_BYTES, and a cut that one key fills alone
    is parted by the hash ``tie``, so that a key of very many rows is no one range."""
    n, size = rows.agg(F.count(F.lit(1)), F.sum(F.octet_length(weight))).first()
    size = size or 0
    least = min(n // 64 + 1, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    fair = max(1, min(max(RANGE_BYTES, size // MAX_RANGES), size // least))
    cuts = max(1, min(FINE * (size // fair + 1), n // 4 + 1))
    probes = [k / cuts for k in range(1, cuts)]
    bounds = sorted(set(rows.agg(F.percentile_approx(key, probes, 10 * cuts + 1000)).first()[0] or [])) if probes else []
    rows = rows.withColumn("__cut", bucket(F.col(key), bounds))
    if bounds:  # a key that is a bound itself, as one of very many rows is, makes a cut of its own, and so does null
        own = F.col(key) == F.get(F.lit(bounds), F.col("__cut") - 1)
        rows = rows.withColumn("__cut", F.when(F.col(key).isNull(), F.lit(0)).when(own, 2 * F.col("__cut")).otherwise(2 * F.col("__cut") + 1))
    lone = (F.min(key).eqNullSafe(F.max(key))) & ((F.count(key) == F.count(F.lit(1))) | (F.count(key) == 0))
    stats = rows.groupBy("__cut").agg(F.sum(F.octet_length(weight)).alias("bytes"), lone.alias("lone")).collect()  # one row a cut
    known = {r["__cut"]: (r["bytes"] or 0, r["lone"]) for r in stats}
    first, parts, at, held = [], [], -1, None
    for k in range(2 * len(bounds) + 2):
        heavy, alone = known.get(k, (0, False))
        if alone and heavy >= 2 * fair:
            first.append(at + 1)
            parts.append(heavy // fair)
            at, held = at + parts[-1], None
        else:
            if held is None or held + heavy > fair:
                at, held = at + 1, 0
            held += heavy
            first.append(at)
            parts.append(1)
    many = F.get(F.lit(parts), F.col("__cut"))
    part = F.least(F.floor((F.col(tie) / F.lit(2.0**64) + 0.5) * many).cast("int"), many - 1)
    return rows.withColumn("__range", F.get(F.lit(first), F.col("__cut")) + part).drop("__cut"), at + 1


def beside_next(rows: DataFrame, key: str, tie: str, weight: str, columns: dict[str, str], prepare: Callable[[DataFrame], DataFrame] = lambda d: d) -> DataFrame:
    """Adds columns of the next row by ascending (key, tie), null keys first; the last row is followed by the first.

    columns: column to take -> its name beside. tie: a 64-bit hash. weight: the column whose bytes fill a range.
    prepare: what is computed on the dealt rows before they are set side by side. Rows are dealt once, a range to a task;
    the first row of a range also closes the range before it, so that ranges don't meet."""
    spark = rows.sparkSession
    rows, ranges = _dealt(rows, key, tie, weight)
    first = F.min(F.struct(F.col(key).isNotNull().alias("has"), key, tie))
    heads = sorted(rows.groupBy("__range").agg(first.alias("f")).select("__range", f"f.{key}", f"f.{tie}").collect(), key=lambda r: r[0])  # one row a range
    follow = [(heads[k - 1][0], r[1], r[2]) for k, r in enumerate(heads)]
    kinds = [rows.schema[c].dataType.simpleString() for c in (key, tie)]
    ends = F.broadcast(spark.createDataFrame(follow, f"__before int, __key {kinds[0]}, __tie {kinds[1]}"))  # MAX_RANGES and a few rows at most
    found = rows.join(ends, rows[key].eqNullSafe(ends["__key"]) & rows[tie].eqNullSafe(ends["__tie"])).dropDuplicates(["__before"])
    closing = found.withColumn("__range", F.col("__before")).drop("__before", "__key", "__tie").withColumn("__closing", F.lit(1))
    dealt = prepare(rows.withColumn("__closing", F.lit(0)).unionByName(closing).repartitionById(ranges, F.col("__range")))
    order = Window.partitionBy("__range").orderBy("__closing", F.col(key).asc_nulls_first(), tie)
    return dealt.withColumns({name: F.lead(c).over(order) for c, name in columns.items()}).where("__closing = 0").drop("__closing", "__range")
