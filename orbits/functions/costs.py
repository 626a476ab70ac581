"""Cost and accuracy measures: analytic bounds, entropies, and what a run is seen to use."""

from __future__ import annotations

import math
import sys

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

cloudpickle.register_pickle_by_value(sys.modules[__name__])


def lg(x: float) -> float:
    return math.log2(max(x, 1))


def lglg(n: float) -> float:
    return max(1.0, lg(max(2.0, lg(n))))


def log2_factorial(n: int) -> float:
    """Bits that tell apart the permutations of n elements."""
    return math.lgamma(n + 1) / math.log(2)


def ackermann_row(i: int, m: int, cap: int) -> int:
    """A(i, m) by rows (A(0, m) = 2m), no further than cap."""
    if i == 0:
        return min(cap, 2 * m)
    if m == 0:
        return 0
    if m == 1:
        return 2
    out = 2
    for _ in range(m - 1):
        out = ackermann_row(i - 1, out, cap)
        if out >= cap:
            return cap
    return out


def inverse_ackermann(m: int, n: int) -> int:
    """The least row i >= 1 whose value at 4 ceil(m / n) is above lg n."""
    need = lg(n)
    i = 1
    while ackermann_row(i, 4 * -(-m // n), 1 << 20) <= need:
        i += 1
    return i


def inverse_ackermanns(rows: DataFrame) -> DataFrame:
    """rows: n, m. Adds alpha."""

    def alphas(m: pd.Series, n: pd.Series) -> pd.Series:
        return pd.Series([inverse_ackermann(a, b) for a, b in zip(m.tolist(), n.tolist(), strict=True)], dtype="int32")

    return rows.select("n", "m", F.pandas_udf(alphas, "int")("m", "n").alias("alpha"))


# Leading terms of published bounds. n elements, s labels, H label entropy, t sampling step, R rank bound,
# m >= n, e a positive constant, w = lg n. A bound holds up to lower-order terms (bits) or constant factors (time).
SPACE = {
    "permutation": lambda n, s, H, t, R, m, e: log2_factorial(n),
    "permutation_sampled": lambda n, s, H, t, R, m, e: log2_factorial(n) + n / t * lg(n),
    "power": lambda n, s, H, t, R, m, e: n * lg(n) * (1 + 1 / t),
    "tree_select": lambda n, s, H, t, R, m, e: n * H,
    "array_min": lambda n, s, H, t, R, m, e: 2 * n,
    "array_top_r": lambda n, s, H, t, R, m, e: n * lg(R),
    "array_majority": lambda n, s, H, t, R, m, e: (1 + e) * n * H,
    "array_count": lambda n, s, H, t, R, m, e: n * lg(s),
    "grid_top_r": lambda n, s, H, t, R, m, e: n * lg(n),
    "grid_count": lambda n, s, H, t, R, m, e: n * lg(n) ** 2 / lglg(n),
    "positive_min": lambda n, s, H, t, R, m, e: n * lg(n) + n * H,
    "positive_count": lambda n, s, H, t, R, m, e: n * lg(n) + n * H,
    "positive_select": lambda n, s, H, t, R, m, e: n * lg(n) + 2 * n * H,
    "positive_min_unlabelled": lambda n, s, H, t, R, m, e: n * lg(n),
    "positive_count_unlabelled": lambda n, s, H, t, R, m, e: n * lg(n),
    "positive_select_unlabelled": lambda n, s, H, t, R, m, e: 2 * n * lg(n),
    "negative_point_min": lambda n, s, H, t, R, m, e: n * lg(n) * (1 + 1 / t),
    "negative_point_two_permutations": lambda n, s, H, t, R, m, e: 2 * n * lg(n),
    "negative_point_top_r": lambda n, s, H, t, R, m, e: n * lg(n) * (1 + 1 / t) + n * lg(R),
    "negative_point_majority": lambda n, s, H, t, R, m, e: n * lg(n) + (1 + e) * n * H,
    "negative_point_count": lambda n, s, H, t, R, m, e: n * lg(n) * (1 + 1 / t) + n * H,
    "negative_point_count_unlabelled": lambda n, s, H, t, R, m, e: n * lg(n),
    "negative_min": lambda n, s, H, t, R, m, e: n * lg(n),
    "negative_count": lambda n, s, H, t, R, m, e: n * lg(n) ** 2 / lglg(n),
    "negative_report_fast": lambda n, s, H, t, R, m, e: n * lg(n) ** (2 + e),
    "meeting": lambda n, s, H, t, R, m, e: n * lg(n),
    "labelled_ancestor": lambda n, s, H, t, R, m, e: n * H + n * (1 + lg(s) / lglg(n)),
    "labelled_successor": lambda n, s, H, t, R, m, e: n * lg(n) + 2 * n * H,
    "labelled_predecessor": lambda n, s, H, t, R, m, e: n * lg(n),
}
TIME = {
    "permutation": lambda n, s, t, R, r, tau, m, e: lg(n) / lglg(n),
    "permutation_sampled": lambda n, s, t, R, r, tau, m, e: t,
    "power": lambda n, s, t, R, r, tau, m, e: t,
    "tree_select": lambda n, s, t, R, r, tau, m, e: lg(s) / lglg(s),
    "array_min": lambda n, s, t, R, r, tau, m, e: 1,
    "array_top_r": lambda n, s, t, R, r, tau, m, e: r,
    "array_majority": lambda n, s, t, R, r, tau, m, e: 1 / tau,
    "array_count": lambda n, s, t, R, r, tau, m, e: 1 + lg(s) / lglg(n),
    "grid_top_r": lambda n, s, t, R, r, tau, m, e: (r + lg(n)) * lg(n) ** e,
    "grid_count": lambda n, s, t, R, r, tau, m, e: (lg(n) / lglg(n)) ** 2,
    "positive_min": lambda n, s, t, R, r, tau, m, e: lg(n) / lglg(n),
    "positive_count": lambda n, s, t, R, r, tau, m, e: lg(n) / lglg(n),
    "positive_select": lambda n, s, t, R, r, tau, m, e: lg(n) / lglg(n),
    "positive_min_unlabelled": lambda n, s, t, R, r, tau, m, e: t + inverse_ackermann(m, n),
    "positive_count_unlabelled": lambda n, s, t, R, r, tau, m, e: lg(n) / lglg(n),
    "positive_select_unlabelled": lambda n, s, t, R, r, tau, m, e: lg(n) / lglg(n),
    "negative_point_min": lambda n, s, t, R, r, tau, m, e: t,
    "negative_point_two_permutations": lambda n, s, t, R, r, tau, m, e: lg(n) / lglg(n),
    "negative_point_top_r": lambda n, s, t, R, r, tau, m, e: t * r,
    "negative_point_majority": lambda n, s, t, R, r, tau, m, e: 1 / tau + lg(n) / lglg(n),
    "negative_point_count": lambda n, s, t, R, r, tau, m, e: t + lg(s) / lglg(n),
    "negative_point_count_unlabelled": lambda n, s, t, R, r, tau, m, e: lg(n) / lglg(n),
    "negative_min": lambda n, s, t, R, r, tau, m, e: lg(n) ** (1 + e),
    "negative_count": lambda n, s, t, R, r, tau, m, e: (lg(n) / lglg(n)) ** 2,
    "negative_report_fast": lambda n, s, t, R, r, tau, m, e: r + lglg(n),
    "meeting": lambda n, s, t, R, r, tau, m, e: lg(n) / lglg(n),
    "labelled_ancestor": lambda n, s, t, R, r, tau, m, e: 1 + lg(s) / lglg(n),
    # the mapping of an element to its node is part of a query
    "labelled_successor": lambda n, s, t, R, r, tau, m, e: 1 + lg(s) / lglg(n) + lg(n) / lglg(n),
    "labelled_predecessor": lambda n, s, t, R, r, tau, m, e: lg(n) ** (1 + e),
}


def check_step(t: float, n: int) -> None:
    if not 1 <= t <= math.ceil(lg(max(2, n))):
        raise ValueError("the sampling step lies in 1..ceil(lg n)")


def space_bits(result: str, n: int, sigma: int, *, entropy: float | None = None, t: float = 1, R: int | None = None, m: int | None = None, eps: float = 0.1) -> float:
    """Leading term of a result's space in bits."""
    check_step(t, n)
    return SPACE[result](n, sigma, lg(sigma) if entropy is None else entropy, t, R or n, m or n, eps)


def time_bound(result: str, n: int, sigma: int, *, t: float = 1, R: int | None = None, r: int = 1, tau: float = 0.5, m: int | None = None, eps: float = 0.1) -> float:
    """Leading term of a result's query time in steps of a machine with words of lg n bits."""
    check_step(t, n)
    return TIME[result](n, sigma, t, R or n, r, tau, m or n, eps)


def bounds_table(spark, n: int, sigma: int, entropy: float) -> DataFrame:
    """(result, bits, steps) of every bound."""
    rows = [(k, float(space_bits(k, n, sigma, entropy=entropy)), float(time_bound(k, n, sigma))) for k in SPACE]
    return spark.createDataFrame(rows, "result string, bits double, steps double")


def label_entropy(fn: DataFrame) -> DataFrame:
    """One row (n, labels, entropy): the entropy of the labels' frequencies, in bits."""
    counts = fn.groupBy("label").agg(F.count(F.lit(1)).alias("k"))
    total = counts.agg(F.sum("k").alias("n"), F.count(F.lit(1)).alias("labels"), F.sum(F.col("k") * F.log2("k")).alias("s"))
    return total.select("n", "labels", F.round(F.log2("n") - F.col("s") / F.col("n"), 6).alias("entropy"))


def added_nodes(coords: DataFrame) -> DataFrame:
    """One row (n, leaves, copies, unrolled): nodes that the cut tree and the unrolled tree add; unrolled is at most
    2 n + 1."""
    one = coords.agg(F.count(F.lit(1)).alias("n"), F.count_if(F.expr("depth = 0")).alias("leaves"), F.count_if(F.expr("on_cycle and pos < c - 1")).alias("copies"))
    return one.withColumn("unrolled", F.col("n") + F.col("copies") + 1)


def unrolled_label_bits(fn: DataFrame, coords: DataFrame) -> DataFrame:
    """One row (bits, most): n' H' of the labels with the copies' labels, against 2 n H."""
    copies = coords.where("on_cycle and pos < c - 1").select("label")
    both = fn.select("label").unionByName(copies)
    a = label_entropy(both).select(F.col("n").alias("n2"), F.col("entropy").alias("h2"))
    b = label_entropy(fn)
    return a.join(b).select(F.round(F.col("n2") * F.col("h2"), 3).alias("bits"), F.round(2 * F.col("n") * F.col("entropy"), 3).alias("most"))


def pieces(ranges: DataFrame) -> DataFrame:
    """(pieces, queries): in how many pieces queries fall. ranges: qid, piece."""
    return ranges.select("qid", "piece").distinct().groupBy("qid").count().groupBy(F.col("count").alias("pieces")).agg(F.count(F.lit(1)).alias("queries"))


def mismatches(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row (differing): rows of either table that the other lacks, repeats counted."""
    # each table is read once: a row differs as often as it stands more often in one of them
    both = a.withColumn("__n", F.lit(1)).unionByName(b.select(*a.columns).withColumn("__n", F.lit(-1)))
    return both.groupBy(*a.columns).agg(F.abs(F.sum("__n")).alias("__n")).agg(F.coalesce(F.sum("__n"), F.lit(0)).cast("long").alias("differing"))


def cover_bounds(clusters: DataFrame, most: int) -> DataFrame:
    """One row (clusters, largest, n, most_clusters): against 2 most - 1 elements each, and some multiple of n / most."""
    sizes = clusters.groupBy("cluster").agg(F.count(F.lit(1)).alias("k"))
    return sizes.agg(F.count(F.lit(1)).alias("clusters"), F.max("k").alias("largest"), F.sum("k").alias("n")).withColumn("most_clusters", F.ceil(4 * F.col("n") / F.lit(most)) + 1)


def observed(df: DataFrame, path: str) -> dict:
    """Writes a table and returns its rows and the bytes of its files, by an observation and Hadoop's file system."""
    seen = Observation()
    df.observe(seen, F.count(F.lit(1)).alias("rows")).write.mode("overwrite").parquet(path)
    spark = df.sparkSession
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    size = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(where).getLength()
    return {"rows": seen.get["rows"], "bytes": size}
