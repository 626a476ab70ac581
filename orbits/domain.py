"""Function tables: (i, f, label), one row per element of 1..n."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orbits.plans import prefix


def from_values(spark: SparkSession, values: list[int], labels: list[int] | None = None) -> DataFrame:
    """A function given by its values at 1, 2, ..; without labels every element is its own label."""
    rows = [(k, v, labels[k - 1] if labels else k) for k, v in enumerate(values, 1)]
    return spark.createDataFrame(rows, "i long, f long, label long")


def with_identity_labels(fn: DataFrame) -> DataFrame:
    return fn.withColumn("label", F.col("i"))


def validate_function(fn: DataFrame) -> DataFrame:
    """One row of counts: rows, null_i, null_f, repeated_i, outside (values that are no element). A function has zeros
    but for rows."""
    counts = fn.agg(
        F.count(F.lit(1)).alias("rows"),
        F.count_if(F.col("i").isNull()).alias("null_i"),
        F.count_if(F.col("f").isNull()).alias("null_f"),
        (F.count("i") - F.count_distinct("i")).alias("repeated_i"),
    )
    stray = fn.where("f is not null").select("f").join(fn.select(F.col("i").alias("f")), "f", "left_anti").agg(F.count(F.lit(1)).alias("outside"))
    return counts.join(stray)  # one row beside one row


def check_function(fn: DataFrame) -> int:
    """The domain's size; raises where the table is no function."""
    row = validate_function(fn).first()
    bad = {k: row[k] for k in ("null_i", "null_f", "repeated_i", "outside") if row[k]}
    if bad:
        raise ValueError(f"not a function on its domain: {bad}")
    return row["rows"]


def densify(df: DataFrame, key: list[str], out: str = "i") -> DataFrame:
    """Adds 1..n in order of a unique key of any columns."""
    return prefix.ranked(df, key, out)


def encode_labels(df: DataFrame, value: str) -> tuple[DataFrame, DataFrame]:
    """(rows with label, dictionary): the dense rank of a column's values, as labels 1..sigma; null has none."""
    values = prefix.ranked(df.where(F.col(value).isNotNull()).select(value).distinct(), [value], "label")
    return df.join(values, value, "left"), values
