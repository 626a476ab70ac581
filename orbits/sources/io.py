"""Reading and writing functions, batches, indexes and answers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

FUNCTION = "i long, f long, label long"
FORMATS = ("parquet", "csv", "json", "orc")


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_function(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = FUNCTION) -> DataFrame:
    """A function or batch from files, under an explicit schema."""
    if fmt not in FORMATS:
        raise ValueError(f"format must be one of {FORMATS}")
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.format(fmt).load(path)


def write_answers(df: DataFrame, path: str, mode: str = "overwrite", by: list[str] | None = None) -> None:
    """Answers as Parquet; with partition columns, only partitions in the answers are replaced."""
    writer = df.write.mode(mode).option("partitionOverwriteMode", "dynamic")
    (writer.partitionBy(*by) if by else writer).parquet(path)


def save_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A table whose joins on the key need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


class _Stretch(InputPartition):
    def __init__(self, low: int, high: int):
        self.low, self.high = low, high


class _GeneratorReader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.a, self.b = (int(options.get(k, d)) for k, d in (("n", 1000), ("a", 1), ("b", 7)))
        self.parts = int(options.get("partitions", 4))

    def partitions(self):
        width = -(-self.n // self.parts)
        return [_Stretch(k, min(k + width, self.n)) for k in range(0, self.n, width)]

    def read(self, partition):
        for i in range(partition.low + 1, partition.high + 1):
            yield (i, (self.a * i * i + self.b) % self.n + 1, i)


class FunctionGeneratorSource(DataSource):
    """spark.read.format("quadratic_function").option("n", ..): i goes to (a i^2 + b) mod n, from 1."""

    @classmethod
    def name(cls):
        return "quadratic_function"

    def schema(self):
        return FUNCTION

    def reader(self, schema):
        return _GeneratorReader(self.options)


def quadratic(elements: DataFrame, n: int, a: int, b: int) -> DataFrame:
    """The generator's function by columns alone, on elements i with labels; products are reduced first, so that large
    domains don't overflow."""
    i = F.col("i")
    return elements.select("i", (((i % n) * (i % n)) % n * a % n + b).alias("x"), "label").select("i", (F.col("x") % n + 1).alias("f"), "label")
