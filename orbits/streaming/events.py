"""Streams of events beside a function: windows, late data, transitions, and answers for arriving queries.

Every stream here can be run over what files hold at the moment and then ends, so
that its result can be compared with the same aggregate of a batch.
"""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from orbits.storage import shared_dir, store


def read(spark: SparkSession, sf_dir: str, files: int = 1) -> DataFrame:
    """The events table as a stream of its files."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).option("pathGlobFilter", "*.parquet").parquet(_folder(spark, path))


def _folder(spark: SparkSession, path: str) -> str:
    """File streams read folders, oldest file first: the table is written as files that follow each other in time."""
    name = f"{shared_dir(spark)}/orbits-stream-{uuid.uuid4().hex}"
    rows = spark.read.parquet(path)
    order = ["ts", "event_id"]
    rows.repartitionByRange(max(1, rows.rdd.getNumPartitions()), *order).sortWithinPartitions(*order).write.parquet(name)
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(name)
    store_of = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    files = sorted((f.getPath() for f in store_of.listStatus(where) if f.getPath().getName().endswith(".parquet")), key=lambda f: f.getName())
    first = int(time.time() - len(files)) * 1000
    for k, f in enumerate(files):
        store_of.setTimes(f, first + 1000 * k, -1)
    return name


def run(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there and returns what it put out, as a table in the shared folder."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/orbits-out-{uuid.uuid4().hex}"
    if mode == "append":
        query = stream.writeStream.format("parquet").option("checkpointLocation", f"{base}-state").option("path", base).trigger(availableNow=True).start()
        query.awaitTermination()
        return spark.read.schema(stream.schema).parquet(base)
    last: list[DataFrame] = []

    def keep(df: DataFrame, _: int) -> None:
        last[:] = [store(df, "batch")]

    query = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{base}-state").trigger(availableNow=True).start()
    query.awaitTermination()
    return last[0] if last else spark.createDataFrame([], stream.schema)


def tumbling(events: DataFrame, width: str = "7 days") -> DataFrame:
    """Events of each type in windows of one width."""
    return events.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "14 days", every: str = "7 days") -> DataFrame:
    return events.groupBy(F.window("ts", width, every).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "2 days") -> DataFrame:
    """A user's runs of events with no longer gap between."""
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def transitions(stream: DataFrame) -> DataFrame:
    """Per user the counts of event types that follow each other, by state kept between micro-batches: (user_id, pair,
    n), a user's totals so far in every micro-batch that has events of it; latest() takes the last. Micro-batches must
    follow each other in time, as read() hands them over; rows within one may come in any order."""

    def learn(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        last, counts = (state.get[0], dict(zip(state.get[1].split("|"), state.get[2], strict=True)) if state.get[1] else {}) if state.exists else ("", {})
        rows = pd.concat([b[["ts", "event_id", "event_type"]] for b in batches])  # a large group comes in several frames, in no order
        for kind in rows.sort_values(["ts", "event_id"])["event_type"]:
            if last:
                counts[f"{last}>{kind}"] = counts.get(f"{last}>{kind}", 0) + 1
            last = kind
        state.update((last, "|".join(counts), list(counts.values())))
        yield pd.DataFrame({"user_id": [key[0]] * len(counts), "pair": list(counts), "n": list(counts.values())})

    return stream.groupBy("user_id").applyInPandasWithState(learn, "user_id long, pair string, n long", "last string, pairs string, counts array<long>", "append", GroupStateTimeout.NoTimeout)


def latest(totals: DataFrame) -> DataFrame:
    """The last totals of what transitions() put out: they only grow."""
    return totals.groupBy("user_id", "pair").agg(F.max("n").alias("n"))


def transitions_batch(events: DataFrame) -> DataFrame:
    from pyspark.sql import Window

    after = F.lead("event_type").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return events.withColumn("next", after).where("next is not null").groupBy("user_id", F.concat("event_type", F.lit(">"), "next").alias("pair")).agg(F.count(F.lit(1)).alias("n"))


def _timed(stream: DataFrame) -> DataFrame:
    """Watermarks need instants: times without a zone are read in the session's."""
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def late(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Windows that a watermark closes; rows later than that are dropped."""
    return tumbling(_timed(stream).withWatermark("ts", delay))


def dedup(stream: DataFrame, delay: str = "30 days") -> DataFrame:
    return _timed(stream).withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def answer_stream(stream: DataFrame, coords: DataFrame) -> DataFrame:
    """Arriving (qid, i, k) with k no more than the tail's end: the coordinates that answer it, joined as they come."""
    own = coords.select("i", "comp", "tail", "entry")
    return stream.join(own, "i")


def pairs_within(stream: DataFrame, gap: str = "1 day") -> DataFrame:
    """Clicks with purchases of the same user at most ``gap`` later."""
    stream = _timed(stream)
    clicks = stream.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("click_ts")).withWatermark("click_ts", gap)
    buys = stream.where("event_type = 'purchase'").select(F.col("user_id").alias("buyer"), F.col("event_id").alias("purchase"), F.col("ts").alias("buy_ts")).withWatermark("buy_ts", gap)
    when = F.expr(f"user_id = buyer AND buy_ts >= click_ts AND buy_ts <= click_ts + INTERVAL {gap}")
    return clicks.join(buys, when).select("user_id", "click", "purchase")


def refresh(stream: DataFrame, rebuild: Callable[[DataFrame], None]) -> None:
    """Hands each micro-batch of changed function rows to a rebuild of what they touch."""
    base = f"{shared_dir(stream.sparkSession)}/orbits-refresh-{uuid.uuid4().hex}"
    stream.writeStream.foreachBatch(lambda df, _: rebuild(df)).option("checkpointLocation", base).trigger(availableNow=True).start().awaitTermination()
