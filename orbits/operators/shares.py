"""Label counts of stretches of an array over few labels: differences of counts at block ends.

A stretch is the positions up to its end less those before it. The counts of all labels before a block, and the labels
in it, stand in one row, so that a stretch needs two lookups whatever the number of its labels.
"""

from __future__ import annotations

import sys

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from orbits.plans import prefix
from orbits.storage import Stored, store

cloudpickle.register_pickle_by_value(sys.modules[__name__])

#: Positions of a block, labels that one byte tells apart, and bytes of counts that are shuffled at once.
BLOCK, LABELS, BYTES = 64, 256, 1 << 29


def _cut(last: int, kinds: int, kind: str):
    def cut(rows: pd.DataFrame, base: pd.DataFrame) -> pd.DataFrame:
        if not len(rows):
            return pd.DataFrame({"blk": [], "counts": [], "labels": []})
        pos = rows["pos"].to_numpy()  # the positions of a tile follow each other, but come in any order
        label, first, end = np.empty(len(pos), np.int64), (int(pos.min()) - 1) // BLOCK, int(pos.max())
        label[pos - pos.min()] = rows["label"].to_numpy()
        full = len(label) // BLOCK + 1  # the block after the last whole one, if only to hold what stands before it
        padded = np.zeros(full * BLOCK, np.uint8)
        padded[: len(label)] = label
        at = np.arange(len(label)) // BLOCK * kinds + label
        held = np.bincount(at, minlength=full * kinds).reshape(full, kinds)
        counts = (np.asarray(base["base"].iloc[0], np.int64) + np.cumsum(held, axis=0) - held).astype(kind)
        n = full if len(label) % BLOCK or end == last else full - 1
        return pd.DataFrame({"blk": np.arange(first, first + n), "counts": [c.tobytes() for c in counts[:n]], "labels": [x.tobytes() for x in padded.reshape(full, BLOCK)[:n]]})

    return cut


def blocks(array: DataFrame, n: int, sigma: int) -> DataFrame:
    """(blk, counts, labels) of an array (pos 1..n, label 0..sigma): how often each label stands before the block, and
    the block's labels, as bytes. If the last block is full, an empty one follows."""
    kinds, width = sigma + 1, BLOCK * -(-prefix.block_width(n) // BLOCK)
    rows = array.select("pos", "label", F.floor((F.col("pos") - 1) / width).cast("long").alias("tile"))
    held = rows.groupBy("tile", "label").agg(F.count(F.lit(1)).alias("c"))
    every = array.sparkSession.range(-(-n // width) * kinds).select(F.floor(F.col("id") / kinds).cast("long").alias("tile"), (F.col("id") % kinds).alias("label"))
    earlier = Window.partitionBy("label").orderBy("tile").rowsBetween(Window.unboundedPreceding, -1)
    starts = every.join(held, ["tile", "label"], "left").select("tile", "label", F.coalesce(F.sum("c").over(earlier), F.lit(0)).alias("s"))
    base = store(starts.groupBy("tile").agg(F.transform(F.array_sort(F.collect_list(F.struct("label", "s"))), lambda x: x["s"]).alias("base")), "base")
    cut = _cut(n, kinds, "int32" if n < 1 << 31 else "int64")
    return store(rows.groupBy("tile").cogroup(base.groupBy("tile")).applyInPandas(cut, "blk long, counts binary, labels binary"), "blocks")


def _at(rows: pa.RecordBatch, kinds: int, kind: str) -> np.ndarray:
    """The counts of all labels before each row's place: those before its block and those of its first ``off`` places."""
    k = rows.num_rows
    counts = np.frombuffer(b"".join(rows.column("counts").to_pylist()), kind).reshape(k, kinds)
    labels = np.frombuffer(b"".join(rows.column("labels").to_pylist()), np.uint8).reshape(k, BLOCK)
    met = np.arange(BLOCK) < rows.column("off").to_numpy()[:, None]
    at = (np.arange(k)[:, None] * kinds + labels)[met]
    return counts + np.bincount(at, minlength=k * kinds).reshape(k, kinds).astype(kind)


def _starts(kinds: int, kind: str):
    def starts(batches):
        for rows in batches:
            if rows.num_rows:
                v = _at(rows, kinds, kind)
                yield pa.RecordBatch.from_arrays([*[rows.column(c) for c in ("qid", "hi", "num", "den", "size")], pa.array([x.tobytes() for x in v], pa.binary())], ["qid", "hi", "num", "den", "size", "before"])

    return starts


def _ends(kinds: int, kind: str):
    def ends(batches):
        for rows in batches:
            if rows.num_rows:
                before = np.frombuffer(b"".join(rows.column("before").to_pylist()), kind).reshape(-1, kinds)
                freq = (_at(rows, kinds, kind) - before).astype(np.int64)
                num, den, size = (rows.column(c).to_numpy()[:, None] for c in ("num", "den", "size"))
                row, label = np.nonzero(freq * den > num * size)
                at = pa.array(row)
                yield pa.RecordBatch.from_arrays([rows.column("qid").take(at), pa.array(label.astype(np.int64)), pa.array(freq[row, label]), rows.column("size").take(at)], ["qid", "label", "freq", "size"])

    return ends


def majorities(table: DataFrame, ranges: DataFrame, n: int, sigma: int) -> DataFrame:
    """table: blocks(). ranges: qid, lo, hi, num, den, size, one stretch a query. (qid, label, freq, size) of labels with
    freq / size over num / den. The counts of a slice of the queries at a time are on their way."""
    kinds, kind = sigma + 1, "int32" if n < 1 << 31 else "int64"
    slices, out = max(1, -(-ranges.count() * kinds * np.dtype(kind).itemsize // BYTES)), None
    place = lambda p: ((F.floor(p / BLOCK)).cast("long").alias("blk"), F.pmod(p, F.lit(BLOCK)).cast("int").alias("off"))
    id_type = ranges.schema["qid"].dataType.simpleString()
    for s in range(slices):
        mine = ranges if slices == 1 else ranges.where(F.pmod(F.xxhash64("qid", F.lit(7)), F.lit(slices)) == s)
        knobs = [F.col(c).cast("long").alias(c) for c in ("num", "den", "size")]
        low = mine.select("qid", "hi", *knobs, *place(F.col("lo") - 1)).join(table, "blk").drop("blk")
        begun = low.mapInArrow(_starts(kinds, kind), f"qid {id_type}, hi long, num long, den long, size long, before binary")
        both = begun.select("qid", "num", "den", "size", "before", *place(F.col("hi"))).join(table, "blk").drop("blk")
        found = Stored(both.mapInArrow(_ends(kinds, kind), f"qid {id_type}, label long, freq long, size long"), "shares").df
        out = found if out is None else out.unionByName(found)
    return out


def _hits(kinds: int, kind: str):
    def hits(batches):
        for rows in batches:
            if rows.num_rows:
                label = np.arange(kinds)
                within = (label >= rows.column("l1").to_numpy()[:, None]) & (label <= rows.column("l2").to_numpy()[:, None])
                cnt = (_at(rows, kinds, kind) * within).sum(axis=1, dtype=np.int64) * rows.column("sign").to_numpy()
                yield pa.RecordBatch.from_arrays([rows.column("qid"), pa.array(cnt)], ["qid", "cnt"])

    return hits


def counts(table: DataFrame, ranges: DataFrame, n: int, sigma: int) -> DataFrame:
    """table: blocks(). ranges: qid, lo, hi, l1, l2. (qid, cnt): places of a query's stretches with a label in l1..l2,
    those before the ends less those before the starts."""
    kinds, kind = sigma + 1, "int32" if n < 1 << 31 else "int64"
    ends = F.explode(F.array(F.struct((F.col("lo") - 1).cast("long").alias("p"), F.lit(-1).cast("long").alias("sign")), F.struct(F.col("hi").cast("long").alias("p"), F.lit(1).cast("long").alias("sign"))))
    asked = ranges.where("lo <= hi and l1 <= l2").select("qid", "l1", "l2", ends.alias("e")).select("qid", "l1", "l2", "e.sign", "e.p")
    asked = asked.withColumns({"blk": F.floor(F.col("p") / BLOCK).cast("long"), "off": F.pmod("p", F.lit(BLOCK)).cast("int")}).drop("p")
    id_type = ranges.schema["qid"].dataType.simpleString()
    found = asked.join(table, "blk").drop("blk").mapInArrow(_hits(kinds, kind), f"qid {id_type}, cnt long")
    return found.groupBy("qid").agg(F.sum("cnt").alias("cnt"))
