"""Near-duplicates by SimHash fingerprints and meet-in-the-middle ball hashing.

Two fingerprints at most 2r bits apart share a value at most r bits from both. So
every distinct fingerprint emits all its variants within r bits, and equal
variants meet in one shuffle. A variant's visitors all lie within r bits of it,
which bounds them by the size of that ball whatever the data hold; linking each
to the least of them keeps every connection without listing pairs.
"""

from __future__ import annotations

import sys
from itertools import combinations

import numpy as np
import pandas as pd
import xxhash
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from orbits.llm.components import components
from orbits.llm.text import digest, pack, row_key
from orbits.storage import store

cloudpickle.register_pickle_by_value(sys.modules[__name__])

WORDS = 3
SEED = 42
BITS = 2
_CHUNK = 1 << 16


def split(text: str | bytes | None) -> list[bytes]:
    """The words of a text or of its UTF-8: A-Z lower-cased, parted by ASCII white space alone."""
    raw = text.encode("utf-8", "surrogatepass") if isinstance(text, str) else text or b""
    return raw.lower().split()  # bytes: lower() and split() know ASCII alone


def run_hashes(found: list[bytes], words: int = WORDS, seed: int = SEED) -> np.ndarray:
    """Unsigned XXH64 of every run of words, repeats included, in order; fewer words are one run, none has none."""
    if not found:
        return np.empty(0, np.uint64)
    size, run = min(words, len(found)), xxhash.xxh64_intdigest
    n = len(found) - size + 1
    parts = zip(*(found[k : n + k] for k in range(size)), strict=True)
    return np.fromiter((run(b" ".join(p), seed) for p in parts), np.uint64, n)


def majority(hashes: np.ndarray) -> int:
    """The bits that over half of the hashes have set, as a signed number; 0 where there is none."""
    total = np.zeros(64, np.int64)
    for at in range(0, len(hashes), _CHUNK):
        total += np.unpackbits(hashes[at : at + _CHUNK].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(total * 2 > len(hashes), bitorder="little").view(np.int64)[0]) if len(hashes) else 0


def simhash(text: str | None, words: int = WORDS, seed: int = SEED) -> int:
    """64 majority bits, as a signed number, over the XXH64 of a text's word shingles; 0 where there is no word."""
    return majority(run_hashes(split(text), words, seed))


def _fingerprints(texts: pd.Series) -> pd.Series:
    return pd.Series([simhash(t) for t in texts], dtype="int64")


def ball(radius: int) -> list[int]:
    """All 64-bit masks with at most ``radius`` bits, as signed numbers."""
    masks = [sum(1 << b for b in c) for n in range(radius + 1) for c in combinations(range(64), n)]
    return [m - (1 << 64) if m >> 63 else m for m in masks]


def links(prints: DataFrame, bits: int = BITS) -> DataFrame:
    """prints: column fp, distinct. Edges (a, b) between fingerprints at most ``bits`` apart that connect all such."""
    masks = F.array(*[F.lit(m).cast("long") for m in ball((bits + 1) // 2)])
    met = prints.select("fp", F.explode(masks).alias("mask")).select("fp", F.col("fp").bitwiseXOR(F.col("mask")).alias("variant"))
    if bits % 2:  # an odd distance meets in no common middle of this radius for all visitors: compare in pairs with the variant itself
        raise ValueError("bits must be even")
    least = F.min("fp").over(Window.partitionBy("variant"))
    return met.select("fp", least.alias("b")).where((F.col("fp") != F.col("b")) & (F.bit_count(F.col("fp").bitwiseXOR(F.col("b"))) <= bits)).select(F.col("fp").alias("a"), "b").distinct()


def classes(docs: DataFrame, bits: int = BITS) -> DataFrame:
    """One row per document: doc_id, fp, fingerprint (16 hex digits), component_id, and print_docs, the number of
    documents with this fingerprint, and text_key, which tells rows with one id apart.

    A null text has no words, like an empty one; a null id takes part in links but is never a component's id unless
    all its members lack one. Repeated rows each keep a row. Extra columns are ignored; an empty table gives no rows."""
    fp = F.pandas_udf(_fingerprints, "long")
    rows = store(docs.select("doc_id", fp("text").alias("fp"), digest(F.col("text")).alias("text_key")), "prints")
    prints = rows.groupBy("fp").agg(F.min("doc_id").alias("first_doc"), F.count(F.lit(1)).alias("print_docs"))
    roots = store(components(links(prints.select("fp"), bits)), "roots")
    known = prints.join(roots.withColumnRenamed("a", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    firsts = known.groupBy("root").agg(F.min("first_doc").alias("component_id"))
    named = known.join(firsts, "root").select("fp", "component_id", "print_docs")
    return rows.join(named, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id", "print_docs", "fp", "text_key")


def keep_first(docs: DataFrame, bits: int = BITS) -> DataFrame:
    """The documents, all columns kept, with one document of each component left: the one with the smallest id
    (ties: smallest text key). Other columns may have any names; repeated rows leave one."""
    held = classes(docs, bits)
    return only_first(docs, held, F.struct("component_id", F.when(F.col("component_id").isNull(), F.col("fp"))))


def only_first(docs: DataFrame, held: DataFrame, group: Column) -> DataFrame:
    """The first document (smallest id, ties: smallest text key, null ids last) of each group of ``held``, which has
    doc_id and text_key of every row. Documents are shuffled once: the join's key is also that of repeated rows."""
    first = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), F.col("doc_id").alias("id"), F.col("text_key").alias("key")))
    kept = held.groupBy(group.alias("g")).agg(first.alias("k")).select(row_key(F.col("k.id"), F.col("k.key")).alias("at")).distinct()
    packed = pack(docs).withColumn("at", row_key(F.col("row.doc_id"), digest(F.col("row.text"))))
    return packed.join(kept, "at", "left_semi").dropDuplicates(["at"]).select("row.*")
