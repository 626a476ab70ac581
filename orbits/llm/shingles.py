"""Near copies by the exact Jaccard similarity of five-word shingles, SimHash links first.

Fingerprints of the same shingles, linked by their balls, name the pairs that are compared first. A fingerprint loses
most pairs near the bound, though, so the links are then completed: two sets that share four fifths of their union
share a shingle among the first fifth of each, in any order that all sets keep. Shingles that many texts hold come
last in that order, and before them those made of common words; equal shingles of such prefixes meet. Stars around a
few pivots of every bucket link what is plainly one group: a bucket's shingle stands earliest in the set that has least of
its own, which is the text that the others were made from, or the nearest to it. All pairs of a bucket that still lie in
different groups are compared at the end, so that no link is lost; one of each pair stands outside the bucket's largest
group. Pairs whose sketches show more differing shingles than the similarity allows are never compared in full.

The order is counted over all texts: every batch of them hands over the shingles and words that recur in it. It
decides how many pairs are compared, never which are found.
"""

from __future__ import annotations

import contextlib
import ctypes
import sys
from collections import Counter
from functools import reduce
from operator import add

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orbits.llm.components import components
from orbits.llm.simhash import links, majority, only_first, run_hashes, split
from orbits.llm.text import digest, row_key
from orbits.storage import Stored, store

cloudpickle.register_pickle_by_value(sys.modules[__name__])

WORDS = 5
#: Least similarity, as a fraction.
NUM, DEN = 4, 5
#: A shingle that so many texts of a batch hold, and a word that stands so often in one, is counted; so many of the most
#: frequent ones are sent to every task (12 bytes each, and some 60 a word).
TEXTS, TIMES = 2, 32
MOST_SHINGLES, MOST_WORDS = 1 << 17, 1 << 15
PIVOTS = 2
#: Longs of a sketch. Its bit k is odd or even as the number of shingles that fall on k; every bit that two sketches differ
#: in takes at least one shingle that only one of the sets has.
SKETCH = [f"q{k}" for k in range(4)]
#: Names of sets that pairs ask for are sent to every task up to so many bytes, at so many each; more are shuffled.
BROADCAST_BYTES, ASKED_WIDTH = 32 << 20, 64


def _release() -> None:
    """Hands memory that a batch no longer needs back to the machine: a worker that waits keeps its peak otherwise."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries lack it
        ctypes.CDLL(None).malloc_trim(0)


def shingles(text: str | bytes | None, words: int = WORDS) -> np.ndarray:
    """Distinct XXH64 of a text's word runs in ascending order, as signed numbers; a text of fewer words is one run."""
    return np.unique(run_hashes(split(text), words).view(np.int64))


def _sets(texts: pd.Series) -> pd.Series:
    out = pd.Series([shingles(t) for t in texts], dtype="object")
    _release()
    return out


def _name(s: np.ndarray) -> int:
    return xxhash.xxh64_intdigest(s.tobytes()) - (1 << 63)


def _sketch(s: np.ndarray) -> list[int]:
    bits = 64 * len(SKETCH)
    odd = np.bincount(s & (bits - 1), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64).tolist()


def _profiles(texts: pd.Series) -> pd.DataFrame:
    """A text's set by name and size, its fingerprint, and, with the batch's first text, what recurs in the batch."""
    out, names, sets, uses = [], set(), [np.empty(0, np.int64)], Counter()
    for t in texts:
        found = split(t)
        h = run_hashes(found, WORDS)
        s = np.unique(h.view(np.int64))
        name = _name(s)
        if name not in names:
            names.add(name)
            sets.append(s)
            uses.update(found)
        out.append((name, majority(h)))
    frame = pd.DataFrame(out, columns=["sid", "fp"])
    values = np.concatenate(sets)
    del sets
    values.sort()
    starts = np.flatnonzero(np.concatenate([[True], values[1:] != values[:-1]])[: len(values)])
    held = np.diff(starts, append=len(values))
    often = held >= TEXTS
    words = [(w, n) for w, n in uses.items() if n >= TIMES]
    none = [[]] * (len(out) - 1)
    for column, first in (("often", values[starts[often]]), ("texts", held[often].astype(np.int32)), ("words", [w for w, _ in words]), ("times", [n for _, n in words])):
        frame[column] = pd.Series([first, *none][: len(out)], dtype="object")
    del uses, values
    _release()
    return frame


def _most(rows: DataFrame, value: str, count: str, most: int) -> list:
    """The most frequent values with their counts over all batches: at most ``most``, whatever the input."""
    both = rows.where(F.size(value) > 0).select(F.explode(F.arrays_zip(value, count)).alias("x")).groupBy(f"x.{value}").agg(F.sum(f"x.{count}").alias("n"))
    return both.orderBy(F.desc("n"), value).limit(most).collect()


def _heads(often: np.ndarray, ranks: np.ndarray, common: dict[bytes, int]):
    def heads(texts: pd.Series) -> pd.DataFrame:
        out = []
        for t in texts:
            found = split(t)
            h = run_hashes(found, WORDS).view(np.int64)
            s, at = np.unique(h, return_index=True)
            n = len(s)
            size = min(WORDS, len(found))
            use = np.concatenate([[0], np.cumsum([common.get(w, 0) for w in found], dtype=np.int64)])
            usual = (use[size:] - use[: len(use) - size])[at] if n else np.empty(0, np.int64)
            late = np.zeros(n, np.int64)
            if len(often) and n:
                spot = np.minimum(np.searchsorted(often, s), len(often) - 1)
                late = np.where(often[spot] == s, ranks[spot], 0)
            out.append((_name(s), n, s[np.lexsort((s, usual, late))][: n - -(-NUM * n // DEN) + 1], *_sketch(s)))
        _release()
        return pd.DataFrame(out, columns=["sid", "n", "prefix", *SKETCH])

    return F.pandas_udf(heads, f"sid long, n int, prefix array<long>, {', '.join(f'{q} long' for q in SKETCH)}")


class _Judge:
    """Compares pairs of sets. Only the sets that some pair asks for are made, each from one text."""

    def __init__(self, docs: DataFrame, own: DataFrame):
        """own: sid, at (the row key of one document with that set)."""
        self.texts, self.own = docs.select(row_key(F.col("doc_id"), digest(F.col("text"))).alias("at"), "text"), own

    def similar(self, pairs: DataFrame) -> DataFrame:
        """The pairs (a, b) whose sets are similar enough."""
        pairs = store(pairs, "pairs")
        asked = store(pairs.select(F.explode(F.array("a", "b")).alias("sid")).distinct().join(self.own, "sid"), "asked")
        n = asked.count()
        wanted = F.broadcast(asked) if n * ASKED_WIDTH <= BROADCAST_BYTES else asked
        made = self.texts.join(wanted, "at").select("sid", F.pandas_udf(_sets, "array<long>")(F.col("text").cast("binary")).alias("s"))
        held = Stored(made.dropDuplicates(["sid"]), "sets")  # after the sets: few coalesced tasks would make them in large batches
        sets = held.df
        both = pairs.join(sets.select(F.col("sid").alias("a"), F.col("s").alias("sa")), "a").join(sets.select(F.col("sid").alias("b"), F.col("s").alias("sb")), "b")
        shared = F.size(F.array_intersect("sa", "sb"))
        found = store(both.where(DEN * shared >= NUM * (F.size("sa") + F.size("sb") - shared)).select("a", "b"), "similar")
        held.drop()
        return found


def _print_pairs(known: DataFrame) -> DataFrame:
    """known: sid, fp, distinct. Pairs (a, b) of sets whose fingerprints are equal or linked, by each print's first set."""
    firsts = known.groupBy("fp").agg(F.min("sid").alias("first"))
    alike = known.join(firsts, "fp").where("sid <> first").select(F.col("first").alias("a"), F.col("sid").alias("b"))
    side = lambda c: firsts.select(F.col("fp").alias(c), F.col("first").alias(f"{c}_sid"))
    near = links(firsts.select("fp")).join(side("a"), "a").join(side("b"), "b").select(F.col("a_sid").alias("a"), F.col("b_sid").alias("b"))
    return alike.unionByName(near)


def _rooted(met: DataFrame, roots: DataFrame) -> DataFrame:
    """met with each set's group so far, in buckets that hold more than one group."""
    named = met.join(roots.withColumnRenamed("a", "sid"), "sid", "left").withColumn("root", F.coalesce("root", "sid"))
    mixed = named.groupBy("shingle").agg(F.min("root").alias("x"), F.max("root").alias("y")).where("x < y").select("shingle")
    return named.join(mixed, "shingle")


def _pairs(left: DataFrame, right: DataFrame, once: Column | None = None) -> DataFrame:
    """Pairs (a, b), a < b, of one bucket and different groups whose sizes, places and sketches leave room for the
    similarity. once: a condition that tells which of a pair's two orders is taken."""
    other = right.select("shingle", *[F.col(c).alias(f"o_{c}") for c in ("sid", "n", "at", "root", *SKETCH)])
    both, room = F.col("n") + F.col("o_n"), F.least(F.col("n") - F.col("at"), F.col("o_n") - F.col("o_at"))
    apart = reduce(add, [F.bit_count(F.col(q).bitwiseXOR(F.col(f"o_{q}"))) for q in SKETCH])
    fits = (F.col("root") != F.col("o_root")) & (room * (NUM + DEN) >= NUM * both) & (DEN * F.least("n", "o_n") >= NUM * F.greatest("n", "o_n"))
    fits = fits & (apart * (NUM + DEN) <= (DEN - NUM) * both)
    if once is not None:
        fits = fits & once
    return left.join(other, "shingle").where(fits).select(F.least("sid", "o_sid").alias("a"), F.greatest("sid", "o_sid").alias("b")).distinct()


def _pivot_pairs(named: DataFrame, turn: int) -> DataFrame:
    """Pairs of every set with its bucket's pivot: where the shingle stands earliest for the set's size, ties by a hash."""
    least = F.min(F.struct((F.col("at") / F.col("n")).alias("place"), F.xxhash64("sid", F.lit(turn)).alias("h"), "sid", "n", "at", "root", *SKETCH))
    pivots = named.groupBy("shingle").agg(least.alias("p")).select("shingle", *[f"p.{c}" for c in ("sid", "n", "at", "root", *SKETCH)])
    return _pairs(named, pivots)


def _group_pairs(named: DataFrame) -> DataFrame:
    """All pairs of a bucket's different groups, each from a set outside the bucket's largest group."""
    most = F.max(F.struct("c", "root"))  # the same at every try: a task that runs again must leave out the same group
    largest = named.groupBy("shingle", "root").agg(F.count(F.lit(1)).alias("c")).groupBy("shingle").agg(most.alias("m")).select("shingle", F.col("m.root").alias("largest"))
    outside = named.join(largest, "shingle").where("root <> largest")
    return _pairs(outside, named, (F.col("o_root") == F.col("largest")) | (F.col("sid") < F.col("o_sid")))


def classes(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, text_key, which tells rows with one id apart, and root, equal for documents that a
    chain of similar ones connects.

    Null, empty and blank texts have no shingles and are alike; a text of fewer than five words is one shingle. Repeated
    rows each keep a row; a null id is an id like any other. Extra columns are ignored; an empty table gives no rows."""
    key = digest(F.col("text")).alias("text_key")
    seen = "sid long, fp long, often array<long>, texts array<int>, words array<binary>, times array<int>"
    rows = store(docs.select("doc_id", key, F.pandas_udf(_profiles, seen)(F.col("text").cast("binary")).alias("p")).select("doc_id", "text_key", "p.*"), "profiles")
    top = _most(rows, "often", "texts", MOST_SHINGLES)
    values = np.array([r[0] for r in top], np.int64)
    order = np.argsort(values)
    common = {bytes(r[0]): int(r[1]).bit_length() for r in _most(rows, "words", "times", MOST_WORDS)}
    heads = _heads(values[order], np.arange(len(top), 0, -1, dtype=np.int64)[order], common)
    at = row_key(F.col("doc_id"), digest(F.col("text"))).alias("at")
    own = store(docs.select(at, heads(F.col("text").cast("binary")).alias("h")).select("at", "h.*").dropDuplicates(["sid"]), "heads")
    judge = _Judge(docs, own.select("sid", "at"))
    spread = own.select("sid", F.posexplode("prefix").alias("at", "shingle"))
    shared = spread.groupBy("shingle").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("shingle")
    met = store(spread.join(shared, "shingle").join(own.select("sid", "n", *SKETCH), "sid"), "met")
    edges = judge.similar(_print_pairs(rows.select("sid", "fp").distinct()))
    roots = store(components(edges), "roots")
    for turn in range(PIVOTS + 1):
        held = Stored(_rooted(met, roots), "named")
        found = _pivot_pairs(held.df, turn) if turn < PIVOTS else _group_pairs(held.df)
        edges = edges.unionByName(judge.similar(found))
        held.drop()
        roots = store(components(edges), "roots")
    named = rows.select("doc_id", "text_key", "sid").join(roots.withColumnRenamed("a", "sid"), "sid", "left")
    return named.select("doc_id", "text_key", F.coalesce("root", "sid").alias("root"))


def keep_first(docs: DataFrame) -> DataFrame:
    """The documents, all columns kept under whatever names, with one document of each group left: the one with the
    smallest id (ties: smallest text key)."""
    return only_first(docs, classes(docs), F.col("root"))
