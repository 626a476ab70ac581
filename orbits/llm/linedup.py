"""Line deduplication with a sharded minimal perfect hash.

All distinct lines are dealt into shards by hash. A shard builds a minimal perfect hash over its line hashes and, by its
slots, compact arrays: a fingerprint, the first document, and the number of documents, which is counted in the arrays
themselves from what batches of documents hand over. Documents then send the hashes of their lines to the shards and
read the arrays there; no line meets another. Two lines of one hash are told apart by their fingerprints.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbits.llm.text import digest
from orbits.storage import store

cloudpickle.register_pickle_by_value(sys.modules[__name__])

LEAST_CHARS = 10
#: Lines that one shard is meant to hold, probes that it is meant to answer, and the most shards.
SHARD_LINES = 100_000
PROBE_ROWS = 100_000
MAX_SHARDS = 1 << 20
#: What a count of four bytes can tell at most.
MOST_COUNT = (1 << 32) - 1
_GAMMA = 2.0
_BLANK = " \t\n\x0b\x0c\r"
_UP = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")


def line_hashes(text: str | None, least: int = LEAST_CHARS) -> tuple[list[str], np.ndarray]:
    """A text's lines, and two signed 64-bit hashes for each line's key; (0, 0) where the key is too short to count."""
    lines = (text or "").split("\n")
    out = np.zeros((len(lines), 2), np.int64)
    for k, line in enumerate(lines):
        key = line.strip(_BLANK)
        if len(key) >= least:
            h = xxhash.xxh3_128_digest(key.encode("utf-8", "surrogatepass").translate(_UP))
            out[k] = np.frombuffer(h, ">i8")
    return lines, out


class PerfectHash:
    """A minimal perfect hash over distinct 64-bit keys: levels of bit arrays, each holding the keys that fall alone
    into a bit; a key's slot is the rank of its bit."""

    def __init__(self, levels: list[np.ndarray]):
        self.levels = levels
        self.starts = np.cumsum([0] + [int(b.sum()) for b in levels])
        self.ranks = [np.cumsum(b, dtype=np.int64) - b for b in levels]

    @staticmethod
    def _spot(keys: np.ndarray, level: int, size: int) -> np.ndarray:
        with np.errstate(over="ignore"):
            x = keys.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15) * np.uint64(level + 1)
            x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
            x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return ((x ^ (x >> np.uint64(31))) % np.uint64(size)).astype(np.int64)

    @classmethod
    def build(cls, keys: np.ndarray) -> PerfectHash:
        levels, left = [], np.unique(keys)
        while len(left):
            size = max(64, int(len(left) * _GAMMA))
            spot = cls._spot(left, len(levels), size)
            alone = np.bincount(spot, minlength=size) == 1
            levels.append(alone)
            left = left[~alone[spot]]
        return cls(levels)

    def slots(self, keys: np.ndarray) -> np.ndarray:
        """Slots of keys it was built over; any slot or -1 for others."""
        out, todo = np.full(len(keys), -1, np.int64), np.arange(len(keys))
        for k, bits in enumerate(self.levels):
            spot = self._spot(keys[todo], k, len(bits))
            hit = bits[spot]
            out[todo[hit]] = self.starts[k] + self.ranks[k][spot[hit]]
            todo = todo[~hit]
        return out

    def dump(self) -> bytes:
        sizes = np.array([len(self.levels), *map(len, self.levels)], np.int64)
        return sizes.tobytes() + b"".join(np.packbits(b).tobytes() for b in self.levels)

    @classmethod
    def load(cls, raw: bytes) -> PerfectHash:
        n = int(np.frombuffer(raw, np.int64, 1)[0])
        sizes, at, levels = np.frombuffer(raw, np.int64, n, 8), 8 * (n + 1), []
        for size in map(int, sizes):
            width = (size + 7) // 8
            levels.append(np.unpackbits(np.frombuffer(raw, np.uint8, width, at), count=size).astype(bool))
            at += width
        return cls(levels)


def _sum_up(hi: np.ndarray, lo: np.ndarray, docs: np.ndarray, first: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, ...]:
    """Equal (hi, lo) brought together: docs summed, the least first, the greatest last; in order of hi."""
    order = np.lexsort((lo, hi))
    hi, lo, docs, first, last = (v[order] for v in (hi, lo, docs, first, last))
    fresh = np.ones(len(hi), bool)
    fresh[1:] = (hi[1:] != hi[:-1]) | (lo[1:] != lo[:-1])
    at = np.flatnonzero(fresh)
    return hi[at], lo[at], np.add.reduceat(docs, at), np.minimum.reduceat(first, at), np.maximum.reduceat(last, at)


def _index(rows: pd.DataFrame) -> pd.DataFrame:
    """One shard's arrays from its lines' (hi, lo, docs, first, last), of which one line may have several rows.

    The hash is built over all lines of the shard; rows add themselves up at their slots. A line that a single document
    holds, whatever its rows, counts one."""
    hi, lo, docs, first, last = (rows[c].to_numpy(np.int64) for c in ("hi", "lo", "docs", "first", "last"))
    table = PerfectHash.build(hi)
    slot = table.slots(hi)
    n = int(table.starts[-1])
    prints = np.zeros(n, np.int64)
    prints[slot] = lo  # of two lines that share a first hash one takes the slot, the other goes to the plain list
    own = prints[slot] == lo
    counts, owner, latest = np.zeros(n, np.int64), np.full(n, np.iinfo(np.int64).max), np.full(n, np.iinfo(np.int64).min)
    np.add.at(counts, slot[own], docs[own])
    np.minimum.at(owner, slot[own], first[own])
    np.maximum.at(latest, slot[own], last[own])
    counts[owner == latest] = 1
    rest = np.zeros((4, 0), np.int64)
    if not own.all():
        h, v, d, f, z = _sum_up(*(x[~own] for x in (hi, lo, docs, first, last)))
        rest = np.stack([h, v, np.where(f == z, 1, d), f])
    blob = [table.dump(), prints.astype(np.uint32).tobytes(), np.minimum(counts, MOST_COUNT).astype(np.uint32).tobytes(), owner.tobytes(), rest.astype(np.int64).tobytes()]
    return pd.DataFrame({"shard": [rows["shard"].iloc[0]], "arrays": [blob]})


class Index:
    def __init__(self, blob: list[bytes]):
        self.table = PerfectHash.load(bytes(blob[0]))
        self.prints, self.counts, self.owner = (np.frombuffer(bytes(b), t) for b, t in zip(blob[1:4], (np.uint32, np.uint32, np.int64), strict=True))
        rest = np.frombuffer(bytes(blob[4]), np.int64).reshape(4, -1)
        self.rest, self.shared = {(int(a), int(b)): (int(c), int(d)) for a, b, c, d in rest.T}, rest[0]

    def probe(self, hi: np.ndarray, lo: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Number of documents (0: none known) and first document of each key."""
        slot = self.table.slots(hi)
        known = slot >= 0
        known[known] = self.prints[slot[known]] == lo[known].astype(np.uint32)
        count, owner = np.zeros(len(hi), np.int64), np.zeros(len(hi), np.int64)
        count[known], owner[known] = self.counts[slot[known]], self.owner[slot[known]]
        for k in np.flatnonzero(np.isin(hi, self.shared)) if self.rest else ():  # lines whose first hash is another's, too
            count[k], owner[k] = self.rest.get((int(hi[k]), int(lo[k])), (count[k], owner[k]))
        return count, owner


def _keys(batches: Iterator[pd.DataFrame], least: int) -> Iterator[pd.DataFrame]:
    """(doc_id, text_key, hi, lo) for every distinct countable line of each document."""
    for batch in batches:
        ids, tags, found = [], [], []
        for doc, tag, text in zip(batch["doc_id"], batch["text_key"], batch["text"], strict=True):
            h = line_hashes(text, least)[1]
            h = np.unique(h[h.any(axis=1)], axis=0)
            ids.append(np.full(len(h), doc, np.int64))
            tags.append(np.full(len(h), tag, np.int64))
            found.append(h)
        if ids:
            all_h = np.concatenate(found)
            yield pd.DataFrame({"doc_id": np.concatenate(ids), "text_key": np.concatenate(tags), "hi": all_h[:, 0], "lo": all_h[:, 1]})


def _handed_over(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """(hi, lo, docs, first, last): a batch's lines, each once, however many documents of the batch hold it."""
    for batch in batches:
        if len(batch):
            hi, lo, doc = (batch[c].to_numpy(np.int64) for c in ("hi", "lo", "doc_id"))
            yield pd.DataFrame(dict(zip(("hi", "lo", "docs", "first", "last"), _sum_up(hi, lo, np.ones(len(hi), np.int64), doc, doc), strict=True)))


def _probe(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Rows in order of shard, each shard's arrays before its probes: the arrays at hand answer what follows."""
    shard, index = None, None
    for batch in batches:
        blobs = batch["arrays"].notna().to_numpy()
        edges = [0, *np.flatnonzero(blobs), len(batch)]
        for at, stop in zip(edges, edges[1:], strict=False):
            if at < stop and blobs[at]:
                shard, index = int(batch["shard"].iloc[at]), Index(batch["arrays"].iloc[at])
                at += 1
            part = batch.iloc[at:stop]
            part = part[part["shard"] == shard] if index is not None else part.iloc[:0]
            if len(part):
                count, owner = index.probe(part["hi"].to_numpy(np.int64), part["lo"].to_numpy(np.int64))
                lose = (count >= 2) & (owner != part["doc_id"].to_numpy(np.int64))
                yield pd.DataFrame({k: part[k].to_numpy(np.int64)[lose] for k in ("doc_id", "text_key", "hi", "lo")})


def dropped_lines(docs: DataFrame, least: int = LEAST_CHARS) -> DataFrame:
    """(doc_id, text_key, hi, lo): hashes of the lines that each document loses."""
    spark = docs.sparkSession
    named = docs.where("doc_id is not null").select("doc_id", digest(F.col("text")).alias("text_key"), "text")
    keys = named.mapInPandas(lambda it: _keys(it, least), "doc_id long, text_key long, hi long, lo long")
    keys = store(keys, "lines")
    parts = store(keys.select("hi", "lo", "doc_id").mapInPandas(_handed_over, "hi long, lo long, docs long, first long, last long"), "handed")
    n = keys.count()
    shards = min(MAX_SHARDS, max(parts.count() // SHARD_LINES, n // PROBE_ROWS) + 1)
    in_shard = F.pmod(F.col("hi"), F.lit(shards)).cast("int").alias("shard")
    arrays = store(parts.withColumn("shard", in_shard).groupBy("shard").applyInPandas(_index, "shard int, arrays array<binary>"), "arrays")
    # a shard with a line of very many documents is answered in several parts, each with its own copy of the arrays
    fair = max(PROBE_ROWS, 2 * n // shards)
    loads = keys.groupBy(in_shard).count().select("shard", (F.floor(F.col("count") / fair) + 1).cast("int").alias("parts"))
    loads = F.broadcast(loads)  # one row a shard
    part = F.pmod(F.xxhash64("doc_id", "text_key"), F.col("parts")).cast("int").alias("part")
    probes = keys.withColumn("shard", in_shard).join(loads, "shard").select(*keys.columns, "shard", part, F.lit(None).cast("array<binary>").alias("arrays"))
    copies = arrays.join(loads, "shard").select(*[F.lit(0).cast("long").alias(c) for c in keys.columns], "shard", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), "arrays")
    width = max(int(spark.conf.get("spark.sql.shuffle.partitions")), min(shards, 1 << 15))
    dealt = probes.unionByName(copies).repartition(width, "shard", "part").sortWithinPartitions("shard", "part", F.col("arrays").isNull())
    return dealt.select("doc_id", "text_key", "hi", "lo", "shard", "arrays").mapInPandas(_probe, "doc_id long, text_key long, hi long, lo long")


def dedup_lines(docs: DataFrame, least: int = LEAST_CHARS) -> DataFrame:
    """One row per document: doc_id, n_lines (before), n_dropped, text (what is left of it).

    A null or empty text is one empty line. A line's key counts if it has at least ``least`` code points; where a key
    stands in several documents, only the one with the smallest id keeps such lines. Rows with one id are one document
    in this; rows without an id share nothing and keep their text. Extra columns are ignored; an empty table gives no
    rows."""
    lost = dropped_lines(docs, least).groupBy("doc_id", "text_key").agg(F.collect_set(F.struct("hi", "lo")).alias("lost"))
    rows = docs.select("doc_id", digest(F.col("text")).alias("text_key"), "text")
    lost = lost.withColumnsRenamed({"doc_id": "lost_id", "text_key": "lost_key"})
    both = rows.join(lost, (rows["doc_id"] == lost["lost_id"]) & (rows["text_key"] == lost["lost_key"]), "left")
    both = both.select("doc_id", "text", F.transform("lost", lambda x: x["hi"]).alias("hi"), F.transform("lost", lambda x: x["lo"]).alias("lo"))

    def cut(texts: pd.Series, highs: pd.Series, lows: pd.Series) -> pd.DataFrame:
        out = []
        for text, hi, lo in zip(texts, highs, lows, strict=True):
            if hi is None or isinstance(hi, float):
                out.append(((text or "").count("\n") + 1, 0, text or ""))
                continue
            gone = set(zip(map(int, hi), map(int, lo), strict=True))
            lines, h = line_hashes(text, least)
            kept = [x for x, k in zip(lines, h.tolist(), strict=True) if tuple(k) not in gone]
            out.append((len(lines), len(lines) - len(kept), "\n".join(kept)))
        return pd.DataFrame(out, columns=["n_lines", "n_dropped", "text"])

    left = F.pandas_udf(cut, "n_lines long, n_dropped long, text string")
    return both.select("doc_id", left("text", "hi", "lo").alias("x")).select("doc_id", "x.n_lines", "x.n_dropped", "x.text")


def summary(docs: DataFrame) -> DataFrame:
    """dedup_lines() with the digest of what is left in place of the text."""
    return dedup_lines(docs).select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


#: DuckDB's form of summary().
SQL = """
WITH d AS (
  SELECT row_number() OVER () AS rid, doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents
), l AS (
  SELECT rid, doc_id, p, ls[p] AS line,
         translate(regexp_replace(ls[p], '^[\\x20\\x09-\\x0D]+|[\\x20\\x09-\\x0D]+$', '', 'g'),
                   'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k
  FROM (SELECT *, unnest(range(1, len(ls) + 1)) AS p FROM d)
), s AS (
  SELECT k, min(doc_id) AS keeper FROM l WHERE length(k) >= 10 AND doc_id IS NOT NULL
  GROUP BY k HAVING count(DISTINCT doc_id) > 1
), m AS (
  SELECT rid, l.doc_id, p, line, coalesce(keeper <> l.doc_id, FALSE) AS gone FROM l LEFT JOIN s ON l.k = s.k
)
SELECT any_value(doc_id) AS doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY p) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM m GROUP BY rid
"""
