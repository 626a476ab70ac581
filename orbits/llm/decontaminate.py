"""Benchmark decontamination by a prefix-filtered join on word shingles.

A benchmark item is cut into windows of consecutive words (an item with fewer
words is one window). A window counts as a set of short shingles, all of which a
document must hold, so one of them is a sufficient prefix: the rarest over all
documents. Documents join on those prefix shingles alone. A candidate must leave
room for the window before and after the shared shingle, and then equal it word
by word.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orbits.llm.text import NO_WORD, digest, lower_ascii, pack, row_key, settled, tokens
from orbits.storage import store

WINDOW = 13
SHINGLE = 5
#: Share of a document's words that must be hit, as 1 over this.
ONE_IN = 20
#: A side of so many bytes at most is sent to every executor; a larger one is shuffled. Rows are of fixed width: a size
#: and a hash, or those with a window's name, length and place.
BROADCAST_BYTES = 32 << 20
WANTED_WIDTH, PREFIX_WIDTH = 32, 160


def words(text: Column) -> Column:
    return tokens(lower_ascii(text), NO_WORD)


def _small(df: DataFrame, rows: int, width: int) -> DataFrame:
    return F.broadcast(df) if rows * width <= BROADCAST_BYTES else df


def windows(items: DataFrame, width: int = WINDOW) -> DataFrame:
    """(item, win): every window of every item, win as an array of words."""
    cut = items.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("item"), words(F.col("text")).alias("w")).where(F.size("w") > 0)
    spans = F.when(F.size("w") <= width, F.array("w")).otherwise(
        F.transform(F.sequence(F.lit(1), F.greatest(F.size("w") - width + 1, F.lit(1))), lambda i: F.slice("w", i, width))
    )
    return cut.select("item", F.explode_outer(spans).alias("win")).distinct()


def _hashed(win: Column) -> Column:
    return F.transform(win, lambda w: F.xxhash64(w))


def _shingles(column: str, size: int) -> Column:
    """Hashes of the runs of ``size`` entries of an array column of word hashes, by position. The column must stand in a
    row of its own: it is read for every position."""
    w = F.col(column)
    return F.transform(F.slice(w, 1, F.greatest(F.size(w) - size + 1, F.lit(0))), lambda x, i: F.xxhash64(x, *[F.get(w, i + k) for k in range(1, size)]))


def _document_shingles(docs: DataFrame, sizes: list[int]) -> DataFrame:
    """(doc_id, text_key, n_words, size, at, shingle) for every run of words of the sizes asked for."""
    split = docs.select("doc_id", digest(F.col("text")).alias("text_key"), _hashed(words(F.col("text"))).alias("w"))
    split = split.select("doc_id", settled(F.col("text_key")).alias("text_key"), settled(F.size("w").cast("long")).alias("n_words"), "w")
    if len(sizes) == 1:
        runs = split.select("doc_id", "text_key", "n_words", F.lit(sizes[0]).alias("size"), _shingles("w", sizes[0]).alias("s"))
    else:
        every = F.explode(F.array(*[F.struct(F.lit(size).alias("size"), _shingles("w", size).alias("s")) for size in sizes]))
        runs = split.select("doc_id", "text_key", "n_words", every.alias("r")).select("doc_id", "text_key", "n_words", F.col("r.size").alias("size"), F.col("r.s").alias("s"))
    return runs.select("doc_id", "text_key", "n_words", "size", F.posexplode("s").alias("at", "shingle"))


def matches(docs: DataFrame, items: DataFrame, width: int = WINDOW) -> tuple[DataFrame, DataFrame]:
    """Occurrences (doc_id, text_key, win_id, start, n) of windows in documents, and (win_id, item) of windows.

    One pass over the documents finds the runs of words that windows hold; their counts make the order by rarity, and
    those that are some window's prefix the candidates. Words are compared where candidates stand, with nothing but
    candidates carried to them."""
    spark = docs.sparkSession
    all_windows = store(windows(items, width).withColumn("win_id", F.sha2(F.array_join("win", " "), 256)), "windows")
    distinct = all_windows.select("win_id", "win").distinct().withColumn("n", F.size("win")).withColumn("size", F.least("n", F.lit(SHINGLE)))
    sizes = sorted(r[0] for r in distinct.select("size").distinct().collect())  # at most SHINGLE values
    if not sizes:
        empty = spark.createDataFrame([], f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, text_key long, win_id string, start int, n int")
        return empty, all_windows.select("win_id", "item")
    parts = None
    for size in sizes:
        own = distinct.where(F.col("size") == size).select("win_id", "n", "size", _hashed(F.col("win")).alias("w"))
        own = own.select("win_id", "n", "size", _shingles("w", size).alias("s")).select("win_id", "n", "size", F.posexplode("s").alias("offset", "shingle"))
        parts = own if parts is None else parts.unionByName(own)
    parts = store(parts, "shingles")
    wanted = parts.select("size", "shingle").distinct()
    hits = store(_document_shingles(docs, sizes).join(_small(wanted, wanted.count(), WANTED_WIDTH), ["size", "shingle"]), "hits")
    counts = hits.groupBy("size", "shingle").agg(F.count(F.lit(1)).alias("seen"))
    ranked = parts.join(counts, ["size", "shingle"], "left")
    # a window with a shingle that no document holds occurs nowhere
    rarest = ranked.groupBy("win_id", "n", "size").agg(F.min(F.struct(F.coalesce("seen", F.lit(0)).alias("seen"), "shingle", "offset")).alias("r"))
    prefix = store(rarest.where("r.seen > 0").select("win_id", "n", "size", "r.shingle", "r.offset"), "prefix")
    start = F.col("at") - F.col("offset")
    fits = (start >= 0) & (start + F.col("n") <= F.col("n_words"))
    candidates = hits.join(_small(prefix, prefix.count(), PREFIX_WIDTH), ["size", "shingle"]).where(fits)
    places = candidates.select("doc_id", "text_key", "win_id", start.alias("start")).join(distinct.select("win_id", "win", "n"), "win_id")
    places = places.groupBy(F.col("doc_id").alias("at_id"), F.col("text_key").alias("at_key")).agg(F.collect_set(F.struct("start", "n", "win_id", "win")).alias("x"))
    places = store(places.withColumn("at", row_key(F.col("at_id"), F.col("at_key"))), "places")
    split = docs.select("doc_id", digest(F.col("text")).alias("text_key"), words(F.col("text")).alias("w")).withColumn("at", row_key(F.col("doc_id"), F.col("text_key")))
    held = split.join(places, "at").select("doc_id", "text_key", F.filter("x", lambda x: F.slice(F.col("w"), x["start"] + 1, x["n"]) == x["win"]).alias("x"))
    found = held.select("doc_id", "text_key", F.explode("x").alias("x")).select("doc_id", "text_key", "x.win_id", "x.start", "x.n")
    return store(found, "matches"), all_windows.select("win_id", "item")


def contamination(docs: DataFrame, items: DataFrame, width: int = WINDOW, one_in: int = ONE_IN) -> DataFrame:
    """One row per document: doc_id, n_words, n_hit, n_items, items_sha256, contaminated, and text_key, which tells
    rows with one id apart.

    A null text has no words and is clean; items without words have no windows; an item without an id counts under
    the empty id. Repeated rows each keep a row. Extra columns are ignored; empty tables give clean documents or no
    rows."""
    found, in_items = matches(docs, items, width)
    start, end = (lambda x: x["start"]), (lambda x: x["start"] + x["n"])
    none = F.struct(F.lit(0).alias("end"), F.lit(0).cast("long").alias("hit"))
    covered = F.aggregate(
        F.array_sort(F.collect_set(F.struct("start", "n"))),
        none,
        lambda a, x: F.struct(
            F.greatest(a["end"], end(x)).alias("end"),
            (a["hit"] + F.greatest(F.lit(0), end(x) - F.greatest(a["end"], start(x)))).alias("hit"),
        ),
        lambda a: a["hit"],
    )
    key = ["doc_id", "text_key"]
    hit = found.groupBy(*key).agg(covered.alias("n_hit"))
    named = found.select(*key, "win_id").distinct().join(in_items, "win_id").select(*key, "item").distinct()
    listed = named.groupBy(*key).agg(F.count(F.lit(1)).alias("n_items"), F.array_join(F.array_sort(F.collect_list("item")), ",").alias("items"))
    hit = hit.withColumnsRenamed({"doc_id": "hit_id", "text_key": "hit_key"})
    listed = listed.withColumnsRenamed({"doc_id": "list_id", "text_key": "list_key"})
    both = hit.join(listed, hit["hit_id"].eqNullSafe(listed["list_id"]) & (hit["hit_key"] == listed["list_key"]))
    rows = docs.select("doc_id", digest(F.col("text")).alias("text_key"), F.size(words(F.col("text"))).cast("long").alias("n_words"))
    out = rows.join(both, rows["doc_id"].eqNullSafe(both["hit_id"]) & (rows["text_key"] == both["hit_key"]), "left")
    n_hit = F.coalesce("n_hit", F.lit(0)).cast("long")
    return out.select(
        rows["doc_id"],
        "n_words",
        n_hit.alias("n_hit"),
        F.coalesce("n_items", F.lit(0)).cast("long").alias("n_items"),
        F.sha2(F.coalesce("items", F.lit("")), 256).alias("items_sha256"),
        ((n_hit > 0) & (n_hit * one_in >= F.col("n_words"))).alias("contaminated"),
        rows["text_key"],
    )


def keep_clean(docs: DataFrame, items: DataFrame) -> DataFrame:
    """The documents, all columns kept under whatever names, without the contaminated ones; repeated rows stay or go
    together."""
    bad = contamination(docs, items).where("contaminated").select(row_key(F.col("doc_id"), F.col("text_key")).alias("at")).distinct()
    packed = pack(docs).withColumn("at", row_key(F.col("row.doc_id"), digest(F.col("row.text"))))
    return packed.join(bad, "at", "left_anti").select("row.*")


#: DuckDB's form of contamination() with its defaults, comparing every window as a whole.
SQL = """
WITH d AS (
  SELECT row_number() OVER () AS rid, doc_id,
         regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                            '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w
  FROM documents
), i AS (
  SELECT coalesce(item_id::VARCHAR, '') AS item,
         regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                            '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w
  FROM benchmark
), win AS (
  SELECT DISTINCT item, least(len(w), 13) AS n, array_to_string(w[p : p + 12], ' ') AS s
  FROM (SELECT item, w, unnest(range(1, greatest(len(w) - 12, 1) + 1)) AS p FROM i WHERE len(w) > 0)
), sizes AS (SELECT DISTINCT n FROM win), content AS (SELECT DISTINCT n, s FROM win), spans AS (
  SELECT rid, w, n, unnest(range(1, len(w) - n + 2)) AS p FROM d, sizes WHERE len(w) >= n
), found AS (
  SELECT rid, p, c.n, c.s FROM spans x JOIN content c ON c.n = x.n AND c.s = array_to_string(x.w[x.p : x.p + x.n - 1], ' ')
), hits AS (
  SELECT rid, count(DISTINCT q) AS n_hit FROM (SELECT rid, unnest(range(p, p + n)) AS q FROM found) GROUP BY rid
), named AS (
  SELECT rid, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items
  FROM (SELECT DISTINCT rid, item FROM found JOIN win USING (n, s)) GROUP BY rid
)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(items, '')) AS items_sha256,
       coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN hits USING (rid) LEFT JOIN named USING (rid)
"""
