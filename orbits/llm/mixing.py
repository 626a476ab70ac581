"""Mixing sources to target weights by exact budgets.

Every document gets a hash-random key. Within a source, documents stand in key
order, cut into ranges of keys; the words of whole ranges are summed first, the
prefix sums of ranges and those inside a range give each document's own prefix.
A source with a budget above its size repeats whole passes; the last pass stops
at the exact word.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from orbits.llm.text import pack
from orbits.plans import prefix
from orbits.storage import store

WEIGHTS = (3, 1, 2)
SHARE = 1.5
REPEATS = 2.0
#: Documents that one range of keys is meant to hold.
RANGE_ROWS = 256
MAX_BITS = 20
#: So many sources are ordered in one task; more are ordered in ranges.
SOURCES_A_TASK = 1 << 18

WORD = r"[^\x20\x09-\x0D]+"


def targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, repeats: float = REPEATS) -> DataFrame:
    """sizes: one row a source with (source_null, source, source_size). Adds weight, target and budget.

    Sources take their share by weight; those that would pass ``repeats`` times their size stop there, and the level
    at which the others share the rest is found from sources sorted by size over weight."""
    everything = Window.partitionBy()
    by_name = everything.orderBy("source_null", "source")
    weight = F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights))) + 1).cast("int")).cast("double")
    most = F.col("source_size") * F.lit(float(repeats))
    by_fill = everything.orderBy("fill", "source_null", "source")
    lasting = by_fill.rowsBetween(0, Window.unboundedFollowing)
    sized = (
        sizes.withColumn("weight", weight)
        .withColumn("most", most)
        .withColumn("fill", F.col("most") / F.col("weight"))
        .withColumn("whole", F.sum("source_size").over(everything) * F.lit(float(share)))
        .withColumn("stopped", F.coalesce(F.sum("most").over(by_fill.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
        .withColumn("level", (F.col("whole") - F.col("stopped")) / F.sum("weight").over(lasting))
    )
    # past the first source that the level does not fill, levels only fall
    level = F.max(F.when(F.col("level") <= F.col("fill"), F.col("level"))).over(everything)
    target = F.least("most", F.coalesce(level, F.col("fill")) * F.col("weight"))
    return (
        sized.withColumn("target", target)
        .withColumn("budget", F.least(F.round("target").cast("long"), F.floor("most").cast("long")))
        .select("source_null", "source", "source_size", "weight", "target", "budget")
    )


def targets_of_many(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, repeats: float = REPEATS) -> DataFrame:
    """targets() for more sources than one task should order, with whole weights: ranks and prefix sums in ranges."""
    named = prefix.ranked(sizes, ["source_null", "source"], "nth")
    weight = F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.col("nth") - 1, F.lit(len(weights))) + 1).cast("int"))
    named = named.withColumn("weight", weight).withColumn("fill", F.col("source_size") * F.lit(float(repeats)) / F.col("weight"))
    placed = store(prefix.ranked(named, ["fill", "source_null", "source"], "place"), "places")
    n, size, heavy = placed.agg(F.count(F.lit(1)), F.sum("source_size"), F.sum("weight")).first()
    whole = float(size or 0) * share
    passed = prefix.before(prefix.before(placed, [], "place", F.col("source_size"), n, "size_before"), [], "place", F.col("weight"), n, "weight_before")
    level = (F.lit(whole) - F.col("size_before") * F.lit(float(repeats))) / (F.lit(float(heavy or 0)) - F.col("weight_before"))
    found = passed.select(level.alias("level"), "fill").where("level <= fill").agg(F.max("level")).first()[0]
    most = F.col("source_size") * F.lit(float(repeats))
    target = F.least(most, (F.lit(found) if found is not None else F.col("fill")) * F.col("weight"))
    budget = F.least(F.round("target").cast("long"), F.floor(most).cast("long"))
    return placed.withColumn("target", target).select("source_null", "source", "source_size", F.col("weight").cast("double").alias("weight"), "target", budget.alias("budget"))


def random_key(row: str = "") -> Column:
    text = F.coalesce(F.col(f"{row}text"), F.lit(""))
    return F.md5(F.encode(F.concat(F.coalesce(F.col(f"{row}doc_id").cast("string"), F.lit("")), F.lit(" "), F.md5(F.encode(text, "utf-8"))), "utf-8"))


def sized(docs: DataFrame) -> DataFrame:
    """doc_id, source, words and hash-random key of every document."""
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select(
        "doc_id",
        F.col("source").isNull().alias("source_null"),
        F.coalesce("source", F.lit("")).alias("source"),
        F.size(F.regexp_extract_all(text, F.lit(WORD), F.lit(0))).cast("long").alias("size"),
        random_key().alias("key"),
    )


def mix(docs: DataFrame, weights=WEIGHTS, share: float = SHARE, repeats: float = REPEATS, range_rows: int = RANGE_ROWS) -> DataFrame:
    """One row per document: doc_id, source, size, source_size, target, taken.

    taken counts repeats: passes over the whole source times size, plus what the last pass still takes of it. A null
    text has no words and a null source is a source of its own, last in order; ids and texts that repeat are ordered
    by size and are interchangeable. Extra columns are ignored; an empty table gives no rows."""
    rows = store(sized(docs), "mix")
    n = rows.count()
    bits = max(0, min(MAX_BITS, (max(1, n // range_rows)).bit_length()))
    digits = (bits + 3) // 4
    part = F.lit(0) if bits == 0 else F.shiftright(F.conv(F.substring("key", 1, digits), 16, 10).cast("int"), 4 * digits - bits)
    rows = rows.withColumn("part", part)
    keys = ["source_null", "source"]
    parts = store(rows.groupBy(*keys, "part").agg(F.sum("size").alias("part_size")), "parts")
    sizes = parts.groupBy(*keys).agg(F.sum("part_size").alias("source_size"))
    goals = (targets if sizes.count() <= SOURCES_A_TASK else targets_of_many)(sizes, weights, share, repeats)
    before = Window.partitionBy(*keys).orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    starts = parts.select(*keys, "part", F.coalesce(F.sum("part_size").over(before), F.lit(0)).alias("start"))
    order = [F.col("key"), F.col("size"), F.col("doc_id").asc_nulls_first()]
    inside = Window.partitionBy(*keys, "part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    passes = F.when(F.col("source_size") > 0, F.floor(F.col("budget") / F.greatest("source_size", F.lit(1)))).otherwise(0).cast("long")
    rest = F.col("budget") - F.col("passes") * F.col("source_size")
    return (
        rows.withColumn("inside", F.sum("size").over(inside) - F.col("size"))
        .join(starts, [*keys, "part"])
        .join(goals, keys)
        .withColumn("passes", passes)
        .withColumn("taken", F.col("passes") * F.col("size") + F.greatest(F.lit(0), F.least(F.col("size"), rest - F.col("start") - F.col("inside"))))
        .select("doc_id", F.when(~F.col("source_null"), F.col("source")).alias("source"), "size", "source_size", "target", "taken", "passes", F.col("key").alias("mix_key"))
    )


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: the documents with their own columns under whatever names, a row for every time a document is
    taken whole and one, cut after the last word of the budget, where a source's last pass ends inside it.

    Rows that agree in id, text and source count as one document taken as often as all of them together. A column n_chars
    tells the length of what is left of a cut text."""
    taken = mix(docs, **options)
    part = F.col("taken") - F.col("passes") * F.col("size")
    full = F.col("passes") + F.when((part == F.col("size")) & (part > 0), 1).otherwise(0)
    plan = taken.groupBy("mix_key", "source").agg(
        F.sum(full).alias("full"), F.collect_list(F.when((part > 0) & (part < F.col("size")), part)).alias("cuts")  # a source has one cut at most
    )
    plan = plan.select(F.col("mix_key").alias("plan_key"), F.col("source").alias("plan_source"), "full", "cuts").where("full > 0 or size(cuts) > 0")
    copies = F.concat(F.when(F.col("full") > 0, F.transform(F.sequence(F.lit(1), F.greatest("full", F.lit(1))), lambda _: F.lit(None).cast("long"))).otherwise(F.array().cast("array<bigint>")), F.col("cuts"))
    keyed = pack(docs).select("row", random_key("row.").alias("key"), F.col("row.source").alias("source")).dropDuplicates(["key", "source"])
    rows = keyed.join(plan, (F.col("key") == F.col("plan_key")) & F.col("source").eqNullSafe(F.col("plan_source"))).select("row", F.explode(copies).alias("cut"))
    head = F.expr(r"regexp_extract(row.text, concat('^[ \t-\r]*+(?:[^ \t-\r]++[ \t-\r]*+){', cut, '}+'), 0)")
    row = F.col("row").withField("text", F.when(F.col("cut").isNull(), F.col("row.text")).otherwise(F.rtrim(head)))
    if "n_chars" in docs.columns:
        kind = docs.schema["n_chars"].dataType
        row = row.withField("n_chars", F.when(F.col("cut").isNull(), F.col("row.n_chars")).otherwise(F.char_length(F.rtrim(head)).cast(kind)))
    return rows.select(row.alias("row")).select("row.*")


#: DuckDB's form of mix() with its defaults.
SQL = """
WITH d AS (
  SELECT doc_id, source,
         len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS size,
         md5(coalesce(doc_id::VARCHAR, '') || ' ' || md5(coalesce(text, ''))) AS key
  FROM documents
), s AS (
  SELECT source, sum(size)::BIGINT AS source_size,
         [3.0, 1.0, 2.0][((row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 + 1)::INT]::DOUBLE AS weight
  FROM d GROUP BY source
), f AS (
  SELECT *, source_size * 2.0::DOUBLE AS most, source_size * 2.0::DOUBLE / weight AS fill,
         (sum(source_size) OVER ())::DOUBLE * 1.5::DOUBLE AS whole
  FROM s
), l AS (
  SELECT *, (whole - coalesce(sum(most) OVER (ORDER BY fill, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
            / sum(weight) OVER (ORDER BY fill, source IS NULL, source ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level
  FROM f
), t AS (
  SELECT source, source_size, least(most, coalesce(max(level) FILTER (WHERE level <= fill) OVER (), fill) * weight) AS target
  FROM l
), b AS (
  SELECT *, round(target)::BIGINT AS budget,
         CASE WHEN source_size > 0 THEN floor(round(target) / source_size)::BIGINT ELSE 0 END AS passes
  FROM t
), p AS (
  SELECT d.*, (sum(size) OVER (PARTITION BY source ORDER BY key, size, doc_id NULLS FIRST ROWS UNBOUNDED PRECEDING) - size)::BIGINT AS before
  FROM d
)
SELECT doc_id, p.source, size::BIGINT AS size, source_size, target,
       (passes * size + greatest(0, least(size, budget - passes * source_size - before)))::BIGINT AS taken, passes, key AS mix_key
FROM p JOIN b ON p.source IS NOT DISTINCT FROM b.source
"""
