"""Every operator and stage on tables with clashing column names, no rows, null columns, and very long texts."""

from __future__ import annotations

import hashlib

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from orbits.llm import decontaminate, htmlcrf, licences, linedup, mixing, order, preference, quality, ring, shingles, simhash, winnow

#: Names that operators give to columns of their own, or gave once.
NAMES = (
    "row at key id cell pos nth before low high cut cuts full start size shard slot law cut_key plan_key plan_source text_key text_crc32 grown_shard held_out score predicted passes taken target part parts source_null "
    "root sid fp g k kept group w win win_id n n_hit n_words x hi lo lost marks own other following edited next_text fingerprint component_id digest licence notices known line turns last reply __key __mix __cut __range __id __bad"
).split()
A = "the quick brown fox jumps over the lazy dog while seven wise owls watch from an old oak tree tonight"
ROWS = [(1, A, "a"), (2, A + " again", "a"), (3, None, None), (4, "", "b"), (None, "no id at all\nsecond line here", "b"), (6, "Some other prose, which says a little.", None), (6, "Some other prose, which says a little.", None)]


@pytest.fixture(scope="module")
def clashing(spark):
    rows = spark.createDataFrame(ROWS, "doc_id long, text string, source string")
    return rows.select("doc_id", "text", F.lit("en").alias("lang"), "source", F.length("text").cast("long").alias("n_chars"), *[F.lit(7).alias(c) for c in NAMES])


@pytest.fixture(scope="module")
def tables(spark):
    labels = spark.createDataFrame([(k, k % 2, 0) for k in range(1, 7)] + [(None, None, None)], "doc_id long, quality int, toxic int")
    return labels, spark.createDataFrame([(1, A), (None, None), (2, "")], "item_id long, text string")


def whole(rows):
    return sorted(map(tuple, rows.collect()), key=repr)


def operators(labels, items):
    return {
        "licences": licences.scan,
        "quality": lambda d: quality.classify(d, labels).select("doc_id", "held_out", "score", "predicted"),
        "simhash": lambda d: simhash.classes(d).select("doc_id", "fingerprint", "component_id"),
        "winnow": winnow.fingerprints,
        "ring rows": ring.shard,
        "ring bytes": lambda d: ring.shard(d, law="bytes"),
        "ring key": lambda d: ring.shard(d, law="key"),
        "decontaminate": lambda d: decontaminate.contamination(d, items),
        "lines": linedup.summary,
        "mix": mixing.mix,
        "shingles": shingles.classes,
    }


def test_operators_ignore_other_columns(clashing, tables):
    plain = clashing.select("doc_id", "text", "lang", "source", "n_chars")
    for name, run in operators(*tables).items():
        got = run(clashing)
        assert whole(got) == whole(run(plain)), name
        assert got.count() == len(ROWS), name
        assert run(clashing.limit(0)).count() == 0, name


def test_stages_carry_other_columns(clashing, tables):
    labels, items = tables
    carriers = {
        "good": lambda d: quality.keep_good(d, labels),
        "first": simhash.keep_first,
        "near": shingles.keep_first,
        "clean": lambda d: decontaminate.keep_clean(d, items),
        "mixed": mixing.mixed_documents,
    }
    plain = clashing.select("doc_id", "text", "lang", "source", "n_chars")
    for name, run in carriers.items():
        got = run(clashing)
        assert got.columns == clashing.columns, name
        assert whole(got.select(*plain.columns)) == whole(run(plain)), name
        assert got.select(*NAMES).distinct().collect() in ([], [tuple([7] * len(NAMES))]), name
        assert run(clashing.limit(0)).count() == 0, name
    made = ["size", "text_crc32", "law", "shard", "slot", "grown_shard"]
    got = ring.shard(clashing, carry=True)
    assert whole(got.select("doc_id", *made)) == whole(ring.shard(plain)) and whole(ring.shard(plain, carry=True).select("doc_id", *made)) == whole(ring.shard(plain))
    assert got.select(*[c for c in NAMES if c not in made]).distinct().count() == 1 and sorted(got.columns) == sorted(clashing.columns)
    assert ring.shard(clashing.limit(0), carry=True).count() == 0


def test_pages_and_turns_ignore_other_columns(spark):
    extra = [F.lit(7).alias(c) for c in NAMES if c not in ("turns",)]
    pages = spark.createDataFrame([(1, "u", "<p>Prose that is long enough to be kept here.</p>"), (None, None, None)], "page_id long, url string, html string")
    assert whole(htmlcrf.main_texts(pages.select("*", *extra))) == whole(htmlcrf.main_texts(pages)) and htmlcrf.main_texts(pages.limit(0)).count() == 0
    turns = spark.createDataFrame([(1, 0, "user", "q"), (1, 1, "assistant", "a"), (2, 0, "assistant", "b")], "conv_id long, turn long, role string, text string")
    assert whole(preference.summary(turns.select("*", *extra))) == whole(preference.summary(turns)) and preference.summary(turns.limit(0)).count() == 0


def test_pipeline_without_documents(spark, tmp_path):
    base = "/root/testdata/sf0.001"
    for name in ("documents", "labels", "benchmark"):
        spark.read.parquet(f"{base}/{name}.parquet").limit(0 if name == "documents" else 50).write.parquet(f"{tmp_path}/{name}.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def one_long_text(spark, words):
    long = spark.range(1).select(F.lit(1).cast("long").alias("doc_id"), F.concat(F.repeat(F.lit("ab cd "), words // 2), F.lit(A)).alias("text"), F.lit("a").alias("source"))
    return long.unionByName(spark.createDataFrame([(2, "ab cd " * 30, "a")], "doc_id long, text string, source string"))


def test_winnowing_beyond_two_to_the_22_words(spark):
    words = (1 << 22) + 2_000
    (a, b) = winnow.fingerprints(one_long_text(spark, words)).select("doc_id", "n_chars", "hashes", "positions").orderBy("doc_id").collect()
    assert a["n_chars"] == 3 * words + len(A) and a["positions"] == sorted(set(a["positions"])) and a["positions"][-1] > 1 << 22
    gaps = [y - x for x, y in zip(a["positions"], a["positions"][1:], strict=False)]
    assert max(gaps) <= winnow.WINDOW and set(b["hashes"]) <= set(a["hashes"])


def test_long_texts(spark, tables):
    """A text of 200,000 words beside a short one: what costs the square of a text's words would not end."""
    labels, items = tables
    words = 200_000
    rows = one_long_text(spark, words)
    (found,) = decontaminate.contamination(rows, items).where("doc_id = 1").collect()
    assert (found["n_words"], found["n_hit"], found["contaminated"]) == (words + 20, 20, False)
    assert linedup.summary(rows).where("doc_id = 1").first()["kept_sha256"] == hashlib.sha256(("ab cd " * (words // 2) + A).encode()).hexdigest()
    assert mixing.mix(rows).where("doc_id = 1").first()["size"] == words + 20
    assert ring.shard(rows).count() == simhash.classes(rows).count() == licences.scan(rows).count() == shingles.classes(rows).count() == 2
    assert all(0 <= r["score"] <= 1 for r in quality.classify(rows, labels).collect())


def test_next_rows_where_one_id_holds_most(spark, monkeypatch):
    """Ranges of one id are parted by the tie; every row still has the one that follows it."""
    monkeypatch.setattr(order, "RANGE_BYTES", 400)
    rows = [(None if k % 3 == 0 else 5 if k % 3 == 1 else k, hash((k, "tie")) % (1 << 60) * (-1) ** k, f"text number {k} " * 3) for k in range(600)]
    df = spark.createDataFrame(rows, "doc_id long, tie long, text string")
    got = {(r["doc_id"], r["tie"]): r["after"] for r in order.beside_next(df, "doc_id", "tie", "text", {"text": "after"}).collect()}
    told = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1]))
    assert got == {(r[0], r[1]): told[(k + 1) % len(told)][2] for k, r in enumerate(told)}
    dealt, ranges = order._dealt(df, "doc_id", "tie", "text")
    most = dealt.groupBy("__range").count().agg(F.max("count")).first()[0]
    assert ranges > 20 and most < 100


def test_many_sources_share_as_few_do(spark):
    sizes = spark.createDataFrame([(k == 40, "" if k == 40 else f"s{k:02}", (k * 37) % 101) for k in range(41)], "source_null boolean, source string, source_size long")
    assert whole(mixing.targets_of_many(sizes)) == whole(mixing.targets(sizes))
    assert mixing.targets_of_many(sizes.limit(0)).count() == 0


def test_licences_in_other_type(spark):
    """Typographic quotes, dashes, bullets and hard spaces make no difference."""
    mit = licences.FULL_TEXTS["MIT"]
    fancy = "The MIT License (MIT)\n\n\u00a9 2021 Some One\n\n" + mit.replace('"Software"', "\u201cSoftware\u201d").replace("sublicense", "sub\u2011license").replace(" to deal", "\u00a0to deal")
    rows = [(1, fancy), (2, "\u2022 " + licences.FULL_TEXTS["ISC"].replace('"AS IS"', "\u00abAS IS\u00bb")), (3, mit.replace("Software", "Hardware"))]
    got = licences.scan(spark.createDataFrame(rows, "doc_id long, text string")).orderBy("doc_id").collect()
    assert [r["licence"] for r in got] == ["MIT", "ISC", None]
