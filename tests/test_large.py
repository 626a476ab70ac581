"""What keeps the disk and the driver small: each against plain Python, and against the form that grew."""

from __future__ import annotations

import glob
import os
import random
from collections import Counter
from urllib.parse import unquote, urlparse

import pytest
from pyspark.sql import functions as F

from orbits.functions import costs
from orbits.llm import quality
from orbits.operators import arrays, baselines, shares
from orbits.operators.grids import Grid
from orbits.operators.summaries import Count
from orbits.plans import prefix
from orbits.storage import shared_dir, store


def folders(spark, name):
    return set(glob.glob(f"{shared_dir(spark).removeprefix('file://')}/orbits-{name}-*"))


def table(spark, labels):
    return spark.createDataFrame([(p, p, x) for p, x in enumerate(labels, 1)], "pos long, i long, label long")


@pytest.mark.parametrize("n", [1, 63, 128, 300])
def test_majorities_of_one_stretch_open_no_frontier(spark, monkeypatch, n):
    r = random.Random(n)
    labels = [r.choice([0, 1, 1, 2, r.randint(0, 40)]) for _ in range(n)]
    asked = [(q, lo, r.randint(lo - 1, n), *r.choice([(0, 1), (1, 40), (1, 3)])) for q, lo in enumerate(r.randint(1, n) for _ in range(60))] + [(100, 1, n, 1, 10)]
    queries = spark.createDataFrame(asked, "qid long, lo long, hi long, num long, den long")
    monkeypatch.setattr(prefix, "LEAST_BLOCK", 8)
    monkeypatch.setattr(shares, "BYTES", 41 * 4 * 25)  # several slices
    matrix = arrays.Wavelet(table(spark, labels), 40)
    descended = sorted(map(tuple, matrix._descend_majorities(queries).collect()))
    monkeypatch.setattr(arrays.Wavelet, "split", lambda *_: pytest.fail("stretches of labels are opened level by level"))
    want = [(q, x, c, hi - lo + 1) for q, lo, hi, num, den in asked for x, c in Counter(labels[lo - 1 : hi]).items() if c * den > num * (hi - lo + 1)]
    assert sorted(map(tuple, matrix.majorities(queries).collect())) == sorted(want) == descended


def test_majorities_of_several_stretches_beside_one(spark):
    labels = [x * x % 37 for x in range(200)]
    spans = {1: [(1, 50)], 2: [(1, 20), (60, 90), (200, 200)], 3: [(5, 4), (10, 30)]}
    rows = spark.createDataFrame([(q, lo, hi, 1, 12) for q, x in spans.items() for lo, hi in x], "qid long, lo long, hi long, num long, den long")
    want = []
    for q, x in spans.items():
        met = [v for lo, hi in x for v in labels[lo - 1 : hi]]
        want += [(q, v, c, len(met)) for v, c in Counter(met).items() if c * 12 > len(met)]
    assert sorted(map(tuple, arrays.Wavelet(table(spark, labels), 37).majorities(rows).collect())) == sorted(want)


@pytest.mark.parametrize("all_", [4, 0])
def test_long_ties_are_opened_where_they_are_few_in_all(spark, monkeypatch, all_):
    monkeypatch.setattr(arrays, "TIES", 16)
    monkeypatch.setattr(arrays, "OPENED_ALL", all_)
    n = 400
    r = random.Random(3)
    ids = list(range(1, n + 1))
    r.shuffle(ids)
    rows = [(p, i, 1 if p % 9 else 2) for p, i in enumerate(ids, 1)]
    matrix = arrays.Wavelet(spark.createDataFrame(rows, "pos long, i long, label long"), 2)
    asked = [(1, 1, 300, 120), (2, 100, 400, 3), (3, 5, 9, 2), (3, 50, 150, 2)]
    q = spark.createDataFrame(asked, "qid long, lo long, hi long, r long")
    held = {k: [(x, i) for p, i, x in rows for a, lo, hi, _ in asked if a == k and lo <= p <= hi] for k in (1, 2, 3)}
    places = {k: v for k, _, _, v in asked}
    want = [(k, *sorted(held[k])[places[k] - 1][::-1]) for k in held]
    assert sorted(map(tuple, matrix.select_elements(q).collect())) == want
    tops = [(k, nth, i, x) for k in held for nth, (x, i) in enumerate(sorted(held[k], key=lambda v: (-v[0], v[1]))[: places[k]], 1)]
    assert sorted(map(tuple, matrix.top_r(q).collect())) == tops
    assert (matrix._ties is None) == (all_ > 0)


def test_levels_walked_back_go(spark, monkeypatch):
    monkeypatch.setattr(baselines, "SLICE", 20)
    n = 60
    f = {i: i * i % n // 2 + 1 for i in range(1, n + 1)}
    fn = spark.createDataFrame([(i, x, i % 3) for i, x in f.items()], "i long, f long, label long")
    queries = fn.selectExpr("i AS qid", "i", "1 + i % 3 AS k1", "1 + i % 3 + i % 20 AS k2", "1L AS l1", "2L AS l2")
    before = folders(spark, "back") | folders(spark, "met")
    got = {r["qid"]: r["cnt"] for r in baselines.iterate_back(fn, queries, Count()).collect()}
    assert folders(spark, "back") | folders(spark, "met") == before
    for i in f:
        now, met = {i}, set()
        for k in range(1, 1 + i % 3 + i % 20 + 1):
            now = {x for x in f if f[x] in now}
            met |= now if k > i % 3 else set()
        assert got[i] == sum(x % 3 in (1, 2) for x in met)


def test_walked_back_hits_alone_are_kept_and_count_once(spark, monkeypatch):
    kept = []

    class Seen(baselines.Stored):
        def __init__(self, df, name="part", *more):
            super().__init__(df, name, *more)
            if name == "met":
                kept.append(self.df.count())

    monkeypatch.setattr(baselines, "Stored", Seen)
    f = {1: 2, 2: 3, 3: 1, 4: 3, 5: 4, 6: 4, 7: 7, 8: 7}
    fn = spark.createDataFrame([(i, x, i % 4) for i, x in f.items()], "i long, f long, label long")
    asked = [(i, i, 1, 11, 1 + i % 2, 2) for i in f] + [(3, 3, 2, 9, 2, 2), (20, 6, 1, 4, 0, 3), (21, 1, 3, 3, 0, 0)]  # query 3 comes twice, 6 has nothing before it
    want = {}
    for q, i, k1, k2, l1, l2 in asked:
        now, met = {i}, set()
        for k in range(1, k2 + 1):
            now = {x for x in f if f[x] in now}
            met |= now if k >= k1 else set()
        want.setdefault(q, set()).update(x for x in met if l1 <= x % 4 <= l2)
    queries = spark.createDataFrame(asked, "qid long, i long, k1 long, k2 long, l1 long, l2 long")
    got = baselines.iterate_back(fn, queries, Count()).collect()
    assert sorted(map(tuple, got)) == sorted((q, len(want[q])) for q, *_ in asked)
    once = spark.createDataFrame([(i, i, 1, 1, 2, 2) for i in f], queries.schema)
    kept.clear()
    baselines.iterate_back(fn, once, Count()).collect()
    assert sum(kept) == sum(i % 4 == 2 for i in f)


@pytest.mark.parametrize("n", [1, 63, 64, 300])
def test_few_labels_are_counted_without_a_wavelet_matrix(spark, monkeypatch, n):
    r = random.Random(n)
    labels = [r.choice([0, 1, 1, 5, None]) for _ in range(n)]
    asked = [(r.randint(0, 20), lo, r.randint(lo - 1, n), *r.choice([(0, 0), (1, 4), (3, 2), (1, 9), (5, 5), (-2, 7), (0, None)])) for lo in (r.randint(1, n) for _ in range(60))]
    queries = spark.createDataFrame(asked, "qid long, lo long, hi long, l1 long, l2 long")
    monkeypatch.setattr(prefix, "LEAST_BLOCK", 8)
    monkeypatch.setattr(arrays, "Wavelet", lambda *_: pytest.fail("a matrix is made to count few labels"))
    want = Counter()
    for q, lo, hi, l1, l2 in asked:
        want[q] += sum(None not in (x, l2) and l1 <= x <= l2 for x in labels[lo - 1 : hi])
    whole = spark.createDataFrame([(p, p, x) for p, x in enumerate(labels, 1)], "pos long, i long, label long")
    got = {q: c for q, c in arrays.ArrayIndex(whole, 5).count(queries).collect()}
    assert {q: got.get(q, 0) for q in want} == dict(want)


def test_mismatches_read_each_table_once(spark):
    a = store(spark.createDataFrame([(1, None), (1, None), (2, 5), (3, 4)], "qid long, cnt long"), "a")
    b = store(spark.createDataFrame([(None, 1), (5, 2), (5, 2), (7, 9)], "cnt long, qid long"), "b")
    found = costs.mismatches(a, b)
    assert found.collect() == [(4,)] and found.dtypes == [("differing", "bigint")]
    assert costs.mismatches(a, a).collect() == [(0,)] == costs.mismatches(a.limit(0), b.limit(0)).collect()
    assert found._jdf.queryExecution().executedPlan().toString().count("FileScan") == 2


def test_shuffle_files_go_with_the_write(spark):
    root = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    spots = [d.getPath() for d in root.localDirs()]

    def files():
        return {f for d in spots for f in glob.glob(f"{d}/*/shuffle_*")}

    before = files()
    store(spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count(), "swept")
    assert files() <= before


def test_rectangles_come_without_a_chain_of_joins(spark):
    points = spark.createDataFrame([(p, p * 7 % 53, p, p % 5) for p in range(1, 101)], "pos long, value long, i long, label long")
    grid = Grid(points, 52)
    boxes = spark.createDataFrame([(1, 3, 70, 10, 40), (2, 1, 100, 0, 52), (3, 50, 49, 0, 9)], "qid long, p1 long, p2 long, v1 long, v2 long")
    before = folders(spark, "boxes")
    found = grid.ranges(boxes)
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and folders(spark, "boxes") == before
    met = arrays.elements(store(grid.payload, "payload"), found)
    want = [(q, p, p % 5) for q, a, b, c, d in ((1, 3, 70, 10, 40), (2, 1, 100, 0, 52)) for p in range(a, b + 1) if c <= p * 7 % 53 <= d]
    assert sorted(map(tuple, met.collect())) == sorted(want)


def test_numbers_are_packed(spark):
    n = 50_000
    rows = spark.range(n).select("id", (F.col("id") % 3).alias("k"), F.struct((n - F.col("id")).alias("a"), F.lit(None).cast("int").alias("b")).alias("s"), (F.col("id") % 2 == 0).alias("even"), F.array("id").alias("list"), (F.col("id") / 7).alias("x"))
    held = store(rows.coalesce(1), "packed")
    assert sorted(map(tuple, held.collect())) == sorted(map(tuple, rows.collect()))
    plain = store(spark.range(n).coalesce(1), "ids")
    assert sum(os.path.getsize(unquote(urlparse(f).path)) for f in plain.inputFiles()) < n


@pytest.mark.parametrize("rows", [40, 0])
def test_training_rows_come_as_columns(spark, monkeypatch, rows):
    docs = spark.range(rows).selectExpr("id AS doc_id", "repeat(concat('word ', id, ' '), 5) AS text")
    labels = docs.selectExpr("doc_id", "CAST(doc_id % 2 AS INT) AS quality")
    monkeypatch.setattr(type(docs), "collect", lambda *_: pytest.fail("rows of Python numbers"))
    model = quality.learn(docs, labels)
    assert model.weight.shape == (quality.FEATURES,) and model.weight.any() == (rows > 0)
