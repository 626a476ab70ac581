"""The indexed methods against plain stepping in Python, on worked examples and random functions."""

from __future__ import annotations

import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from orbits import domain
from orbits.functions import costs
from orbits.operators import baselines, layout, perm, tree
from orbits.operators.extraction import clusters, extract
from orbits.operators.summaries import Count, Elements, Majority, Max, Min, Report, Select, Size, TopR
from orbits.plans import prefix
from orbits.plans.api import FunctionIndex
from orbits.sources.workloads import WORKED_7, WORKED_24


@pytest.fixture(scope="module", autouse=True)
def short_blocks():
    """Blocks of a few positions, so that small inputs cross them."""
    held, prefix.LEAST_BLOCK = prefix.LEAST_BLOCK, 8
    yield
    prefix.LEAST_BLOCK = held


def forward(f, i, k1, k2):
    out, x = [], i
    for k in range(k2 + 1):
        if k >= k1 and x not in out:
            out.append(x)
        x = f[x]
    return out


def backward(f, i, k1, k2):
    now, out = {i}, set()
    for k in range(1, k2 + 1):
        now = {x for x in f if f[x] in now}
        if k >= k1:
            out |= now
    return out


def shapes():
    r = random.Random(5)
    n = 23
    yield "random", {i: r.randint(1, n) for i in range(1, n + 1)}
    yield "random2", {i: r.randint(1, n) for i in range(1, n + 1)}
    p = list(range(1, n + 1))
    r.shuffle(p)
    yield "mixed", {**{i: i % 7 + 1 for i in range(1, 8)}, **{i: r.randint(1, i - 1) for i in range(8, 26)}, 26: 27, 27: 26, 28: 26, 29: 29, 30: 29, 31: 30}


@pytest.fixture(scope="module")
def case(spark):
    """Cycles of 7, 2 and 1 with tails on them."""
    return indexed(spark, "mixed")


def indexed(spark, shape):
    f = dict(shapes())[shape]
    r = random.Random(9)
    label = {i: r.randint(1, 6) for i in f}
    fn = spark.createDataFrame([(i, f[i], label[i]) for i in f], "i long, f long, label long")
    return f, label, FunctionIndex.build(spark, fn)


def positive_batch(spark, f):
    r = random.Random(3)
    rows = []
    for i in f:
        k1 = r.randint(0, 12)
        l1 = r.randint(1, 6)
        rows.append((i, i, k1, k1 + r.randint(0, 15), l1, min(6, l1 + r.randint(0, 3)), r.randint(1, 6), *r.choice([(0, 1), (1, 4), (1, 2)])))
    return spark.createDataFrame(rows, "qid long, i long, k1 long, k2 long, l1 long, l2 long, r long, num long, den long")


def expect(summary, paths, label, rows):
    out = []
    for q in rows:
        p = sorted(paths[q.qid], key=lambda x: (label[x], x))
        down = sorted(p, key=lambda x: (-label[x], x))
        if isinstance(summary, Min):
            out.append((q.qid, *((p[0], label[p[0]]) if p else (None, None))))
        elif isinstance(summary, Max):
            out.append((q.qid, *((down[0], label[down[0]]) if p else (None, None))))
        elif isinstance(summary, Select):
            out.append((q.qid, *((p[q.r - 1], label[p[q.r - 1]]) if q.r <= len(p) else (None, None))))
        elif isinstance(summary, TopR):
            out += [(q.qid, k, x, label[x]) for k, x in enumerate(down[: q.r], 1)]
        elif isinstance(summary, Majority):
            out += [(q.qid, a, k, len(p)) for a, k in Counter(label[x] for x in p).items() if k * q.den > q.num * len(p)]
        elif isinstance(summary, Count):
            out.append((q.qid, sum(q.l1 <= label[x] <= q.l2 for x in p)))
        elif isinstance(summary, Report):
            out += [(q.qid, x, label[x]) for x in p if q.l1 <= label[x] <= q.l2]
        elif isinstance(summary, Elements):
            out += [(q.qid, x, label[x]) for x in p]
        elif isinstance(summary, Size):
            out.append((q.qid, len(p)))
    return sorted(out, key=repr)


def got(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


ALL = [Min(), Max(), Select("r"), TopR("r"), Majority(), Count(), Report(), Elements(), Size()]


@pytest.mark.parametrize("summary", ALL, ids=lambda s: type(s).__name__)
def test_positive(case, spark, summary):
    f, label, idx = case
    batch = positive_batch(spark, f)
    rows = batch.collect()
    paths = {q.qid: forward(f, q.i, q.k1, q.k2) for q in rows}
    want = expect(summary, paths, label, rows)
    assert got(idx.positive(batch, summary, "walk")) == want
    assert got(idx.positive(batch, summary, "unrolled")) == want
    if isinstance(summary, (Count, TopR)):
        assert got(idx.positive(batch, summary, "pieces")) == want
    if isinstance(summary, Min):
        assert got(idx.positive(batch, summary, "pieces2")) == want
    if isinstance(summary, Count):
        assert got(idx.positive(batch, summary, "extraction")) == want
    if isinstance(summary, (Min, Max)):
        assert got(idx.positive(batch, summary, "jump")) == want
        assert got(idx.positive(batch, summary, "iterate")) == want


@pytest.mark.parametrize("summary", ALL, ids=lambda s: type(s).__name__)
def test_negative_point(case, spark, summary):
    f, label, idx = case
    batch = positive_batch(spark, f).withColumn("k", F.col("k2") - F.col("k1") + 1)
    rows = batch.collect()
    paths = {q.qid: backward(f, q.i, q.k, q.k) for q in rows}
    want = expect(summary, paths, label, rows)
    assert got(idx.negative_point(batch, summary)) == want
    if isinstance(summary, Min):
        assert got(idx.negative_point(batch, summary, "sampled")) == want
        assert got(idx.negative_point(batch, summary, "hashed")) == want


@pytest.mark.parametrize("summary", ALL, ids=lambda s: type(s).__name__)
def test_negative(case, spark, summary):
    f, label, idx = case
    batch = positive_batch(spark, f).withColumns({"k2": F.col("k2") - F.col("k1") + 1 + F.col("k1") % 4, "k1": 1 + F.col("k1") % 4})
    rows = batch.collect()
    paths = {q.qid: backward(f, q.i, q.k1, q.k2) for q in rows}
    want = expect(summary, paths, label, rows)
    assert got(idx.negative(batch, summary)) == want
    if isinstance(summary, Count):
        assert got(idx.negative(batch, summary, "iterate")) == want


def test_random_function(spark):
    f, label, idx = indexed(spark, "random")
    batch = positive_batch(spark, f).withColumn("k", F.col("k1") + 1)
    rows = batch.collect()
    for run, paths in (
        (idx.positive(batch, Select("r"), "walk"), {q.qid: forward(f, q.i, q.k1, q.k2) for q in rows}),
        (idx.negative_point(batch, Select("r")), {q.qid: backward(f, q.i, q.k, q.k) for q in rows}),
        (idx.negative(batch.withColumn("k1", F.col("k")).withColumn("k2", F.col("k2") + 1), Select("r")), {q.qid: backward(f, q.i, q.k1 + 1, q.k2 + 1) for q in rows}),
    ):
        assert got(run) == expect(Select("r"), paths, label, rows)


def test_windows_about_the_cycle(spark):
    """Widths of c-2..c+1 from cycle elements, and long exact powers."""
    f = dict(shapes())["mixed"]
    fn = spark.createDataFrame([(i, f[i], i) for i in f], "i long, f long, label long")
    idx = FunctionIndex.build(spark, fn)
    rows = [(k1 * 100 + w * 10 + i, i, k1, k1 + w) for i in range(1, 8) for k1 in (1, 3, 6, 9) for w in (5, 6, 7, 8)]
    batch = spark.createDataFrame(rows, "qid long, i long, k1 long, k2 long")
    want = sorted((q, len(backward(f, i, a, b))) for q, i, a, b in rows)
    assert got(idx.negative(batch, Size())) == sorted(want, key=repr)
    points = spark.createDataFrame([(k * 100 + i, i, k) for i in range(1, 8) for k in (7, 8, 14, 22, 40)], "qid long, i long, k long")
    want = sorted(((k * 100 + i, len(backward(f, i, k, k))) for i in range(1, 8) for k in (7, 8, 14, 22, 40)), key=repr)
    assert got(idx.negative_point(points, Size())) == want


def test_navigation(case, spark):
    f, label, idx = case
    ids = list(f)
    pairs = [(a * 1000 + b, a, b) for a in ids[::2] for b in ids[::3]]
    frame = spark.createDataFrame(pairs, "qid long, i long, i2 long")
    horizon = 3 * len(ids)

    def walk(i):
        out = [i]
        for _ in range(horizon):
            out.append(f[out[-1]])
        return out

    want, times = [], []
    for q, a, b in pairs:
        wa, wb = walk(a), walk(b)
        first = lambda w: {x: w.index(x) for x in set(w)}
        fa, fb = first(wa), first(wb)
        met = [(x, fa[x], fb[x]) for x in fa if x in fb]
        want += [(q, *m) for m in met if not any(o[1] <= m[1] and o[2] <= m[2] and o != m for o in met)]
        times.append((q, next((k for k in range(horizon) if wa[k] == wb[k]), None)))
    assert got(idx.meeting(frame)) == sorted(want, key=repr)
    assert got(idx.same_time(frame)) == sorted(times, key=repr)
    r = random.Random(4)
    asked = [(i, i, (a := r.randint(1, 6)), min(6, a + r.randint(0, 1)), r.randint(1, 5)) for i in ids]
    frame = spark.createDataFrame(asked, "qid long, i long, l1 long, l2 long, m long")
    hit = lambda w, a, b: [(x, k) for k, x in enumerate(w) if a <= label[x] <= b]
    want = sorted(((q, *(h[0] if (h := hit(walk(i), a, b)) else (None, None))) for q, i, a, b, m in asked), key=repr)
    assert got(idx.next_labelled(frame)) == want
    assert got(idx.successors.by_masks(idx.jumps, frame, idx.sigma)) == want
    want = sorted(((q, *(h[m - 1] if len(h := hit(walk(i), a, b)) >= m else (None, None))) for q, i, a, b, m in asked), key=repr)
    assert got(idx.nth_labelled(frame)) == want
    single = frame.select("qid", "i", F.col("l1").alias("a"), "m")
    want = sorted(((q, *(h[m - 1] if len(h := hit(walk(i), a, a)) >= m else (None, None))) for q, i, a, b, m in asked), key=repr)
    assert got(idx.nth_labelled(single)) == want
    walks = {j: walk(j) for j in ids}
    want = []
    for q, i, a, b, _ in asked:
        cand = [(walks[j].index(i), j) for j in ids if a <= label[j] <= b and i in walks[j]]
        want.append((q, *(reversed(min(cand)) if cand else (None, None))))
    assert got(idx.prev_labelled(frame)) == sorted(want, key=repr)


def test_coordinates(case):
    f, _, idx = case
    rows = {r["i"]: r for r in idx.coords.collect()}
    n = len(rows)
    assert sorted(r["pre"] for r in rows.values()) == list(range(1, n + 1))
    assert sorted(r["lvl_pos"] for r in rows.values()) == list(range(1, n + 1))
    for i, r in rows.items():
        w = forward(f, i, 0, n)
        assert r["entry"] == next(x for x in w if rows[x]["on_cycle"]) and w.index(r["entry"]) == r["tail"]
        if r["on_cycle"]:
            assert rows[f[i]]["pos"] == (r["pos"] + 1) % r["c"] and r["comp"] == min(x for x in f if rows[x]["on_cycle"] and rows[x]["comp"] == r["comp"])
        if r["depth"]:
            up = rows[f[i]]
            assert up["depth"] == r["depth"] - 1 and up["pre"] < r["pre"] <= r["pre_end"] <= up["pre_end"]
    slots = idx.coords.select("depth", "c", "height", layout.level_slot(F.col("depth"), F.col("c"), F.col("height")).alias("s")).withColumn("back", layout.slot_level(F.col("s"), F.col("c"), F.col("height")))
    assert slots.where("back <> depth").count() == 0


def test_peeling_changes_nothing(case):
    _, _, idx = case
    again = layout.coordinates(idx.coords.select("i", "f", "label"), peel_rounds=4)
    assert got(again) == got(idx.coords)


def test_worked_examples(spark):
    idx = FunctionIndex.build(spark, domain.from_values(spark, WORKED_24))
    rows = {r["i"]: r for r in idx.coords.collect()}
    assert {r["comp"]: r["c"] for r in rows.values()} == {1: 4, 6: 2, 8: 1}
    assert max(r["tail"] for r in rows.values()) == 3 and {i for i, r in rows.items() if r["tail"] == 3} == {10, 14, 16, 17}
    batch = spark.createDataFrame([(4, 4, 1, 3), (15, 15, 1, 4)], "qid long, i long, k1 long, k2 long")
    assert got(idx.positive(batch, Elements(), "walk").select("qid", "elem")) == sorted([(4, 11), (4, 23), (4, 1), (15, 9), (15, 1), (15, 5), (15, 3)], key=repr)
    points = spark.createDataFrame([(1, 1, 2), (9, 9, 2), (23, 23, 2)], "qid long, i long, k long")
    want = [(1, x) for x in (3, 11, 15, 19, 20, 22)] + [(9, 14), (9, 16)] + [(23, x) for x in (4, 5, 18)]
    assert got(idx.negative_point(points, Elements()).select("qid", "elem")) == sorted(want, key=repr)
    # residue groups do not depend on where the cycle is cut
    groups = {}
    for i, r in rows.items():
        groups.setdefault((r["comp"], r["depth"] % r["c"]), set()).add(i)
    assert {frozenset(g) for g in groups.values()} == {frozenset(g) for g in ({5, 18, 4, 16, 14}, {1, 7, 12, 13, 10, 17}, {23, 9, 2}, {3, 11, 22, 15, 20, 19}, {6}, {24, 21}, {8})}
    ring = perm.cycles.decompose(domain.from_values(spark, WORKED_7)).collect()
    cycles = {}
    for r in ring:
        cycles.setdefault(r["comp"], set()).add(r["i"])
    assert sorted(map(sorted, cycles.values())) == [[1, 2, 3, 6], [4, 7], [5]]


def test_tree_operations(case, spark):
    f, label, idx = case
    rows = {r["i"]: r for r in idx.coords.collect()}
    up = lambda i: f[i] if rows[i]["depth"] else None

    def line(i):
        out = []
        while i is not None:
            out.append(i)
            i = up(i)
        return out

    pairs = [(a * 1000 + b, a, b) for a in rows for b in list(rows)[::4]]
    frame = spark.createDataFrame(pairs, "qid long, u long, v long")
    want = [(q, next((x for x in line(a) if x in line(b)), None)) for q, a, b in pairs]
    assert got(tree.lca(idx.walk_array, frame)) == sorted(want, key=repr)
    from orbits.operators import arrays

    spans = tree.between(idx.walk_array, frame)
    seen = {}
    for q, x, _ in arrays.elements(idx.walk_array.index.array, spans).collect():
        seen.setdefault(q, []).append(x)
    for q, a, b in pairs:
        la, lb = line(a), line(b)
        m = next((x for x in la if x in lb), None)
        path = la[: la.index(m) + 1] + lb[: lb.index(m)] if m else []
        assert sorted(seen.get(q, [])) == sorted(path)
    asked = spark.createDataFrame([(i * 100 + d, i, d) for i in rows for d in (0, 1, 3, 6)], "qid long, i long, d long")
    want = [(i * 100 + d, i, d, line(i)[d] if d < len(line(i)) else None) for i in rows for d in (0, 1, 3, 6)]
    assert got(tree.level_ancestor(idx.coords, asked)) == sorted(want, key=repr)
    shut = {r["i"]: (r["open"], r["close"]) for r in tree.close(idx.coords, idx.coords.select("i")).collect()}
    opens = spark.createDataFrame([(o,) for o, _ in shut.values()], "at long")
    found = {r["at"]: r["found"] for r in tree.forward(idx.coords, opens, -1).collect()}
    assert all(found[o] == c for o, c in shut.values())
    forest = {r["i"]: r["parent"] for r in extract(idx.coords, 2, 4).collect()}
    assert forest == {i: next((x for x in line(i)[1:] if 2 <= label[x] <= 4), None) for i in rows if 2 <= label[i] <= 4}
    cover = clusters(idx.coords, 4)
    row = costs.cover_bounds(cover, 4).first()
    assert row["n"] == len(rows) and row["largest"] <= 8


def test_dominance(spark):
    from orbits.operators.grids import dominance_sum

    r = random.Random(8)
    points = [(r.randint(0, 30), r.randint(0, 20), r.randint(1, 5)) for _ in range(60)]
    probes = [(k, r.randint(0, 32), r.randint(0, 21)) for k in range(25)]
    got_ = dominance_sum(spark.createDataFrame(points, "x long, y long, w long"), spark.createDataFrame(probes, "qid long, x long, y long"), F.col("w"))
    assert got(got_) == sorted(((q, sum(w for a, b, w in points if a <= x and b <= y)) for q, x, y in probes), key=repr)


def test_permutation_inverse(spark):
    r = random.Random(2)
    p = list(range(1, 41))
    r.shuffle(p)
    pi = domain.from_values(spark, p)
    inv = {v: k for k, v in enumerate(p, 1)}
    probes = pi.select(F.col("i").alias("x"))
    assert {q["x"]: q["inv"] for q in perm.inverse(pi, probes).collect()} == inv
    for t in (1, 3, 5):
        rows = perm.inverse_sampled(pi, perm.shortcuts(pi, t), probes, t).collect()
        assert {q["x"]: q["inv"] for q in rows} == inv and all(q["steps"] <= t for q in rows)


def test_rejects_bad_input(spark, case):
    _, _, idx = case
    with pytest.raises(ValueError):
        domain.check_function(spark.createDataFrame([(1, 2, 1)], "i long, f long, label long"))
    with pytest.raises(ValueError):
        idx.positive(spark.createDataFrame([(1, 1, 3, 2)], "qid long, i long, k1 long, k2 long"), Min())
    with pytest.raises(ValueError):
        idx.negative_point(spark.createDataFrame([(1, 1, 0)], "qid long, i long, k long"), Min())
    with pytest.raises(ValueError):
        costs.space_bits("power", 100, 5, t=50)


def test_bounds():
    assert costs.inverse_ackermann(10**6, 10**6) <= 4 and costs.log2_factorial(4) == pytest.approx(4.585, abs=1e-3)
    assert costs.space_bits("power", 1024, 4, t=2) == 1024 * 10 * 1.5
    assert set(costs.SPACE) == set(costs.TIME)


def test_baseline_listing(case, spark):
    f, label, idx = case
    batch = positive_batch(spark, f)
    rows = batch.collect()
    paths = {q.qid: forward(f, q.i, q.k1, q.k2) for q in rows}
    assert got(baselines.power_then_aggregate(idx.coords, batch, Count())) == expect(Count(), paths, label, rows)
