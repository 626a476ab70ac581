"""The operators against brute force in Python, on small tables with odd rows."""

from __future__ import annotations

import hashlib
import re
import time
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from orbits.llm import decontaminate, htmlcrf, licences, linedup, mixing, preference, quality, ring, simhash, winnow
from orbits.llm.components import components

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
A = "the quick brown fox jumps over the lazy dog while seven wise owls watch from an old oak tree tonight"
B = "completely other words stand here in a row so that nothing of the first text is found in them at all"


def docs(spark, rows):
    return spark.createDataFrame([(i, t, "en", s, len(t or "")) for i, t, s in rows], DOCS)


ODD = [
    (1, A, "s1"),
    (2, A, "s1"),
    (3, A.replace("tonight", "today"), None),
    (4, B, "s2"),
    (5, "", "s2"),
    (6, None, "s1"),
    (7, "   \n\t ", None),
    (None, B, "s3"),
    (9, "One Line Of Length\nAnother line there\n\nshort", "s3"),
    (10, "  one line of length \nsomething else here", "s3"),
    (10, "one line of LENGTH", "s2"),
    (10, "one line of LENGTH", "s2"),
    (12, "é" * 40 + " ÉTÉ été " + "x" * 50, "é"),
    (13, "word " * 3000, "s1"),
]


@pytest.fixture(scope="module")
def odd(spark):
    return docs(spark, ODD)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def low(t):
    return re.sub("[A-Z]", lambda m: m[0].lower(), t or "")


# ---- SimHash


def brute_print(t):
    w = words(low(t))
    if not w:
        return 0
    k = min(3, len(w))
    h = [xxhash.xxh64_intdigest(" ".join(w[i : i + k]).encode(), 42) for i in range(len(w) - k + 1)]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_classes(rows):
    prints = [brute_print(t) for _, t, _ in rows]
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            if (prints[a] ^ prints[b]).bit_count() <= 2:
                root[find(a)] = find(b)
    ids = defaultdict(list)
    for k, r in enumerate(rows):
        ids[find(k)].append(r[0])
    least = lambda k: min((x for x in ids[find(k)] if x is not None), default=None)
    return sorted(((r[0], f"{prints[k]:016x}", least(k)) for k, r in enumerate(rows)), key=repr)


def test_simhash_classes(spark, odd, none):
    got = simhash.classes(odd).select("doc_id", "fingerprint", "component_id").collect()
    assert sorted(map(tuple, got), key=repr) == brute_classes(ODD)
    assert simhash.classes(none).count() == 0


def test_simhash_links_planted_distances(spark):
    r = np.random.default_rng(1)
    base = [int(x) for x in r.integers(-(1 << 62), 1 << 62, 40)]
    flip = lambda x, *b: int(np.int64(x) ^ np.bitwise_xor.reduce([np.int64(1) << np.int64(k) for k in b]))
    prints = base + [flip(x, 3) for x in base[:10]] + [flip(x, 60, 11) for x in base[10:20]] + [flip(x, 1, 2, 5) for x in base[20:30]]
    df = spark.createDataFrame([(p,) for p in prints], "fp long").distinct()
    near = {(min(a, b), max(a, b)) for a in prints for b in prints if a != b and ((a ^ b) & (1 << 64) - 1).bit_count() <= 2}
    edges = {(min(r.a, r.b), max(r.a, r.b)) for r in simhash.links(df).collect()}
    assert edges == near and len(near) == 20


def test_components_of_a_chain(spark):
    edges = [(k, k + 1) for k in range(1, 60)] + [(100, 101), (101, 100), (7, 7)]
    got = {r["a"]: r["root"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {k: 1 for k in range(1, 61)} | {100: 100, 101: 100}


def test_keep_first(spark, odd):
    kept = sorted((r["doc_id"] for r in simhash.keep_first(odd).collect()), key=str)
    want = sorted({r[2] for r in brute_classes(ODD)}, key=str)
    assert kept == want and simhash.keep_first(odd).columns == odd.columns


# ---- sharding


def brute_ring(cells, n, shards):
    even, odd = divmod(n, shards)
    room = [even + (s < odd) for s in range(shards)]
    nodes = ring.nodes(shards)
    out = Counter()
    for cell in sorted(cells):
        start = next((k for k, (c, _) in enumerate(nodes) if c >= cell), 0)
        for _ in range(cells[cell]):
            k = start
            while not room[nodes[k % len(nodes)][1]]:
                k += 1
            s = nodes[k % len(nodes)][1]
            room[s] -= 1
            out[cell, s] += 1
    return out


def test_ring_rows(spark, odd, none):
    rows = ring.shard(odd).collect()
    counts = Counter(r["shard"] for r in rows)
    assert len(rows) == len(ODD) and max(counts.values()) - min(counts.get(s, 0) for s in range(8)) <= 1
    for s in counts:
        assert sorted(r["slot"] for r in rows if r["shard"] == s) == list(range(counts[s]))
    want = sorted(((r[0], len((r[1] or "").encode()) + 1, zlib.crc32((r[1] or "").encode())) for r in ODD), key=repr)
    assert sorted(((r["doc_id"], r["size"], r["text_crc32"]) for r in rows), key=repr) == want
    assert all(r["law"] == "rows" and r["grown_shard"] is None for r in rows)
    assert ring.shard(none).count() == 0
    assert sorted(map(tuple, ring.shard(odd).collect()), key=repr) == sorted(map(tuple, rows), key=repr)


def test_ring_overflow_is_the_walk():
    r = np.random.default_rng(2)
    cells = Counter(int(x) for x in r.integers(0, ring.CELLS, 700))
    cells[500] += 400  # one cell with a third of all
    n = sum(cells.values())
    even, odd = divmod(n, 8)
    got = Counter()
    for cell, lo, hi, s in ring.overflow(cells, [even + (s < odd) for s in range(8)]):
        got[cell, s] += hi - lo
    assert got == brute_ring(cells, n, 8)


def test_ring_key_and_bytes(spark):
    df = docs(spark, [(k, f"text {k}", "s") for k in range(400)])
    rows = ring.shard(df, law="key").collect()
    assert {r["grown_shard"] for r in rows if r["grown_shard"] != r["shard"]} == {8}
    again = ring.shard(df.where("doc_id < 50"), law="key").collect()
    assert {r["doc_id"]: r["shard"] for r in again}.items() <= {r["doc_id"]: r["shard"] for r in rows}.items()
    same = docs(spark, [(1, f"text {k}", "s") for k in range(6)])
    assert len({r["shard"] for r in ring.shard(same, law="key").collect()}) == 1  # the id alone decides
    now, more = ({r["doc_id"]: r["shard"] for r in ring.shard(df, shards=n).collect()} for n in (8, 9))
    assert sum(now[k] != more[k] for k in now) <= 100  # of 400; a new ninth shard takes 44 at least
    sizes = Counter()
    for r in ring.shard(df, law="bytes").collect():
        sizes[r["shard"]] += r["size"]
    assert max(sizes.values()) < 1.2 * min(sizes.values())


# ---- mixing


def test_mixing_budgets(spark, none):
    rows = [(k, "w " * (1 + k % 9), ["a", "b", "c", None, "d"][k % 5] if k % 2 else "a") for k in range(300)]
    rows += [(400, None, "a"), (401, "", "e"), (None, "x y z", "b")]
    df = docs(spark, rows)
    got = mixing.mix(df, range_rows=20).collect()
    size = defaultdict(int)
    for _, t, s in rows:
        size[s] += len(words(t))
    names = sorted(s for s in size if s is not None) + [None]
    w = {s: (3, 1, 2)[k % 3] for k, s in enumerate(names)}
    capped, total = set(), 1.5 * sum(size.values())
    while True:
        rest = total - sum(2 * size[s] for s in capped)
        live = [s for s in names if s not in capped]
        over = {s for s in live if rest * w[s] / sum(w[x] for x in live) > 2 * size[s]}
        if not over:
            break
        capped |= over
    target = {s: 2 * size[s] if s in capped else rest * w[s] / sum(w[x] for x in live) for s in names}
    assert len(got) == len(rows)
    taken = Counter()
    for r in got:
        assert r["target"] == pytest.approx(target[r["source"]]) and r["source_size"] == size[r["source"]]
        assert 0 <= r["taken"] <= 2 * r["size"]
        taken[r["source"]] += r["taken"]
    assert all(abs(taken[s] - target[s]) <= 1 for s in names)
    assert sorted(map(tuple, mixing.mix(df, range_rows=300).collect()), key=repr) == sorted(map(tuple, got), key=repr)
    made = mixing.mixed_documents(df, range_rows=20)
    assert made.columns == df.columns
    by = Counter()
    for r in made.collect():
        by[r["source"]] += len(words(r["text"]))
    assert all(by[s] == taken[s] for s in names)
    assert mixing.mix(none).count() == 0 and mixing.mixed_documents(none).count() == 0


# ---- decontamination


def brute_hits(text, items):
    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low(t))
    w, hit, found = split(text), set(), set()
    for item, t in items:
        v = split(t)
        if not v:
            continue
        n = min(13, len(v))
        for k in range(len(v) - n + 1):
            for p in range(len(w) - n + 1):
                if w[p : p + n] == v[k : k + n]:
                    hit |= set(range(p, p + n))
                    found.add(str(item))
    return len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w)


def test_decontamination(spark, none):
    items = [(1, A), (20, B), (3, "wise owls"), (4, ""), (5, None), (6, "!!"), (7, A + " " + B), (8, "wise owls")]
    rows = [*ODD, (20, f"pad pad {A.upper()} pad {A}", "s"), (21, "x " * 500 + A, "s"), (22, "seven wise,owls", "s"), (23, "wise owls wise owls", "s")]
    df = docs(spark, rows)
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = decontaminate.contamination(df, bench).select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated").collect()
    want = sorted(((r[0], *brute_hits(r[1], items)) for r in rows), key=repr)
    assert sorted(map(tuple, got), key=repr) == want
    clean = decontaminate.keep_clean(df, bench)
    assert clean.count() == sum(not r[-1] for r in want) and clean.columns == df.columns
    assert decontaminate.contamination(none, bench).count() == 0
    assert decontaminate.contamination(df, bench.limit(0)).where("contaminated or n_hit > 0").count() == 0


# ---- line dedup


def brute_lines(rows):
    key = lambda x: low(x.strip(" \t\n\x0b\x0c\r"))
    held = defaultdict(set)
    for i, t, _ in rows:
        if i is not None:
            for x in (t or "").split("\n"):
                if len(key(x)) >= 10:
                    held[key(x)].add(i)
    out = []
    for i, t, _ in rows:
        lines = (t or "").split("\n")
        kept = [x for x in lines if i is None or len(held[key(x)]) < 2 or min(held[key(x)]) == i]
        out.append((i, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest()))
    return sorted(out, key=repr)


def test_line_dedup(spark, odd, none, monkeypatch):
    assert sorted(map(tuple, linedup.summary(odd).collect()), key=repr) == brute_lines(ODD)
    assert linedup.summary(none).count() == 0
    rows = [(k, "\n".join(f"shared line number {j}" for j in range(k % 7)) + f"\nown line of {k} alone\na line in all of them", "s") for k in range(120)]
    monkeypatch.setattr(linedup, "PROBE_ROWS", 40)
    assert sorted(map(tuple, linedup.summary(docs(spark, rows)).collect()), key=repr) == brute_lines(rows)


def test_perfect_hash():
    keys = np.unique(np.random.default_rng(3).integers(-(1 << 62), 1 << 62, 5000))
    table = linedup.PerfectHash.load(linedup.PerfectHash.build(keys).dump())
    assert sorted(table.slots(keys)) == list(range(len(keys)))
    blob = linedup._index(linedup.pd.DataFrame({"shard": 0, "hi": [5, 5, 9, 5, 9, 6], "lo": [1, 2, 3, 2, 3, 8], "docs": [2, 3, 4, 1, 1, 2], "first": [7, 8, 9, 3, 20, 4], "last": [9, 9, 10, 3, 20, 4]}))["arrays"][0]
    count, owner = linedup.Index(blob).probe(np.array([5, 5, 9, 9, 4, 6]), np.array([1, 2, 3, 4, 1, 8]))
    assert list(count) == [2, 4, 5, 0, 0, 1] and list(owner)[:3] == [7, 3, 9]


# ---- winnowing


def brute_marks(t, gram=5, window=4):
    full, signed = (1 << 64) - 1, lambda v: v - (1 << 64) if v >> 63 else v
    h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in words(low(t))]
    if not h:
        return []
    if len(h) < gram:
        seed = 42
        for v in h:
            seed = xxhash.xxh64_intdigest(v.to_bytes(8, "little"), seed)
        return [(signed(seed), 0)]
    rolled, g = 0, []
    turn = lambda v, k: (v << k | v >> 64 - k) & full
    for i, v in enumerate(h):  # one word in, one word out
        rolled = turn(rolled, 1) ^ v ^ (turn(h[i - gram], gram) if i >= gram else 0)
        if i >= gram - 1:
            g.append(xxhash.xxh64_intdigest(rolled.to_bytes(8, "little"), 42))
    out = []
    for i in range(max(1, len(g) - window + 1)):
        near = range(i, min(i + window, len(g)))
        p = max(j for j in near if g[j] >> 31 == min(g[x] >> 31 for x in near))
        if (signed(g[p]), p) not in out[-window:]:
            out.append((signed(g[p]), p))
    return out


def test_winnowing(spark, odd, none):
    rows = winnow.fingerprints(odd).collect()
    texts = sorted(((r[0], r[1]) for r in ODD), key=lambda r: (r[0] is not None, r[0] or 0))
    by = defaultdict(list)
    for r in rows:
        by[r["doc_id"]].append(r)
    assert len(rows) == len(ODD)
    for k, (i, t) in enumerate(texts):
        if i == 10 or texts[(k + 1) % len(texts)][0] == 10:
            continue  # rows with one id come in the order of a hash
        (r,) = by[i]
        t, nxt = t or "", texts[(k + 1) % len(texts)][1] or ""
        half = len(t) // 2
        edited = t[: len(t) - half] + nxt[:half]
        assert r["n_chars"] == len(t) and r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert list(zip(r["hashes"], r["positions"], strict=True)) == brute_marks(t)
        a, b, c = ({h for h, _ in brute_marks(x)} for x in (t, edited, nxt))
        like = lambda x, y: len(x & y) / len(x | y) if x | y else 1.0
        assert r["near_edited"] == pytest.approx(like(a, b)) and r["near_next"] == pytest.approx(like(a, c))
    assert len({r["fingerprint"] for r in by[1] + by[2]}) == 1 != len({r["fingerprint"] for r in by[1] + by[4]})
    assert winnow.fingerprints(none).count() == 0


# ---- licences


def test_licences(spark, odd, none):
    mit = licences.FULL_TEXTS["MIT"]
    rows = [
        (1, "Copyright (c) 2020 Somebody\n\n" + mit.upper().replace("SUBLICENSE", "SUB-LICENSE").replace('"', "'"), "s"),
        (2, mit + " and more", "s"), (3, "prose\nReleased under the MIT licence\nmore\nReleased under the MIT License.", "s"), (3, None, "s"), (5, "a licence of some kind", None),
        (6, "© Me\n" + licences.FULL_TEXTS["ISC"], "s"), (7, "Licensed under CC BY-NC 4.0.", "s"), (7, "Licensed under CC BY-NC 4.0.", "s"),
    ]
    got = sorted(((r["doc_id"], r["licence"], r["n_notices"], r["notices"]) for r in licences.scan(docs(spark, rows)).collect()), key=repr)
    assert got == sorted([(1, "MIT", 0, ""), (2, None, 0, ""), (3, None, 2, "MIT"), (3, None, 0, ""), (5, None, 0, ""), (6, "ISC", 0, ""), (7, None, 1, "CC-BY-NC-4.0"), (7, None, 1, "CC-BY-NC-4.0")], key=repr)
    assert licences.scan(odd).count() == len(ODD) and licences.scan(none).count() == 0
    digests = licences.library(spark, licences.FULL_TEXTS).collect()
    assert len(digests) == len(licences.FULL_TEXTS)


# ---- quality


def test_quality_learns_and_holds_out(spark, odd, none):
    r = np.random.default_rng(5)
    vocabulary = ["".join(chr(97 + c) for c in r.integers(0, 26, n)) for n in r.integers(2, 9, 300)]
    clean = lambda: ". ".join(" ".join(r.choice(vocabulary, 12)).capitalize() for _ in range(r.integers(1, 8))) + "."
    junk = [lambda: clean().upper().replace(" ", "!! "), lambda: (r.choice(vocabulary) + " ") * 40, lambda: clean().replace(" ", "%%% "), lambda: clean().replace(" ", " | ")]
    rows = [(k, clean() if k % 4 else junk[k // 4 % 4](), "s") for k in range(600)]
    df = docs(spark, rows)
    labels = spark.createDataFrame([(k, int(k % 4 != 0), 0) for k in range(600)] + [(None, 1, 0), (3, None, 0)], "doc_id long, quality int, toxic int")
    got = quality.classify(df, labels).collect()
    for x in got:
        assert x["held_out"] == (zlib.crc32(str(x["doc_id"]).encode()) % 5 == 0) and 0 <= x["score"] <= 1 and x["predicted"] == int(x["score"] >= 0.3)
    held = [x for x in got if x["held_out"]]
    right = sum(x["predicted"] == int(x["doc_id"] % 4 != 0) for x in held)
    assert len(held) > 80 and right >= 0.95 * len(held)
    turned = quality.learn(df, labels.withColumn("quality", F.when(F.expr("crc32(cast(doc_id as string)) % 5 = 0"), 1 - F.col("quality")).otherwise(F.col("quality"))))
    assert np.allclose(turned.weight, quality.learn(df, labels).weight)  # the held-out fold has no say
    assert quality.classify(odd, labels).count() == len(ODD)
    assert quality.classify(none, labels).count() == 0
    assert all(x["score"] == pytest.approx(0.5) for x in quality.classify(df.limit(5), labels.limit(0)).collect())
    assert quality.keep_good(df, labels).columns == df.columns


def test_quality_without_labels():
    model = quality.fit(np.zeros((3, quality.FEATURES)), np.array([1, 1, 1]))
    assert model.score(np.zeros((1, quality.FEATURES)))[0] == pytest.approx(0.5)


# ---- pages


def test_page_field(spark):
    field = htmlcrf.train(htmlcrf.labelled_pages(400), rounds=200)
    writer, right, total = htmlcrf.Writer(77), 0, 0
    for _ in range(100):
        found = htmlcrf.blocks(writer.page())
        want = [b.node is not None and htmlcrf.KEPT in b.node.attrs for b in found]
        got = field.decode(found)
        right += sum(a == b for a, b in zip(want, got, strict=True))
        total += len(want)
    assert right >= 0.97 * total
    page = (
        "<html><head><title>T</title><script>var a='<p>no</p>';</script></head><body><nav><a href=/>Home</a></nav><div class='cookie-banner'>We use cookies here.</div>"
        "<article><h1>A title that says it</h1><p>First &amp; foremost,\n a <b>bold</b> text&nbsp;of some length that goes on and on.<p>Second part of it, which is long enough too.</article>"
        "<div id=comments><p>I like this comment a lot.</p></div><footer>&copy; Someone 2020</footer></body></html>"
    )
    rows = spark.createDataFrame([(1, "u", page), (2, None, None), (3, "u", ""), (3, "u", "plain < text"), (None, "u", page)], "page_id long, url string, html string")
    got = {(r["page_id"], r["n_chars"]): r["text"] for r in htmlcrf.main_texts(rows, field).collect()}
    text = "A title that says it\nFirst & foremost, a bold text of some length that goes on and on.\nSecond part of it, which is long enough too."
    assert got[1, len(text)] == text and got[None, len(text)] == text and got[2, 0] == "" and got[3, 0] == "" and len(got) == 5


def test_pages_of_odd_shape():
    """Lists of links inside an article, prose without a frame or without tags, and depth that must not cost its square."""
    field = htmlcrf.trained()
    say = "Some text that is longer than the links below, of course."
    page = f"<html><body><nav><a href=/>Home</a></nav><article><h1>Title</h1><p>{say}</p><ul><li><a href=a>One</a></li><li><a href=b>Two</a></li></ul><p>And the end of it.</p></article></body></html>"
    assert field.extract(page) == f"Title\n{say}\nOne\nTwo\nAnd the end of it."
    assert field.extract(f"<p>{say}</p>") == say
    assert field.extract(f"{say} It has no tags at all, but goes on.") == f"{say} It has no tags at all, but goes on."
    began = time.time()
    assert len(htmlcrf.blocks("<div>x " * 40_000 + "</p>" * 40_000)) == 40_000 and len(htmlcrf.blocks("<td>x " * 40_000)) == 40_000
    assert time.time() - began < 10


def test_short_pages_without_tags():
    """A few words without any tag are the page's text; links in a menu stay out however short the page is."""
    field = htmlcrf.trained()
    for text in ("plain < text", "plain text", "hi", "A few words."):
        assert field.extract(text) == text
    assert field.extract("<nav><a href=/>Home</a></nav>") == ""


def test_viterbi_is_the_best_path():
    from itertools import product

    field = htmlcrf.train(htmlcrf.labelled_pages(30, seed=3), rounds=40)
    found = htmlcrf.blocks(htmlcrf.Writer(5).page())[:9]
    feats = htmlcrf.page_features(found)
    u = [sum(field.weight.get(f, 0) for f in x) for x in feats]

    def score(y):
        s = field.start[y[0]] + sum(u[k] for k in range(len(y)) if y[k])
        return s + sum(field.pair[a][b] for a, b in zip(y, y[1:], strict=False))

    best = max(product((0, 1), repeat=len(found)), key=score)
    assert field.decode(found) == [bool(x) for x in best]


def test_blocks_of_odd_pages():
    texts = lambda h: [b.text for b in htmlcrf.blocks(h)]
    assert texts("<p>a<p>b<ul><li>c<li>d</ul>e<!-- x -->f") == ["a", "b", "c", "d", "ef"]
    assert texts('<div title="a > b">x</div><style>p{}</style>&lt;y&gt; &copy <br>z') == ["x", "<y> © z"]
    assert texts("<table><tr><td>1<td>2<tr><td>3</table>") == ["1", "2", "3"]
    assert texts("<p title='unclosed>x</p><p>y</p>")[-1] == "y"


# ---- conversations


def brute_pairs(rows):
    """(conv_id, prompt, chosen, rejected) by plain walks over the turns."""
    by = defaultdict(list)
    for c, t, r, x in rows:
        by[c].append((t is not None, t or 0, r or "", x or ""))
    convs = {c: [(r, x) for _, _, r, x in sorted(v)] for c, v in by.items()}
    said = {c: [k for k, (r, _) in enumerate(v) if r == "assistant"] for c, v in convs.items()}
    order = sorted((c for c in convs if said[c]), key=lambda c: (c is not None, c or 0))
    say = lambda turns: "".join(f"<|{r}|>\n{x}<|end|>\n" for r, x in turns)
    out = []
    for k, c in enumerate(order):
        other = convs[n := order[(k + 1) % len(order)]][said[n][-1]][1]
        at = said[c][(c or 0) % len(said[c])]
        chosen, rejected = convs[c][: said[c][-1] + 1], [*convs[c][:at], ("assistant", other)]
        n = next((j for j, (a, b) in enumerate(zip(chosen, rejected, strict=False)) if a != b), min(len(chosen), len(rejected)))
        out.append((c, n, say(chosen[:n]), say(chosen[n:]), say(rejected[n:])))
    return sorted(out, key=repr)


def test_preference_by_brute_force(spark):
    """Repeated rows, empty and missing texts, ties in turn, and pairs that part at other turns than the last."""
    r = np.random.default_rng(9)
    rows = [(int(c), int(t), ["user", "assistant", "system", None][int(r.integers(0, 4))], ["", None, "yes", "no", "a\nb"][int(r.integers(0, 5))]) for c in range(60) for t in range(int(r.integers(1, 9)))]
    rows += rows[:25] + [(70, None, "assistant", "first"), (70, 0, "assistant", "second"), (70, 0, "user", "tie"), (-3, 0, "assistant", "x"), (None, 0, "assistant", "none"), (None, 1, "assistant", "more")]
    got = preference.format_pairs(preference.reply_pairs(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))).collect()
    want = brute_pairs(rows)
    assert sorted(((x["conv_id"], x["n_common"], x["prompt"], x["chosen_text"], x["rejected_text"]) for x in got), key=repr) == want
    assert len({n for _, n, *_ in want}) > 4
    for x in got:
        for spans, text in ((x["chosen_spans"], x["chosen_text"]), (x["rejected_spans"], x["rejected_text"])):
            parts = [text[int(s.split("-")[0]) : int(s.split("-")[1])] for s in spans.split(",") if s]
            assert len(parts) == text.count("<|assistant|>") and all(p.endswith("<|end|>") for p in parts)


def test_preference(spark):
    rows = [
        (1, 0, "user", "q"), (1, 1, "assistant", "a1"), (2, 1, "assistant", "a2"), (2, 0, "user", "q2"), (2, 2, "user", "thanks"), (3, 0, "user", "no reply"), (4, 0, "assistant", None),
        (None, 0, "user", "n"), (None, 1, "assistant", "an"), (5, 0, "user", "u"), (5, 1, "assistant", "a1"), (5, 2, None, "x"), (5, 3, "assistant", "an"),
    ]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in preference.format_pairs(preference.reply_pairs(df)).collect()}
    assert set(got) == {None, 1, 2, 4, 5}
    say = lambda r, t: f"<|{r}|>\n{t}<|end|>\n"
    assert got[1]["prompt"] == say("user", "q") and got[1]["chosen_text"] == say("assistant", "a1") and got[1]["rejected_text"] == say("assistant", "a2")
    assert got[4]["prompt"] == "" and got[4]["rejected_text"] == say("assistant", "an")
    assert got[None]["rejected_text"] == say("assistant", "a1")
    assert got[5]["n_common"] == 4 and got[5]["chosen_text"] == got[5]["rejected_text"] == "" and got[5]["chosen_spans"] == ""  # 5 modulo 2: its second reply
    low_, high = map(int, got[1]["chosen_spans"].split("-"))
    assert got[1]["chosen_text"][low_:high] == "a1<|end|>"
    assert preference.summary(df.limit(0)).count() == 0


def test_registry_names():
    from orbits.llm import registry

    assert sorted(int(re.match(r"op(\d+)_", k)[1]) for k in registry.queries()) == list(range(1, 11))
    assert set(registry.oracle_sql()) <= set(registry.queries())
