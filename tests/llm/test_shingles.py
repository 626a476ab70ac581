"""The pipeline's near-duplicate stage against brute force over all pairs."""

from __future__ import annotations

import random
from itertools import combinations

import corpus_pipeline
import numpy as np
from orbits.llm import shingles, simhash

SF = "/root/testdata/sf0.001"


def kept_by_brute_force(rows):
    """Ids that stay when five-word shingle sets of similarity 0.8 or more are chained."""
    sets = {}
    for i, t in rows:
        w = (t or "").lower().split()
        k = min(5, len(w))
        sets[i] = {tuple(w[p : p + k]) for p in range(len(w) - k + 1)} if w else set()
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in combinations(sorted(sets), 2):
        if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
            x, y = sorted((find(a), find(b)))
            root[y] = x
    return sorted(i for i in sets if root[i] == i)


def edited(rng, words, n):
    out = list(words)
    for at in rng.sample(range(len(out)), n):
        out[at] = f"x{rng.random()}"
    return out


def test_stage_on_given_documents(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()]
    want = kept_by_brute_force(rows)
    assert sorted(r[0] for r in corpus_pipeline.near_duplicates(spark, docs, SF).select("doc_id").collect()) == want
    assert len(want) < simhash.keep_first(docs).count()  # near copies that 2 bits do not find


def test_stage_on_edited_copies(spark):
    """Copies near the bound, chains of copies, shared openings, short and empty texts."""
    rng = random.Random(7)
    opening = [f"o{k}" for k in range(12)]
    texts = ["", None, "one", "One", "one two", "one two three four five", "one two three four five six"]
    for _ in range(12):
        base = opening + [f"w{rng.randrange(10**6)}" for _ in range(rng.choice((10, 40, 150)))]
        texts.append(" ".join(base))
        for _ in range(8):
            copy = edited(rng, base, rng.randrange(1, max(2, len(base) // 35) + 1))
            texts.append(" ".join(copy))
            base = rng.choice((base, copy))
    rows = list(enumerate(texts))
    rng.shuffle(rows)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(r[0] for r in corpus_pipeline.near_duplicates(spark, docs, SF).select("doc_id").collect()) == kept_by_brute_force(rows)


def judged(monkeypatch):
    """Rows of all pairs that are compared in full, by turn: fingerprints, pivots, and what is left."""
    seen, similar = [], shingles._Judge.similar

    def counted(self, pairs):
        seen.append(pairs.count())
        return similar(self, pairs)

    monkeypatch.setattr(shingles._Judge, "similar", counted)
    return seen


def test_large_group_is_not_compared_pair_by_pair(spark, monkeypatch):
    """Copies of one text, up to four words edited: what the text links is one group after the pivots, and the rest differ plainly."""
    rng = random.Random(11)
    base = [f"w{k}" for k in range(150)]
    rows = [(i, " ".join(edited(rng, base, i % 5))) for i in range(1, 151)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    seen = judged(monkeypatch)
    assert sorted(r[0] for r in corpus_pipeline.near_duplicates(spark, docs, SF).select("doc_id").collect()) == kept_by_brute_force(rows)
    assert len(seen) == 2 + shingles.PIVOTS and sum(seen) < 5 * len(rows)


def test_large_group_without_its_text(spark, monkeypatch):
    """Copies that all have three words edited are hardly ever similar to each other, though their prefixes meet."""
    rng = random.Random(12)
    base = [f"w{k}" for k in range(150)]
    rows = [(i, " ".join(edited(rng, base, 3))) for i in range(150)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    seen = judged(monkeypatch)
    assert sorted(r[0] for r in corpus_pipeline.near_duplicates(spark, docs, SF).select("doc_id").collect()) == kept_by_brute_force(rows)
    assert sum(seen) < 5 * len(rows)


def test_sketch_never_tells_of_more_than_differs():
    rng = random.Random(13)
    for n in (0, 1, 30, 150, 3000):
        a = np.array(sorted({rng.getrandbits(64) - (1 << 63) for _ in range(n)}), np.int64)
        b = np.concatenate([a[n // 9 :], np.array([rng.getrandbits(64) - (1 << 63) for _ in range(n // 7)], np.int64)])
        x, y = (np.array(shingles._sketch(s), np.int64).view(np.uint64) for s in (a, b))
        apart = int(np.bitwise_count(x ^ y).sum())
        assert len(x) == len(shingles.SKETCH) and apart <= n // 9 + n // 7
