"""The corpus pipeline's stages on the smallest tables, each against what it must keep."""

from __future__ import annotations

from collections import Counter

import pytest

import corpus_pipeline
from orbits.llm import decontaminate, mixing, quality
from orbits.storage import store
from tests.llm.test_shingles import kept_by_brute_force

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = [("documents", docs)]
    for name, stage in corpus_pipeline.STAGES:
        docs = store(stage(spark, docs, SF), name)
        out.append((name, docs))
    return dict(out)


def ids(df):
    return Counter(r[0] for r in df.select("doc_id").collect())


def test_columns(stages):
    first = stages["documents"].columns
    for name, _ in corpus_pipeline.STAGES[:-1]:
        assert stages[name].columns == first
    assert {"shard", "slot"} <= set(stages["sharding"].columns)


def test_each_stage_decides(spark, stages):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    rated = quality.classify(stages["documents"], labels)
    assert ids(stages["quality_filter"]) == ids(rated.where("predicted = 1"))
    rows = [(r["doc_id"], r["text"]) for r in stages["quality_filter"].collect()]
    assert sorted(ids(stages["near_duplicates"])) == kept_by_brute_force(rows)  # near copies by the stage's own law: five words, 0.8
    items = spark.read.parquet(f"{SF}/benchmark.parquet")
    bad = decontaminate.contamination(stages["near_duplicates"], items).where("contaminated")
    assert ids(stages["decontamination"]) == ids(stages["near_duplicates"]) - ids(bad)
    taken = mixing.mix(stages["decontamination"]).agg({"taken": "sum"}).first()[0]
    words = sum(len(r[0].split()) for r in stages["source_mixing"].select("text").collect())
    assert words == taken
    assert ids(stages["sharding"]) == ids(stages["source_mixing"])
    counts = Counter(r[0] for r in stages["sharding"].select("shard").collect())
    assert max(counts.values()) - min(counts.values()) <= 1


def test_run_agrees(spark, stages):
    assert ids(corpus_pipeline.run(spark, SF)) == ids(stages["sharding"])
