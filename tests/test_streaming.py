"""Transitions of a stream of several files with a user of more events than one Arrow batch takes."""

from __future__ import annotations

import datetime
import random

from orbits import queries, surface  # noqa: F401  surface registers its queries
from orbits.streaming import events as ev


def test_transitions_over_files_and_a_hot_user(spark, tmp_path):
    rng = random.Random(5)
    start = datetime.datetime(2024, 1, 1)
    rows = [(k, start + datetime.timedelta(seconds=k // 2), 1 if k % 10 else k % 70, rng.choice(("click", "view", "error"))) for k in range(50_000)]
    rng.shuffle(rows)
    events = spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string")
    events.repartition(3).write.parquet(f"{tmp_path}/events.parquet")
    got = sorted(map(tuple, queries.QUERIES["stream_transitions"](spark, str(tmp_path)).select("user_id", "pair", "n").collect()))
    assert got == sorted(map(tuple, ev.transitions_batch(events).select("user_id", "pair", "n").collect()))
