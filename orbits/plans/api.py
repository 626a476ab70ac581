"""A function with its index structures, built when first asked for."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orbits import domain
from orbits.operators import baselines, cycles, layout, navigate, negative, positive
from orbits.operators.summaries import Count, Max, Min
from orbits.plans import planner
from orbits.storage import store


class FunctionIndex:
    """Summary and navigation queries on one function, in batches."""

    def __init__(self, coords: DataFrame, sigma: int, t: int = 8, rank_bound: int | None = None):
        self.coords, self.sigma, self.t, self.rank_bound = coords, sigma, t, rank_bound
        self._held: dict = {}

    @classmethod
    def build(cls, spark: SparkSession, fn: DataFrame, *, labels: bool | None = True, t: int = 8, rank_bound: int | None = None, checked: bool = False) -> FunctionIndex:
        """labels=None: every element is its own label, and no label column is kept apart from it."""
        if not checked:
            domain.check_function(fn)
        fn = domain.with_identity_labels(fn) if labels is None else fn
        coords = layout.coordinates(fn)
        sigma = coords.agg(F.max("label")).first()[0] or 1
        return cls(coords, sigma, t, rank_bound)

    def save(self, path: str) -> None:
        """Coordinates as Parquet beside a manifest; other structures are built from them again."""
        self.coords.write.mode("overwrite").parquet(f"{path}/coords")
        note = json.dumps({"sigma": self.sigma, "t": self.t, "rank_bound": self.rank_bound, "n": self.n})
        self.coords.sparkSession.createDataFrame([(note,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> FunctionIndex:
        note = json.loads(spark.read.text(f"{path}/manifest").first()[0])
        return cls(spark.read.parquet(f"{path}/coords"), note["sigma"], note["t"], note["rank_bound"])

    def _get(self, name, make):
        if name not in self._held:
            self._held[name] = make()
        return self._held[name]

    @property
    def n(self) -> int:
        return self._get("n", self.coords.count)

    @property
    def longest(self) -> int:
        """The most steps before any walk repeats."""
        return self._get("longest", lambda: self.coords.agg(F.max(F.col("tail") + F.col("c"))).first()[0] or 1)

    @property
    def heavy(self) -> DataFrame:
        return self._get("heavy", lambda: layout.heavy_paths(self.coords))

    @property
    def walk_array(self) -> positive.HeavyArray:
        return self._get("walk", lambda: positive.HeavyArray(self.heavy, self.sigma))

    @property
    def unrolled_array(self) -> positive.HeavyArray:
        return self._get("unrolled", lambda: positive.HeavyArray(self.heavy, self.sigma, unrolled=True))

    @property
    def level_array(self) -> negative.LevelArray:
        return self._get("levels", lambda: negative.LevelArray(self.coords, self.sigma))

    @property
    def grids(self) -> negative.TwoGrids:
        return self._get("grids", lambda: negative.TwoGrids(self.coords, self.sigma))

    @property
    def jumps(self) -> list[DataFrame]:
        return self._get("jumps", lambda: cycles.jumps(self.coords, max(1, int(self.longest).bit_length())))

    @property
    def successors(self) -> navigate.Successors:
        return self._get("successors", lambda: navigate.Successors(self.coords, self.sigma))

    @property
    def predecessors(self) -> navigate.Predecessors:
        return self._get("predecessors", lambda: navigate.Predecessors(self.coords, self.sigma))

    def _checked(self, queries: DataFrame, low: int, k1: str = "k1", k2: str = "k2") -> DataFrame:
        queries = store(queries, "queries")
        bad = not queries.where((F.col(k1) < low) | (F.col(k1) > F.col(k2))).isEmpty()
        stray = not queries.join(self.coords.select("i"), "i", "left_anti").isEmpty()
        if bad or stray:
            raise ValueError("k1 > k2 or below its bound" if bad else "a query starts outside the domain")
        if self.rank_bound and "r" in queries.columns and not queries.where(F.col("r") > self.rank_bound).isEmpty():
            raise ValueError("r is over the index's rank bound")
        return queries

    def positive(self, queries: DataFrame, summary, plan: str = "auto") -> DataFrame:
        """qid, i, k1, k2 and the summary's columns; 0 <= k1 <= k2."""
        queries = self._checked(queries, 0)
        if plan == "auto":
            plan = planner.positive_plan(self, queries, summary)
        if plan == "jump" and isinstance(summary, (Min, Max)):
            return positive.jump_answer(self.jumps, queries, self.coords, summary)
        if plan == "extraction" and isinstance(summary, Count):
            return positive.count_by_extraction(self.successors.ext, queries, self.coords, summary)
        if plan == "iterate":
            return baselines.iterate(self.coords, queries, summary)
        if plan not in positive.PLANS or plan in ("jump", "extraction"):
            raise ValueError(f"{plan} is no plan for {type(summary).__name__}")
        array = self.unrolled_array if plan == "unrolled" else self.walk_array
        return positive.answer(array, queries, self.coords, summary, plan)

    def negative_point(self, queries: DataFrame, summary, rho: str = "auto") -> DataFrame:
        """qid, i, k > 0 and the summary's columns."""
        queries = self._checked(queries, 1, "k", "k")
        return self.level_array.answer(queries, summary, "stored" if rho == "auto" else rho, self.t)

    def negative(self, queries: DataFrame, summary, plan: str = "auto") -> DataFrame:
        """qid, i, k1, k2 and the summary's columns; 0 < k1 <= k2."""
        queries = self._checked(queries, 1)
        if plan == "iterate":
            return baselines.iterate_back(self.coords, queries, summary)
        if plan not in ("auto", "regions"):
            raise ValueError(f"{plan} is no plan for negative paths")
        return self.grids.answer(queries, summary)

    def power(self, queries: DataFrame) -> DataFrame:
        return positive.power(self.coords, queries)

    def meeting(self, pairs: DataFrame) -> DataFrame:
        return navigate.meeting(self.walk_array, pairs)

    def same_time(self, pairs: DataFrame) -> DataFrame:
        return navigate.same_time(self.walk_array, pairs)

    def meeting_labelled(self, queries: DataFrame) -> DataFrame:
        return navigate.meeting_labelled(self.walk_array, self.successors, queries)

    def next_labelled(self, queries: DataFrame) -> DataFrame:
        return self.successors.next_labelled(queries)

    def nth_labelled(self, queries: DataFrame) -> DataFrame:
        """qid, i, a, m for one label; qid, i, l1, l2, m for a range, taken step by step."""
        if "a" in queries.columns:
            return self.successors.nth_labelled(queries)
        return self.successors.nth_in_range(queries, queries.agg(F.max("m")).first()[0] or 1)

    def prev_labelled(self, queries: DataFrame) -> DataFrame:
        return self.predecessors.prev_labelled(queries)
