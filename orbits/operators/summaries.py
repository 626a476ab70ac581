"""The summaries that every kind of path can be asked for, over stretches of an array."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbits.operators import arrays


def _value(x):
    return F.col(x) if isinstance(x, str) else F.lit(x)


@dataclass(frozen=True)
class Min:
    """(qid, elem, label): the least label, of its elements the smallest; nulls on an empty path."""


@dataclass(frozen=True)
class Max:
    """(qid, elem, label): the greatest label, of its elements the smallest; nulls on an empty path."""


@dataclass(frozen=True)
class Select:
    """(qid, elem, label): the r-th smallest or largest; or by phi the place ceil(phi * size), the first at least.
    r and phi are numbers or names of batch columns."""

    r: int | str | None = "r"
    phi: float | str | None = None
    order: str = "smallest"


@dataclass(frozen=True)
class TopR:
    """(qid, rank, elem, label): the r elements with the largest (or smallest) labels."""

    r: int | str = "r"
    order: str = "largest"


@dataclass(frozen=True)
class Majority:
    """(qid, label, freq, size): labels with a share strictly over num / den."""

    num: int | str = "num"
    den: int | str = "den"


@dataclass(frozen=True)
class Count:
    """(qid, cnt): elements with a label in l1..l2."""

    l1: int | str = "l1"
    l2: int | str = "l2"


@dataclass(frozen=True)
class Report:
    """(qid, elem, label) of every element with a label in l1..l2."""

    l1: int | str = "l1"
    l2: int | str = "l2"


@dataclass(frozen=True)
class Elements:
    """(qid, elem, label) of every element."""


@dataclass(frozen=True)
class Size:
    """(qid, cnt): the number of elements."""


#: Those whose answers on disjoint pieces make the answer on the whole.
DECOMPOSABLE = (Min, Max, Count, Report, Elements, Size, TopR)


def check(queries: DataFrame, summary) -> None:
    """Raises where literal parameters are out of range; columns are checked by validate()."""
    bad = []
    if isinstance(summary, (Select, TopR)) and isinstance(summary.r, int) and summary.r < 1:
        bad.append("r < 1")
    if isinstance(summary, (Count, Report)) and isinstance(summary.l1, int) and isinstance(summary.l2, int) and summary.l1 > summary.l2:
        bad.append("l1 > l2")
    if isinstance(summary, Majority) and isinstance(summary.num, int) and isinstance(summary.den, int) and not 0 <= summary.num < summary.den:
        bad.append("tau outside [0, 1)")
    named = [v for v in vars(summary).values() if isinstance(v, str) and v not in ("smallest", "largest")]
    bad += [f"no column {v}" for v in named if v not in queries.columns]
    if bad:
        raise ValueError("; ".join(bad))


def summarise(index: arrays.ArrayIndex, queries: DataFrame, ranges: DataFrame, summary) -> DataFrame:
    """The summary of each query's stretches (qid, lo, hi) of the index's array."""
    check(queries, summary)
    ids = queries.select("qid")
    if isinstance(summary, (Min, Max)):
        return ids.join(index.rmq(isinstance(summary, Max)).ask(ranges), "qid", "left").select("qid", "elem", "label")
    if isinstance(summary, Size):
        return ids.join(arrays.sizes(ranges), "qid", "left").select("qid", F.coalesce("cnt", F.lit(0)).cast("long").alias("cnt"))
    if isinstance(summary, Elements):
        return arrays.elements(index.array, ranges)
    if isinstance(summary, (Count, Report)):
        knobs = queries.select("qid", _value(summary.l1).cast("long").alias("l1"), _value(summary.l2).cast("long").alias("l2"))
        asked = ranges.join(knobs, "qid")
        if isinstance(summary, Report):
            return index.wavelet.report(asked).select("qid", "elem", "label")
        return ids.join(index.count(asked), "qid", "left").select("qid", F.coalesce("cnt", F.lit(0)).cast("long").alias("cnt"))
    if isinstance(summary, Majority):
        knobs = queries.select("qid", _value(summary.num).cast("long").alias("num"), _value(summary.den).cast("long").alias("den"))
        return index.wavelet.majorities(ranges.join(knobs, "qid"))
    if isinstance(summary, TopR):
        asked = ranges.join(queries.select("qid", _value(summary.r).cast("long").alias("r")), "qid")
        return index.wavelet.top_r(asked, summary.order == "largest")
    if isinstance(summary, Select):
        if summary.phi is not None:
            whole = arrays.sizes(ranges)
            knobs = queries.select("qid", _value(summary.phi).cast("double").alias("phi")).join(whole, "qid")
            knobs = knobs.select("qid", F.greatest(F.lit(1), F.ceil(F.col("phi") * F.col("cnt"))).cast("long").alias("r"))
        else:
            knobs = queries.select("qid", _value(summary.r).cast("long").alias("r"))
        found = index.wavelet.select_elements(ranges.join(knobs, "qid"), summary.order == "smallest")
        return ids.join(found, "qid", "left").select("qid", "elem", "label")
    raise TypeError(f"no summary: {summary}")
