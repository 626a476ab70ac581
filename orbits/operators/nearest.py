"""Nearest neighbours of vectors by comparing all of them, in blocks of matrix products."""

from __future__ import annotations

import sys

import numpy as np
import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbits.storage import Stored

cloudpickle.register_pickle_by_value(sys.modules[__name__])

#: Vectors that are sent to every task at once (8 bytes a number), and rows that meet them in one product.
BLOCK, ROWS = 1 << 15, 128
#: Products that lie so close to the greatest are made again, number by number in order.
SLACK = 1e-9


def _finder(ids: np.ndarray, vectors: np.ndarray):
    """A column function of (i, u): the best product with a vector of another id and that id, nulls if there is none.
    Equal vectors stand as one with their two smallest ids, so that copies cost nothing."""
    order = np.argsort(ids)
    ids, vectors = ids[order], vectors[order]
    own, at, column, held = np.unique(vectors, axis=0, return_index=True, return_inverse=True, return_counts=True)
    column = column.ravel()
    first, by = ids[at], np.argsort(column, kind="stable")
    starts = np.cumsum(held) - held
    second = np.where(held > 1, ids[by[np.minimum(starts + 1, len(by) - 1)]], -1)

    def nearest(i: pd.Series, u: pd.Series) -> pd.DataFrame:
        best, found = np.full(len(i), -np.inf), np.full(len(i), -1, np.int64)
        for low in range(0, len(i), ROWS):
            me = i.to_numpy(np.int64)[low : low + ROWS]
            rows = np.stack(u.iloc[low : low + ROWS].to_list())
            near = rows @ own.T
            spot = np.minimum(np.searchsorted(ids, me), len(ids) - 1)
            alone = np.flatnonzero((ids[spot] == me) & (held[column[spot]] == 1))
            near[alone, column[spot[alone]]] = -np.inf
            a, b = np.nonzero(near >= near.max(axis=1, keepdims=True) - SLACK)
            exact = np.zeros(len(a))
            for k in range(rows.shape[1]):
                exact += rows[a, k] * own[b, k]
            exact[near[a, b] == -np.inf] = -np.inf
            to = np.where(first[b] == me[a], second[b], first[b])
            pick = np.lexsort((to, -exact, a))
            pick = pick[np.concatenate([[True], a[pick][1:] != a[pick][:-1]])]
            best[low + a[pick]], found[low + a[pick]] = exact[pick], to[pick]
        none = ~np.isfinite(best)
        return pd.DataFrame({"near": pd.Series(best).mask(none), "j": pd.Series(found, dtype="Int64").mask(none)})

    return F.pandas_udf(nearest, "near double, j long")


def nearest_others(rows: DataFrame, last: int, block: int = BLOCK) -> DataFrame:
    """rows: i (1..last, unique), u (numbers, equally many). (i, f): the other row with the greatest product, of equals
    the smallest. Every block of rows is sent to all others once; the best so far is kept beside it."""
    kept = None
    for low in range(0, last, block):
        some = rows.where((F.col("i") > low) & (F.col("i") <= low + block)).select("i", "u").toArrow().combine_chunks()
        ids = some["i"].to_numpy()
        vectors = some["u"].combine_chunks().flatten().to_numpy().reshape(len(ids), -1)
        new = rows.select("i", _finder(ids, vectors)("i", "u").alias("x")).select("i", "x.near", "x.j").where("j is not null")
        if kept is not None:
            new = kept.df.unionByName(new)
        now = Stored(new.groupBy("i").agg(F.max(F.struct("near", (-F.col("j")).alias("m"))).alias("x")).select("i", "x.near", (-F.col("x.m")).alias("j")), "nearest")
        if kept is not None:
            kept.drop()
        kept = now
    return rows.sparkSession.createDataFrame([], "i long, f long") if kept is None else kept.df.select("i", F.col("j").alias("f"))
