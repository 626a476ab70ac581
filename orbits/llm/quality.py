"""A quality classifier that learns scores from preference pairs.

Bradley and Terry's model with linear worth: the chance that document a is
preferred to b is the logistic of w.(x_a - x_b). Pairs set an accepted document
against a rejected one of the training rows. A text's features are its shape and
hashed character trigrams. The decision threshold is the quantile of training
scores at the share of rejected rows; the published score is a logistic of the
distance to that threshold, set so that it stands at 0.3.
"""

from __future__ import annotations

import math
import re
import string
import sys

import numpy as np
import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbits.llm.text import digest, pack

cloudpickle.register_pickle_by_value(sys.modules[__name__])

#: The model is fitted on so many labelled rows at most, chosen by a hash of their ids.
TRAINING_ROWS = 20_000
PAIRS = 40_000
CUT = 0.3
HELD_OUT_OF = 5

_UPPER = string.ascii_uppercase.encode()
_LETTER = string.ascii_letters.encode()
_DIGIT = string.digits.encode()
_STOP = b".,;:?!'\"()-"
_MARK = b"%$&#*|~^<>{}[]\\"
#: So many words of ordinary text count in with every text: shares in a text of a few words say little.
_PRIOR_WORDS = 8
_KEEP = bytes(range(128, 256))
_SHOUT = re.compile(rb"[!?]{2,}")
SHAPE, GRAMS = 17, 128
FEATURES = SHAPE + GRAMS
#: Trigrams that count in with every text, and bytes that are hashed at once.
_PRIOR_GRAMS, _CHUNK = 40, 1 << 20


def grams(raw: bytes) -> list[float]:
    """Roots of the shares of lower-cased byte trigrams that fall into each of GRAMS buckets."""
    found, total = np.zeros(GRAMS), 0
    for at in range(0, len(raw) - 2, _CHUNK):
        c = np.frombuffer(raw[at : at + _CHUNK + 2].lower(), np.uint8).astype(np.uint64)
        c = (c[:-2] << np.uint64(16) | c[1:-1] << np.uint64(8) | c[2:]) * np.uint64(0x9E3779B97F4A7C15)  # wraps
        found += np.bincount((c >> np.uint64(64 - GRAMS.bit_length() + 1)).astype(np.int64), minlength=GRAMS)
        total += len(c)
    return np.sqrt(found / (total + _PRIOR_GRAMS)).tolist()


def features(text: str | None) -> list[float]:
    """Shape of a text (shares of kinds of characters, repetition of words and lines, lengths) and its trigrams. All lie
    in 0..1 or so."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    n = len(raw) or 1

    def share(kind: bytes) -> float:
        return (len(raw) - len(raw.translate(None, kind))) / n

    found = raw.lower().split()
    k = len(found)
    kinds = len(set(found))
    twice = sum(map(bytes.__eq__, found, found[1:]))
    sure = k / (k + _PRIOR_WORDS)
    letters = share(_LETTER) + share(_KEEP)
    solid = sum(map(len, found)) / n  # what isn't white space
    upper = sure * share(_UPPER) / max(letters, 0.05)
    marks = sure * share(_MARK)
    lines = [x for x in raw.split(b"\n") if x.strip()]
    odd = sure * (1 - len(set(lines)) / len(lines)) if lines else 0.0
    spread = 1 - sure * (1 - math.log1p(kinds) / math.log1p(k)) if k else 1.0
    again = sure * twice / max(k - 1, 1)
    shout = sure * len(_SHOUT.findall(raw)) / max(k, 1)
    mean = sure * solid * n / k + (1 - sure) * 5 if k else 5.0
    foreign = sure * (1 - letters / max(solid, 0.05)) if k else 0.0
    return [
        upper, min(upper / 0.15, 1.0), marks, min(marks / 0.03, 1.0), sure * share(_DIGIT), sure * share(_STOP),
        spread, min(max(0.9 - spread, 0) / 0.2, 1.0), again, min(again / 0.1, 1.0), odd, min(odd / 0.2, 1.0),
        min(shout, 1.0), min(mean / 20, 2.0), math.log1p(k) / 10, float(k == 0), foreign, *grams(raw),
    ]


def _vectors(texts: pd.Series) -> pd.Series:
    return pd.Series([features(t) for t in texts])


class Model:
    """Weights of the standardised features, the threshold and the steepness of the published score."""

    def __init__(self, mean: np.ndarray, scale: np.ndarray, weight: np.ndarray, cut: float, steep: float):
        self.mean, self.scale, self.weight, self.cut, self.steep = mean, scale, weight, cut, steep

    def worth(self, x: np.ndarray) -> np.ndarray:
        return ((x - self.mean) / self.scale) @ self.weight

    def score(self, x: np.ndarray) -> np.ndarray:
        z = np.clip(self.steep * (self.worth(x) - self.cut) + math.log(CUT / (1 - CUT)), -40, 40)
        return 1 / (1 + np.exp(-z))


def fit(x: np.ndarray, y: np.ndarray, pairs: int = PAIRS, decay: float = 1e-3, rounds: int = 400, seed: int = 7) -> Model:
    """Fits weights on pairs of an accepted and a rejected row. With rows of one kind alone there is nothing to learn:
    all scores are then one half."""
    x = np.asarray(x, float).reshape(-1, FEATURES)
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    if not len(good) or not len(bad):
        return Model(np.zeros(FEATURES), np.ones(FEATURES), np.zeros(FEATURES), math.log(CUT / (1 - CUT)), 1.0)
    mean, scale = x.mean(axis=0), x.std(axis=0) + 1e-6
    z, draw = (x - mean) / scale, np.random.default_rng(seed)
    gap = z[draw.choice(good, pairs)] - z[draw.choice(bad, pairs)]
    weight, first, second = np.zeros(FEATURES), np.zeros(FEATURES), np.zeros(FEATURES)
    for t in range(1, rounds + 1):  # Adam on the whole set of pairs
        lose = 1 / (1 + np.exp(np.clip(gap @ weight, -40, 40)))
        slope = decay * weight - gap.T @ lose / pairs
        first, second = 0.9 * first + 0.1 * slope, 0.99 * second + 0.01 * slope**2
        weight = weight - 0.05 * (first / (1 - 0.9**t)) / (np.sqrt(second / (1 - 0.99**t)) + 1e-8)
    worth = z @ weight
    cut = float(np.quantile(worth, (len(bad) - 0.5) / (len(y) - 1), method="midpoint"))  # between the last rejected place and the next
    return Model(mean, scale, weight, cut, _steepness(worth - cut, y))


def _steepness(gap: np.ndarray, y: np.ndarray) -> float:
    """The factor of the logistic under which the training labels are likeliest, within bounds."""
    base, tried = math.log(CUT / (1 - CUT)), np.geomspace(0.1, 10, 40)
    loss = [np.logaddexp(0, np.where(y == 1, -1, 1) * np.clip(s * gap + base, -40, 40)).mean() for s in tried]
    return float(tried[int(np.argmin(loss))])


def remainder(doc_id: str = "doc_id"):
    """crc32 of the id as text, modulo HELD_OUT_OF; a null id counts as the empty text."""
    return F.pmod(F.crc32(F.encode(F.coalesce(F.col(doc_id).cast("string"), F.lit("")), "utf-8")), F.lit(HELD_OUT_OF))


def learn(docs: DataFrame, labels: DataFrame, limit: int = TRAINING_ROWS) -> Model:
    """Fits the model on labelled documents outside the held-out fold: at most ``limit`` of them, by a hash of id."""
    known = labels.where("quality in (0, 1) and doc_id is not null").where(remainder() != 0).select("doc_id", F.col("quality").alias("label")).distinct()
    chosen = known.orderBy(F.xxhash64("doc_id"), "label").limit(limit)
    vector = F.pandas_udf(_vectors, "array<float>")
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "label").agg(F.min_by("text", digest(F.col("text"))).alias("text"))  # of rows with one id, one text
    # bounded by limit; as columns, since rows of Python numbers take ten times the memory; sorted, so reruns agree
    got = rows.select(vector("text").alias("x"), "label", "doc_id").toArrow().sort_by([("doc_id", "ascending"), ("label", "ascending")])
    return fit(got["x"].combine_chunks().flatten().to_numpy(zero_copy_only=False).astype(float), got["label"].to_numpy())


def classify(docs: DataFrame, labels: DataFrame, model: Model | None = None) -> DataFrame:
    """The documents with held_out, score (0 to 1) and predicted (1 from CUT on), in place of columns of those names.

    Only the text counts for a score; a null text is scored as the empty one, and a text of any length as a whole.
    Documents without an id are scored and count as held out. Repeated rows each keep a row; other columns stay as they
    are. An empty table gives no rows; without labels of both kinds every score is one half. Labels other than 0 and 1
    and labels without an id are left out; of rows that share an id, one text is learned from."""
    return docs.withColumn("held_out", remainder() == 0).withColumn("score", _scorer(model or learn(docs, labels))("text")).withColumn("predicted", (F.col("score") >= CUT).cast("int"))


def _scorer(model: Model):
    def scores(texts: pd.Series) -> pd.Series:
        return pd.Series(model.score(np.array([features(t) for t in texts]).reshape(-1, FEATURES)))

    return F.pandas_udf(scores, "double")


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that the classifier accepts, with their own columns under whatever names."""
    return pack(docs).where(_scorer(learn(docs, labels))("row.text") >= CUT).select("row.*")
