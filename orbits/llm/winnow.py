"""Document fingerprints by winnowing, in DataFrame functions alone.

Every run of five words has a rolling hash: rotations of the words' hashes, combined by exclusive or, so that a longer
run's hash follows from two shorter ones that overlap it. Of every window of four runs the one with the least hash is
chosen, the rightmost where several are equal. Chosen hashes keep their positions. Any passage of eight words that two
texts share therefore gives them a common mark, while texts of fewer than five words count as one run.

For choosing, a run is one long: 33 bits of its hash above 30 bits that fall as the position rises. No text has 2^30
words, as its bytes are fewer than 2^31. The hash that is kept has all its 64 bits.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orbits.llm.order import beside_next
from orbits.llm.text import digest, lower_ascii, tokens

GRAM = 5
WINDOW = 4
_LOW = 30
_LAST = (1 << _LOW) - 1


def _turned(value: Column, by: int) -> Column:
    """The bits of a long, turned left."""
    return F.shiftleft(value, by).bitwiseOR(F.shiftrightunsigned(value, 64 - by))


def _joined(left: Column, right: Column, size: int, many: Column) -> Column:
    """Rolling hashes of runs made of a first part and the ``size`` words after it; right: hashes of runs of that size
    from where they start."""
    return F.zip_with(F.slice(left, 1, many), F.slice(right, 1, many), lambda a, b: _turned(a, size).bitwiseXOR(b))


def _runs(df: DataFrame, column: str, gram: int) -> DataFrame:
    """Puts the mixed rolling hash of every run of ``gram`` words in place of the words' hashes. Runs grow by doubling
    and by what is left, each step over the hashes of the last one; shorter arrays hold one run of all words."""
    one, now, have = "__one", column, 1
    df = df.withColumn(one, F.col(column))
    count = F.greatest(F.size(one) - gram + 1, F.lit(0))
    for step in _steps(gram):
        right = F.col(now) if step == have else F.col(one)
        left, size = F.col(now), step
        many = F.greatest(F.size(left) - size, F.lit(0))
        df = df.withColumn(now, F.when(F.size(one) >= gram, _joined(left, F.slice(right, have + 1, F.greatest(F.size(right) - have, F.lit(0))), size, many)).otherwise(left))
        have += step
    whole = F.array(F.xxhash64(F.col(one)))
    grams = F.transform(F.slice(now, 1, count), lambda x: F.xxhash64(x))
    return df.withColumn(now, F.when(F.size(one) >= gram, grams).when(F.size(one) > 0, whole).otherwise(F.array().cast("array<bigint>"))).drop(one)


def _steps(gram: int) -> list[int]:
    """How many words each step adds: as many as there are while that stays within the run, then one at a time."""
    have, out = 1, []
    while have < gram:
        out.append(have if 2 * have <= gram else 1)
        have += out[-1]
    return out


def with_marks(df: DataFrame, text: str, out: str, gram: int = GRAM, window: int = WINDOW) -> DataFrame:
    """Adds ``out``: the marks of a text column (hash, pos), in order of position, which counts words."""
    h, m = f"__h_{out}", f"__m_{out}"
    df = _runs(df.withColumn(h, F.transform(tokens(lower_ascii(F.col(text))), lambda w: F.xxhash64(w))), h, gram)
    key = lambda x, i: F.shiftleft(F.shiftrightunsigned(x, _LOW + 1), _LOW).bitwiseOR(F.lit(_LAST).cast("long") - i)
    df = df.withColumn(m, F.transform(F.col(h), key))
    keys, k = F.col(m), F.size(m)
    many = F.greatest(k - window + 1, F.lit(0))
    picks = F.transform(F.slice(keys, 1, many), lambda x, i: F.least(x, *[F.get(keys, i + j) for j in range(1, window)]))
    chosen = F.when(k > window, F.array_distinct(picks)).when(k > 0, F.array(F.array_min(keys))).otherwise(keys)
    place = lambda x: (F.lit(_LAST) - x.bitwiseAND(F.lit(_LAST))).cast("int")
    df = df.withColumn(m, F.transform(chosen, place))
    # two mentions of the hashes keep the optimiser from putting their making into the lambda, once for every mark
    kept = F.transform(F.col(m), lambda p: F.struct(F.get(F.col(h), p).alias("hash"), p.alias("pos")))
    return df.withColumn(out, F.when(F.size(h) > 0, kept).otherwise(F.array().cast("array<struct<hash:bigint,pos:int>>"))).drop(h, m)


def hashes(marks: Column) -> Column:
    """The distinct hashes of marks."""
    return F.array_distinct(marks["hash"])


def positions(marks: Column) -> Column:
    """Positions of marks, in words."""
    return marks["pos"]


def name(marks: Column) -> Column:
    """32 hex digits of marks: hashes and positions both count."""
    return F.concat(*[F.lower(F.lpad(F.hex(F.xxhash64(F.lit(seed), marks)), 16, "0")) for seed in (1, 2)])


def likeness(a: Column, b: Column) -> Column:
    """Shared over all distinct hashes of two hash arrays; 1 where both are empty."""
    shared = F.size(F.array_intersect(a, b))
    union = F.size(a) + F.size(b) - shared
    return F.when(union == 0, F.lit(1.0)).otherwise(shared / F.greatest(union, F.lit(1)))


def fingerprints(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next,
    and the chosen hashes with their positions (hashes, positions).

    The edited text is a document's own first part with the next document's beginning in place of its later half. A
    null text counts as empty; texts without words have no marks and are alike among themselves only. Null ids come
    first in order, rows with one id are ordered by a hash of their texts. Repeated rows follow each other. Extra columns
    are ignored; an empty table gives no rows. Texts of any length are taken whole."""
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), digest(F.col("text")).alias("text_key"))
    rows = beside_next(rows, "doc_id", "text_key", "text", {"text": "next_text", "marks": "next_marks"}, lambda d: with_marks(d, "text", "marks"))
    n = F.char_length("text")
    half = F.floor(n / 2).cast("int")
    edited = F.concat(F.substring("text", F.lit(1), n - half), F.substring("next_text", F.lit(1), half))
    rows = with_marks(rows.withColumn("n_chars", n.cast("long")).withColumn("edited", edited).drop("next_text", "text"), "edited", "edited_marks")
    rows = rows.withColumns({"own": hashes(F.col("marks")), "other": hashes(F.col("edited_marks")), "following": hashes(F.col("next_marks"))})
    return rows.select(
        "doc_id",
        "n_chars",
        F.sha2("edited", 256).alias("edited_sha256"),
        name(F.col("marks")).alias("fingerprint"),
        name(F.col("edited_marks")).alias("edited_fingerprint"),
        likeness(F.col("own"), F.col("other")).alias("near_edited"),
        likeness(F.col("own"), F.col("following")).alias("near_next"),
        F.col("marks.hash").alias("hashes"),
        positions(F.col("marks")).alias("positions"),
    )
