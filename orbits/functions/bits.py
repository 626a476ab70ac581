"""Bit vectors as tables of the positions of ones, in words of 64 with the ones before each word."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbits.functions.columns import power_of_two, shift_right
from orbits.plans import prefix
from orbits.storage import store


class BitVector:
    """ones: column pos (1..n, distinct)."""

    def __init__(self, ones: DataFrame, n: int):
        self.n = n
        self.ones = ones.select(F.col("pos").cast("long").alias("pos"))
        word = F.floor((F.col("pos") - 1) / 64).cast("long")
        bit = power_of_two(F.pmod(F.col("pos") - 1, F.lit(64)))
        words = self.ones.select(word.alias("w"), bit.alias("b")).groupBy("w").agg(F.bit_or("b").alias("bits"))
        self.words = store(prefix.before(words.withColumn("one", F.lit(1)), ["one"], "w", F.bit_count("bits"), n // 64 + 1, "ones_before"), "words")

    def rank(self, probes: DataFrame, bit: int = 1) -> DataFrame:
        """probes: qid, pos (0..n). (qid, cnt): positions up to pos that hold the bit. The word is found by an as-of
        lookup, since words of zeros aren't stored."""
        asked = probes.select("qid", "pos", F.lit(1).alias("one"), F.floor(F.col("pos") / 64).cast("long").alias("w"))
        points = self.words.select("one", "w", F.struct("w", "bits", "ones_before").alias("m"))
        found = prefix.last_before(asked, points, ["one"], "w", "m", self.n // 64 + 1, "m")
        width = F.pmod("pos", F.lit(64)).cast("int")
        mask = F.when(width == 0, F.lit(0).cast("long")).otherwise(shift_right(F.lit(-1).cast("long"), 64 - width))
        inside = F.when(F.col("m.w") == F.col("w"), F.bit_count(F.col("m.bits").bitwiseAND(mask))).otherwise(F.bit_count("m.bits"))
        ones = F.coalesce(F.col("m.ones_before") + inside, F.lit(0)).cast("long")
        return found.select("qid", (ones if bit else F.col("pos") - ones).alias("cnt"))

    def select(self, probes: DataFrame) -> DataFrame:
        """probes: qid, nth. (qid, pos): the position of the nth one; null if there are fewer."""
        ranked = prefix.before(self.ones.withColumn("one", F.lit(1)), ["one"], "pos", F.lit(1), self.n, "r").select((F.col("r") + 1).alias("nth"), "pos")
        return probes.join(ranked, "nth", "left").select("qid", "pos")

    def mono_rank(self, probes: DataFrame) -> DataFrame:
        """probes: qid, pos, which all hold a one. (qid, cnt): its rank among the ones, by a hash join."""
        ranked = prefix.before(self.ones.withColumn("one", F.lit(1)), ["one"], "pos", F.lit(1), self.n, "r").select("pos", (F.col("r") + 1).alias("cnt"))
        return probes.join(ranked, "pos").select("qid", "cnt")
