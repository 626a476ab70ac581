"""Column expressions on texts that the operators share."""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: What separates words: ASCII white space.
SPACE = r"[ \t-\r]+"
#: What stands outside words made of digits, ASCII letters and anything beyond ASCII.
NO_WORD = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def lower_ascii(text: Column) -> Column:
    """Lower-cases A to Z alone. Pure ASCII takes the fast path, where both meanings of lower agree."""
    slow = F.translate(text, string.ascii_uppercase, string.ascii_lowercase)
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(slow)


def tokens(text: Column, gap: str = SPACE) -> Column:
    """Words between gaps, repeats and order kept; a null text has none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), gap), lambda w: w != "")


def digest(text: Column) -> Column:
    """64 bits of a text, for telling rows with one id apart; null counts as its own value."""
    return F.xxhash64(F.coalesce(text, F.lit("")), text.isNull())


def pack(df: DataFrame) -> DataFrame:
    """All columns in one, named ``row``, so that whatever they are called nothing that is added can clash."""
    return df.select(F.struct(*[F.col(f"`{c.replace('`', '``')}`") for c in df.columns]).alias("row"))


def row_key(doc_id: Column, text_key: Column) -> Column:
    """One text that tells an id and a text's hash apart from all others; null ids have theirs, too."""
    return F.concat(F.coalesce(doc_id.cast("string"), F.lit("-")), F.lit(":"), text_key.cast("string"))


def settled(value: Column) -> Column:
    """A long, computed where it stands. Code that Spark generates puts a column's making off to where it is read, and
    behind an explode that is once for every element: a text hashed again for each of its words. What isn't
    deterministic is never put off, so a number that changes nothing is mixed in."""
    return value.bitwiseXOR(F.monotonically_increasing_id().bitwiseAND(F.lit(0).cast("long")))
