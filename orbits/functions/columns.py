"""Small column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def shift_left(value: Column, bits: Column) -> Column:
    """value shifted by a column of bits."""
    return F.call_function("shiftleft", value, bits.cast("int"))


def shift_right(value: Column, bits: Column) -> Column:
    """value shifted by a column of bits, zeros filled in."""
    return F.call_function("shiftrightunsigned", value, bits.cast("int"))


def power_of_two(bits: Column) -> Column:
    return shift_left(F.lit(1).cast("long"), bits)
