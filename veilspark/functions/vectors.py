"""Binary vectors packed into integers, as columns."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def hamming(a: Column, b: Column) -> Column:
    return F.bit_count(a.bitwiseXOR(b))


def median3(a: Column, b: Column, c: Column) -> Column:
    """The majority at every place of three vectors."""
    return a.bitwiseAND(b).bitwiseOR(a.bitwiseAND(c)).bitwiseOR(b.bitwiseAND(c))


def stars3(a: Column, b: Column, c: Column) -> Column:
    """Places at which three vectors don't agree: half the perimeter of their triangle."""
    return F.bit_count(a.bitwiseOR(b).bitwiseOR(c)) - F.bit_count(a.bitwiseAND(b).bitwiseAND(c))
