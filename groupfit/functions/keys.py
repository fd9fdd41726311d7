"""Hashes and keys that Spark and other SQL engines compute alike."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def h32(s: Column) -> Column:
    """The first 32 bits of a string's MD5, as a long."""
    return F.conv(F.substring(F.md5(s), 1, 8), 16, 10).cast("long")


def row_key() -> Column:
    """The unique key of a line item."""
    return F.concat_ws("|", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", cents("l_extendedprice"))


def cents(name: str) -> Column:
    """100 times a column, as a long, halves away from zero; minus zero becomes zero.

    The same as ``round``, which goes by way of decimal numbers: the nearest whole number, and one more where it is a half off.
    """
    v = F.col(name) * 100
    near = F.rint(v)
    return (near + F.when((v > 0) & (v - near == 0.5), 1.0).when((v < 0) & (v - near == -0.5), -1.0).otherwise(0.0)).cast("long")


def dot(a: Column, b: Column) -> Column:
    """The inner product of two arrays of doubles."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def axpy(c: Column, x: Column, y: Column) -> Column:
    """c times x plus y, elementwise."""
    return F.zip_with(x, y, lambda a, b: c * a + b)


def sigmoid(z: Column) -> Column:
    return 1.0 / (1.0 + F.exp(-z))
