"""Hashes: a portable pair that any SQL engine can repeat, and the engine's own fast one."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def h1(text: Column) -> Column:
    return F.conv(F.substring(F.sha1(text.cast("binary")), 1, 8), 16, 10).cast("long")


def h2(text: Column) -> Column:
    """A second hash, made odd so that its multiples visit all positions of a power of two."""
    return F.conv(F.substring(F.sha1(text.cast("binary")), 9, 8), 16, 10).cast("long").bitwiseOR(F.lit(1).cast("long"))


def bounded(text: Column, n: int, kind: str = "portable") -> Column:
    """A number in 0..n-1."""
    return F.pmod(h1(text) if kind == "portable" else F.xxhash64(text), F.lit(n)).cast("int")
