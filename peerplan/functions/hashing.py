"""Reproducible choices: everything random is a hash of its names, in Spark and in DuckDB alike.

A choice never depends on partitioning, order of rows or cluster size; probabilities are compared as integers.
"""

from __future__ import annotations

import hashlib
import math

from pyspark.sql import Column
from pyspark.sql import functions as F

SPACE = 2**48


def _col(x: Column | str | int) -> Column:
    return x if isinstance(x, Column) else F.lit(str(x))


def h48(*parts: Column | str | int) -> Column:
    """48 bits of the hash of the parts joined by a bar; plain strings and numbers are literals."""
    return F.conv(F.substring(F.sha2(F.concat_ws("|", *[_col(p).cast("string") for p in parts]), 256), 1, 12), 16, 10).cast("bigint")


def h48_sql(*parts: str) -> str:
    """The same in DuckDB; the parts are SQL expressions."""
    return f"CAST('0x' || substr(sha256(concat_ws('|', {', '.join(parts)})), 1, 12) AS BIGINT)"


def h48_of(*parts: object) -> int:
    """The same in Python."""
    return int(hashlib.sha256("|".join(map(str, parts)).encode()).hexdigest()[:12], 16)


def threshold(p: float) -> int:
    """A hash below it happens with probability ``p``."""
    return math.floor(p * SPACE)


def happens(p: float, *parts: Column | str | int) -> Column:
    return h48(*parts) < F.lit(threshold(p))


def happens_sql(p: float, *parts: str) -> str:
    return f"{h48_sql(*parts)} < {threshold(p)}"


def uniform(*parts: Column | str | int) -> Column:
    """A double strictly between 0 and 1."""
    return (h48(*parts) + F.lit(0.5)) / F.lit(float(SPACE))


def uniform_sql(*parts: str) -> str:
    return f"(({h48_sql(*parts)} + 0.5) / {float(SPACE)!r})"


def part_of(peer: Column, parts: int | Column) -> Column:
    """The horizontal part of a peer."""
    return F.pmod(h48("part", peer), F.lit(parts) if isinstance(parts, int) else parts).cast("int")


def part_of_sql(peer: str, parts: str | int) -> str:
    return f"CAST({h48_sql(repr('part'), peer)} % {parts} AS INTEGER)"
