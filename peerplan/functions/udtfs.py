"""Table functions that SQL text can call."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from itertools import combinations

from pyspark.sql.functions import udtf


@udtf(returnType="subset array<string>")
class Subsets:
    """All k-subsets of an array's items, in order."""

    def eval(self, items: list[str], k: int) -> Iterator[tuple[list[str]]]:
        for s in combinations(sorted(set(items)), k):
            yield (list(s),)


@udtf(returnType="step int, point string")
class HashChain:
    """The points of a query's hash chain."""

    def eval(self, seed: str, n: int) -> Iterator[tuple[int, str]]:
        point = hashlib.sha256(seed.encode()).hexdigest()
        for i in range(n):
            yield (i, point)
            point = hashlib.sha256(point.encode()).hexdigest()
