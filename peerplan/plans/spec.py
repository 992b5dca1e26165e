"""What a query asks for, and how it is to be run: plain values on the driver."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame


@dataclass(frozen=True)
class SnapshotSpec:
    """Which peers may answer (a row-wise predicate), and how many must."""

    predicate: str
    cardinality: int
    seed: str = "snapshot"


@dataclass(frozen=True)
class Stat:
    """One statistic of a query, computed by one worker per part.

    ``partials`` maps (facts with peer_id and part_id) to mergeable states with the columns of ``STATE``; ``attributes``
    are the personal attributes that its worker sees.
    """

    name: str
    facts: Callable[[], DataFrame]
    grouping: list[list[str]]
    measure: str | None
    attributes: frozenset[str] = frozenset()


@dataclass(frozen=True)
class QuerySpec:
    universe: Callable[[], DataFrame]
    snapshot: SnapshotSpec
    stats: list[Stat] = field(default_factory=list)
    text: str = ""


#: Columns of a worker's mergeable state: the statistic, two generic keys, the grouping, a count and an exact sum.
STATE = ("stat", "k1", "k2", "grouping", "cnt", "total")
