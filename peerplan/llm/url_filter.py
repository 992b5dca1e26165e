"""URL filter: a cascade of Bloom filters that is exact over the keys the corpus really holds.

A URL has one candidate key for every *shape* among the listed rules (so many host labels, so many path characters).
Level 1 of a cascade encodes the listed keys; level 2 the keys of the corpus that level 1 wrongly accepts; level 3 the
listed keys that level 2 wrongly accepts; and so on until a level makes no mistake. The corpus's distinct keys are the
complete universe, so the answer is exact there, and judging a URL needs no join.

Level 1's false-positive rate follows the ratio of universe to list, so what comes to the driver and is broadcast is
in proportion to the *rule list*, not to the corpus; it is checked, and a level that exceeds it is built again with a
lower rate.

Defined cases: null or malformed URLs have empty host and path and match no rule; repeated rows are judged each;
an empty table gives no rows; a repeated rule counts once, and a key that is both blocked and allowed is blocked.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from peerplan.llm.common import ascii_lower


@dataclass(frozen=True)
class Rule:
    verdict: str  # "block" or "allow"
    host: str
    path: str

    @property
    def key(self) -> str:
        return self.host + self.path

    @property
    def shape(self) -> tuple[int, int]:
        return self.host.count(".") + 1, len(self.path)


def parse_rules(lines: Iterable[str]) -> list[Rule]:
    """``"block example.com/en/"`` → Rule; the host ends at the first slash."""
    rules = []
    for line in lines:
        verdict, _, rest = line.strip().partition(" ")
        host, slash, path = rest.strip().partition("/")
        if verdict not in ("block", "allow") or not host:
            raise ValueError(f"not a rule: {line!r}")
        rules.append(Rule(verdict, host, slash + path))
    return rules


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path of a URL; both empty where there is no ``://``."""
    pattern = r"(?s)^.*?://([^/?#]*)([^?#]*)"
    part = lambda i: F.coalesce(F.regexp_extract(url, pattern, i), F.lit(""))
    return ascii_lower(part(1)), part(2)


def _key(host: Column, path: Column, shape: tuple[int, int]) -> Column:
    labels, chars = shape
    has = (F.size(F.split(host, r"\.")) >= labels) & (F.length(path) >= chars) & (host != "")
    return F.when(has, F.concat(F.substring_index(host, ".", -labels), F.substring(path, 1, chars)))


def candidate_keys(host: Column, path: Column, shapes: list[tuple[int, int]]) -> Column:
    """Every key that could be a rule for this URL, the longest first."""
    keys = F.filter(F.array(*[_key(host, path, s) for s in shapes]), lambda k: k.isNotNull())
    return F.reverse(F.array_sort(F.transform(keys, lambda k: F.struct(F.length(k).alias("n"), k.alias("key"))))).getField("key")


def key_hashes(key: Column) -> Column:
    """Two independent 64-bit hashes: all that a filter needs of a key."""
    return F.struct(F.xxhash64(key).alias("a"), F.xxhash64(F.lit("second"), key).alias("b"))


class Bloom:
    """Bits set by double hashing; works on arrays of the two key hashes."""

    def __init__(self, a: np.ndarray, b: np.ndarray, rate: float, seed: int) -> None:
        n = max(1, len(a))
        self.bits = max(64, math.ceil(-n * math.log(rate) / math.log(2) ** 2))
        self.hashes = max(1, round(self.bits / n * math.log(2)))
        self.seed = np.uint64((seed * 0x9E3779B97F4A7C15 + 1) % 2**64)
        self.words = np.zeros((self.bits + 7) // 8, np.uint8)
        for at in self._places(a, b):
            np.bitwise_or.at(self.words, at >> 3, (1 << (at & 7)).astype(np.uint8))

    def _places(self, a: np.ndarray, b: np.ndarray) -> Iterator[np.ndarray]:
        x, y = a.astype(np.uint64) * (self.seed | np.uint64(1)), b.astype(np.uint64) ^ self.seed
        x ^= x >> np.uint64(29)
        for i in range(self.hashes):
            yield ((x + np.uint64(i) * (y | np.uint64(1))) % np.uint64(self.bits)).astype(np.int64)

    def holds(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        found = np.ones(len(a), bool)
        for at in self._places(a, b):
            found &= (self.words[at >> 3] >> (at & 7).astype(np.uint8)) & 1 == 1
        return found


@dataclass
class Cascade:
    levels: list[Bloom]

    def holds(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The first level that refuses a key decides: an odd one means not listed, an even one listed."""
        listed = np.full(len(a), len(self.levels) % 2 == 1)
        undecided = np.ones(len(a), bool)
        for i, level in enumerate(self.levels):
            refused = undecided & ~level.holds(a, b)
            listed[refused] = i % 2 == 1
            undecided &= ~refused
        return listed


def _hashes_of(rows: list) -> tuple[np.ndarray, np.ndarray]:
    return np.array([r.a for r in rows], np.int64), np.array([r.b for r in rows], np.int64)


def build_cascade(universe: DataFrame, listed: DataFrame, n_universe: int) -> Cascade:
    """A cascade for ``listed`` (key, a, b) that makes no mistake on any key of ``universe`` (key, a, b).

    Only keys that level 1 accepts reach the driver: the listed ones and about 0.7 times as many others, whatever the
    size of the universe. More than four times the list plus 10,000 is refused, and the level built again.
    """
    inside = listed.collect()
    rate = min(0.5, max(1, len(inside)) / max(1, n_universe) / math.sqrt(2))
    keys, bound = {r.key for r in inside}, 4 * len(inside) + 10_000
    for seed in range(20):
        first = Bloom(*_hashes_of(inside), rate, seed)
        accepted = universe.mapInArrow(_passing(first), universe.schema).limit(bound + 1).collect()
        if len(accepted) <= bound:
            break
        rate /= 4
    else:
        raise RuntimeError("no first level keeps its mistakes within the bound")
    wrong = [r for r in accepted if r.key not in keys]
    levels, inner = [first], inside
    while wrong:
        level = Bloom(*_hashes_of(wrong), 0.5, len(levels) + 100)
        levels.append(level)
        hit = level.holds(*_hashes_of(inner))
        wrong, inner = [r for r, h in zip(inner, hit, strict=True) if h], wrong
    return Cascade(levels)


def _passing(bloom: Bloom):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b = (batch.column(n).to_numpy(zero_copy_only=False) for n in ("a", "b"))
            yield batch.filter(pa.array(bloom.holds(a, b)))

    return run


def judge_urls(pages: DataFrame, rules: list[Rule], *, id_col: str, url_col: str, default: str = "allow") -> DataFrame:
    """Judge every row of ``pages``: (id, host, path, rule, verdict, n_candidates).

    ``rule`` is the longest listed key that fits, null where none does; ``verdict`` is that rule's, else ``default``,
    which is what a filter of listed keys says of a URL it does not list.
    """
    spark = pages.sparkSession
    shapes = sorted({r.shape for r in rules})
    host, path = url_parts(F.col(url_col))
    parts = pages.select(F.col(id_col), host.alias("host"), path.alias("path"))
    keyed = parts.withColumn("keys", candidate_keys(F.col("host"), F.col("path"), shapes) if shapes else F.array().cast("array<string>"))
    universe = keyed.select(F.explode("keys").alias("key")).distinct().select("key", key_hashes(F.col("key")).alias("h")).select("key", "h.a", "h.b")
    n_universe = universe.count()

    def cascade(verdict: str) -> Cascade:
        own = sorted({(r.key,) for r in rules if r.verdict == verdict})
        listed = spark.createDataFrame(own, "key string").select("key", key_hashes(F.col("key")).alias("h")).select("key", "h.a", "h.b")
        return build_cascade(universe, listed, n_universe)

    sent = spark.sparkContext.broadcast({v: cascade(v) for v in ("block", "allow")})

    @F.pandas_udf("int")
    def place(a, b):
        """1-based place of the first listed key with its sign: negative blocks, positive allows, 0 none."""
        import pandas as pd

        sizes = a.str.len().fillna(0).astype(int).to_numpy()
        flat = [np.concatenate([np.asarray(x, np.int64) for x in s] or [np.zeros(0, np.int64)]) if sizes.sum() else np.zeros(0, np.int64) for s in (a, b)]
        blocked, allowed = (sent.value[v].holds(*flat) for v in ("block", "allow"))
        row, first = np.repeat(np.arange(len(a)), sizes), np.zeros(len(a), np.int32)
        within = np.arange(len(row)) - np.repeat(np.cumsum(sizes) - sizes, sizes) + 1
        hit = np.flatnonzero(blocked | allowed)[::-1]
        first[row[hit]] = np.where(blocked[hit], -within[hit], within[hit])
        return pd.Series(first)

    hashed = keyed.withColumn("h", F.transform("keys", key_hashes)).withColumn("place", place(F.col("h.a"), F.col("h.b")))
    rule = F.when(F.col("place") != 0, F.element_at("keys", F.abs("place")))
    verdict = F.when(F.col("place") < 0, "block").when(F.col("place") > 0, "allow").otherwise(default)
    return hashed.select(id_col, "host", "path", rule.alias("rule"), verdict.alias("verdict"), F.size("keys").alias("n_candidates"))
