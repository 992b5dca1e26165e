"""Sharding by histogram sort: probe, count exactly, refine, exchange once.

Rows are ordered by (hash of the text, id), so equal texts lie together. Splitters between shards are found without
sorting: every round counts the exact bytes and rows between candidate boundaries in one aggregation, and probes
again inside the brackets that still hold a splitter. Boundaries fall between groups of equal texts where one meets
the tolerance, else inside the group by id, so a group that holds a third of all rows is cut like any other. Then
one exchange moves each row to its slice; a slice's first slot is known from the counts, so slots are numbered per
slice and no task holds a whole shard.

All of it is DataFrame expressions; the driver sees counts per bracket only.

Defined cases: null texts weigh the fixed 8 bytes and hash as empty; a null id sorts first; repeated rows
share a key and go to one side; an empty table gives no rows; shards may stay empty when rows are fewer.
"""

from __future__ import annotations

from bisect import bisect_left

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from peerplan.llm.common import stash

_LOW = -(2**63)
Key = tuple[int, int]


def measured(docs: DataFrame, id_col: str, text_col: str, overhead: int) -> DataFrame:
    """One narrow row per document: id, size, crc and the two parts of its sort key."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(
        F.col(id_col).cast("bigint").alias("doc_id"),
        (F.octet_length(text).cast("bigint") + overhead).alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
        F.xxhash64(text).alias("k1"),
        F.coalesce(F.col(id_col).cast("bigint"), F.lit(_LOW)).alias("k2"),
    )


def _bucket(bounds: list[Key]) -> Column:
    """Number of boundaries at or below the row's key.

    The boundaries are spread over cells by the top bits of the hash, so a row is compared with those of its cell.
    """
    if not bounds:
        return F.lit(0)
    cells = min(4096, 1 << max(0, (len(bounds) // 2).bit_length()))
    width = 2**64 // cells
    starts, parts = [], [[] for _ in range(cells)]
    for b in bounds:
        parts[(b[0] + 2**63) // width].append(b)
    for part in parts:
        starts.append(sum(map(len, parts[: len(starts)])))
    shift = 64 - (cells.bit_length() - 1)
    cell = F.lit(0) if cells == 1 else (F.shiftright(F.col("k1"), shift) + F.lit(cells // 2)).cast("int")
    text = ",".join("array(" + ",".join(f"struct({_long(a)} AS a,{_long(b)} AS b)" for a, b in part) + ")" if part else "CAST(array() AS array<struct<a:bigint,b:bigint>>)" for part in parts)
    near = F.get(F.expr(f"array({text})"), cell)
    below = F.size(F.filter(near, lambda x: (x["a"] < F.col("k1")) | ((x["a"] == F.col("k1")) & (x["b"] <= F.col("k2")))))
    return F.get(F.array(*map(F.lit, starts)), cell) + below


def _long(x: int) -> str:
    return "(-9223372036854775807L - 1L)" if x == _LOW else f"{x}L"


def _histogram(rows: DataFrame, bounds: list[Key]) -> dict[int, tuple]:
    """Exact bytes, rows, and bounds of the keys between neighbouring boundaries; at most one row per boundary.

    The two parts of the bounds are taken apart, as plain numbers in a hash aggregation: the second matters
    only where the first is one and the same.
    """
    ends = [f(k).alias(f"{n}{k}") for n, f in (("lo", F.min), ("hi", F.max)) for k in ("k1", "k2")]
    got = rows.groupBy(_bucket(bounds).alias("bucket")).agg(F.sum("size").alias("b"), F.count("*").alias("n"), *ends).collect()
    return {r.bucket: (r.b, r.n, (r.lok1, r.lok2), (r.hik1, r.hik2)) for r in got}


def _between(lo: Key, hi: Key, probes: int) -> list[Key]:
    """New boundaries above ``lo`` and up to ``hi``: between groups while the hash differs, else inside one by id."""
    at = 0 if lo[0] != hi[0] else 1
    span = hi[at] - lo[at]
    steps = sorted({lo[at] + -(-span * i // (probes + 1)) for i in range(1, probes + 1)} | {hi[at], lo[at] + 1})
    return [(x, _LOW) if at == 0 else (lo[0], x) for x in steps if lo[at] < x <= hi[at]]


def find_splitters(rows: DataFrame, shards: int, slices: int, tolerance: float, probes: int = 8, max_rounds: int = 200) -> list[Key]:
    """``shards * slices - 1`` boundaries, every ``slices``-th within ``tolerance`` of equal bytes.

    The tolerance is a share of a shard's bytes; the boundaries inside a shard only need a tenth of a slice. A
    bracket that cannot be split further (one row, or rows of one key) gives its nearer end.
    """
    parts = shards * slices
    bounds: list[Key] = [(_LOW + 2**64 * i // (parts * 2), _LOW) for i in range(1, parts * 2)]
    # A boundary's exact bytes below it, once counted, never change.
    below: dict[Key, int] = {}
    tight: dict[Key, tuple[Key, Key]] = {}
    for _ in range(max_rounds):
        bounds = sorted(set(bounds) | set(below))
        counted = _histogram(rows, bounds)
        total = sum(v[0] for v in counted.values())
        run, below, brackets = 0, {}, []
        for i in range(len(bounds) + 1):
            b, n, lo, hi = counted.get(i, (0, 0, None, None))
            brackets.append((run, run + b, n, lo, hi))
            run += b
            if i < len(bounds):
                below[bounds[i]] = run
        sums = [below[x] for x in bounds]
        chosen, more = [], []
        for i in range(1, parts):
            want = total * i // parts
            slack = total / parts * 0.1 if i % slices else total / shards * tolerance
            at = bisect_left(sums, want)
            best = min((j for j in (at - 1, at) if 0 <= j < len(sums)), key=lambda j: abs(sums[j] - want))
            chosen.append(bounds[best])
            if abs(sums[best] - want) > slack:
                lo, hi = brackets[at][3:]
                if lo is not None and lo != hi:
                    more += _between(lo, hi, probes)
        fresh = set(more) - set(bounds)
        if not fresh:
            return chosen
        keep = set(chosen)
        for i in range(1, parts):  # the two ends of every open bracket stay, the rest is forgotten
            at = bisect_left(sums, total * i // parts)
            keep |= {bounds[j] for j in (at - 1, at) if 0 <= j < len(bounds)}
        below = {k: v for k, v in below.items() if k in keep}
        bounds = sorted(keep | fresh)
    raise RuntimeError("splitters did not settle")


def shard_documents(docs: DataFrame, shards: int, *, id_col: str = "doc_id", text_col: str = "text", overhead: int = 8, tolerance: float = 0.002, slice_rows: int = 1_000_000) -> DataFrame:
    """Every document with its shard and its slot there: (doc_id, size, text_crc32, shard, slot).

    Shards hold contiguous ranges of the order with sizes within ``tolerance`` of equal where rows allow it.
    """
    rows = stash(measured(docs, id_col, text_col, overhead), "sizes")
    n = rows.count()
    slices = max(8, -(-n // (shards * slice_rows)))
    splitters = find_splitters(rows, shards, slices, tolerance)
    parts = shards * slices
    # A cut may repeat where rows are few; the last part at a repeated cut takes its rows.
    distinct = sorted(set(splitters))
    last = {b: i + 1 for i, b in enumerate(splitters)}
    part_of = [0, *[last[b] for b in distinct]]
    counts = _histogram(rows, distinct)
    first, run, seen = [], 0, -1
    for i in range(len(distinct) + 1):
        shard = part_of[i] // slices
        run = run if shard == seen else 0
        seen = shard
        first.append(run)
        run += counts.get(i, (0, 0))[1]
    lookup = lambda xs: F.get(F.array(*map(F.lit, xs)), F.col("bucket"))
    placed = rows.withColumn("bucket", _bucket(distinct))
    in_slice = F.row_number().over(W.partitionBy("bucket").orderBy("k1", "k2", "size")) - 1
    return placed.repartition(min(parts, max(1, len(distinct) + 1)), "bucket").select(
        "doc_id", "size", "text_crc32",
        lookup([p // slices for p in part_of]).cast("int").alias("shard"),
        (lookup(first) + in_slice).cast("bigint").alias("slot"),
    )
