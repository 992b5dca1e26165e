"""Connected components of an edge table: at once while the edges are few, else by alternating contraction of stars."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from peerplan.llm.common import discard, stash


def least_reached(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, labels): the least node that each node reaches; labels sink along edges and pointers are halved."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y, label = at[: len(a)], at[len(a) :], np.arange(len(nodes))
    while True:
        p, q = label[x], label[y]
        low, after = np.minimum(p, q), label.copy()
        np.minimum.at(after, p, low)
        np.minimum.at(after, q, low)
        while (after[after] != after).any():
            after = after[after]
        if (after == label).all():
            return nodes, nodes[label]
        label = after


def connected_components(edges: DataFrame, max_rounds: int = 60, at_once: int = 1_000_000) -> DataFrame:
    """(node, label): every node of ``edges`` (a, b) with the least node that it reaches.

    Up to ``at_once`` distinct edges (16 MB) are labelled in one task. Beyond that, each half-round is one grouped minimum
    and one join; a node's neighbours are never gathered in one place, and the number of rounds grows with the logarithm
    of the number of nodes. Self-loops are ignored.
    """
    now = stash(edges.filter(F.col("a") != F.col("b")).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "stars")
    if now.count() <= at_once:

        def label(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            cols = [[], []]
            for batch in batches:
                for i in range(2):
                    cols[i].append(batch.column(i).to_numpy())
            if cols[0]:
                yield pa.RecordBatch.from_arrays([*map(pa.array, least_reached(*map(np.concatenate, cols)))], names=["node", "label"])

        return now.coalesce(1).mapInArrow(label, "node bigint, label bigint")
    for _ in range(max_rounds):
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("low"))
        large = both.filter(F.col("b") > F.col("a")).join(low, "a").select(F.col("b").alias("a"), F.col("low").alias("b")).filter(F.col("a") != F.col("b")).distinct()
        large = stash(large, "stars")
        least = large.groupBy("a").agg(F.min("b").alias("low"))
        small = large.join(least, "a").select(F.when(F.col("b") == F.col("low"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("low").alias("b")).filter(F.col("a") != F.col("b")).distinct()
        after = stash(small, "stars")
        mark = lambda d: d.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b")), F.sum(F.hash("a", "b").cast("bigint"))).first()
        same = mark(after) == mark(now)
        discard(now, large)
        if same:
            break
        now = after
    else:
        raise RuntimeError("components did not settle")
    return after.select(F.col("a").alias("node"), F.col("b").alias("label")).unionByName(after.select(F.col("b").alias("node"), F.col("b").alias("label")).distinct())
