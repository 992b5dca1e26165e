"""Auditable random assignment of operators to peers on a ring of hashed ids.

Operator i goes to the first peer after the i-th point of a hash chain that starts from the query's digest. Anybody can work
out the chain; a peer that knows its predecessor can check its own duty. The successor of a point is found by an as-of
join on a prefix of the key: one scan of the peers, no global sort.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

PREFIX = 4  # hexadecimal digits: 65,536 buckets
_END = "g"  # above every hexadecimal digit


def digest_of(query: str) -> str:
    return hashlib.sha256(query.encode()).hexdigest()


def hash_chain(digest: str, length: int) -> list[str]:
    """The points: the digest, its hash, the hash of that, and so on."""
    out = []
    for _ in range(length):
        out.append(digest)
        digest = hashlib.sha256(digest.encode()).hexdigest()
    return out


def ring_of(peers: DataFrame, peer_col: str = "peer_id", weight: Column | None = None) -> DataFrame:
    """(peer_id, ring_key); with ``weight``, that many virtual points per peer."""
    if weight is None:
        return peers.select(F.col(peer_col).alias("peer_id"), F.sha2(F.col(peer_col).cast("string"), 256).alias("ring_key"))
    copies = peers.select(F.col(peer_col).alias("peer_id"), F.explode(F.sequence(F.lit(1), F.greatest(weight.cast("int"), F.lit(1)))).alias("copy"))
    own = F.when(F.col("copy") == 1, F.col("peer_id").cast("string")).otherwise(F.concat_ws("#", "peer_id", "copy"))
    return copies.select("peer_id", F.sha2(own, 256).alias("ring_key"))


def points_df(spark: SparkSession, points: list[tuple[str, int, str]]) -> DataFrame:
    return spark.createDataFrame(points, "op_id string, step int, point string")


def successors(ring: DataFrame, points: DataFrame) -> DataFrame:
    """(op_id, step, point, peer_id, ring_key): the first peer strictly after each point, past the end the first of all.

    Within a point's bucket by an equi-join; else the least key of the next bucket that has peers, from a table of at
    most 65,536 minima.
    """
    bucket = lambda c: F.substring(c, 1, PREFIX)
    first = lambda: F.min(F.struct("ring_key", "peer_id"))
    keyed = ring.withColumn("bucket", bucket("ring_key"))
    ops = points.withColumn("bucket", bucket("point"))
    near = keyed.join(F.broadcast(ops), "bucket").filter(F.col("ring_key") > F.col("point")).groupBy("op_id").agg(first().alias("near"))
    minima = keyed.groupBy("bucket").agg(first().alias("low"))
    # Bounded by the number of buckets and points: each point sees the next bucket's minimum in one sorted pass.
    both = minima.select("bucket", F.lit(None).cast("string").alias("op_id"), "low").unionByName(ops.select("bucket", "op_id", F.lit(None).cast("struct<ring_key:string,peer_id:bigint>").alias("low")))
    order = W.orderBy(F.col("bucket").desc(), F.col("op_id").isNull())
    after = both.withColumn("next", F.last("low", ignorenulls=True).over(order.rowsBetween(W.unboundedPreceding, -1))).filter("op_id IS NOT NULL").select("op_id", "next")
    least = minima.agg(F.min("low").alias("least"))
    found = ops.join(near, "op_id", "left").join(after, "op_id", "left").join(F.broadcast(least))
    chosen = F.coalesce("near", "next", "least")
    return found.select("op_id", "step", "point", chosen["peer_id"].alias("peer_id"), chosen["ring_key"].alias("ring_key"))


def assign_processors(ring: DataFrame, digest: str, op_ids: list[str], on_conflict: str = "rehash", max_rounds: int = 20) -> DataFrame:
    """(op_id, step, point, peer_id): one operator per peer.

    A point that falls to a peer with a duty already is skipped and hashed on (``rehash``), or its operator moves on to
    the next free peer (``successor``). Operators are few; the peers are scanned once per round of conflicts.
    """
    spark = ring.sparkSession
    taken: dict[int, tuple[str, int, str]] = {}
    waiting, step, digest_now = list(op_ids), 0, digest
    extra = 0
    for _ in range(max_rounds):
        chain = hash_chain(digest_now, len(waiting) + extra)
        got = {r.step: r for r in successors(ring, points_df(spark, [(f"p{step + i}", step + i, p) for i, p in enumerate(chain)])).collect()}
        for i, point in enumerate(chain):
            if not waiting:
                break
            r = got[step + i]
            if r.peer_id is None:
                raise ValueError("no peers")
            if r.peer_id not in taken:
                taken[r.peer_id] = (waiting.pop(0), step + i, point)
            elif on_conflict == "successor":
                r = next_free(ring, r.ring_key, set(taken))
                taken[r] = (waiting.pop(0), step + i, point)
        if not waiting:
            break
        step += len(chain)
        digest_now = hashlib.sha256(chain[-1].encode()).hexdigest()
        extra += len(waiting)
    if waiting:
        raise ValueError(f"{len(waiting)} operators found no free peer")
    rows = sorted(((op, s, p, peer) for peer, (op, s, p) in taken.items()), key=lambda r: r[1])
    return spark.createDataFrame(rows, "op_id string, step int, point string, peer_id bigint")


def next_free(ring: DataFrame, key: str, taken: set[int]) -> int:
    free = ring.filter(~F.col("peer_id").isin(list(taken)))
    best = free.agg(F.min(F.when(F.col("ring_key") > key, F.struct("ring_key", "peer_id"))).alias("after"), F.min(F.struct("ring_key", "peer_id")).alias("least")).first()
    if best.least is None:
        raise ValueError("no free peer")
    return (best.after or best.least).peer_id


def audit_assignment(honest: DataFrame, claimed: DataFrame) -> DataFrame:
    """(op_id, expected, claimed) where a claimed assignment differs from what the chain gives."""
    both = honest.select("op_id", F.col("peer_id").alias("expected")).join(claimed.select("op_id", F.col("peer_id").alias("claimed")), "op_id", "full")
    return both.filter(~F.col("expected").eqNullSafe(F.col("claimed")))


def predecessors(ring: DataFrame) -> DataFrame:
    """(peer_id, ring_key, pred): every peer's predecessor's key, the last one's for the first.

    Keys are sorted within prefix buckets; each bucket's first peer takes the last key of the bucket before, so no
    partition holds the whole ring.
    """
    keyed = ring.withColumn("bucket", F.substring("ring_key", 1, PREFIX))
    inside = keyed.withColumn("inner", F.lag("ring_key").over(W.partitionBy("bucket").orderBy("ring_key")))
    ends = keyed.groupBy("bucket").agg(F.max("ring_key").alias("high"))
    before = ends.select("bucket", F.lag("high").over(W.orderBy("bucket")).alias("low"), F.max("high").over(W.partitionBy(F.lit(1))).alias("top"))
    return inside.join(before, "bucket").select("peer_id", "ring_key", F.coalesce("inner", "low", "top").alias("pred"))


def audit_local(ring: DataFrame, claimed: DataFrame) -> DataFrame:
    """(op_id, peer_id, ok): each claimed peer's own check that the point lies between its predecessor and itself."""
    own = claimed.join(predecessors(ring), "peer_id")
    p, lo, hi = F.col("point"), F.col("pred"), F.col("ring_key")
    inside = F.when(lo < hi, (lo <= p) & (p < hi)).otherwise((p >= lo) | (p < hi))
    return own.select("op_id", "peer_id", inside.alias("ok"))
