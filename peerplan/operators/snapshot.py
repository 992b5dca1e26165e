"""Representative snapshots: which peers answer, as a whole or part by part."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from peerplan.functions.hashing import SPACE, h48, part_of
from peerplan.plans.spec import SnapshotSpec


def order_key(seed: str, peer: Column, rank: Column | int = 0) -> Column:
    """Stands for the order of arrival at replica ``rank`` of a collector when only faults are simulated."""
    return h48("order", seed, rank, peer)


def cohort(universe: DataFrame, spec: SnapshotSpec) -> DataFrame:
    return universe.filter(spec.predicate)


def take_snapshot(universe: DataFrame, spec: SnapshotSpec, whole_set_predicate: Column | None = None, small: int = 100_000) -> DataFrame:
    """Exactly ``cardinality`` peers of the cohort, by least hash: no global sort.

    A small snapshot is a top-k. For a large one, a hash threshold a little above the share keeps slightly too many, and the
    surplus alone is sorted away. ``whole_set_predicate`` is an aggregate condition on the entire cohort; if it doesn't
    hold, the snapshot is empty.
    """
    found = cohort(universe, spec).withColumn("_h", order_key(spec.seed, F.col("peer_id")))
    if whole_set_predicate is not None:
        holds = cohort(universe, spec).agg(F.coalesce(whole_set_predicate, F.lit(False)).alias("_holds"))
        found = found.join(F.broadcast(holds), F.col("_holds")).drop("_holds")
    if spec.cardinality <= small:
        return found.orderBy("_h", "peer_id").limit(spec.cardinality).drop("_h")
    n, share = found.count(), 1.02
    while True:
        limit = min(SPACE, int(SPACE * spec.cardinality / max(1, n) * share))
        kept = found.filter(F.col("_h") < limit)
        more = kept.count() - spec.cardinality
        if more >= 0 or limit == SPACE:
            break
        share *= 1.1
    if more <= 0:
        return kept.drop("_h")
    last = kept.select("peer_id", "_h").orderBy(F.desc("_h"), F.desc("peer_id")).limit(more).select("peer_id")
    return kept.join(last, "peer_id", "left_anti").drop("_h")


def collect_first(contributors: DataFrame, per_part: int, order: Column, by: tuple[str, ...] = ("part_id",)) -> DataFrame:
    """The first ``per_part`` contributors of every part; ranks that can't make it are cut before the shuffle."""
    turn = F.row_number().over(W.partitionBy(*by).orderBy(order, F.col("peer_id")))
    return contributors.withColumn("_turn", turn).filter(F.col("_turn") <= per_part).drop("_turn")


def part_snapshots(universe: DataFrame, spec: SnapshotSpec, parts: int, n: int, rank: int = 0) -> DataFrame:
    """(peer_id, part_id): for each of ``parts`` parts, its first C/n qualifying peers."""
    own = cohort(universe, spec).select("peer_id").withColumn("part_id", part_of(F.col("peer_id"), parts))
    return collect_first(own, spec.cardinality // n, order_key(spec.seed, F.col("peer_id"), rank))


def ranked_snapshots(universe: DataFrame, spec: SnapshotSpec, n: int, wanted: DataFrame) -> DataFrame:
    """(peer_id, part_id, rank) for the (part_id, rank) pairs wanted; other replicas are never computed."""
    own = cohort(universe, spec).select("peer_id").withColumn("part_id", part_of(F.col("peer_id"), n))
    sent = own.join(F.broadcast(wanted.select("part_id", "rank").distinct()), "part_id")
    return collect_first(sent, spec.cardinality // n, order_key(spec.seed, F.col("peer_id"), F.col("rank")), ("part_id", "rank"))


def is_admissible(snapshot: DataFrame, universe: DataFrame, spec: SnapshotSpec, most: int | None = None) -> DataFrame:
    """One row: (rows, peers, strangers, unqualified, admissible). ``most`` allows for a surplus."""
    known = universe.select("peer_id", F.coalesce(F.expr(spec.predicate), F.lit(False)).alias("ok"))
    both = snapshot.select("peer_id").join(known, "peer_id", "left")
    got = both.agg(F.count("*").alias("rows"), F.count_distinct("peer_id").alias("peers"), F.count_if(F.col("ok").isNull()).alias("strangers"), F.count_if(~F.col("ok")).alias("unqualified"))
    right = (F.col("rows") == F.col("peers")) & (F.col("strangers") == 0) & (F.col("unqualified") == 0)
    return got.withColumn("admissible", right & F.col("rows").between(spec.cardinality, most or spec.cardinality))


def feasibility(universe: DataFrame, spec: SnapshotSpec, n: int, parts: int) -> DataFrame:
    """(part_id, available, needed, enough) of every part, empty ones too."""
    own = cohort(universe, spec).groupBy(part_of(F.col("peer_id"), parts).alias("part_id")).agg(F.count("*").alias("available"))
    all_parts = universe.sparkSession.range(parts).select(F.col("id").cast("int").alias("part_id"))
    needed = spec.cardinality // n
    got = all_parts.join(own, "part_id", "left").select("part_id", F.coalesce("available", F.lit(0).cast("bigint")).alias("available"), F.lit(needed).cast("bigint").alias("needed"))
    return got.withColumn("enough", F.col("available") >= F.col("needed"))
