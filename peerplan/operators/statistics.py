"""The statistics of a query: workers' mergeable states per part, their merge, and a central run."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from peerplan.plans.spec import Stat
from peerplan.sources.tables import Tables, money, person_orders, persons


def survey_stats(t: Tables) -> list[Stat]:
    """The surveyed cohort's three statistics: balances by segment, orders by priority, spending by place and status."""
    return [
        Stat("by_segment", lambda: persons(t).select("peer_id", F.col("segment").alias("k1"), F.lit(None).cast("string").alias("k2"), F.col("balance").alias("x")), [["k1"]], "x", frozenset({"segment", "balance"})),
        Stat("by_priority", lambda: person_orders(t).select("peer_id", F.col("priority").alias("k1"), F.lit(None).cast("string").alias("k2"), F.col("total").alias("x")), [["k1"]], "x", frozenset({"priority", "total"})),
        Stat("by_place", lambda: person_orders(t).select("peer_id", F.col("region").alias("k1"), F.col("status").alias("k2"), F.col("total").alias("x")), [["k1", "k2"], ["k1"], []], "x", frozenset({"region", "status", "total"})),
    ]


def worker_states(snapshot: DataFrame, stats: list[Stat], slices: dict[str, int] | None = None) -> DataFrame:
    """(part_id, stat, k1, k2, cnt, total): one state per part and finest group; a few rows a part, whatever its size.

    A snapshot with a ``slice_id`` is read by each statistic in its own slice.
    """
    out = None
    for i, s in enumerate(stats):
        own = snapshot.filter(F.col("slice_id") == (slices or {}).get(s.name, i)) if "slice_id" in snapshot.columns else snapshot
        states = s.facts().join(own.select("peer_id", "part_id"), "peer_id").groupBy("part_id", F.lit(s.name).alias("stat"), "k1", "k2").agg(F.count("*").alias("cnt"), F.sum("x").cast("decimal(38,2)").alias("total"))
        out = states if out is None else out.unionByName(states)
    return out


def combine(states: DataFrame, stats: list[Stat]) -> DataFrame:
    """(stat, k1, k2, grouping, cnt, total, mean): states merged, coarser groupings and means worked out at the root."""
    merged = states.groupBy("stat", "k1", "k2").agg(F.sum("cnt").alias("cnt"), F.sum("total").alias("total"))
    levels = F.lit(None)
    for s in stats:
        levels = F.when(F.col("stat") == s.name, F.array(*[F.lit(",".join(g)) for g in s.grouping])).otherwise(levels)
    wide = merged.withColumn("grouping", F.explode(levels))
    keep = lambda k: F.when(F.contains("grouping", F.lit(k)), F.col(k)).alias(k)
    rolled = wide.select("stat", keep("k1"), keep("k2"), "grouping", "cnt", "total").groupBy("stat", "k1", "k2", "grouping").agg(F.sum("cnt").alias("cnt"), F.sum("total").alias("total"))
    return rolled.select("stat", "k1", "k2", "grouping", F.col("cnt").cast("bigint").alias("cnt"), money("total").alias("total"), F.round(F.col("total").cast("double") / F.col("cnt"), 4).alias("mean"))


def central(snapshot: DataFrame, stats: list[Stat]) -> DataFrame:
    """The query in one place over a snapshot: what every strategy is measured against."""
    return combine(worker_states(snapshot.select("peer_id", F.lit(0).alias("part_id")), stats), stats)


def equal_results(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: (only_first, only_second, valid)."""
    left = a.exceptAll(b).agg(F.count("*").alias("only_first"))
    right = b.exceptAll(a).agg(F.count("*").alias("only_second"))
    return left.join(right).withColumn("valid", (F.col("only_first") == 0) & (F.col("only_second") == 0))


SURVEY_SQL = """facts AS (
  SELECT 'by_segment' AS stat, peer_id, segment AS k1, CAST(NULL AS VARCHAR) AS k2, balance AS x FROM persons
  UNION ALL SELECT 'by_priority', peer_id, priority, NULL, total FROM person_orders
  UNION ALL SELECT 'by_place', peer_id, region, status, total FROM person_orders)"""

COMBINE_SQL = """, levels AS (
  SELECT stat, k1, k2, 'k1' AS grouping, x FROM sampled WHERE stat <> 'by_place'
  UNION ALL SELECT stat, k1, k2, 'k1,k2', x FROM sampled WHERE stat = 'by_place'
  UNION ALL SELECT stat, k1, NULL, 'k1', x FROM sampled WHERE stat = 'by_place'
  UNION ALL SELECT stat, NULL, NULL, '', x FROM sampled WHERE stat = 'by_place')
SELECT stat, k1, k2, grouping, count(*) AS cnt, CAST(sum(x) AS DECIMAL(18,2)) AS total, round(CAST(sum(x) AS DOUBLE) / count(*), 4) AS mean
FROM levels GROUP BY stat, k1, k2, grouping"""
