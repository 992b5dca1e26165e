"""Surplus partitions: more parts than needed are collected, some may be lost, the rest is combined."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from peerplan.functions.hashing import h48
from peerplan.operators.faults import surviving_parts
from peerplan.operators.snapshot import cohort, feasibility, part_snapshots
from peerplan.operators.statistics import combine, worker_states
from peerplan.plans.spec import QuerySpec


@dataclass
class RunResult:
    status: str
    result: DataFrame
    reference: DataFrame  # (peer_id, part_id) of the people behind the answer
    used: DataFrame  # (part_id), or (part_id, slice_id, rank)
    collected: DataFrame | None = None  # everybody whose data was collected


def full_parts(query: QuerySpec, n: int, parts: int) -> DataFrame:
    return feasibility(query.universe(), query.snapshot, n, parts).filter("enough").select("part_id")


def choose_parts(alive: DataFrame, n: int, use: str, seed: str) -> DataFrame:
    """Which surviving parts make the answer: ``all``, the ``first_n`` to arrive, or ``spares`` only in place of lost ones."""
    if use == "all":
        return alive
    # A handful of parts: ranked in one place.
    order = h48("arrival", seed, F.col("part_id")) if use == "first_n" else F.col("part_id").cast("bigint")
    return alive.withColumn("_t", F.row_number().over(W.orderBy(order, "part_id"))).filter(F.col("_t") <= n).drop("_t")


def run_surplus(query: QuerySpec, n: int, m: int, p_f: float, seed: str = "run", use: str = "all", lost_parts: list[int] | None = None, inflate_rows: bool = False) -> RunResult:
    """Collect C/n people in each of n+m parts, lose some, combine the rest; fewer than n parts abort the query.

    Lost parts are known by name, so they are masked before the facts are read. ``lost_parts`` fixes the losses
    instead of drawing them; ``inflate_rows`` keeps n parts and collects the surplus as more people in each.
    """
    spark = query.universe().sparkSession
    parts = n if inflate_rows else n + m
    if cohort(query.universe(), query.snapshot).count() < query.snapshot.cardinality * (n + m) // n:
        raise ValueError("the cohort is too small for this surplus")
    if lost_parts is None:
        alive = surviving_parts(spark, parts, max(1, len(query.stats)), p_f, seed).select("part_id")
    else:
        alive = spark.range(parts).select(F.col("id").cast("int").alias("part_id")).filter(~F.col("part_id").isin(lost_parts))
    alive = alive.join(full_parts(query, n, parts), "part_id", "left_semi")
    chosen = choose_parts(alive, n, use, seed)
    survivors = [r.part_id for r in chosen.collect()]  # at most n+m numbers
    need = -(-n * n // (n + m)) if inflate_rows else n
    spec = query.snapshot
    if inflate_rows:
        spec = type(spec)(spec.predicate, spec.cardinality * (n + m) // n, spec.seed)
    everyone = part_snapshots(query.universe(), spec, parts, n)
    ok = len(survivors) >= need
    snapshot = everyone.filter(F.col("part_id").isin(survivors) if ok else F.lit(False))
    return RunResult("ok" if ok else "aborted", combine(worker_states(snapshot, query.stats), query.stats), snapshot, chosen, everyone)


def materialize_snapshot(run: RunResult, path: str) -> None:
    """Keep a run's parts for other queries, one folder a part, so that lost parts are never listed."""
    run.reference.repartition("part_id").write.mode("overwrite").partitionBy("part_id").parquet(path)


def reuse_snapshot(query: QuerySpec, path: str, alive: list[int]) -> DataFrame:
    """Another query over a kept snapshot; the parts that are gone by now are pruned from the listing."""
    kept = query.universe().sparkSession.read.parquet(path).filter(F.col("part_id").isin(alive))
    return combine(worker_states(kept, query.stats), query.stats)


def participants(run: RunResult, assignment: DataFrame | None = None) -> DataFrame:
    """(peer_id, role, part_id): who stands behind an answer."""
    gave = run.reference.select("peer_id", F.lit("contributor").alias("role"), "part_id")
    if assignment is None:
        return gave
    return gave.unionByName(assignment.select("peer_id", F.lit("processor").alias("role"), F.lit(None).cast("int").alias("part_id")))
