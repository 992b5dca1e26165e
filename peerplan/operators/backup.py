"""Backups: every operator has replicas; the first living one, or the quickest, does the work."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from peerplan.functions.hashing import h48
from peerplan.operators.faults import lost, part_operators
from peerplan.operators.snapshot import ranked_snapshots
from peerplan.operators.statistics import combine, worker_states
from peerplan.operators.surplus import RunResult
from peerplan.plans import ring
from peerplan.plans.calibrate import calibrate_backups, single_points
from peerplan.plans.spec import QuerySpec

MODES = ("passive", "active", "default")


def held_by(ring_df: DataFrame, n: int, v: int, b: int) -> DataFrame:
    """(op, rank, peer_id): the peer that holds each replica, the next on the ring after the hash of ``op#rank``."""
    ops = _replicas(ring_df.sparkSession, n, v, b).select(F.concat_ws("#", "op", "rank").alias("op_id"), F.col("rank").alias("step"))
    held = ring.successors(ring_df, ops.withColumn("point", F.sha2("op_id", 256)))
    return held.select(F.regexp_extract("op_id", "^(.*)#", 1).alias("op"), F.col("step").alias("rank"), "peer_id")


def _replicas(spark: SparkSession, n: int, v: int, b: int) -> DataFrame:
    root = spark.range(b + 1).select(F.lit("combiner").alias("op"), F.lit("combiner").alias("role"), F.lit(None).cast("int").alias("part_id"), F.lit(None).cast("int").alias("slice_id"), F.col("id").cast("int").alias("rank"))
    return part_operators(spark, n, v, b + 1).unionByName(root)


def _drawn(ops: DataFrame, trial: int, held: DataFrame | None) -> DataFrame:
    """``ops`` with the ``trial`` whose draw counts: a replica that a peer holds is lost with the peer."""
    return ops.withColumn("trial", F.lit(trial)) if held is None else ops.join(F.broadcast(held.withColumnRenamed("peer_id", "trial")), ["op", "rank"])


def choose_ranks(spark: SparkSession, n: int, v: int, b: int, p_f: float, seed: str, mode: str = "default", trial: int = 0, held: DataFrame | None = None) -> DataFrame:
    """(op, role, part_id, slice_id, rank, activated) of every operator; rank is null where no replica lives.

    Passive replicas work only when those before them are presumed lost; of active ones all work and the quickest living
    one counts. By default only the combiner's are active. ``activated`` counts the replicas that saw clear data.
    """
    if mode not in MODES:
        raise ValueError(f"unknown mode {mode!r}")
    ops = _drawn(_replicas(spark, n, v, b), trial, held).withColumn("lost", lost(p_f, seed, F.col("trial"), F.col("op"), F.col("rank")))
    active = F.lit(mode == "active") | ((F.col("role") == "combiner") & F.lit(mode == "default"))
    order = F.when(active, h48("quick", seed, F.col("trial"), F.col("op"), F.col("rank"))).otherwise(F.col("rank").cast("bigint"))
    got = ops.withColumn("active", active).groupBy("op", "role", "part_id", "slice_id").agg(F.min_by("rank", F.when(~F.col("lost"), order)).alias("rank"), F.bool_or(~F.col("lost")).alias("alive"), F.first("active").alias("active"))
    chosen = F.when(F.col("alive"), F.col("rank"))
    return got.select("op", "role", "part_id", "slice_id", chosen.alias("rank"), F.when(F.col("active"), b + 1).otherwise(F.coalesce(chosen + 1, F.lit(b + 1))).alias("activated"))


def readings(spark: SparkSession, n: int, v: int, b: int, p_f: float, seed: str, consistency: str, mode: str = "default", trial: int = 0, held: DataFrame | None = None) -> DataFrame:
    """(part_id, slice_id, rank): which collector replica each slice of a part reads.

    Without agreement (``none``) every worker presumes faults on its own. With ``consensus`` a part's replicas settle on one
    snapshot before, with ``serial`` the first worker's choice is handed down the chain.
    """
    if consistency in ("consensus", "serial"):
        own = choose_ranks(spark, n, v, b, p_f, seed, mode, trial, held).filter("role = 'collector'")
        return own.select("part_id", F.explode(F.sequence(F.lit(0), F.lit(v - 1))).alias("slice_id"), "rank")
    if consistency != "none":
        raise ValueError(f"unknown consistency {consistency!r}")
    seen = part_operators(spark, n, 1, b + 1).filter("role = 'collector'").select("op", "part_id", "rank", F.explode(F.sequence(F.lit(0), F.lit(v - 1))).alias("slice_id"))
    seen = _drawn(seen, trial, held).withColumn("lost", lost(p_f, seed, F.col("trial"), F.col("op"), F.col("rank"), F.col("slice_id")))
    return seen.groupBy("part_id", "slice_id").agg(F.min(F.when(~F.col("lost"), F.col("rank"))).alias("rank"))


def snapshot_conflicts(reading: DataFrame) -> DataFrame:
    """(part_id, snapshots): parts whose slices read different snapshots."""
    return reading.groupBy("part_id").agg(F.count_distinct("rank").alias("snapshots")).filter("snapshots > 1")


def run_backup(query: QuerySpec, n: int, b: int, p_f: float, seed: str = "run", mode: str = "default", consistency: str = "consensus", trial: int = 0) -> RunResult:
    """The query with every operator backed up; all n parts are needed. Status ``inconsistent`` if slices disagree."""
    spark, v = query.universe().sparkSession, max(1, len(query.stats))
    chosen = choose_ranks(spark, n, v, b, p_f, seed, mode, trial)
    reading = readings(spark, n, v, b, p_f, seed, consistency, mode, trial)
    dead = chosen.filter("rank IS NULL").count() + reading.filter("rank IS NULL").count()
    status = "aborted" if dead else "inconsistent" if not snapshot_conflicts(reading).isEmpty() else "ok"
    wanted = reading.filter(F.lit(not dead))
    people = ranked_snapshots(query.universe(), query.snapshot, n, wanted)
    snapshot = people.join(F.broadcast(wanted), ["part_id", "rank"])
    reference = people.select("peer_id", "part_id", "rank")
    return RunResult(status, combine(worker_states(snapshot, query.stats), query.stats), reference, reading, reference)


def timeouts(spark: SparkSession, deadline: float, b: int, root_active: bool = True) -> DataFrame:
    """(level, role, tries, wait_s, done_s): the longest equal wait per try with which every level can go through its children's backups in time."""
    levels = [(0, "collector", 1 + b), (1, "worker", 1 + b), (2, "combiner", 1 if root_active else 1 + b)]
    tries = sum(t for _, _, t in levels)
    wait = deadline / tries
    rows, done = [], 0.0
    for level, role, t in levels:
        done += t * wait
        rows.append((level, role, t, round(wait, 6), round(done, 6)))
    return spark.createDataFrame(rows, "level int, role string, tries int, wait_s double, done_s double")


def fit_backup(mean_s: float, rsd: float, deadline: float, p_s: float, n: int, v: int, rounds: int = 50) -> tuple[str, int | None, float | None, float | None]:
    """(status, b, wait, p_f): backups fitted to a deadline. More backups leave less time per try, so more replicas seem lost."""
    from peerplan.operators.network import late_probability

    b = 0
    for _ in range(rounds):
        wait = deadline / (2 * (1 + b) + 1)
        p_f = late_probability(mean_s, rsd, wait)
        try:
            need = calibrate_backups(p_f, p_s, single_points(n, v), most=60)
        except ValueError:
            return "infeasible", None, None, None
        if need <= b:
            return "ok", b, wait, p_f
        b = need
    return "infeasible", None, None, None
