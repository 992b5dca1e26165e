"""One way in: a query and how to run it, from DataFrames or from SQL text."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from peerplan.operators import backup, surplus
from peerplan.operators.snapshot import take_snapshot
from peerplan.operators.statistics import central
from peerplan.operators.surplus import RunResult
from peerplan.plans.calibrate import calibrate_backups, calibrate_surplus, part_loss, single_points
from peerplan.plans.reshape import NotReshapable, predicate_is_partitionable
from peerplan.plans.sealing import require_approved
from peerplan.plans.spec import QuerySpec, SnapshotSpec, Stat


@dataclass(frozen=True)
class ExecutionSpec:
    """How to run a query. ``b`` and ``m`` are calibrated from the loss and the target where they aren't given."""

    strategy: str = "surplus"  # central, backup, surplus
    n: int = 10
    p_f: float = 0.05
    p_s: float = 0.99
    b: int | None = None
    m: int | None = None
    mode: str = "default"
    consistency: str = "consensus"
    use: str = "all"
    seed: str = "run"
    iterative: bool = False
    force: bool = False


def run(query: QuerySpec, how: ExecutionSpec = ExecutionSpec()) -> RunResult:
    """Run a query centrally, with backups or with surplus parts; refuse what a strategy cannot guarantee unless forced."""
    spark, v = query.universe().sparkSession, max(1, len(query.stats))
    if how.strategy == "central":
        people = take_snapshot(query.universe(), query.snapshot).select("peer_id", F.lit(0).alias("part_id"))
        return RunResult("ok", central(people, query.stats), people, people.select("part_id").distinct(), people)
    splits = predicate_is_partitionable(spark, query.snapshot.predicate, query.universe().schema)
    if how.strategy == "surplus":
        if not splits:
            raise NotReshapable("the condition needs the whole set: use backups with one part")
        m = how.m if how.m is not None else calibrate_surplus(how.n, part_loss(how.p_f, v), how.p_s)
        return surplus.run_surplus(query, how.n, m, how.p_f, how.seed, how.use)
    if how.strategy == "backup":
        if how.iterative and not how.force:
            raise ValueError("iterating with backups needs an agreement in every iteration: use surplus parts and the heartbeat, or force it")
        if how.n > 1 and not splits:
            raise NotReshapable("parts cannot check this condition on their own: use one part")
        b = how.b if how.b is not None else calibrate_backups(how.p_f, how.p_s, single_points(how.n, v))
        return backup.run_backup(query, how.n, b, how.p_f, how.seed, how.mode, how.consistency)
    raise ValueError(f"unknown strategy {how.strategy!r}")


def query_from_sql(spark: SparkSession, universe: str, stats: dict[str, str], predicate: str, cardinality: int, seed: str = "snapshot") -> QuerySpec:
    """A query from SQL text: the universe with a ``peer_id``, and for each statistic its facts (peer_id, k1, k2, x)."""

    def facts(text: str):
        def read() -> DataFrame:
            df = spark.sql(text)
            for c, t in (("k1", "string"), ("k2", "string")):
                if c not in df.columns:
                    df = df.withColumn(c, F.lit(None).cast(t))
            return df.select("peer_id", F.col("k1").cast("string").alias("k1"), F.col("k2").cast("string").alias("k2"), F.col("x").cast("decimal(18,2)").alias("x"))

        return read

    def grouping(text: str) -> list[list[str]]:
        have = spark.sql(text).columns
        return [[k for k in ("k1", "k2") if k in have]]

    return QuerySpec(lambda: spark.sql(universe), SnapshotSpec(predicate, cardinality, seed), [Stat(n, facts(t), grouping(t), "x") for n, t in stats.items()], universe)


def submit(query: QuerySpec, how: ExecutionSpec, signature: str, regulator_key: str) -> RunResult:
    """Run a query that the regulator has signed; its approved digest seeds the run."""
    digest = require_approved(query.text, signature, regulator_key)
    return run(query, ExecutionSpec(**{**how.__dict__, "seed": digest[:16]}))
