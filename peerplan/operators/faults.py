"""Presumed faults of operators: independent draws by hash, as columns of small tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from peerplan.functions.hashing import h48, threshold


def lost(p_f: float, seed: str, trial: Column | int, op: Column, rank: Column | int = 0, observer: Column | str = "") -> Column:
    """Whether ``observer`` presumes the operator's replica lost."""
    return h48("fault", seed, trial, op, rank, observer) < F.lit(threshold(p_f))


def part_operators(spark: SparkSession, parts: int, v: int, ranks: int = 1) -> DataFrame:
    """(op, role, part_id, slice_id, rank) of collectors and workers."""
    base = spark.range(parts).select(F.col("id").cast("int").alias("part_id"), F.explode(F.sequence(F.lit(-1), F.lit(v - 1))).alias("slice_id"), F.lit(ranks).alias("_r"))
    op = F.when(F.col("slice_id") < 0, F.concat(F.lit("collector-"), "part_id")).otherwise(F.concat(F.lit("worker-"), "part_id", F.lit("-"), "slice_id"))
    role = F.when(F.col("slice_id") < 0, "collector").otherwise("worker")
    return base.select(op.alias("op"), role.alias("role"), "part_id", "slice_id", F.explode(F.sequence(F.lit(0), F.col("_r") - 1)).alias("rank"))


def surviving_parts(spark: SparkSession, parts: int, v: int, p_f: float, seed: str, trials: int = 1) -> DataFrame:
    """(trial, part_id): parts whose collector and workers are all there. Trials are rows, not jobs."""
    ops = part_operators(spark, parts, v)
    all_trials = spark.range(trials).select(F.col("id").cast("int").alias("trial"))
    drawn = all_trials.join(F.broadcast(ops)).withColumn("lost", lost(p_f, seed, F.col("trial"), F.col("op")))
    return drawn.groupBy("trial", "part_id").agg(F.bool_or("lost").alias("gone")).filter(~F.col("gone")).select("trial", "part_id")
