"""Which strategy fits a computation: the taxonomy as a decision table, and a comparison where both fit."""

from __future__ import annotations

from itertools import product

from pyspark.sql import DataFrame, SparkSession

from peerplan.plans.calibrate import backup_success, calibrate_backups, calibrate_surplus, loss_tail, part_loss, single_points

TRAITS = ("horizontal", "vertical", "predicate_partitionable", "reshapable", "iterative")


def backup_validity(horizontal: bool, vertical: bool, predicate_partitionable: bool, reshapable: bool, iterative: bool) -> str:
    if iterative:
        return "unrealistic"
    if horizontal and not predicate_partitionable:
        # The parts cannot check the condition: the plan must do without horizontal parts.
        return "consensus" if vertical else "by construction, one part"
    return "consensus" if vertical else "by construction"


def surplus_validity(horizontal: bool, vertical: bool, predicate_partitionable: bool, reshapable: bool, iterative: bool) -> str:
    if not (reshapable and predicate_partitionable):
        return "invalid"
    return "ground" if iterative else "by construction"


def advise(p_f: float = 0.05, p_s: float = 0.99, n: int = 10, v: int = 3, **traits: bool) -> tuple[str, str]:
    """(strategy, reason). Surplus is taken where both fit, unless it needs more parts again than there are while backups stay few."""
    surplus, backup = surplus_validity(**traits), backup_validity(**traits)
    if surplus == "invalid":
        return ("backup", "the plan or the condition cannot be split") if backup != "unrealistic" else ("none", "iterative and cannot be split: neither strategy fits")
    if traits["iterative"]:
        return "surplus", "iterative: heartbeat on surplus parts, accuracy to be measured"
    m, b = calibrate_surplus(n, part_loss(p_f, v), p_s), calibrate_backups(p_f, p_s, single_points(n, v))
    if m > 3 * n and b <= 3:
        return "backup", "so many slices under such loss need too many surplus parts"
    return "surplus", "valid without agreement between replicas, and short deadlines do"


def advisor_table(spark: SparkSession, p_f: float = 0.05, p_s: float = 0.99, n: int = 10, v: int = 3) -> DataFrame:
    """Every combination of traits with both validities and the advice."""
    rows = []
    for values in product([False, True], repeat=len(TRAITS)):
        traits = dict(zip(TRAITS, values, strict=True))
        rows.append((*values, backup_validity(**traits), surplus_validity(**traits), *advise(p_f, p_s, n, v, **traits)))
    return spark.createDataFrame(rows, ", ".join(f"{t} boolean" for t in TRAITS) + ", backup_validity string, surplus_validity string, strategy string, reason string")


def expected_success(p_f: float, n: int, v: int, b: int, m: int, root_backups: int = 0) -> dict[str, float]:
    """Success of the whole plan by strategy; the combiner may have backups of its own."""
    root = 1 - p_f ** (root_backups + 1)
    return {"backup": backup_success(p_f, b, v, n), "surplus": 1 - loss_tail(n, m, part_loss(p_f, v)), "surplus_with_root": (1 - loss_tail(n, m, part_loss(p_f, v))) * root}
