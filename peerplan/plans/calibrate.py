"""How many backups, how many surplus parts: closed formulas on the driver, and whole grids as DataFrames."""

from __future__ import annotations

from functools import cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

GRID_P_F = (0.01, 0.02, 0.05, 0.10, 0.15)
GRID_P_S = (0.9, 0.95, 0.99, 0.999)
GRID_V = tuple(range(1, 11))


def single_points(n: int, v: int, scope: str = "part") -> int:
    """Operators whose loss alone kills the query: a part's collector and workers, or all of the plan's with its combiner."""
    if scope == "part":
        return 1 + v
    if scope == "plan":
        return n * (1 + v) + 1
    raise ValueError(f"unknown scope {scope!r}")


def calibrate_backups(p_f: float, p_s: float, points: int, most: int = 200) -> int:
    """Least number of backups per primary with which every single point keeps a living replica with probability ``p_s``."""
    for b in range(most + 1):
        if (1 - p_f ** (b + 1)) ** points >= p_s:
            return b
    raise ValueError(f"no number of backups up to {most} is enough for p_f={p_f}")


def part_loss(p_f: float, v: int, scope: str = "part") -> float:
    """Probability that a part is lost: with its collector or any of its v workers, or as a single operator."""
    if scope == "part":
        return 1 - (1 - p_f) ** (1 + v)
    if scope == "operator":
        return p_f
    raise ValueError(f"unknown scope {scope!r}")


def loss_tail(n: int, m: int, q: float) -> float:
    """Probability that more than m of n+m independent parts are lost."""
    # The terms of a binomial distribution by their ratio, which needs no large numbers.
    total, out = n + m, 0.0
    if q <= 0:
        return 0.0
    if q >= 1:
        return 1.0
    term = (1 - q) ** total
    for i in range(total + 1):
        if i > m:
            out += term
        term *= (total - i) / (i + 1) * q / (1 - q)
    return out


@cache
def calibrate_surplus(n: int, q: float, p_s: float, most: int = 2000) -> int:
    """Least number of surplus parts with which at least n parts survive with probability ``p_s``."""
    for m in range(most + 1):
        if loss_tail(n, m, q) <= 1 - p_s:
            return m
    raise ValueError(f"no surplus up to {most} is enough for a part loss of {q}")


def backup_success(p_f: float, b: int, v: int, n: int) -> float:
    return (1 - p_f ** (b + 1)) ** ((1 + v) * n)


def parameter_grid(spark: SparkSession, n: int = 10) -> DataFrame:
    values = [(p_f, p_s, n, v) for p_f in GRID_P_F for p_s in GRID_P_S for v in GRID_V]
    return spark.createDataFrame(values, "p_f double, p_s double, n int, v int")


def backups_grid(grid: DataFrame, points: F.Column, most: int = 40) -> DataFrame:
    """``grid`` with ``b``: all candidates beside each other, the least that is enough."""
    tried = F.sequence(F.lit(0), F.lit(most))
    enough = F.filter(tried, lambda b: F.pow(1 - F.pow("p_f", b + 1), points) >= F.col("p_s"))
    return grid.withColumn("b", F.array_min(enough))


def tail_column(n: F.Column, m: F.Column, q: F.Column) -> F.Column:
    """``loss_tail`` as an expression: a running product of the binomial terms."""
    total = n + m
    start = F.struct(F.pow(1 - q, total).alias("term"), F.lit(0.0).alias("tail"))

    def step(acc: F.Column, i: F.Column) -> F.Column:
        tail = acc["tail"] + F.when(i > m, acc["term"]).otherwise(0.0)
        return F.struct((acc["term"] * (total - i) / (i + 1) * q / (1 - q)).alias("term"), tail.alias("tail"))

    return F.aggregate(F.sequence(F.lit(0), total), start, step, lambda acc: acc["tail"])


def surplus_grid(grid: DataFrame, loss: F.Column, most: int = 140) -> DataFrame:
    """``grid`` with ``m``: candidates as rows, so that the tails of all points are worked out side by side."""
    tried = grid.withColumn("q", loss).withColumn("m", F.explode(F.sequence(F.lit(0), F.lit(most))))
    keys = grid.columns
    return tried.filter(tail_column(F.col("n"), F.col("m"), F.col("q")) <= 1 - F.col("p_s")).groupBy(*keys).agg(F.min("m").alias("m"))
