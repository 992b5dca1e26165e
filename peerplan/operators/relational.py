"""Operators around the methods that Spark lacks as such: as-of, banded and salted joins, samples, recursive chains."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from peerplan.functions.hashing import h48, happens


def asof_join(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, value: str, bucket_seconds: int = 86_400) -> DataFrame:
    """``left`` with ``value`` of the last row of ``right`` of the same key at or before its time.

    Rows meet by key and time bucket; the last row of any earlier bucket is found among one row per bucket and key, so no
    key's whole history is gathered.
    """
    second = lambda c: F.unix_micros(F.col(c).cast("timestamp")) if dict(left.dtypes).get(c, dict(right.dtypes).get(c, "")).startswith("timestamp") else F.col(c).cast("bigint")
    size = bucket_seconds * (1_000_000 if dict(right.dtypes)[right_time].startswith("timestamp") else 1)
    l = left.withColumn("_t", second(left_time)).withColumn("_b", F.floor(F.col("_t") / size)).withColumn("_id", F.monotonically_increasing_id())  # noqa: E741
    r = right.select(F.col(key), second(right_time).alias("_rt"), F.col(value).alias("_v")).withColumn("_b", F.floor(F.col("_rt") / size))
    inside = l.join(r, [key, "_b"]).filter(F.col("_rt") <= F.col("_t")).groupBy("_id").agg(F.max(F.struct("_rt", "_v")).alias("_in"))
    ends = r.groupBy(key, "_b").agg(F.max(F.struct("_rt", "_v")).alias("_end"))
    before = l.select("_id", key, F.col("_b").alias("_lb")).join(ends, key).filter(F.col("_b") < F.col("_lb")).groupBy("_id").agg(F.max("_end").alias("_before"))
    found = l.join(inside, "_id", "left").join(before, "_id", "left")
    return found.select(*left.columns, F.coalesce("_in", "_before")["_v"].alias(value))


def band_join(left: DataFrame, right: DataFrame, left_at: str, right_from: str, right_to: str, width: float) -> DataFrame:
    """Pairs with ``right_from <= left_at < right_to``: an equi-join on buckets of ``width`` that the interval touches."""
    l = left.withColumn("_b", F.floor(F.col(left_at) / width))  # noqa: E741
    r = right.withColumn("_b", F.explode(F.sequence(F.floor(F.col(right_from) / width), F.floor(F.col(right_to) / width))))
    return l.join(r, "_b").filter((F.col(right_from) <= F.col(left_at)) & (F.col(left_at) < F.col(right_to))).drop("_b")


def salted_join(big: DataFrame, small: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """An inner join whose hot keys on the big side are spread over ``salts`` tasks, the small side repeated for each.

    Both sides are shuffled: the repeated side is ``salts`` times what Spark takes it to be, so it is never sent to all tasks.
    """
    b = big.withColumn("_s", F.pmod(F.xxhash64(*big.columns), F.lit(salts)))
    s = small.withColumn("_s", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(salts - 1).cast("bigint"))))
    return b.join(s.hint("merge"), [key, "_s"]).drop("_s")


def sample_hash(df: DataFrame, share: float, *names: Column | str) -> DataFrame:
    """A reproducible Bernoulli sample."""
    return df.filter(happens(share, "sample", *names))


def sample_stratified(df: DataFrame, stratum: str, per: int, key: Column) -> DataFrame:
    """``per`` rows of every stratum, by least hash."""
    from pyspark.sql import Window as W

    turn = F.row_number().over(W.partitionBy(stratum).orderBy(h48("stratum", key), key))
    return df.withColumn("_t", turn).filter(F.col("_t") <= per).drop("_t")


def two_stage(df: DataFrame, part: Column, keys: list[str], measure: str) -> DataFrame:
    """Counts and sums through explicit states per part."""
    states = df.groupBy(part.alias("_p"), *keys).agg(F.count("*").alias("n"), F.sum(measure).alias("t"))
    return states.groupBy(*keys).agg(F.sum("n").alias("n"), F.sum("t").alias("t"))


def topk_per_group(df: DataFrame, group: str, order: list[Column], k: int) -> DataFrame:
    from pyspark.sql import Window as W

    return df.withColumn("rank", F.row_number().over(W.partitionBy(group).orderBy(*order))).filter(F.col("rank") <= k)
