"""Clock-driven iteration: local work, broadcast, merge what was heard, go on whatever came; combine before the deadline."""

from __future__ import annotations

import math
from dataclasses import dataclass
from typing import Protocol

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from peerplan.functions.hashing import h48, threshold
from peerplan.operators import clustering
from peerplan.sources.sinks import checkpointed


class BeatAlgorithm(Protocol):
    """What an algorithm gives to the protocol; knowledge is a small DataFrame keyed by ``part_id``."""

    def init(self) -> DataFrame: ...

    def local(self, knowledge: DataFrame) -> DataFrame: ...

    def merge(self, knowledge: DataFrame, heard: DataFrame) -> DataFrame: ...

    def combine(self, knowledge: DataFrame) -> DataFrame: ...


def beats_for(deadline_s: float, beat_s: float) -> int:
    """Beats before the knowledge must leave, one round ahead of the deadline."""
    return max(0, math.floor(deadline_s / beat_s) - 1)


def beats_within(deadline_s: Column, beat_s: Column) -> Column:
    """``beats_for`` of columns."""
    return F.greatest(F.lit(0), F.floor(deadline_s / beat_s) - 1).cast("int")


def deliveries(spark: SparkSession, parts: int, beats: int, late_ratio: float, seed: str = "beats") -> DataFrame:
    """(src, dst, beat, arrived): every message of every beat, late with the given ratio."""
    n = spark.range(parts * parts * beats)
    src, dst, beat = (F.col("id") % parts).cast("int"), (F.floor(F.col("id") / parts) % parts).cast("int"), (F.floor(F.col("id") / (parts * parts)) + 1).cast("int")
    rows = n.select(src.alias("src"), dst.alias("dst"), beat.alias("beat")).filter("src <> dst")
    return rows.withColumn("arrived", h48("deliver", seed, F.col("src"), F.col("dst"), F.col("beat")) >= F.lit(threshold(late_ratio)))


def late_ratio(messages: DataFrame) -> DataFrame:
    return messages.agg(F.count("*").alias("messages"), F.round(F.avg((~F.col("arrived")).cast("double")), 6).alias("late_ratio"))


def heard_in(messages: DataFrame, beat: int, late: str = "drop") -> DataFrame:
    """(src, dst) usable in a beat; with ``next``, late messages of the beat before come in too."""
    now = messages.filter((F.col("beat") == beat) & F.col("arrived"))
    if late == "next":
        now = now.unionByName(messages.filter((F.col("beat") == beat - 1) & ~F.col("arrived")))
    elif late != "drop":
        raise ValueError(f"unknown treatment of late messages {late!r}")
    return now.select("src", "dst").distinct()


@dataclass
class HeartbeatRun:
    knowledge: DataFrame
    result: DataFrame
    received: list[int]
    status: str
    beats: int


def run_heartbeat(algo: BeatAlgorithm, messages: DataFrame, beats: int, n: int, final_lost: tuple[int, ...] = (), late: str = "drop", stop: str = "clock") -> HeartbeatRun:
    """Run the protocol. ``stop`` is the ``clock``, or the rejected rules: ``local`` stops when a beat changes nothing,
    ``fixed`` is the clock under another name for a given number of beats.
    """
    knowledge, done = algo.local(algo.init()), 0
    for beat in range(1, beats + 1):
        before = knowledge
        knowledge = algo.local(algo.merge(knowledge, heard_in(messages, beat, late)))
        done = beat
        if stop == "local" and before.exceptAll(knowledge).isEmpty():
            break
    arrived = knowledge.filter(~F.col("part_id").isin(list(final_lost))) if final_lost else knowledge
    received = sorted(r.part_id for r in arrived.select("part_id").distinct().collect())
    ok = len(received) >= n
    return HeartbeatRun(knowledge, algo.combine(arrived.filter(F.lit(ok))), received, "ok" if ok else "aborted", done)


@dataclass
class ClusterBeats:
    """k-means as beats: own steps on the part's points, then the barycentre with what was heard."""

    points: DataFrame  # (point_id, part_id, x0, …), persisted by the caller
    start: DataFrame
    max_steps: int = 3
    weight: str = "uniform"
    own: str = "include"

    def init(self) -> DataFrame:
        parts = self.points.select("part_id").distinct()
        return clustering.on_driver(parts.join(F.broadcast(self.start)).withColumn("weight", F.lit(0).cast("bigint")))

    def local(self, knowledge: DataFrame) -> DataFrame:
        return clustering.local_kmeans(self.points, knowledge, self.max_steps)

    def merge(self, knowledge: DataFrame, heard: DataFrame) -> DataFrame:
        return clustering.on_driver(clustering.merge_centroids(knowledge, heard, self.weight, self.own))

    def combine(self, knowledge: DataFrame) -> DataFrame:
        return clustering.combine_centroids(knowledge, self.weight)


def deliveries_of_runs(spark: SparkSession, parts: int, beats: int, ratios: tuple[float, ...], seeds: int) -> DataFrame:
    """(ratio, seed, src, dst, beat, arrived): the messages of many runs, each with the draws of ``deliveries`` under its seed."""
    runs = spark.createDataFrame([(r, threshold(r)) for r in ratios], "ratio double, least bigint")
    n = spark.range(seeds * parts * parts * beats)
    step = lambda by, of: F.pmod(F.floor(F.col("id") / by), F.lit(of)).cast("int")
    rows = n.select(step(parts * parts * beats, seeds).alias("seed"), step(1, parts).alias("src"), step(parts, parts).alias("dst"), (step(parts * parts, beats) + 1).alias("beat")).filter("src <> dst")
    drawn = rows.withColumn("draw", h48("deliver", F.concat(F.lit("beats"), "seed"), F.col("src"), F.col("dst"), F.col("beat")))
    return drawn.join(F.broadcast(runs)).select("ratio", "seed", "src", "dst", "beat", (F.col("draw") >= F.col("least")).alias("arrived"))


def informed(messages: DataFrame, parts: int, beats: int, keys: tuple[str, ...] = (), most: int = 5_000_000) -> DataFrame:
    """(keys, beat, src, dst): whose initial knowledge each part holds after each beat, itself included.

    Merging passes on all that was heard before, so knowledge travels along arrived messages of rising beats. Up to ``most``
    arrived messages are replayed at once; beyond that, each beat is a join of what is held with the beat's messages.
    """
    spark, arrived = messages.sparkSession, messages.filter("arrived").select(*keys, "beat", "src", "dst")
    types = "".join(f"{k} {dict(messages.dtypes)[k]}, " for k in keys)
    rows = arrived.limit(most + 1).collect()
    if len(rows) <= most:
        runs = [tuple(r) for r in messages.select(*keys).distinct().collect()] if keys else [()]
        number = {k: i for i, k in enumerate(sorted(runs))}
        heard = np.zeros((beats + 1, len(runs), parts, parts), bool)  # by destination and source
        for r in rows:
            if r.beat <= beats:
                heard[r.beat, number[tuple(r[k] for k in keys)], r.dst, r.src] = True
        held, out = np.tile(np.eye(parts, dtype=bool), (len(runs), 1, 1)), []
        for beat in range(beats + 1):
            if beat:
                held = held | (heard[beat].astype(np.float32) @ held.astype(np.float32) > 0)
            run, dst, src = np.nonzero(held)
            out.append(pd.DataFrame({"run": run, "beat": beat, "src": src, "dst": dst}))
        names = pd.DataFrame([(*k, i) for k, i in number.items()], columns=[*keys, "run"])
        table = pd.concat(out).merge(names, on="run")[[*keys, "beat", "src", "dst"]]
        return spark.createDataFrame(table, f"{types}beat int, src int, dst int")
    held = messages.select(*keys).distinct() if keys else spark.range(1).select()
    held = held.withColumn("src", F.explode(F.sequence(F.lit(0), F.lit(parts - 1)))).withColumn("dst", F.col("src"))
    out = held = checkpointed(held)
    out = out.select(*keys, F.lit(0).alias("beat"), "src", "dst")
    for beat in range(1, beats + 1):
        now = arrived.filter(F.col("beat") == beat).select(*keys, F.col("src").alias("via"), F.col("dst").alias("to"))
        passed = held.join(now, [F.col("dst") == F.col("via"), *[held[k].eqNullSafe(now[k]) for k in keys]]).select(*[held[k] for k in keys], "src", F.col("to").alias("dst"))
        held = checkpointed(held.unionByName(passed).distinct())
        out = out.unionByName(held.select(*keys, F.lit(beat).alias("beat"), "src", "dst"))
    return out


def heard_masks(who: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """(keys, beat, held): for each part, in order, the set of parts it is informed by, as bits; at most 63 parts."""
    masks = who.groupBy(*keys, "beat", "dst").agg(F.bit_or(F.expr("shiftleft(1L, src)")).alias("mask"))
    return masks.groupBy(*keys, "beat").agg(F.transform(F.array_sort(F.collect_list(F.struct("dst", "mask"))), lambda x: x["mask"]).alias("held"))


def itemset_knowledge(frequent: DataFrame, supports: DataFrame, who: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """(keys, beat, part_id, itemset, support): what each part sends to the combiner after each beat.

    A part counts in its own baskets whatever was frequent in a part it is informed by; those counts are fixed, so the whole
    protocol is a replay on the small table of supports.
    """
    heard = who.join(F.broadcast(frequent.select(F.col("part_id").alias("src"), "itemset")), "src").select(*keys, "beat", F.col("dst").alias("part_id"), "itemset").distinct()
    return heard.join(F.broadcast(supports.select("part_id", "itemset", "support")), ["part_id", "itemset"])


@dataclass
class GradientBeats:
    """Linear regression as beats: gradient steps on the part's rows, then the mean of the models heard of.

    ``rows`` is (part_id, y, x0, …); knowledge is one small row per part.
    """

    rows: DataFrame
    steps: int = 5
    rate: float = 0.5

    @property
    def _xs(self) -> list[str]:
        return clustering.dimensions(self.rows)

    def init(self) -> DataFrame:
        zero = [F.lit(0.0).alias(f"w{i}") for i in range(len(self._xs) + 1)]
        return clustering.on_driver(self.rows.select("part_id").distinct().select("part_id", *zero))

    def local(self, knowledge: DataFrame) -> DataFrame:
        terms = [F.lit(1.0), *[F.col(x) for x in self._xs]]
        for _ in range(self.steps):
            joined = self.rows.join(F.broadcast(knowledge), "part_id")
            error = sum((F.col(f"w{i}") * t for i, t in enumerate(terms)), F.lit(0.0)) - F.col("y")
            step = joined.groupBy("part_id", *[f"w{i}" for i in range(len(terms))]).agg(*[F.avg(error * t).alias(f"g{i}") for i, t in enumerate(terms)])
            knowledge = clustering.on_driver(step.select("part_id", *[F.round(F.col(f"w{i}") - self.rate * F.col(f"g{i}"), 9).alias(f"w{i}") for i in range(len(terms))]))
        return knowledge

    def merge(self, knowledge: DataFrame, heard: DataFrame) -> DataFrame:
        own = knowledge.select(F.col("part_id").alias("src"), F.col("part_id").alias("dst"))
        ws = [c for c in knowledge.columns if c[0] == "w"]
        got = heard.unionByName(own).join(knowledge.withColumnRenamed("part_id", "src"), "src")
        return clustering.on_driver(got.groupBy(F.col("dst").alias("part_id")).agg(*[F.round(F.avg(w), 9).alias(w) for w in ws]))

    def combine(self, knowledge: DataFrame) -> DataFrame:
        return knowledge.agg(*[F.round(F.avg(w), 9).alias(w) for w in knowledge.columns if w[0] == "w"])
