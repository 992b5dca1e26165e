"""Latencies, paths, deadlines, contacts and diffusion: the network as pure functions of hashes and traces."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from peerplan.functions.hashing import uniform, uniform_sql
from peerplan.sources.sinks import checkpointed


@dataclass(frozen=True)
class NetworkProfile:
    name: str
    mean_s: float
    rsd: float
    peers: int
    area_km2: float

    @property
    def log_moments(self) -> tuple[float, float]:
        s2 = math.log(1 + self.rsd**2)
        return math.log(self.mean_s) - s2 / 2, math.sqrt(s2)


#: The two published settings.
HOME_CARE = NetworkProfile("home_care", 27113.0, 2.43, 8000, 2284.0)
MALL = NetworkProfile("mall", 1936.0, 0.48, 5000, 0.16)
PROFILES = (HOME_CARE, MALL)


def latency(profile: NetworkProfile, *names: Column | str | int) -> Column:
    """Log-normal seconds with the profile's mean and relative deviation, by two hashes of the message's names."""
    mu, sigma = profile.log_moments
    z = F.sqrt(-2 * F.ln(uniform("u", *names))) * F.cos(2 * math.pi * uniform("w", *names))
    return F.exp(F.lit(mu) + F.lit(sigma) * z)


def latency_sql(profile: NetworkProfile, *names: str) -> str:
    mu, sigma = profile.log_moments
    u, w = (uniform_sql(f"'{k}'", *names) for k in "uw")
    return f"exp({mu!r} + {sigma!r} * sqrt(-2 * ln({u})) * cos({2 * math.pi!r} * {w}))"


def late_probability(mean_s: float, rsd: float, wait: float) -> float:
    """Probability that a message takes longer than ``wait``."""
    s2 = math.log(1 + rsd**2)
    return 0.5 * math.erfc((math.log(wait) - math.log(mean_s) + s2 / 2) / math.sqrt(2 * s2)) if wait > 0 else 1.0


def part_arrivals(spark: SparkSession, profile: NetworkProfile, parts: int, v: int, trials: int, seed: str = "net") -> DataFrame:
    """(trial, part_id, seconds): when a whole part reaches the combiner: to the collector, then the slowest of its slices."""
    base = spark.range(trials * parts).select((F.col("id") / parts).cast("int").alias("trial"), (F.col("id") % parts).cast("int").alias("part_id"))
    lat = lambda *k: latency(profile, seed, profile.name, F.col("trial"), F.col("part_id"), *k)
    slowest = F.greatest(*[lat("b", s) + lat("c", s) for s in range(v)]) if v > 1 else lat("b", 0) + lat("c", 0)
    return base.withColumn("seconds", lat("a") + slowest)


def completion_times(arrivals: DataFrame, n: int, surpluses: list[int]) -> DataFrame:
    """(trial, m, seconds): when the n-th of the first n+m parts is in; one pass for all surpluses, a few numbers a group."""
    tried = arrivals.withColumn("m", F.explode(F.array(*map(F.lit, surpluses)))).filter(F.col("part_id") < n + F.col("m"))
    return tried.groupBy("trial", "m").agg(F.get(F.sort_array(F.collect_list("seconds")), F.lit(n - 1)).alias("seconds"))


def success_by_deadline(completion: DataFrame, profile: NetworkProfile, alphas: list[float]) -> DataFrame:
    """(profile, m, alpha, success): share of trials done within alpha times the mean latency."""
    tried = completion.withColumn("alpha", F.explode(F.array(*[F.lit(float(a)) for a in alphas])))
    ok = (F.col("seconds") <= F.col("alpha") * profile.mean_s).cast("double")
    return tried.groupBy("m", "alpha").agg(F.round(F.avg(ok), 6).alias("success")).select(F.lit(profile.name).alias("profile"), "m", "alpha", "success")


def recommend_deadline(success: DataFrame, p_s: float, profile: NetworkProfile) -> DataFrame:
    """(profile, m, alpha, seconds): least tried alpha that reaches ``p_s``."""
    return success.filter(F.col("success") >= p_s).groupBy("profile", "m").agg(F.min("alpha").alias("alpha")).withColumn("seconds", F.col("alpha") * profile.mean_s)


def presences_from_events(events: DataFrame, width: str = "1 hour") -> DataFrame:
    """(peer_id, place, t), distinct: who was seen where in which window."""
    return events.select("peer_id", "place", F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("t") if width == "1 hour" else F.window(F.col("ts").cast("timestamp"), width).getField("start").alias("t")).distinct()


def contacts_from_events(events: DataFrame, width: str = "1 hour") -> DataFrame:
    """(a, b, t): peers seen at one place in one window. Distinct (peer, place, window) first, so a hot place is a set of peers.

    Two that share several places in a window meet in the least of them, so pairs are distinct as they are made and none is
    shuffled or stored.
    """
    seen = presences_from_events(events, width).filter("peer_id IS NOT NULL AND place IS NOT NULL AND t IS NOT NULL")
    stays = seen.groupBy("peer_id", "t").agg(F.array_sort(F.collect_set("place")).alias("places"))
    # The places before this one; for most peers there are none, and nothing is compared.
    turns = stays.select("peer_id", "t", "places", F.posexplode("places").alias("turn", "place"))
    stops = turns.select("peer_id", "t", "place", F.when(F.col("turn") > 0, F.slice("places", F.lit(1), F.col("turn"))).alias("before"))
    first = F.col("l.before").isNull() | F.col("r.before").isNull() | ~F.arrays_overlap("l.before", "r.before")
    met = stops.alias("l").join(stops.alias("r").hint("merge"), ["place", "t"])
    return met.filter((F.col("l.peer_id") < F.col("r.peer_id")) & first).select(F.col("l.peer_id").alias("a"), F.col("r.peer_id").alias("b"), "t")


def epidemic_arrival(contacts: DataFrame, source: int, rounds: int | None = None) -> DataFrame:
    """(peer_id, t_arrival): earliest time a message from ``source`` reaches each peer, carried from contact to contact.

    Each round hands every carrier's copy to whoever it meets from then on; stops when no arrival gets earlier, or after ``rounds``.
    """
    both = contacts.select(F.col("a").alias("src"), F.col("b").alias("dst"), "t").unionByName(contacts.select(F.col("b").alias("src"), F.col("a").alias("dst"), "t"))
    both = checkpointed(both)

    def meet(known: DataFrame) -> DataFrame:
        met = known.join(both, known.peer_id == both.src).filter(F.col("t") >= F.col("t_arrival"))
        return met.select(F.col("dst").alias("peer_id"), F.col("t").alias("t_arrival"))

    return _arrivals(both, source, rounds, meet)


def epidemic_arrival_at(presences: DataFrame, source: int, rounds: int | None = None) -> DataFrame:
    """``epidemic_arrival`` of the contacts of all who share a (place, t): through the places, so no pair of peers is formed.

    A copy that is at a place when a window's meeting takes place is with all who are there. Work a round is in proportion to
    the presences, not to the contacts.
    """
    seen = presences.filter("peer_id IS NOT NULL AND place IS NOT NULL AND t IS NOT NULL").select("peer_id", "place", "t").distinct()
    crowd = seen.groupBy("place", "t").agg(F.count("*").alias("n")).filter("n > 1").select("place", "t")
    seen = checkpointed(seen.join(crowd, ["place", "t"]))

    def meet(known: DataFrame) -> DataFrame:
        held = known.join(seen, "peer_id").filter(F.col("t") >= F.col("t_arrival")).select("place", "t").distinct()
        return seen.join(held, ["place", "t"]).select("peer_id", F.col("t").alias("t_arrival"))

    return _arrivals(seen, source, rounds, meet)


def _arrivals(timed: DataFrame, source: int, rounds: int | None, meet: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """The arrivals that ``meet`` hands on, round by round, from the first time of ``timed``."""
    spark, kind = timed.sparkSession, dict(timed.dtypes)["t"]
    first = timed.agg(F.min("t").alias("t_arrival")).first().t_arrival
    if first is None:
        return spark.createDataFrame([], f"peer_id bigint, t_arrival {kind}")
    known = spark.createDataFrame([(source,)], "peer_id bigint").withColumn("t_arrival", F.lit(first).cast(kind))
    mark, turn = None, 0
    while rounds is None or turn < rounds:
        known = checkpointed(known.unionByName(meet(known)).groupBy("peer_id").agg(F.min("t_arrival").alias("t_arrival")))
        now = known.agg(F.count("*"), F.sum(F.xxhash64("peer_id", "t_arrival").cast("decimal(38,0)"))).first()
        if now == mark:
            break
        mark, turn = now, turn + 1
    return known
