"""Who sees what: exposure beyond an ideal run, leakage through compromised peers, balance of duties, costs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from peerplan.functions.hashing import happens
from peerplan.operators import backup
from peerplan.operators.network import NetworkProfile, completion_times, part_arrivals
from peerplan.plans import ring
from peerplan.plans.planner import build_plan, vertical_slices
from peerplan.plans.spec import QuerySpec


def expected_exposure(spark: SparkSession, c: int, n: int, b: int, m: int, p_f: float) -> DataFrame:
    """(strategy, tuples): a passive backup's data is exposed when all before it are lost, an active one's always, a surplus person's once."""
    rows = [("none", float(c)), ("backup_passive", round(c * sum(p_f**j for j in range(b + 1)), 6)), ("backup_active", float(c * (b + 1))), ("surplus", round(c * (n + m) / n, 6))]
    return spark.createDataFrame(rows, "strategy string, tuples double")


def measured_exposure(chosen: DataFrame, per_part: int, n: int, m: int) -> DataFrame:
    """(strategy, tuples, beyond_ideal) of collectors, from the replicas that really worked."""
    own = chosen.filter("role = 'collector'").agg((F.sum("activated") * per_part).cast("bigint").alias("tuples")).select(F.lit("backup").alias("strategy"), "tuples")
    sur = chosen.sparkSession.createDataFrame([("surplus", per_part * (n + m))], "strategy string, tuples bigint")
    return own.unionByName(sur).withColumn("beyond_ideal", F.col("tuples") - per_part * n)


def compromised(peers: DataFrame, share: float = 0.01) -> DataFrame:
    return peers.filter(happens(share, "compromised", F.col("peer_id"))).select("peer_id")


def operator_sights(spark: SparkSession, n: int, v: int, m: int, b: int, per_part: int) -> DataFrame:
    """(op_id, role, part_id, tuples): what each operator of a plan sees in clear."""
    plan = build_plan(n, v, "surplus" if m else "backup" if b else "none", b=b, m=m).operators_df(spark)
    return plan.filter("role IN ('collector', 'worker')").select("op_id", "role", "part_id", F.lit(per_part).cast("bigint").alias("tuples"))


def assigned_sights(spark: SparkSession, query: QuerySpec, n: int, v: int, m: int = 0, b: int = 0, share: float = 0.01) -> DataFrame:
    """(op_id, role, part_id, tuples, peer_id, bad): a plan's operators on the ring, with their peers' state."""
    peers = query.universe().select("peer_id")
    sights = operator_sights(spark, n, v, m, b, query.snapshot.cardinality // n)
    ops = [r.op_id for r in sights.select("op_id").orderBy("op_id").collect()]
    duty = ring.assign_processors(ring.ring_of(peers), ring.digest_of(query.text), ops)
    bad = compromised(peers, share).withColumn("bad", F.lit(True))
    return sights.join(duty.select("op_id", "peer_id"), "op_id").join(bad, "peer_id", "left").withColumn("bad", F.coalesce("bad", F.lit(False)))


def leakage(spark: SparkSession, query: QuerySpec, collected: DataFrame, n: int, v: int, m: int, share: float = 0.05) -> DataFrame:
    """One row: (operators, bad_operators, leaked_tuples, leaked_people): people are counted once however often they are seen."""
    sights = assigned_sights(spark, query, n, v, m=m, share=share)
    parts = sights.filter("bad").select("part_id").distinct()
    people = collected.join(F.broadcast(parts), "part_id").agg(F.count_distinct("peer_id").alias("leaked_people"))
    got = sights.agg(F.count("*").alias("operators"), F.count_if("bad").alias("bad_operators"), F.coalesce(F.sum(F.when(F.col("bad"), F.col("tuples"))), F.lit(0)).alias("leaked_tuples"))
    return got.join(people)


def compare(spark: SparkSession, query: QuerySpec, n: int, v: int, b: int, m: int, p_f: float, share: float = 0.01) -> DataFrame:
    """(strategy, operators, tuples, most_per_person, bad_tuples): none, backup and surplus on the same ring."""
    per_part, out = query.snapshot.cardinality // n, None
    ranks = backup.choose_ranks(spark, n, v, b, p_f, "run")
    worked = ranks.filter("role <> 'combiner'").select(F.col("op").alias("base"), "activated")
    for name, mm, bb in (("none", 0, 0), ("backup", 0, b), ("surplus", m, 0)):
        s = assigned_sights(spark, query, n, v, m=mm, b=bb, share=share)
        if name == "backup":  # only the replicas that worked saw anything
            rank = F.coalesce(F.expr("try_cast(regexp_extract(op_id, '#([0-9]+)$', 1) AS INT)"), F.lit(0))
            s = s.withColumn("base", F.regexp_replace("op_id", "#.*$", "")).join(worked, "base").filter(rank < F.col("activated"))
        collectors = s.filter("role = 'collector'").groupBy("part_id").agg(F.count("*").alias("times"))
        most = collectors.agg(F.max("times").alias("most_per_person"))
        row = s.agg(F.count("*").alias("operators"), F.sum(F.when(F.col("role") == "collector", F.col("tuples"))).alias("tuples"), F.coalesce(F.sum(F.when(F.col("bad"), F.col("tuples"))), F.lit(0)).alias("bad_tuples"))
        row = row.join(most).select(F.lit(name).alias("strategy"), "operators", "tuples", "most_per_person", "bad_tuples")
        out = row if out is None else out.unionByName(row)
    return out


def co_exposure(spark: SparkSession, stats: dict[str, set[str]], forbidden: list[set[str]], people: int) -> DataFrame:
    """(slicing, forbidden, slices, exposed): people of whom some operator sees a whole forbidden set, with and without separation."""
    rows = []
    apart = vertical_slices(stats, [f for f in forbidden if not any(f <= a for a in stats.values())])
    for name, slices in (("one_worker", {0: list(stats)}), ("separated", apart)):
        for f in forbidden:
            hit = sum(f <= set().union(*(stats[s] for s in own)) for own in slices.values())
            rows.append((name, ",".join(sorted(f)), len(slices), people * hit))
    return spark.createDataFrame(rows, "slicing string, forbidden string, slices int, exposed bigint")


def assignment_balance(peers: DataFrame, queries: int, operators: int) -> DataFrame:
    """One row: (assignments, peers, most, chi2_per_peer): duties over many queries' chains against an even spread.

    All chains' points are looked up in one scan of the peers.
    """
    spark, own = peers.sparkSession, ring.ring_of(peers)
    points = [(f"{q}/{i}", i, p) for q in range(queries) for i, p in enumerate(ring.hash_chain(ring.digest_of(f"query {q}"), operators))]
    got = ring.successors(own, ring.points_df(spark, points)).groupBy("peer_id").agg(F.count("*").alias("n"))
    n, total = peers.count(), queries * operators
    mean = total / n
    spread = got.agg(F.max("n").alias("most"), F.count("*").alias("busy"), F.sum(F.pow(F.col("n") - mean, 2)).alias("s"))
    return spread.select(F.lit(total).alias("assignments"), F.lit(n).cast("bigint").alias("peers"), "most", F.round((F.col("s") + (n - F.col("busy")) * mean**2) / mean / n, 4).alias("chi2_per_peer"))


def run_costs(spark: SparkSession, n: int, v: int, b: int, m: int, profile: NetworkProfile, trials: int = 300) -> DataFrame:
    """(strategy, operators, messages, hops, mean_seconds): simulated cost of a plan; time until the n-th part is combined."""
    out = []
    for name, mm, bb in (("none", 0, 0), ("backup", 0, b), ("surplus", m, 0)):
        plan = build_plan(n, v, {"none": "none", "backup": "backup", "surplus": "surplus"}[name], b=bb, m=mm)
        out.append((name, len(plan.operators), len(plan.edges), 4, mm))
    plans = spark.createDataFrame(out, "strategy string, operators int, messages int, hops int, m int")
    done = completion_times(part_arrivals(spark, profile, n + m, v, trials), n, [0, m]).groupBy("m").agg(F.round(F.avg("seconds"), 3).alias("mean_seconds"))
    return plans.join(done, "m").drop("m")
