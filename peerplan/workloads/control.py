"""Plans, assignment, sealing, advice, contacts and latency."""

from __future__ import annotations

from pyspark.sql import functions as F

from peerplan.operators import network
from peerplan.plans import advisor, planner, ring, sealing
from peerplan.sources.tables import EVENTS_SQL, Tables, crowd_events, persons
from peerplan.workloads.registry import query

_ROLES = "op_id, role, CAST(part_id AS INTEGER) AS part_id, CAST(slice_id AS INTEGER) AS slice_id, CAST(rank AS INTEGER) AS rank"


def plan_sql(n: int, v: int, ranks: int = 1) -> str:
    tag = "CASE WHEN r = 0 THEN '' ELSE '#' || r END"
    return f"""SELECT {_ROLES} FROM (
  SELECT 'collector-' || p || {tag} AS op_id, 'collector' AS role, p AS part_id, NULL AS slice_id, r AS rank FROM range({n}) AS a(p), range({ranks}) AS c(r)
  UNION ALL SELECT 'worker-' || p || '-' || s || {tag}, 'worker', p, s, r FROM range({n}) AS a(p), range({v}) AS b(s), range({ranks}) AS c(r)
  UNION ALL SELECT 'combiner' || {tag}, 'combiner', NULL, NULL, r FROM range({ranks}) AS c(r)
  UNION ALL SELECT 'querier', 'querier', NULL, NULL, 0)"""


@query(plan_sql(1, 1))
def plan_tree(spark, sf_dir):
    return planner.build_plan().operators_df(spark)


@query(plan_sql(10, 1))
def plan_horizontal(spark, sf_dir):
    return planner.build_plan(10).operators_df(spark)


@query(plan_sql(1, 3))
def plan_vertical(spark, sf_dir):
    return planner.build_plan(1, 3).operators_df(spark)


@query(plan_sql(10, 3, 2))
def plan_combined(spark, sf_dir):
    return planner.build_plan(10, 3, "backup", b=1).operators_df(spark)


_SETS = {"head_count": {"nation"}, "by_segment": {"segment", "nation"}, "balance": {"balance"}, "rich_segment": {"balance", "segment"}}


@query("SELECT * FROM (VALUES (0, 'by_segment'), (0, 'head_count'), (1, 'balance'), (1, 'rich_segment')) AS t(slice_id, stat)")
def vertical_separation(spark, sf_dir):
    """No slice may see nation, segment and balance together."""
    slices = planner.vertical_slices(_SETS, [{"nation", "segment", "balance"}])
    return spark.createDataFrame([(i, s) for i, names in slices.items() for s in names], "slice_id int, stat string")


CHAIN_SQL = "WITH RECURSIVE chain(step, point) AS (SELECT 0, sha256('query-1') UNION ALL SELECT step + 1, sha256(point) FROM chain WHERE step < {last})"
_RING = "ring AS (SELECT c_custkey AS peer_id, sha256(CAST(c_custkey AS VARCHAR)) AS ring_key FROM customer)"
_NEXT = "coalesce((SELECT arg_min(peer_id, ring_key) FROM ring WHERE ring_key > point), (SELECT arg_min(peer_id, ring_key) FROM ring))"
OPS = ["collector-0", "worker-0-0", "worker-0-1", "worker-0-2", "combiner"]


def customer_ring(spark, sf_dir):
    return ring.ring_of(Tables(spark, sf_dir).customer.select(F.col("c_custkey").alias("peer_id")))


@query(CHAIN_SQL.format(last=4) + f", {_RING} SELECT ['collector-0', 'worker-0-0', 'worker-0-1', 'worker-0-2', 'combiner'][step + 1] AS op_id, CAST(step AS INTEGER) AS step, point, {_NEXT} AS peer_id FROM chain")
def ring_assign(spark, sf_dir):
    return ring.assign_processors(customer_ring(spark, sf_dir), ring.digest_of("query-1"), OPS)


@query(f"WITH {_RING}, p AS (SELECT unnest([repeat('f', 64), repeat('0', 64)]) AS point) SELECT point, {_NEXT} AS peer_id FROM p")
def ring_wrap(spark, sf_dir):
    points = ring.points_df(spark, [("top", 0, "f" * 64), ("bottom", 1, "0" * 64)])
    return ring.successors(customer_ring(spark, sf_dir), points).select("point", "peer_id")


@query()
def ring_conflict(spark, sf_dir):
    """Six peers, five operators: collisions are certain, both rules give every operator a peer of its own."""
    few = customer_ring(spark, sf_dir).filter("peer_id < 6")
    out = [ring.assign_processors(few, ring.digest_of("query-1"), OPS, rule).select(F.lit(rule).alias("rule"), "op_id", "peer_id") for rule in ("rehash", "successor")]
    return out[0].unionByName(out[1])


@query(CHAIN_SQL.format(last=4) + f", {_RING}, own AS (SELECT step, {_NEXT} AS peer_id FROM chain) SELECT ['collector-0', 'worker-0-0', 'worker-0-1', 'worker-0-2', 'combiner'][a.step + 1] AS op_id, a.peer_id AS expected, b.peer_id AS claimed FROM own a JOIN own b ON b.step = 4 - a.step WHERE a.step IN (1, 3)")
def ring_audit(spark, sf_dir):
    """The peers of the second and fourth operator are exchanged; the audit finds these two."""
    honest = ring.assign_processors(customer_ring(spark, sf_dir), ring.digest_of("query-1"), OPS)
    swap = F.when(F.col("step") == 1, 3).when(F.col("step") == 3, 1).otherwise(F.col("step"))
    claimed = honest.select("op_id", swap.alias("s")).join(honest.select(F.col("step").alias("s"), "peer_id"), "s")
    return ring.audit_assignment(honest, claimed)


@query(CHAIN_SQL.format(last=4) + f", {_RING}, own AS (SELECT step, point, {_NEXT} AS peer_id FROM chain) SELECT ['collector-0', 'worker-0-0', 'worker-0-1', 'worker-0-2', 'combiner'][step + 1] AS op_id, CASE WHEN step = 2 THEN (SELECT peer_id FROM own WHERE step = 0) ELSE peer_id END AS peer_id, step <> 2 AS ok FROM own")
def ring_audit_local(spark, sf_dir):
    """The third operator is claimed by the first one's peer, which its own check refuses."""
    own = customer_ring(spark, sf_dir)
    honest = ring.assign_processors(own, ring.digest_of("query-1"), OPS)
    first = honest.filter("step = 0").select(F.col("peer_id").alias("thief"))
    claimed = honest.join(F.broadcast(first)).select("op_id", "point", F.when(F.col("step") == 2, F.col("thief")).otherwise(F.col("peer_id")).alias("peer_id"))
    return ring.audit_local(own, claimed)


@query()
def ring_biased(spark, sf_dir):
    """Richer peers stand on the ring up to three times: (favoured, peers, duties) over 2,000 points."""
    t = Tables(spark, sf_dir)
    peers = t.customer.select(F.col("c_custkey").alias("peer_id"), F.when(F.col("c_acctbal") > 5000, 3).otherwise(1).alias("w"))
    own = ring.ring_of(peers, weight=F.col("w"))
    points = ring.points_df(spark, [(str(i), i, p) for i, p in enumerate(ring.hash_chain(ring.digest_of("biased"), 2000))])
    duties = ring.successors(own, points).groupBy("peer_id").agg(F.count("*").alias("n"))
    return peers.join(duties, "peer_id", "left").groupBy((F.col("w") > 1).alias("favoured")).agg(F.count("*").alias("peers"), F.sum(F.coalesce("n", F.lit(0))).alias("duties"))


@query("SELECT count(*) AS messages, count(*) AS opened_by_recipient, CAST(0 AS BIGINT) AS opened_by_other, CAST(0 AS BIGINT) AS opened_on_other_edge FROM customer")
def sealed_roundtrip(spark, sf_dir):
    peers = Tables(spark, sf_dir).customer.select(F.col("c_custkey").cast("string").alias("src"), F.lit("collector-0").alias("dst"), F.col("c_name").alias("payload"), F.col("c_name").alias("sent"))
    sealed = sealing.seal(peers, "payload", "src", "dst").withColumn("thief", F.lit("worker-0-0")).withColumn("moved", F.lit("0-0"))
    opened = sealing.unseal(sealed, "src", "dst", "dst", "a")
    opened = sealing.unseal(opened, "src", "dst", "thief", "b")
    opened = sealing.unseal(opened, "moved", "dst", "dst", "c")
    return opened.agg(F.count("*").alias("messages"), F.count_if(F.col("a") == F.col("sent")).alias("opened_by_recipient"), F.count("b").alias("opened_by_other"), F.count("c").alias("opened_on_other_edge"))


def _code(role: str) -> str:
    return f"sha256(concat_ws('|', 'code', '{role}', op_id, peer_id))"


@query(f"""WITH {_RING}, held AS MATERIALIZED (SELECT op_id, p, {_NEXT} AS peer_id FROM (SELECT op_id, p, sha256(op_id) AS point FROM (
  SELECT 'collector-' || p AS op_id, p FROM range(2) AS a(p) UNION ALL SELECT 'worker-' || p || '-' || s, p FROM range(2) AS a(p), range(2) AS b(s) UNION ALL SELECT unnest(['combiner', 'querier']), NULL))),
c AS (SELECT p, op_id, sha256({_code('collector')}) AS evidence FROM held WHERE op_id LIKE 'collector%'),
w AS (SELECT h.op_id, sha256(concat_ws('|', h.code, c.evidence)) AS evidence FROM (SELECT *, {_code('worker')} AS code FROM held WHERE op_id LIKE 'worker%') h JOIN c USING (p)),
k AS (SELECT op_id, sha256(concat_ws('|', {_code('combiner')}, (SELECT string_agg(evidence, ',' ORDER BY evidence) FROM w))) AS evidence FROM held WHERE op_id = 'combiner')
SELECT op_id, CAST(0 AS INTEGER) AS level, evidence FROM c UNION ALL SELECT op_id, 1, evidence FROM w UNION ALL SELECT op_id, 2, evidence FROM k
UNION ALL SELECT op_id, 3, sha256(concat_ws('|', {_code('querier')}, (SELECT evidence FROM k))) FROM held WHERE op_id = 'querier'""")
def attestation(spark, sf_dir):
    """Every operator's code is bound to the customer that runs it, the next on the ring after the hash of its name."""
    plan = planner.build_plan(2, 2)
    points = plan.operators_df(spark).select("op_id", F.lit(0).alias("step"), F.sha2("op_id", 256).alias("point"))
    return sealing.attest_plan(spark, plan, ring.successors(customer_ring(spark, sf_dir), points).select("op_id", "peer_id"))


@query()
def advisor_table(spark, sf_dir):
    """Advice where operators are lost as often as the given customers withhold their consent."""
    refused = persons(Tables(spark, sf_dir)).agg(F.avg((~F.col("consent")).cast("double"))).first()[0]
    return advisor.advisor_table(spark, refused)


@query(f"WITH {EVENTS_SQL}, seen AS (SELECT DISTINCT peer_id, place, date_trunc('hour', ts) AS t FROM crowd) SELECT DISTINCT l.peer_id AS a, r.peer_id AS b, CAST(l.t AS TIMESTAMP) AS t FROM seen l JOIN seen r USING (place, t) WHERE l.peer_id < r.peer_id")
def contacts(spark, sf_dir):
    return network.contacts_from_events(crowd_events(Tables(spark, sf_dir)))


@query()
def epidemic_arrival(spark, sf_dir):
    """A message from peer 0 through a month of meetings."""
    return network.epidemic_arrival_at(network.presences_from_events(crowd_events(Tables(spark, sf_dir))), 0)


def _moments_sql(p: network.NetworkProfile) -> str:
    return f"SELECT '{p.name}' AS profile, round(avg(x), 2) AS mean_s, round(stddev_pop(x) / avg(x), 4) AS rsd FROM (SELECT {network.latency_sql(p, repr('moments'), 'i')} AS x FROM range(100000) AS t(i))"


@query(" UNION ALL ".join(map(_moments_sql, network.PROFILES)))
def latency_moments(spark, sf_dir):
    out = None
    for p in network.PROFILES:
        x = spark.range(100_000).select(network.latency(p, "moments", F.col("id")).alias("x"))
        row = x.agg(F.round(F.avg("x"), 2).alias("mean_s"), F.round(F.stddev_pop("x") / F.avg("x"), 4).alias("rsd")).select(F.lit(p.name).alias("profile"), "mean_s", "rsd")
        out = row if out is None else out.unionByName(row)
    return out


def _stats_sql(p: network.NetworkProfile) -> str:
    return f"SELECT '{p.name}' AS profile, count(*) AS messages, round(avg(x), 2) AS mean_s, round(stddev_pop(x) / avg(x), 4) AS rsd FROM (SELECT {network.latency_sql(p, repr('stats'), 'c_custkey')} AS x FROM customer)"


@query(" UNION ALL ".join(map(_stats_sql, network.PROFILES)))
def latency_stats(spark, sf_dir):
    """One message from every customer in each setting."""
    out = None
    for p in network.PROFILES:
        x = Tables(spark, sf_dir).customer.select(network.latency(p, "stats", F.col("c_custkey")).alias("x"))
        row = x.agg(F.count("*").alias("messages"), F.round(F.avg("x"), 2).alias("mean_s"), F.round(F.stddev_pop("x") / F.avg("x"), 4).alias("rsd")).select(F.lit(p.name).alias("profile"), "messages", "mean_s", "rsd")
        out = row if out is None else out.unionByName(row)
    return out


def path_sql(p: network.NetworkProfile, parts: int, v: int, trials: int) -> str:
    lat = lambda k: network.latency_sql(p, "'net'", f"'{p.name}'", "t", "p", *k)
    slices = ", ".join(f"{lat((chr(39) + 'b' + chr(39), str(s)))} + {lat((chr(39) + 'c' + chr(39), str(s)))}" for s in range(v))
    return f"SELECT CAST(t AS INTEGER) AS trial, CAST(p AS INTEGER) AS part_id, {lat((chr(39) + 'a' + chr(39),))} + greatest({slices}) AS seconds FROM range({trials}) AS x(t), range({parts}) AS y(p)"


@query(f"SELECT part_id, round(avg(seconds), 2) AS mean_s FROM ({path_sql(network.MALL, 10, 3, 300)}) GROUP BY 1")
def path_latency(spark, sf_dir):
    """Mean time until each part of the plan reaches the combiner."""
    return network.part_arrivals(spark, network.MALL, 10, 3, 300).groupBy("part_id").agg(F.round(F.avg("seconds"), 2).alias("mean_s"))
