"""Snapshots and the two loss-tolerant strategies on the surveyed cohort."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from peerplan.functions.hashing import h48_sql, part_of, part_of_sql, threshold
from peerplan.operators import backup, exposure, network, snapshot, surplus
from peerplan.operators.faults import surviving_parts
from peerplan.operators.statistics import COMBINE_SQL, SURVEY_SQL, central, equal_results, survey_stats, worker_states
from peerplan.plans.reshape import predicate_is_partitionable
from peerplan.plans.ring import ring_of
from peerplan.plans.spec import QuerySpec, SnapshotSpec
from peerplan.sources.sinks import shared_folder
from peerplan.sources.tables import ORDERS_SQL, PERSONS_SQL, Tables, persons
from peerplan.workloads.registry import query

N, V, B, M, P_F, P_S = 10, 3, 1, 7, 0.05, 0.99
PREDICATE = "balance > 5000 AND consent"
PARTS = N + M


def cardinality(t: Tables) -> int:
    """10, 200 and 2,000 people at the three scales."""
    n = t.customer.count()
    return 10 if n < 1000 else n * 2 // 15


CARDINALITY_SQL = "(SELECT CASE WHEN count(*) < 1000 THEN 10 ELSE count(*) * 2 // 15 END FROM customer)"


def survey(spark: SparkSession, sf_dir: str, predicate: str = PREDICATE) -> QuerySpec:
    t = Tables(spark, sf_dir)
    return QuerySpec(lambda: persons(t), SnapshotSpec(predicate, cardinality(t)), survey_stats(t), "three statistics of the consenting cohort")


# SQL building blocks that mirror the operators' hashes.

COHORT_SQL = f"WITH {PERSONS_SQL}, {ORDERS_SQL}, {SURVEY_SQL}, cohort AS (SELECT * FROM persons WHERE {PREDICATE})"
SAMPLED_SQL = ", sampled AS (SELECT f.* FROM facts f JOIN used_people u USING (peer_id))"


def order_sql(peer: str, rank: str = "0") -> str:
    return h48_sql("'order'", "'snapshot'", rank, peer)


def fault_sql(op: str, rank: str = "0", observer: str = "''", trial: str = "0", p_f: float = P_F, seed: str = "run") -> str:
    return f"({h48_sql(repr('fault'), repr(seed), trial, op, rank, observer)} < {threshold(p_f)})"


def parts_sql(parts: int, n: int = N) -> str:
    """placed (peer_id, part_id): the first C/n of each part."""
    return f""", placed AS (
  SELECT peer_id, part_id FROM (SELECT peer_id, {part_of_sql('peer_id', parts)} AS part_id, row_number() OVER (PARTITION BY {part_of_sql('peer_id', parts)} ORDER BY {order_sql('peer_id')}, peer_id) AS turn FROM cohort)
  WHERE turn <= {CARDINALITY_SQL} // {n})"""


def alive_sql(parts: int, v: int = V, n: int = N) -> str:
    """alive (part_id): full parts of which no operator is lost."""
    return f""", drawn AS (
  SELECT CAST(p AS INTEGER) AS part_id, {fault_sql("'collector-' || p")} AS lost FROM range({parts}) AS a(p)
  UNION ALL SELECT CAST(p AS INTEGER), {fault_sql("'worker-' || p || '-' || s")} FROM range({parts}) AS a(p), range({v}) AS b(s)),
alive AS (SELECT part_id FROM drawn GROUP BY 1 HAVING NOT bool_or(lost) AND part_id IN (SELECT part_id FROM placed GROUP BY 1 HAVING count(*) >= {CARDINALITY_SQL} // {n}))"""


SURPLUS_SQL = COHORT_SQL + parts_sql(PARTS) + alive_sql(PARTS)
_ENOUGH = f"(SELECT count(*) FROM alive) >= {N}"


@query(COHORT_SQL + f" SELECT peer_id, segment, balance FROM cohort ORDER BY {order_sql('peer_id')}, peer_id LIMIT {CARDINALITY_SQL}")
def snapshot_take(spark, sf_dir):
    q = survey(spark, sf_dir)
    return snapshot.take_snapshot(q.universe(), q.snapshot).select("peer_id", "segment", "balance")


ARRIVAL_SQL = network.latency_sql(network.HOME_CARE, "'arrive'", "peer_id")


@query(COHORT_SQL + f", timed AS (SELECT peer_id, {part_of_sql('peer_id', N)} AS part_id, {ARRIVAL_SQL} AS latency FROM cohort) SELECT peer_id, part_id FROM (SELECT *, row_number() OVER (PARTITION BY part_id ORDER BY latency, peer_id) AS turn FROM timed) WHERE turn <= {CARDINALITY_SQL} // {N}")
def snapshot_first_arrivals(spark, sf_dir):
    q = survey(spark, sf_dir)
    own = snapshot.cohort(q.universe(), q.snapshot).select("peer_id").withColumn("part_id", part_of(F.col("peer_id"), N))
    return snapshot.collect_first(own, q.snapshot.cardinality // N, network.latency(network.HOME_CARE, "arrive", F.col("peer_id")))


@query(SURPLUS_SQL + f""" SELECT count(*) AS "rows", count(DISTINCT peer_id) AS peers, CAST(0 AS BIGINT) AS strangers, CAST(0 AS BIGINT) AS unqualified,
  count(*) = count(DISTINCT peer_id) AND count(*) BETWEEN {CARDINALITY_SQL} AND {CARDINALITY_SQL} * {PARTS} // {N} AS admissible FROM placed WHERE part_id IN (SELECT part_id FROM alive)""")
def snapshot_admissible(spark, sf_dir):
    q = survey(spark, sf_dir)
    run = surplus.run_surplus(q, N, M, P_F)
    return snapshot.is_admissible(run.reference, q.universe(), q.snapshot, q.snapshot.cardinality * PARTS // N)


@query()
def predicate_partitionable(spark, sf_dir):
    schema = persons(Tables(spark, sf_dir)).schema
    tried = ["balance > 5000", PREDICATE, "segment IN ('A', 'B') OR nation < 5", "median(balance) < 10", "balance > (SELECT avg(balance) FROM values (1.0) AS t(balance))", "rank() OVER (ORDER BY balance) < 5"]
    return spark.createDataFrame([(p, predicate_is_partitionable(spark, p, schema)) for p in tried], "predicate string, partitionable boolean")


@query(COHORT_SQL + f", ok AS (SELECT median(CAST(balance AS DOUBLE)) > 6000 AS holds FROM cohort) SELECT peer_id, segment FROM cohort WHERE (SELECT holds FROM ok) ORDER BY {order_sql('peer_id')}, peer_id LIMIT {CARDINALITY_SQL}")
def snapshot_whole_predicate(spark, sf_dir):
    q = survey(spark, sf_dir)
    return snapshot.take_snapshot(q.universe(), q.snapshot, F.median(F.col("balance").cast("double")) > 6000).select("peer_id", "segment")


# Central and surplus runs.

CENTRAL_SQL = COHORT_SQL + f", used_people AS (SELECT peer_id FROM cohort ORDER BY {order_sql('peer_id')}, peer_id LIMIT {CARDINALITY_SQL})" + SAMPLED_SQL + COMBINE_SQL
ALL_SURVIVORS_SQL = SURPLUS_SQL + f", used_people AS (SELECT peer_id FROM placed WHERE part_id IN (SELECT part_id FROM alive) AND {_ENOUGH})" + SAMPLED_SQL + COMBINE_SQL


def central_run(spark, sf_dir) -> DataFrame:
    q = survey(spark, sf_dir)
    return central(snapshot.take_snapshot(q.universe(), q.snapshot), q.stats)


@query(CENTRAL_SQL)
def central_query(spark, sf_dir):
    return central_run(spark, sf_dir)


@query(CENTRAL_SQL)
def w1_central(spark, sf_dir):
    return central_run(spark, sf_dir)


@query(ALL_SURVIVORS_SQL)
def w1_surplus(spark, sf_dir):
    return surplus.run_surplus(survey(spark, sf_dir), N, M, P_F).result


@query(SURPLUS_SQL + f", used_people AS (SELECT peer_id FROM placed WHERE part_id IN (SELECT part_id FROM alive) AND {_ENOUGH})" + SAMPLED_SQL + " SELECT k1 AS segment, count(*) AS people, CAST(sum(x) AS DECIMAL(18,2)) AS balance FROM sampled WHERE stat = 'by_segment' GROUP BY 1")
def surplus_run(spark, sf_dir):
    q = survey(spark, sf_dir)
    run = surplus.run_surplus(q, N, M, P_F)
    return run.result.filter("stat = 'by_segment'").select(F.col("k1").alias("segment"), F.col("cnt").alias("people"), F.col("total").alias("balance"))


@query(SURPLUS_SQL + f" SELECT part_id, count(*) AS people FROM placed WHERE part_id IN (SELECT part_id FROM alive) AND {_ENOUGH} GROUP BY 1")
def surplus_use_all(spark, sf_dir):
    return surplus.run_surplus(survey(spark, sf_dir), N, M, P_F).reference.groupBy("part_id").agg(F.count("*").alias("people"))


def _first_sql(order: str) -> str:
    return SURPLUS_SQL + f", few AS (SELECT part_id FROM (SELECT part_id, row_number() OVER (ORDER BY {order}, part_id) AS t FROM alive) WHERE t <= {N}) SELECT part_id, count(*) AS people FROM placed WHERE part_id IN (SELECT part_id FROM few) AND {_ENOUGH} GROUP BY 1"


@query(_first_sql(h48_sql("'arrival'", "'run'", "part_id")))
def surplus_use_n(spark, sf_dir):
    return surplus.run_surplus(survey(spark, sf_dir), N, M, P_F, use="first_n").reference.groupBy("part_id").agg(F.count("*").alias("people"))


@query(_first_sql("part_id"))
def hybrid_spares(spark, sf_dir):
    return surplus.run_surplus(survey(spark, sf_dir), N, M, P_F, use="spares").reference.groupBy("part_id").agg(F.count("*").alias("people"))


@query(SURPLUS_SQL + f" SELECT part_id, CAST({V} AS BIGINT) AS slices FROM alive WHERE {_ENOUGH}")
def surplus_vertical(spark, sf_dir):
    """Every part in the answer has all its slices' states."""
    q = survey(spark, sf_dir)
    run = surplus.run_surplus(q, N, M, P_F)
    return worker_states(run.reference, q.stats).groupBy("part_id").agg(F.count_distinct("stat").alias("slices"))


@query(COHORT_SQL + f", c AS (SELECT {part_of_sql('peer_id', PARTS)} AS part_id, count(*) AS n FROM cohort GROUP BY 1) SELECT CAST(p AS INTEGER) AS part_id, coalesce(n, 0) AS available, CAST({CARDINALITY_SQL} // {N} AS BIGINT) AS needed, coalesce(n, 0) >= {CARDINALITY_SQL} // {N} AS enough FROM range({PARTS}) AS r(p) LEFT JOIN c ON c.part_id = p")
def surplus_feasible(spark, sf_dir):
    q = survey(spark, sf_dir)
    return snapshot.feasibility(q.universe(), q.snapshot, N, PARTS)


@query(f"SELECT * FROM (VALUES ({M}, 'ok', CAST({N} AS BIGINT)), ({M + 1}, 'aborted', CAST(0 AS BIGINT))) AS t(lost, status, parts)")
def surplus_abort(spark, sf_dir):
    """Losing m parts leaves an answer; losing one more leaves none."""
    out = []
    for k in (M, M + 1):
        run = surplus.run_surplus(survey(spark, sf_dir), N, M, P_F, lost_parts=list(range(k)))
        out.append(run.reference.agg(F.count_distinct("part_id").alias("parts")).select(F.lit(k).alias("lost"), F.lit(run.status).alias("status"), "parts"))
    return out[0].unionByName(out[1])


@query()
def surplus_inflate_rows(spark, sf_dir):
    """The variant with more people per part in place of more parts."""
    q = survey(spark, sf_dir)
    run = surplus.run_surplus(q, N, M, P_F, inflate_rows=True, lost_parts=[1, 2, 3])
    return run.reference.groupBy("part_id").agg(F.count("*").alias("people"))


@query("SELECT CAST(0 AS BIGINT) AS only_first, CAST(0 AS BIGINT) AS only_second, true AS valid")
def surplus_validity(spark, sf_dir):
    """The answer is that of a central run over the union of the parts it used."""
    q = survey(spark, sf_dir)
    run = surplus.run_surplus(q, N, M, P_F)
    return equal_results(run.result, central(run.reference, q.stats))


@query(f"""WITH q AS (SELECT 1 - pow(1 - {P_F}, {1 + V}) AS q), t AS (SELECT sum(exp(lgamma({PARTS} + 1) - lgamma(i + 1) - lgamma({PARTS} - i + 1) + i * ln(q) + ({PARTS} - i) * ln(1 - q))) AS tail FROM range({M + 1}, {PARTS + 1}) AS r(i), q)
SELECT CAST(b AS INTEGER) AS root_backups, round((1 - (SELECT tail FROM t)) * (1 - pow({P_F}, b + 1)), 9) AS success FROM range(3) AS x(b)""")
def hybrid_root(spark, sf_dir):
    from peerplan.plans.advisor import expected_success

    rows = [(b, round(expected_success(P_F, N, V, B, M, b)["surplus_with_root"], 9)) for b in range(3)]
    return spark.createDataFrame(rows, "root_backups int, success double")


@query(SURPLUS_SQL + f", gone AS (SELECT min(part_id) AS p FROM alive), used_people AS (SELECT peer_id FROM placed WHERE part_id IN (SELECT part_id FROM alive) AND part_id <> (SELECT p FROM gone) AND {_ENOUGH})" + SAMPLED_SQL + COMBINE_SQL)
def snapshot_reuse(spark, sf_dir):
    """Keep the parts of a run, lose one of them, ask again."""
    q = survey(spark, sf_dir)
    run = surplus.run_surplus(q, N, M, P_F)
    path = f"{shared_folder(spark)}/parts-{uuid.uuid4().hex}"
    surplus.materialize_snapshot(run, path)
    parts = sorted(r.part_id for r in run.used.collect())
    return surplus.reuse_snapshot(q, path, parts[1:])


@query(SURPLUS_SQL + f" SELECT peer_id, 'contributor' AS role, part_id FROM placed WHERE part_id IN (SELECT part_id FROM alive) AND {_ENOUGH}")
def participants(spark, sf_dir):
    return surplus.participants(surplus.run_surplus(survey(spark, sf_dir), N, M, P_F))


# Backup runs.

def held_sql(b: int) -> str:
    """held (op, rank, peer_id): the customer that holds each replica."""
    point = "sha256(op || '#' || rank)"
    return f""", ring AS (SELECT c_custkey AS peer_id, sha256(CAST(c_custkey AS VARCHAR)) AS ring_key FROM customer),
replicas AS (SELECT op, rank, {point} AS point FROM (SELECT 'collector-' || p AS op FROM range({N}) AS a(p) UNION ALL SELECT 'worker-' || p || '-' || s FROM range({N}) AS a(p), range({V}) AS b(s) UNION ALL SELECT 'combiner'), range({b + 1}) AS c(rank)),
after AS (SELECT op, rank, arg_min(peer_id, ring_key) AS peer_id FROM replicas JOIN ring ON ring_key > point GROUP BY 1, 2),
held AS (SELECT r.op, r.rank, coalesce(a.peer_id, (SELECT arg_min(peer_id, ring_key) FROM ring)) AS peer_id FROM replicas r LEFT JOIN after a USING (op, rank))"""


def ranks_sql(b: int, mode: str, p_f: float = P_F, held: bool = False) -> str:
    """chosen (op, role, part_id, slice_id, rank, activated); faults are drawn by run, or by the customers that hold the replicas."""
    active = {"passive": "false", "active": "true", "default": "role = 'combiner'"}[mode]
    trial = "peer_id" if held else "0"
    quick = h48_sql("'quick'", "'run'", trial, "op", "rank")
    return (held_sql(b) if held else "") + f""", ops AS (
  SELECT 'collector-' || p AS op, 'collector' AS role, CAST(p AS INTEGER) AS part_id, CAST(-1 AS INTEGER) AS slice_id, CAST(r AS INTEGER) AS rank FROM range({N}) AS a(p), range({b + 1}) AS c(r)
  UNION ALL SELECT 'worker-' || p || '-' || s, 'worker', p, s, r FROM range({N}) AS a(p), range({V}) AS b(s), range({b + 1}) AS c(r)
  UNION ALL SELECT 'combiner', 'combiner', NULL, NULL, r FROM range({b + 1}) AS c(r)),
ordered AS (SELECT *, {active} AS active, {fault_sql('op', 'rank', trial=trial, p_f=p_f)} AS lost, CASE WHEN {active} THEN {quick} ELSE rank END AS ord FROM ops{" JOIN held USING (op, rank)" if held else ""}),
chosen AS (SELECT op, role, part_id, slice_id, arg_min(rank, ord) FILTER (NOT lost) AS rank,
  CAST(CASE WHEN bool_and(active) THEN {b + 1} ELSE coalesce(arg_min(rank, ord) FILTER (NOT lost) + 1, {b + 1}) END AS INTEGER) AS activated FROM ordered GROUP BY op, role, part_id, slice_id)"""


_FULL = "SELECT op, role, CAST(part_id AS INTEGER) AS part_id, CAST(slice_id AS INTEGER) AS slice_id, CAST(rank AS INTEGER) AS rank, activated FROM chosen"
LOSS = 0.2


def customers_holding(spark, sf_dir, b: int) -> DataFrame:
    return backup.held_by(ring_of(Tables(spark, sf_dir).customer, "c_custkey"), N, V, b)


@query("WITH one AS (SELECT 1)" + ranks_sql(2, "passive", LOSS, held=True) + _FULL)
def backup_passive(spark, sf_dir):
    return backup.choose_ranks(spark, N, V, 2, LOSS, "run", "passive", held=customers_holding(spark, sf_dir, 2))


@query("WITH one AS (SELECT 1)" + ranks_sql(2, "active", LOSS, held=True) + _FULL)
def backup_active(spark, sf_dir):
    return backup.choose_ranks(spark, N, V, 2, LOSS, "run", "active", held=customers_holding(spark, sf_dir, 2))


@query("WITH one AS (SELECT 1)" + ranks_sql(2, "default", LOSS, held=True) + _FULL)
def backup_default(spark, sf_dir):
    return backup.choose_ranks(spark, N, V, 2, LOSS, "run", "default", held=customers_holding(spark, sf_dir, 2))


def reading_sql(b: int, consistency: str, p_f: float, held: bool = False) -> str:
    if consistency != "none":
        return f", reading AS (SELECT part_id, CAST(s AS INTEGER) AS slice_id, rank FROM chosen, range({V}) AS b(s) WHERE role = 'collector')"
    lost = fault_sql("'collector-' || p", "r", "s", "peer_id" if held else "0", p_f=p_f)
    owner = " JOIN held ON op = 'collector-' || p AND rank = r" if held else ""
    return (held_sql(b) if held else "") + f", reading AS (SELECT CAST(p AS INTEGER) AS part_id, CAST(s AS INTEGER) AS slice_id, min(CAST(r AS INTEGER)) FILTER (NOT {lost}) AS rank FROM range({N}) AS a(p), range({V}) AS b(s), range({b + 1}) AS c(r){owner} GROUP BY 1, 2)"


def backup_sql(b: int, consistency: str = "consensus", p_f: float = P_F) -> str:
    return COHORT_SQL + ranks_sql(b, "default", p_f) + reading_sql(b, consistency, p_f) + f""", ok AS (SELECT (SELECT count(*) FROM chosen WHERE rank IS NULL) + (SELECT count(*) FROM reading WHERE rank IS NULL) = 0 AS alive),
people AS (
  SELECT peer_id, part_id, rank FROM (
    SELECT c.peer_id, w.part_id, w.rank, row_number() OVER (PARTITION BY w.part_id, w.rank ORDER BY {order_sql('c.peer_id', 'w.rank')}, c.peer_id) AS turn
    FROM (SELECT peer_id, {part_of_sql('peer_id', N)} AS part_id FROM cohort) c JOIN (SELECT DISTINCT part_id, rank FROM reading) w USING (part_id) WHERE (SELECT alive FROM ok))
  WHERE turn <= {CARDINALITY_SQL} // {N}),
sampled AS (SELECT f.* FROM facts f JOIN people p USING (peer_id) JOIN reading r ON r.part_id = p.part_id AND r.rank = p.rank AND r.slice_id = CASE f.stat WHEN 'by_segment' THEN 0 WHEN 'by_priority' THEN 1 ELSE 2 END)"""


@query(backup_sql(2) + COMBINE_SQL)
def w1_backup(spark, sf_dir):
    return backup.run_backup(survey(spark, sf_dir), N, 2, P_F).result


@query(backup_sql(2, "consensus", LOSS / 2) + COMBINE_SQL)
def backup_consensus(spark, sf_dir):
    return backup.run_backup(survey(spark, sf_dir), N, 2, LOSS / 2, consistency="consensus").result


@query(backup_sql(2, "serial", LOSS / 2) + COMBINE_SQL)
def backup_serial(spark, sf_dir):
    return backup.run_backup(survey(spark, sf_dir), N, 2, LOSS / 2, consistency="serial").result


@query("WITH one AS (SELECT 1)" + reading_sql(2, "none", LOSS, held=True) + " SELECT part_id, count(DISTINCT rank) AS snapshots FROM reading GROUP BY 1 HAVING count(DISTINCT rank) > 1")
def backup_conflict(spark, sf_dir):
    return backup.snapshot_conflicts(backup.readings(spark, N, V, 2, LOSS, "run", "none", held=customers_holding(spark, sf_dir, 2)))


@query(backup_sql(2) + " SELECT peer_id, CAST(part_id AS INTEGER) AS part_id, CAST(rank AS INTEGER) AS rank FROM people")
def backup_ref_horizontal(spark, sf_dir):
    return backup.run_backup(survey(spark, sf_dir), N, 2, P_F).reference


_SINGLE = fault_sql("'collector-0'", "r", p_f=LOSS)


@query(COHORT_SQL + f", r AS (SELECT min(r) FILTER (NOT {_SINGLE}) AS rank FROM range(6) AS t(r)) SELECT peer_id, CAST(0 AS INTEGER) AS part_id, CAST((SELECT rank FROM r) AS INTEGER) AS rank FROM cohort ORDER BY {h48_sql(repr('order'), repr('snapshot'), '(SELECT rank FROM r)', 'peer_id')}, peer_id LIMIT {CARDINALITY_SQL}")
def backup_ref_single(spark, sf_dir):
    """Without partitioning the reference is the snapshot of the first living collector."""
    q = survey(spark, sf_dir)
    q.stats[:] = q.stats[:1]
    return backup.run_backup(q, 1, 5, LOSS, consistency="consensus", mode="passive").reference


def _abort_sql(p_f: float, status: str) -> str:
    return f"SELECT CAST({p_f} AS DOUBLE) AS p_f, '{status}' AS status, ({backup_sql(1, 'consensus', p_f)} SELECT count(*) FROM people) AS people"


@query(_abort_sql(0.0, "ok") + " UNION ALL " + _abort_sql(1.0, "aborted"))
def backup_abort(spark, sf_dir):
    """No loss and loss of all: the status, and how many people of the cohort were used."""
    runs = [(p, backup.run_backup(survey(spark, sf_dir), N, 1, p)) for p in (0.0, 1.0)]
    out = [run.reference.agg(F.count("*").alias("people")).select(F.lit(p).alias("p_f"), F.lit(run.status).alias("status"), "people") for p, run in runs]
    return out[0].unionByName(out[1])


_DEADLINES = "SELECT event_type, CAST(epoch_us(max(ts)) - epoch_us(min(ts)) AS DOUBLE) / 1000000 AS deadline_s FROM events GROUP BY 1"


@query(f"SELECT event_type, level, role, CAST(tries AS INTEGER) AS tries, round(deadline_s / 7, 6) AS wait_s, round(done * (deadline_s / 7), 6) AS done_s FROM ({_DEADLINES}), (VALUES (0, 'collector', 3, 3), (1, 'worker', 3, 6), (2, 'combiner', 1, 7)) AS t(level, role, tries, done)")
def backup_timeouts(spark, sf_dir):
    """Deadlines are the spans of the given events, by type."""
    second = lambda f: F.unix_micros(f("ts").cast("timestamp"))
    spans = Tables(spark, sf_dir).events.groupBy("event_type").agg(((second(F.max) - second(F.min)).cast("double") / 1_000_000).alias("deadline_s"))
    # The plan's shares of a deadline, of length one.
    shares = backup.timeouts(spark, 7.0, 2).select("level", "role", "tries", "wait_s", "done_s")
    wait = F.col("deadline_s") / 7
    return spans.join(F.broadcast(shares)).select("event_type", "level", "role", "tries", F.round(F.col("wait_s") * wait, 6).alias("wait_s"), F.round(F.col("done_s") * wait, 6).alias("done_s"))


@query()
def backup_feedback(spark, sf_dir):
    """Fitted to the latencies of one message from every customer in each setting."""
    rows, customers = [], Tables(spark, sf_dir).customer
    for p in network.PROFILES:
        x = F.col("x")
        got = customers.select(network.latency(p, "stats", F.col("c_custkey")).alias("x")).agg(F.avg(x).alias("mean"), (F.stddev_pop(x) / F.avg(x)).alias("rsd")).first()
        for alpha in (2, 4, 8, 16, 32, 64):
            status, b, wait, p_f = backup.fit_backup(got.mean, got.rsd, alpha * got.mean, P_S, N, V)
            rows.append((p.name, alpha, status, b, None if wait is None else round(wait, 3), None if p_f is None else round(p_f, 6)))
    return spark.createDataFrame(rows, "profile string, alpha int, status string, b int, wait_s double, p_f double")


@query(f"WITH d AS (SELECT CAST(p AS INTEGER) AS part_id, {fault_sql(repr('collector-') + ' || p', trial='t')} AS lost, t FROM range({N}) AS a(p), range(300) AS x(t) UNION ALL SELECT CAST(p AS INTEGER), {fault_sql(repr('worker-') + ' || p || ' + repr('-') + ' || s', trial='t')}, t FROM range({N}) AS a(p), range({V}) AS b(s), range(300) AS x(t)) SELECT CAST(300 AS BIGINT) AS trials, round(avg(CASE WHEN bad THEN 0.0 ELSE 1.0 END), 6) AS success, round(pow(1 - {P_F}, {N * (1 + V)}), 6) AS expected FROM (SELECT t, bool_or(lost) AS bad FROM d GROUP BY t)")
def no_resiliency(spark, sf_dir):
    """Without backups or surplus a query needs every operator."""
    alive = surviving_parts(spark, N, V, P_F, "run", 300).groupBy("trial").agg(F.count("*").alias("n"))
    trials = spark.range(300).select(F.col("id").cast("int").alias("trial")).join(alive, "trial", "left")
    ok = (F.coalesce("n", F.lit(0)) == N).cast("double")
    return trials.agg(F.count("*").alias("trials"), F.round(F.avg(ok), 6).alias("success")).withColumn("expected", F.lit(round((1 - P_F) ** (N * (1 + V)), 6)))


# Exposure.

@query(f"SELECT unnest(['none', 'backup_passive', 'backup_active', 'surplus']) AS strategy, unnest([c, round(c * {1 + P_F}, 6), c * 2, round(c * {PARTS / N}, 6)]) AS tuples FROM (SELECT CAST({CARDINALITY_SQL} AS DOUBLE) AS c)")
def exposure_expected(spark, sf_dir):
    return exposure.expected_exposure(spark, survey(spark, sf_dir).snapshot.cardinality, N, B, M, P_F)


@query(f"SELECT 'none' AS strategy, CAST({CARDINALITY_SQL} AS BIGINT) AS tuples, CAST({N} AS BIGINT) AS collectors")
def exposure_none(spark, sf_dir):
    q = survey(spark, sf_dir)
    return spark.createDataFrame([("none", q.snapshot.cardinality, N)], "strategy string, tuples bigint, collectors bigint")


@query(COHORT_SQL + ranks_sql(2, "default", LOSS / 2) + f""", e AS (SELECT sum(activated) FILTER (role = 'collector') * ({CARDINALITY_SQL} // {N}) AS backup FROM chosen)
SELECT 'backup' AS strategy, CAST(backup AS BIGINT) AS tuples, CAST(backup - {CARDINALITY_SQL} // {N} * {N} AS BIGINT) AS beyond_ideal FROM e
UNION ALL SELECT 'surplus', CAST({CARDINALITY_SQL} // {N} * {PARTS} AS BIGINT), CAST({CARDINALITY_SQL} // {N} * {M} AS BIGINT)""", name="exposure")
def exposure_run(spark, sf_dir):
    """Tuples seen in clear by collectors: of the replicas that worked under backup, of all parts under surplus."""
    q = survey(spark, sf_dir)
    return exposure.measured_exposure(backup.choose_ranks(spark, N, V, 2, LOSS / 2, "run"), q.snapshot.cardinality // N, N, M)


_TEXT = "three statistics of the consenting cohort"
#: duties (turn, peer_id): the peers of a query's chain of points, each where it stands first.
DUTIES_SQL = f""", chain(step, point) AS (SELECT 0, sha256('{_TEXT}') UNION ALL SELECT step + 1, sha256(point) FROM chain WHERE step < 400),
ring AS (SELECT peer_id, sha256(CAST(peer_id AS VARCHAR)) AS ring_key FROM persons),
met AS (SELECT step, coalesce((SELECT arg_min(peer_id, ring_key) FROM ring WHERE ring_key > point), (SELECT arg_min(peer_id, ring_key) FROM ring)) AS peer_id FROM chain),
duties AS (SELECT peer_id, row_number() OVER (ORDER BY min(step)) AS turn FROM met GROUP BY peer_id)"""


def sights_sql(parts: int, b: int, share: float) -> str:
    """(op_id, role, part_id, rank, bad) of a plan's collectors and workers on the ring."""
    tag = "CASE WHEN r > 0 THEN '#' || r ELSE '' END"
    ops = f"SELECT 'collector-' || p || {tag} AS op_id, 'collector' AS role, p AS part_id, r AS rank FROM range({parts}) AS a(p), range({b + 1}) AS c(r) UNION ALL SELECT 'worker-' || p || '-' || s || {tag}, 'worker', p, r FROM range({parts}) AS a(p), range({V}) AS b(s), range({b + 1}) AS c(r)"
    return f"SELECT op_id, role, part_id, rank, {h48_sql(repr('compromised'), 'peer_id')} < {threshold(share)} AS bad FROM (SELECT *, row_number() OVER (ORDER BY op_id) AS turn FROM ({ops})) JOIN duties USING (turn)"


def _row_sql(name: str, sights: str) -> str:
    return f"SELECT '{name}' AS strategy, count(*) AS operators, CAST(count(*) FILTER (role = 'collector') * each AS BIGINT) AS tuples, (SELECT max(n) FROM (SELECT count(*) AS n FROM ({sights}) WHERE role = 'collector' GROUP BY part_id)) AS most_per_person, CAST(count(*) FILTER (bad) * each AS BIGINT) AS bad_tuples FROM ({sights}), (SELECT {CARDINALITY_SQL} // {N} AS each) GROUP BY each"


def _compare_sql() -> str:
    worked = f"SELECT s.* FROM ({sights_sql(N, 2, 0.01)}) s JOIN chosen c ON c.op = regexp_replace(s.op_id, '#.*$', '') WHERE s.rank < c.activated"
    rows = [("none", sights_sql(N, 0, 0.01)), ("backup", worked), ("surplus", sights_sql(PARTS, 0, 0.01))]
    return COHORT_SQL.replace("WITH ", "WITH RECURSIVE ", 1) + DUTIES_SQL + ranks_sql(2, "default", LOSS / 2) + " " + " UNION ALL ".join(_row_sql(*r) for r in rows)


@query(_compare_sql())
def exposure_compare(spark, sf_dir):
    """Strategies beside each other, with 1 % of the peers compromised."""
    return exposure.compare(spark, survey(spark, sf_dir), N, V, 2, M, LOSS / 2)


@query(COHORT_SQL.replace("WITH ", "WITH RECURSIVE ", 1) + DUTIES_SQL + parts_sql(PARTS) + f", seen AS ({sights_sql(PARTS, 0, 0.05)}) SELECT (SELECT count(*) FROM seen) AS operators, (SELECT count(*) FROM seen WHERE bad) AS bad_operators, CAST((SELECT count(*) FROM seen WHERE bad) * ({CARDINALITY_SQL} // {N}) AS BIGINT) AS leaked_tuples, (SELECT count(DISTINCT peer_id) FROM placed WHERE part_id IN (SELECT part_id FROM seen WHERE bad)) AS leaked_people")
def leakage(spark, sf_dir):
    q = survey(spark, sf_dir)
    return exposure.leakage(spark, q, surplus.run_surplus(q, N, M, P_F, lost_parts=[]).collected, N, V, M)


@query(f"""WITH attrs(stat, attr) AS (VALUES ('by_segment', 'segment'), ('by_segment', 'balance'), ('by_priority', 'priority'), ('by_priority', 'total'), ('by_place', 'region'), ('by_place', 'status'), ('by_place', 'total')),
slices(slicing, slice, stat) AS (SELECT 'one_worker', 0, stat FROM (SELECT DISTINCT stat FROM attrs) UNION ALL SELECT 'separated', CASE WHEN stat = 'by_segment' THEN 1 ELSE 0 END, stat FROM (SELECT DISTINCT stat FROM attrs)),
forbidden(f, attr) AS (VALUES ('region,segment', 'region'), ('region,segment', 'segment'), ('balance,status', 'balance'), ('balance,status', 'status')),
seen AS (SELECT DISTINCT slicing, slice, attr FROM slices JOIN attrs USING (stat)),
hit AS (SELECT slicing, f, count(*) AS k FROM (SELECT slicing, slice, f FROM seen JOIN forbidden USING (attr) GROUP BY ALL HAVING count(*) = 2) GROUP BY ALL)
SELECT slicing, f AS forbidden, CAST(n AS INTEGER) AS slices, CAST(coalesce(k, 0) * {CARDINALITY_SQL} AS BIGINT) AS exposed FROM (SELECT slicing, n, f FROM (SELECT slicing, count(DISTINCT slice) AS n FROM slices GROUP BY 1), (SELECT DISTINCT f FROM forbidden)) LEFT JOIN hit USING (slicing, f)""")
def co_exposure(spark, sf_dir):
    q = survey(spark, sf_dir)
    return exposure.co_exposure(spark, {s.name: set(s.attributes) for s in q.stats}, [{"segment", "region"}, {"balance", "status"}], q.snapshot.cardinality)


@query("""WITH RECURSIVE chain(q, step, point) AS (SELECT q, 0, sha256('query ' || q) FROM range(50) AS t(q) UNION ALL SELECT q, step + 1, sha256(point) FROM chain WHERE step < 40),
ring AS (SELECT c_custkey AS peer_id, sha256(CAST(c_custkey AS VARCHAR)) AS ring_key FROM customer),
met AS (SELECT coalesce((SELECT arg_min(peer_id, ring_key) FROM ring WHERE ring_key > point), (SELECT arg_min(peer_id, ring_key) FROM ring)) AS peer_id FROM chain),
busy AS (SELECT peer_id, count(*) AS n FROM met GROUP BY 1), all_peers AS (SELECT count(*) AS peers, 2050.0::DOUBLE / count(*) AS mean FROM customer)
SELECT CAST(2050 AS INTEGER) AS assignments, peers, max(n) AS most, round((sum(pow(n - mean, 2)) + (peers - count(*)) * mean * mean) / mean / peers, 4) AS chi2_per_peer FROM busy, all_peers GROUP BY peers, mean""")
def liability_balance(spark, sf_dir):
    return exposure.assignment_balance(Tables(spark, sf_dir).customer.select(F.col("c_custkey").alias("peer_id")), queries=50, operators=41)


@query()
def run_costs(spark, sf_dir):
    return exposure.run_costs(spark, N, V, 2, M, network.MALL)
