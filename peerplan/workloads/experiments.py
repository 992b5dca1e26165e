"""The calibration grid, deadlines, contextual and ad-hoc cohorts, reshaping."""

from __future__ import annotations

from pyspark.sql import functions as F

from peerplan.functions.hashing import h48, h48_sql, part_of, threshold
from peerplan.operators import network
from peerplan.operators.snapshot import take_snapshot
from peerplan.operators.statistics import central
from peerplan.plans import calibrate, reshape
from peerplan.sources.sinks import checkpointed
from peerplan.sources.tables import EVENTS_SQL, Tables, crowd_events
from peerplan.workloads.control import path_sql
from peerplan.workloads.registry import query
from peerplan.workloads.strategies import CARDINALITY_SQL, COHORT_SQL, order_sql, survey

_list = lambda xs: ", ".join(f"CAST({x} AS DOUBLE)" for x in xs)
GRID_SQL = f"grid AS (SELECT p_f, p_s, CAST(10 AS INTEGER) AS n, CAST(v AS INTEGER) AS v FROM (SELECT unnest([{_list(calibrate.GRID_P_F)}]) AS p_f), (SELECT unnest([{_list(calibrate.GRID_P_S)}]) AS p_s), range(1, 11) AS t(v))"


def backups_sql(points: str) -> str:
    return f"SELECT p_f, p_s, n, v, CAST(min(b) AS INTEGER) AS b FROM grid, range(41) AS t(b) WHERE pow(1 - pow(p_f, b + 1), {points}) >= p_s GROUP BY ALL"


def tails_sql(q: str, most: int = 140) -> str:
    """tails (p_f, p_s, n, v, m, tail), by logarithms of factorials."""
    return f"""keys AS (SELECT DISTINCT p_f, v, n, {q} AS q FROM grid),
terms AS (SELECT p_f, v, n, m, i, exp(lgamma(n + m + 1) - lgamma(i + 1) - lgamma(n + m - i + 1) + i * ln(q) + (n + m - i) * ln(1 - q)) AS term FROM keys, range({most + 1}) AS a(m), range({most + 11}) AS b(i) WHERE i <= n + m),
tails AS (SELECT p_f, v, n, m, coalesce(sum(term) FILTER (i > m), 0) AS tail FROM terms GROUP BY ALL)"""


def surplus_sql(q: str, most: int = 140) -> str:
    return f"WITH {GRID_SQL}, {tails_sql(q, most)} SELECT g.p_f, g.p_s, g.n, g.v, CAST(min(m) AS INTEGER) AS m FROM grid g JOIN tails t ON t.p_f = g.p_f AND t.v = g.v WHERE tail <= 1 - p_s GROUP BY ALL"


WHOLE = "1 - pow(1 - p_f, 1 + v)"


@query(f"WITH {GRID_SQL} " + backups_sql("1 + v"))
def calibrate_backups(spark, sf_dir):
    return calibrate.backups_grid(calibrate.parameter_grid(spark), 1 + F.col("v"))


@query(f"WITH {GRID_SQL} " + backups_sql("n * (1 + v) + 1"))
def calibrate_backups_plan(spark, sf_dir):
    return calibrate.backups_grid(calibrate.parameter_grid(spark), F.col("n") * (1 + F.col("v")) + 1)


@query(surplus_sql(WHOLE))
def calibrate_surplus(spark, sf_dir):
    return calibrate.surplus_grid(calibrate.parameter_grid(spark), 1 - F.pow(1 - F.col("p_f"), 1 + F.col("v")))


@query(surplus_sql("p_f", 20))
def calibrate_surplus_scope(spark, sf_dir):
    """The other reading: a part is lost with a single operator."""
    return calibrate.surplus_grid(calibrate.parameter_grid(spark), F.col("p_f"), 20)


@query(f"WITH {GRID_SQL}, {tails_sql(WHOLE, 20)} SELECT p_f, v, CAST(m AS INTEGER) AS m, round(tail, 9) AS tail FROM tails")
def surplus_tail(spark, sf_dir):
    grid = calibrate.parameter_grid(spark).select("p_f", "n", "v").distinct().withColumn("m", F.explode(F.sequence(F.lit(0), F.lit(20))))
    q = 1 - F.pow(1 - F.col("p_f"), 1 + F.col("v"))
    return grid.select("p_f", "v", "m", F.round(calibrate.tail_column(F.col("n"), F.col("m"), q), 9).alias("tail"))


@query(f"WITH {GRID_SQL}, {tails_sql(WHOLE)}, s AS (SELECT g.p_f, g.p_s, g.n, g.v, CAST(min(m) AS INTEGER) AS m FROM grid g JOIN tails t ON t.p_f = g.p_f AND t.v = g.v WHERE tail <= 1 - p_s GROUP BY ALL), b AS ({backups_sql('1 + v')}) SELECT p_f, p_s, n, v, b, m, round(m / n, 6) AS m_over_n FROM b LEFT JOIN s USING (p_f, p_s, n, v)")
def exp1_grid(spark, sf_dir):
    """Backups per operator and surplus per part, against vertical degree, loss and target."""
    grid = calibrate.parameter_grid(spark)
    b = calibrate.backups_grid(grid, 1 + F.col("v"))
    m = calibrate.surplus_grid(grid, 1 - F.pow(1 - F.col("p_f"), 1 + F.col("v")))
    return b.join(m, ["p_f", "p_s", "n", "v"], "left").select("p_f", "p_s", "n", "v", "b", "m", F.round(F.col("m") / F.col("n"), 6).alias("m_over_n"))


def simulated_points() -> list[tuple[float, float, int, int]]:
    """(p_f, p_s, v, m): the calibrated surplus at every point of the grid."""
    return [(f, s, v, calibrate.calibrate_surplus(10, calibrate.part_loss(f, v), s)) for f in calibrate.GRID_P_F for s in calibrate.GRID_P_S for v in calibrate.GRID_V]


_POINTS_SQL = ", ".join(f"(CAST({f} AS DOUBLE), CAST({s} AS DOUBLE), {v}, {m}, {threshold(f)})" for f, s, v, m in simulated_points())


@query(f"""WITH pts(p_f, p_s, v, m, thr) AS (VALUES {_POINTS_SQL}),
draws AS (SELECT c, p_f, v, t, p, bool_or({h48_sql("'sim'", "c", "v", "t", "p", "s")} < thr) AS gone FROM (SELECT CAST(round(p_f * 100) AS INTEGER) AS c, p_f, v, max(m) AS most, any_value(thr) AS thr FROM pts GROUP BY p_f, v), range(300) AS a(t), range(160) AS b(p), range(11) AS d(s) WHERE p < 10 + most AND s <= v GROUP BY ALL),
trials AS (SELECT x.p_f, x.p_s, x.v, x.m, d.t, count(*) FILTER (NOT gone) AS n FROM pts x JOIN draws d ON d.p_f = x.p_f AND d.v = x.v AND d.p < 10 + x.m GROUP BY ALL)
SELECT p_f, p_s, CAST(v AS INTEGER) AS v, CAST(m AS INTEGER) AS m, round(avg(CASE WHEN n >= 10 THEN 1.0 ELSE 0.0 END), 6) AS success FROM trials GROUP BY ALL""")
def exp1_simulated(spark, sf_dir):
    """300 hash-seeded trials at every point of the grid; all trials of all points are one job.

    A point's parts are drawn once for the largest surplus that its targets ask for; a smaller one takes the first of them.
    """
    pts = spark.createDataFrame([(f, round(f * 100), s, v, m, threshold(f)) for f, s, v, m in simulated_points()], "p_f double, c int, p_s double, v int, m int, thr bigint")
    largest = pts.groupBy("p_f", "c", "v", "thr").agg(F.max("m").alias("most"), F.collect_list(F.struct("p_s", "m")).alias("tried"))
    ops = largest.withColumn("t", F.explode(F.sequence(F.lit(0), F.lit(299)))).repartition("p_f", "v", "t").withColumn("p", F.explode(F.sequence(F.lit(0), 9 + F.col("most"))))
    gone = F.exists(F.sequence(F.lit(0), F.col("v")), lambda s: h48("sim", F.col("c"), F.col("v"), F.col("t"), F.col("p"), s) < F.col("thr"))
    each = ops.withColumn("alive", ~gone).withColumn("x", F.explode("tried")).filter(F.col("p") < 10 + F.col("x.m"))
    alive = each.groupBy("p_f", "x.p_s", "v", "x.m", "t").agg(F.count_if("alive").alias("n"))
    return alive.groupBy("p_f", "p_s", "v", "m").agg(F.round(F.avg((F.col("n") >= 10).cast("double")), 6).alias("success"))


ALPHAS = (1, 2, 3, 4, 5, 6, 8, 12, 16)
CALIBRATED = calibrate.calibrate_surplus(10, calibrate.part_loss(0.10, 3), 0.99)
SURPLUSES = [CALIBRATED // 2, CALIBRATED, -(-CALIBRATED * 3 // 2)]


def success(spark, trials: int = 300):
    out = None
    for p in network.PROFILES:
        done = network.completion_times(network.part_arrivals(spark, p, 10 + max(SURPLUSES), 3, trials), 10, SURPLUSES)
        got = network.success_by_deadline(done, p, list(ALPHAS))
        out = got if out is None else out.unionByName(got)
    return out


def _success_sql(p: network.NetworkProfile) -> str:
    return f"""SELECT '{p.name}' AS profile, CAST(m AS INTEGER) AS m, alpha, round(avg(CASE WHEN seconds <= alpha * {p.mean_s} THEN 1.0 ELSE 0.0 END), 6) AS success FROM (
  SELECT trial, m, seconds FROM (SELECT trial, m, seconds, row_number() OVER (PARTITION BY trial, m ORDER BY seconds) AS k FROM ({path_sql(p, 10 + max(SURPLUSES), 3, 300)}), (SELECT unnest({SURPLUSES}) AS m) WHERE part_id < 10 + m) WHERE k = 10),
  (SELECT unnest([{_list(ALPHAS)}]) AS alpha) GROUP BY ALL"""


@query(" UNION ALL ".join(map(_success_sql, network.PROFILES)))
def exp2_success(spark, sf_dir):
    """Success ratio against the deadline for half, one and one and a half times the calibrated surplus, in both settings."""
    return success(spark)


@query(f"WITH s AS ({' UNION ALL '.join(map(_success_sql, network.PROFILES))}), means(profile, mean) AS (VALUES {', '.join(f'({p.name!r}, CAST({p.mean_s} AS DOUBLE))' for p in network.PROFILES)}) SELECT profile, m, min(alpha) AS alpha, min(alpha) * any_value(mean) AS seconds FROM s JOIN means USING (profile) WHERE success >= 0.99 GROUP BY profile, m")
def exp2_deadline(spark, sf_dir):
    reached = checkpointed(success(spark))
    out = None
    for p in network.PROFILES:
        got = network.recommend_deadline(reached.filter(F.col("profile") == p.name), 0.99, p)
        out = got if out is None else out.unionByName(got)
    return out


@query(f"SELECT profile, 4 AS hops, 4 * mean AS least_s, round(4 * mean / 86400, 2) AS days FROM (VALUES {', '.join(f'({p.name!r}, CAST({p.mean_s} AS DOUBLE))' for p in network.PROFILES)}) AS t(profile, mean)")
def deadline_rule(spark, sf_dir):
    """The rule of thumb: more than the mean latency times the hops."""
    return spark.createDataFrame([(p.name, 4, 4 * p.mean_s, round(4 * p.mean_s / 86400, 2)) for p in network.PROFILES], "profile string, hops int, least_s double, days double")


@query(f"WITH {EVENTS_SQL} SELECT place, type, date_trunc('hour', ts) AS hour, count(*) AS events, count(DISTINCT peer_id) AS peers, round(avg(value), 4) AS mean_value FROM crowd GROUP BY ALL")
def w2_contextual(spark, sf_dir):
    """The crowd at each place in each hour, by kind of event."""
    e = crowd_events(Tables(spark, sf_dir))
    return e.groupBy("place", "type", F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("hour")).agg(F.count("*").alias("events"), F.count_distinct("peer_id").alias("peers"), F.round(F.avg("value"), 4).alias("mean_value"))


_COHORTS = {"rich": "balance > 5000 AND consent", "one_segment": "segment = 'BUILDING' AND consent", "young_nations": "nation < 8 AND consent"}


@query(" UNION ALL ".join(
    "SELECT * FROM (" + COHORT_SQL.replace("balance > 5000 AND consent", where) + f", used_people AS (SELECT peer_id FROM cohort ORDER BY {order_sql('peer_id')}, peer_id LIMIT {CARDINALITY_SQL}) SELECT '{name}' AS cohort, f.k1 AS segment, count(*) AS people, CAST(sum(x) AS DECIMAL(18,2)) AS balance FROM facts f JOIN used_people USING (peer_id) WHERE stat = 'by_segment' GROUP BY ALL)"
    for name, where in _COHORTS.items()))
def w3_cohorts(spark, sf_dir):
    """The same study on three ad-hoc cohorts."""
    out = None
    for name, where in _COHORTS.items():
        q = survey(spark, sf_dir, where)
        got = central(take_snapshot(q.universe(), q.snapshot), q.stats[:1]).select(F.lit(name).alias("cohort"), F.col("k1").alias("segment"), F.col("cnt").alias("people"), F.col("total").alias("balance"))
        out = got if out is None else out.unionByName(got)
    return out


@query()
def reshape_catalog(spark, sf_dir):
    return reshape.catalog(spark)


_AGGS = {"n": "count_all", "total": "sum", "lo": "min", "hi": "max", "mean": "avg", "var": "var_samp", "sd": "stddev_pop", "cov": "covar_pop", "cor": "corr", "slope": "regr_slope", "icept": "regr_intercept", "skew": "skewness", "wavg": "weighted_avg", "flags": "count_distinct_bounded", "best": "max_by"}


@query("""SELECT l_linestatus, count(*) AS n, CAST(sum(CAST(l_extendedprice AS DECIMAL(38,4))) AS DECIMAL(38,4)) AS total, min(l_extendedprice) AS lo, max(l_extendedprice) AS hi, round(avg(l_extendedprice), 3) AS mean,
 round(var_samp(l_extendedprice), 0) AS var, round(stddev_pop(l_extendedprice), 2) AS sd, round(covar_pop(l_extendedprice, l_quantity), 2) AS cov, round(corr(l_extendedprice, l_quantity), 6) AS cor,
 round(regr_slope(l_quantity, l_extendedprice), 9) AS slope, round(regr_intercept(l_quantity, l_extendedprice), 5) AS icept,
 round(sum(pow(l_extendedprice - m, 3)) / count(*) / pow(var_pop(l_extendedprice), 1.5), 4) AS skew, round(sum(l_extendedprice * l_quantity) / sum(l_quantity), 3) AS wavg
 FROM lineitem JOIN (SELECT l_linestatus, avg(l_extendedprice) AS m FROM lineitem GROUP BY 1) USING (l_linestatus) GROUP BY 1""")
def reshape_equiv(spark, sf_dir):
    """Aggregates through states of 17 parts are those of the whole."""
    li = Tables(spark, sf_dir).lineitem
    aggs = {k: v for k, v in _AGGS.items() if k not in ("flags", "best")}
    got = reshape.run_in_parts(li, part_of(F.col("l_orderkey"), 17), ["l_linestatus"], aggs, "l_extendedprice", "l_quantity")
    digits = {"mean": 3, "var": 0, "sd": 2, "cov": 2, "cor": 6, "slope": 9, "icept": 5, "skew": 4, "wavg": 3}
    return got.select("l_linestatus", *[(F.round(c, digits[c]) if c in digits else F.col(c).cast("decimal(38,4)") if c == "total" else F.col(c)).alias(c) for c in aggs])


@query("SELECT o_orderpriority, count(*) AS n, round(CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) AS DOUBLE) / (SELECT CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) AS DOUBLE) FROM orders), 6) AS share FROM orders GROUP BY 1 HAVING count(*) > 5 ORDER BY n DESC, o_orderpriority LIMIT 3")
def reshape_root_ops(spark, sf_dir):
    """Conditions on totals, ratios, order and limits stay at the root, over merged states."""
    o = Tables(spark, sf_dir).orders
    states = o.groupBy(part_of(F.col("o_custkey"), 17).alias("part_id"), "o_orderpriority").agg(F.count("*").alias("n"), F.sum(F.col("o_totalprice").cast("decimal(18,2)")).alias("t"))
    merged = states.groupBy("o_orderpriority").agg(F.sum("n").alias("n"), F.sum("t").cast("double").alias("t"))
    whole = merged.agg(F.sum("t").alias("all"))
    return merged.filter("n > 5").join(F.broadcast(whole)).select("o_orderpriority", "n", F.round(F.col("t") / F.col("all"), 6).alias("share")).orderBy(F.desc("n"), "o_orderpriority").limit(3)


@query("SELECT user_id, CAST(greatest(0, floor(deadline_s / 3600) - 1) AS INTEGER) AS beats, deadline_s FROM (SELECT user_id, CAST(epoch_us(max(ts)) - epoch_us(min(ts)) AS DOUBLE) / 1000000 AS deadline_s FROM events GROUP BY 1)")
def beats_for(spark, sf_dir):
    """Hourly beats within the time that each user of the given events is there."""
    from peerplan.operators.heartbeat import beats_within

    second = lambda f: F.unix_micros(f("ts").cast("timestamp"))
    stays = Tables(spark, sf_dir).events.groupBy("user_id").agg(((second(F.max) - second(F.min)).cast("double") / 1_000_000).alias("deadline_s"))
    return stays.select("user_id", beats_within(F.col("deadline_s"), F.lit(3600.0)).alias("beats"), "deadline_s")
