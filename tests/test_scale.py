"""What must hold on tables larger than those of the other tests."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from peerplan.operators import clustering, network
from peerplan.operators.relational import salted_join
from peerplan.plans import advisor
from peerplan.workloads import QUERIES
from tests.conftest import MIDDLE, SMALL

CROWD = [(1, 0, 7), (2, 0, 7), (3, 0, 7), (1, 1, 7), (2, 1, 7), (4, 1, 7), (1, 2, 7), (2, 2, 7), (4, 2, 7), (1, 0, 8), (4, 0, 8), (5, 3, 8), (None, 0, 7), (6, None, 7)]


def presences(spark, rows):
    return spark.createDataFrame(rows, "peer_id bigint, place int, h int").select("peer_id", "place", F.make_timestamp(F.lit(2024), F.lit(1), F.lit(1), "h", F.lit(5), F.lit(0)).cast("timestamp_ntz").alias("ts"))


def pairs(rows):
    return sorted({(a, b, t) for a, p, t in rows for b, q, u in rows if None not in (a, b, p, q) and p == q and t == u and a < b})


def test_contacts_are_distinct_as_they_are_made(spark):
    got = network.contacts_from_events(presences(spark, CROWD * 2))
    assert sorted((r.a, r.b, r.t.hour) for r in got.collect()) == pairs(CROWD)
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "Aggregate" not in plan[: plan.index("Join")]


def test_diffusion_forms_no_pairs_and_has_no_last_round(spark, monkeypatch):
    chain = [(i, i, 9) for i in range(12)] + [(i + 1, i, 9) for i in range(12)]
    rows, stored = CROWD + chain + [(p, 50, 10) for p in range(40)], []
    keep = network.checkpointed
    monkeypatch.setattr(network, "checkpointed", lambda df: stored.append(df.count()) or keep(df))
    got = {r.peer_id: r.t_arrival.hour for r in network.epidemic_arrival_at(network.presences_from_events(presences(spark, rows)), 0).collect()}
    met, best = pairs(rows), {0: 7}
    for _ in rows:
        for a, b, t in met:
            for x, y in ((a, b), (b, a)):
                if t >= best.get(x, 99):
                    best[y] = min(best.get(y, 99), t)
    assert got == best and best[12] == 9
    assert max(stored) <= len(rows)
    met = spark.createDataFrame(met, "a bigint, b bigint, t int")
    assert {r.peer_id: r.t_arrival for r in network.epidemic_arrival(met, 0).collect()} == best


def test_salted_join_is_never_sent_to_all_tasks(spark):
    big = spark.range(2000).select((F.col("id") % 7).alias("k"), F.col("id").alias("v"))
    small = spark.range(7).select(F.col("id").alias("k"), (F.col("id") * 10).alias("w"))
    got = salted_join(big, small, "k")
    assert "Broadcast" not in got._jdf.queryExecution().executedPlan().toString()
    assert sorted((r.k, r.v, r.w) for r in got.collect()) == [(k, v, 10 * k) for k in range(7) for v in range(k, 2000, 7)]


def test_equal_balances_give_the_least_key(spark, tmp_path):
    rows = [(40, 1, 5.0), (41, 1, 5.0), (3, 1, 5.0), (2, 1, None), (9, 1, -1.0), (8, 1, -1.0), (70, 2, None)]
    spark.createDataFrame(rows, "c_custkey bigint, c_nationkey int, c_acctbal double").repartition(3).write.parquet(f"{tmp_path}/customer.parquet")
    assert sorted(tuple(r) for r in QUERIES["agg_argmax"](spark, str(tmp_path)).collect()) == [(1, 3, 8), (2, None, None)]


def test_lateral_meets_by_key_and_once_a_customer(spark, tmp_path):
    spark.createDataFrame([(1,), (1,), (2,), (3,)], "c_custkey bigint").write.parquet(f"{tmp_path}/customer.parquet")
    orders = [(10, 1, 5.0), (11, 1, 7.0), (12, 1, 7.0), (13, 2, None), (14, 2, 1.0), (15, 2, None), (16, 4, 9.0)]
    spark.createDataFrame(orders, "o_orderkey bigint, o_custkey bigint, o_totalprice double").repartition(3).write.parquet(f"{tmp_path}/orders.parquet")
    got = QUERIES["join_lateral"](spark, str(tmp_path))
    assert sorted(tuple(r) for r in got.collect()) == [(1, 11), (1, 12), (2, 13), (2, 14)]
    assert "collect_list" not in got._jdf.queryExecution().optimizedPlan().toString()


def test_array_sums_are_those_of_the_plain_join(spark):
    """Runs, parts and ties alike; a part without points keeps its centres."""
    points = spark.createDataFrame([(i, i % 3, float(i % 7), float(i * 5 % 11)) for i in range(200)] + [(200, 0, None, 1.0)], "point_id int, part_id int, x0 double, x1 double")
    rows = [(r, p, c, float(2 * c + r), float(5 - c)) for r in range(2) for p in range(4) for c in range(3)]
    table = spark.createDataFrame(rows, "run int, part_id int, cluster int, x0 double, x1 double")
    known, shown = clustering.on_driver(table), lambda df: sorted(map(tuple, df.collect()))
    stepped = clustering.local_step(points, known, ("run", "part_id"))
    assert "MapInArrow" in stepped._jdf.queryExecution().executedPlan().toString()
    assert shown(stepped) == shown(clustering.local_step(points.na.drop(), table, ("run", "part_id")))
    once = table.filter("part_id = 0").drop("part_id").withColumn("gone", F.array(F.lit(2)))
    assert shown(clustering.inertia_on(points, clustering.on_driver(once), ("run",), 2, "gone")) == shown(clustering.inertia_on(points.na.drop(), once, ("run",), 2, "gone"))


@pytest.mark.parametrize("name", ["backup_passive", "backup_active", "backup_default", "backup_conflict", "backup_abort", "attestation"])
def test_replicas_are_held_by_given_customers(spark, name):
    assert any("customer.parquet" in f for f in QUERIES[name](spark, SMALL).inputFiles())


@pytest.mark.parametrize("name", ["backup_timeouts", "beats_for"])
def test_deadlines_are_those_of_the_given_events(spark, name):
    assert any("events.parquet" in f for f in QUERIES[name](spark, SMALL).inputFiles())


def test_backups_are_fitted_to_the_latencies_of_the_given_customers(spark):
    rows = [QUERIES["backup_feedback"](spark, f).collect() for f in (SMALL, MIDDLE)]
    assert [len(r) for r in rows] == [12, 12] and rows[0] != rows[1]


def test_advice_follows_the_given_customers(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(advisor, "advisor_table", lambda spark, p_f: seen.append(p_f))
    for folder in (SMALL, MIDDLE):
        QUERIES["advisor_table"](spark, folder)
    assert len(set(seen)) == 2 and all(0 < p < 0.5 for p in seen)
