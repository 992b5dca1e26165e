"""The way in: strategies on SQL text, refusals, approval, another iterative method."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from peerplan import api
from peerplan.operators import clustering, heartbeat
from peerplan.operators.statistics import central, equal_results
from peerplan.plans.reshape import NotReshapable
from peerplan.plans.sealing import approve
from peerplan.sources.sinks import write_bucketed
from peerplan.sources.tables import Tables, person_folders
from peerplan.workloads import QUERIES
from tests.conftest import MIDDLE, SMALL


@pytest.fixture(scope="module")
def study(spark):
    t = Tables(spark, MIDDLE)
    t.customer.createOrReplaceTempView("api_customer")
    t.orders.createOrReplaceTempView("api_orders")
    return api.query_from_sql(
        spark, "SELECT c_custkey AS peer_id, c_acctbal AS balance FROM api_customer",
        {"orders": "SELECT o_custkey AS peer_id, o_orderpriority AS k1, o_orderstatus AS k2, o_totalprice AS x FROM api_orders", "balance": "SELECT c_custkey AS peer_id, c_acctbal AS x FROM api_customer"},
        "balance > 2000", 300)


@pytest.mark.parametrize("how", [api.ExecutionSpec("central"), api.ExecutionSpec("surplus"), api.ExecutionSpec("surplus", use="first_n"), api.ExecutionSpec("backup", b=3), api.ExecutionSpec("backup", n=1, b=3)])
def test_all_strategies_answer_sql(study, how):
    run = api.run(study, how)
    assert run.status == "ok" and equal_results(run.result, central(run.reference, study.stats)).first().valid
    assert run.result.filter("stat = 'balance'").first().cnt == run.reference.count()


def test_refusals(spark, study):
    whole = api.query_from_sql(spark, "SELECT c_custkey AS peer_id, c_acctbal AS balance FROM api_customer", {}, "median(balance) > 10", 300)
    for how in (api.ExecutionSpec("surplus"), api.ExecutionSpec("backup")):
        with pytest.raises(NotReshapable):
            api.run(whole, how)
    with pytest.raises(ValueError):
        api.run(study, api.ExecutionSpec("backup", iterative=True))
    assert api.run(study, api.ExecutionSpec("backup", b=3, iterative=True, force=True)).status == "ok"
    with pytest.raises(ValueError):
        api.run(study, api.ExecutionSpec("luck"))


def test_only_approved_queries_run(study):
    how = api.ExecutionSpec("surplus")
    assert api.submit(study, how, approve(study.text, "key"), "key").status in ("ok", "aborted")
    with pytest.raises(PermissionError):
        api.submit(study, how, "forged", "key")


def test_regression_by_beats(spark):
    rows = spark.range(120).select((F.col("id") % 4).cast("int").alias("part_id"), ((F.col("id") % 11) / 11).alias("x0"), ((F.col("id") % 7) / 7).alias("x1")).withColumn("y", 1 + 2 * F.col("x0") - F.col("x1"))
    run = heartbeat.run_heartbeat(heartbeat.GradientBeats(rows, steps=20), heartbeat.deliveries(spark, 4, 3, 0.5), 3, 4)
    got = run.result.first()
    assert run.status == "ok" and (got.w0, got.w1, got.w2) == pytest.approx((1, 2, -1), abs=0.45)


def test_central_clusters_beside_the_library(spark):
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    points = spark.range(300).select(F.col("id").alias("point_id"), ((F.col("id") % 3) * 10 + (F.col("id") % 7) / 7).alias("x0"), ((F.col("id") % 3) * -5 + (F.col("id") % 5) / 5).alias("x1"))
    own = clustering.inertia(points, clustering.kmeans(points, spark.createDataFrame([(0, 0.0, 0.0), (1, 10.0, -5.0), (2, 20.0, -10.0)], "cluster int, x0 double, x1 double"))).first().inertia
    theirs = KMeans(k=3, seed=1, maxIter=50).fit(VectorAssembler(inputCols=["x0", "x1"], outputCol="features").transform(points)).summary.trainingCost
    assert own == pytest.approx(theirs, rel=1e-3)


def test_folders_hold_all_orders(spark):
    t = Tables(spark, SMALL)
    got = person_folders(t).select(F.size("orders").alias("n"), F.aggregate(F.transform("orders", lambda o: F.coalesce(F.size(o["lines"]), F.lit(0))), F.lit(0), lambda a, x: a + F.greatest(x, F.lit(0))).alias("l"))
    sums = got.agg(F.sum(F.greatest("n", F.lit(0))), F.sum("l")).first()
    assert sums[0] == t.orders.count() and sums[1] == t.lineitem.join(t.orders, F.col("l_orderkey") == F.col("o_orderkey")).count()


def test_bucketed_tables_join_without_an_exchange(spark):
    t = Tables(spark, SMALL)
    write_bucketed(t.orders, "bucketed_orders", "o_custkey", 4)
    write_bucketed(t.customer, "bucketed_customer", "c_custkey", 4)
    joined = spark.table("bucketed_orders").join(spark.table("bucketed_customer").hint("merge"), F.col("o_custkey") == F.col("c_custkey"))
    assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString() and joined.count() == t.orders.count()
    for name in ("bucketed_orders", "bucketed_customer"):
        spark.sql(f"DROP TABLE {name}")


def test_hot_keys_join_whole(spark):
    assert QUERIES["join_salted"](spark, SMALL).count() == QUERIES["join_inner"](spark, SMALL).count()
