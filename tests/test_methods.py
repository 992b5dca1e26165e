"""Golden values, invariants and cases made by hand."""

from __future__ import annotations

import itertools
import math

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from peerplan.functions.hashing import h48, h48_of
from peerplan.operators import backup, clustering, heartbeat, itemsets, network, snapshot, surplus
from peerplan.operators.statistics import central, equal_results
from peerplan.plans import advisor, calibrate, planner, reshape, ring, sealing
from peerplan.plans.spec import QuerySpec, SnapshotSpec
from peerplan.sources.tables import Tables, persons
from peerplan.workloads import QUERIES
from peerplan.workloads.strategies import M, N, P_F, survey
from tests.conftest import MIDDLE, SMALL


def test_hash_is_the_same_everywhere(spark):
    assert h48_of("k", 7) == 143979614380748
    assert spark.range(1).select(h48("k", F.lit(7))).first()[0] == 143979614380748


def test_backup_golden_values():
    want = {0.05: [1, 1, 1] + [2] * 7, 0.10: [2] * 9 + [3], 0.15: [2] + [3] * 9}
    for p, b in want.items():
        assert [calibrate.calibrate_backups(p, 0.99, 1 + v) for v in range(1, 11)] == b


def test_surplus_golden_values():
    want = {0.05: [4, 6, 7, 8, 10, 11, 13, 14, 16, 18], 0.10: [7, 10, 13, 17, 20, 24, 29, 34, 39, 45], 0.15: [10, 15, 21, 27, 35, 44, 54, 66, 81, 98]}
    for p, m in want.items():
        assert [calibrate.calibrate_surplus(10, calibrate.part_loss(p, v), 0.99) for v in range(1, 11)] == m
    assert [calibrate.calibrate_surplus(10, calibrate.part_loss(p, 3, "operator"), 0.99) for p in want] == [3, 4, 6]


@settings(max_examples=60, deadline=None)
@given(st.floats(0.001, 0.3), st.sampled_from([0.9, 0.99, 0.999]), st.integers(1, 6))
def test_calibrations_are_minimal(p_f, p_s, v):
    b = calibrate.calibrate_backups(p_f, p_s, 1 + v)
    assert (1 - p_f ** (b + 1)) ** (1 + v) >= p_s and (b == 0 or (1 - p_f**b) ** (1 + v) < p_s)
    q = calibrate.part_loss(p_f, v)
    if q < 0.7:
        m = calibrate.calibrate_surplus(10, q, p_s)
        exact = lambda m: sum(math.comb(10 + m, i) * q**i * (1 - q) ** (10 + m - i) for i in range(m + 1, 11 + m))
        assert exact(m) <= 1 - p_s + 1e-12 and (m == 0 or exact(m - 1) > 1 - p_s - 1e-12)


def test_calibration_edges():
    assert calibrate.calibrate_backups(0, 0.99, 4) == 0 and calibrate.calibrate_surplus(10, 0, 0.99) == 0
    with pytest.raises(ValueError):
        calibrate.calibrate_backups(1, 0.99, 4)
    with pytest.raises(ValueError):
        calibrate.calibrate_surplus(10, 1.0, 0.99)


def test_plans_are_valid_and_mistakes_are_found():
    for args in ((1, 1), (10, 3, "backup", 2), (10, 3, "surplus", 0, 7)):
        assert planner.validate_plan(planner.build_plan(*args)) == []
    plan = planner.build_plan(10, 3, "surplus", m=7)
    assert len(plan.operators) == 17 * 4 + 2
    bad = planner.Plan(plan.operators, [*plan.edges, planner.Edge("combiner", "collector-0", 9)])
    assert planner.validate_plan(bad)
    lone = planner.Plan([*plan.operators, planner.Operator("worker-x", "worker", 0, 9, 0)], plan.edges)
    assert planner.validate_plan(lone)


def test_slices_keep_forbidden_sets_apart():
    slices = planner.vertical_slices({"a": {"nation"}, "b": {"segment"}, "c": {"balance"}}, [{"nation", "segment", "balance"}])
    assert len(slices) == 2
    with pytest.raises(ValueError):
        planner.vertical_slices({"all": {"nation", "segment", "balance"}}, [{"nation", "segment", "balance"}])


def test_ring_golden_chain(spark):
    got = ring.assign_processors(ring.ring_of(Tables(spark, MIDDLE).customer, "c_custkey"), ring.digest_of("query-1"), [f"o{i}" for i in range(5)])
    assert [r.peer_id for r in got.orderBy("step").collect()] == [139, 597, 22, 456, 1324]


def test_successors_by_brute_force(spark):
    own = ring.ring_of(spark.range(500).withColumnRenamed("id", "peer_id"))
    keys = sorted((r.ring_key, r.peer_id) for r in own.collect())
    points = [(str(i), i, p) for i, p in enumerate([*ring.hash_chain(ring.digest_of("x"), 60), "0" * 64, "f" * 64])]
    want = {i: next((p for k, p in keys if k > point), keys[0][1]) for i, _, point in points}
    assert {r.op_id: r.peer_id for r in ring.successors(own, ring.points_df(spark, points)).collect()} == want
    pred = {p: keys[i - 1][0] for i, (_, p) in enumerate(keys)}
    assert {r.peer_id: r.pred for r in ring.predecessors(own).collect()} == pred


def test_one_operator_a_peer(spark):
    few = ring.ring_of(spark.range(6).withColumnRenamed("id", "peer_id"))
    for rule in ("rehash", "successor"):
        got = ring.assign_processors(few, ring.digest_of("q"), list("abcdef"), rule).collect()
        assert len({r.peer_id for r in got}) == len(got) == 6


def test_assignment_doesnt_depend_on_partitioning(spark):
    peers = spark.range(300).withColumnRenamed("id", "peer_id")
    one = ring.assign_processors(ring.ring_of(peers.repartition(1)), ring.digest_of("q"), list("abc")).collect()
    many = ring.assign_processors(ring.ring_of(peers.repartition(9)), ring.digest_of("q"), list("abc")).collect()
    assert one == many != ring.assign_processors(ring.ring_of(peers), ring.digest_of("p"), list("abc")).collect()


def test_attestation_finds_changes(spark):
    plan = planner.build_plan(2, 2)
    ops, edges = plan.operators_df(spark), plan.edges_df(spark)
    evidence = sealing.attest(ops, edges)
    assert sealing.verify_attestation(ops, edges, evidence).isEmpty()
    forged = evidence.withColumn("evidence", F.when(F.col("op_id") == "worker-0-1", F.lit("x")).otherwise(F.col("evidence")))
    assert [r.op_id for r in sealing.verify_attestation(ops, edges, forged).collect()] == ["worker-0-1"]


def test_queries_need_approval():
    signature = sealing.approve("q", "key")
    assert len(sealing.require_approved("q", signature, "key")) == 64
    with pytest.raises(PermissionError):
        sealing.require_approved("other", signature, "key")


def test_advice():
    t = dict(horizontal=True, vertical=True, predicate_partitionable=True, reshapable=True, iterative=False)
    assert advisor.advise(**t)[0] == "surplus"
    assert advisor.advise(**t | {"reshapable": False})[0] == "backup"
    assert advisor.advise(**t | {"predicate_partitionable": False})[0] == "backup"
    assert advisor.advise(**t | {"iterative": True})[0] == "surplus"
    assert advisor.advise(p_f=0.15, v=8, **t)[0] == "backup"
    assert advisor.advise(**t | {"iterative": True, "reshapable": False})[0] == "none"
    assert advisor.backup_validity(**t) == "consensus" and advisor.surplus_validity(**t | {"iterative": True}) == "ground"


# Strategies.


@pytest.mark.parametrize("use", ["all", "first_n", "spares"])
def test_surplus_is_valid(spark, use):
    q = survey(spark, SMALL)
    run = surplus.run_surplus(q, N, M, P_F, use=use, lost_parts=[2, 5])
    assert run.status == "ok" and equal_results(run.result, central(run.reference, q.stats)).first().valid
    ok = snapshot.is_admissible(run.reference, q.universe(), q.snapshot, q.snapshot.cardinality * 2).first()
    assert ok.admissible and (use == "all" or ok.rows == q.snapshot.cardinality)


@pytest.mark.parametrize("consistency", ["consensus", "serial"])
def test_backup_with_agreement_is_valid(spark, consistency):
    q = survey(spark, SMALL)
    run = backup.run_backup(q, N, 3, 0.2, consistency=consistency)
    assert run.status == "ok" and equal_results(run.result, central(run.reference, q.stats)).first().valid


def test_slices_without_agreement_can_disagree(spark):
    q = survey(spark, SMALL)
    assert backup.run_backup(q, N, 3, 0.2, consistency="none").status == "inconsistent"


def test_small_cohorts_are_refused(spark):
    q = survey(spark, SMALL)
    with pytest.raises(ValueError):
        surplus.run_surplus(QuerySpec(q.universe, SnapshotSpec("balance > 9900", 100), q.stats), N, M, P_F)


def test_large_snapshots_by_threshold(spark):
    universe = persons(Tables(spark, MIDDLE))
    spec = SnapshotSpec("balance > 0", 700)
    few, many = snapshot.take_snapshot(universe, spec), snapshot.take_snapshot(universe, spec, small=10)
    assert equal_results(few, many).first().valid and many.count() == 700
    assert snapshot.take_snapshot(universe, SnapshotSpec("balance > 99999", 5), small=1).isEmpty()


def test_snapshot_mistakes(spark):
    universe, spec = persons(Tables(spark, SMALL)), SnapshotSpec("balance > 5000", 3)
    good = snapshot.take_snapshot(universe, spec).select("peer_id")
    ok = lambda d: snapshot.is_admissible(d, universe, spec).first().admissible
    poor = universe.filter("balance < 0").select("peer_id").limit(1)
    assert ok(good) and not ok(good.limit(2)) and not ok(good.limit(2).union(good.limit(1))) and not ok(good.limit(2).union(poor))
    assert not ok(good.limit(2).union(spark.createDataFrame([(10**9,)], "peer_id bigint")))


def test_success_of_trials_reaches_the_target(spark):
    rows = QUERIES["exp1_simulated"](spark, SMALL).collect()
    assert len(rows) == 5 * 4 * 10
    for r in rows:
        assert r.success >= r.p_s - 4 * math.sqrt(r.p_s * (1 - r.p_s) / 300)


def test_grid_has_the_reported_shape(spark):
    rows = {(r.p_f, r.v): r for r in QUERIES["exp1_grid"](spark, SMALL).filter("p_s = 0.99").collect()}
    for p in calibrate.GRID_P_F:
        ms = [rows[p, v].m for v in range(1, 11)]
        assert ms == sorted(ms) and [rows[p, v].b for v in range(1, 11)] == sorted(rows[p, v].b for v in range(1, 11))
    assert rows[0.15, 10].m > 4 * rows[0.15, 3].m and rows[0.15, 10].b <= 3


def test_deadlines_have_the_reported_shape(spark):
    s = {(r.profile, r.m, r.alpha): r.success for r in QUERIES["exp2_success"](spark, SMALL).collect()}
    low, one, high = sorted({m for _, m, _ in s})
    assert s["mall", one, 4.0] == s["mall", high, 4.0] == 1.0 and s["home_care", one, 3.0] < 1.0
    assert s["home_care", low, 4.0] < s["home_care", one, 4.0] and s["mall", one, 1.0] < 0.1
    for key in {(p, m) for p, m, _ in s}:
        curve = [s[(*key, a)] for a in sorted({a for _, _, a in s})]
        assert curve == sorted(curve)


def test_latency_moments(spark):
    for r in QUERIES["latency_moments"](spark, SMALL).collect():
        p = next(p for p in network.PROFILES if p.name == r.profile)
        assert abs(r.mean_s / p.mean_s - 1) < 0.03 and abs(r.rsd / p.rsd - 1) < 0.15


def test_epidemic_by_brute_force(spark):
    contacts = [(0, 1, 1), (1, 2, 2), (2, 3, 1), (0, 3, 5), (3, 4, 4), (4, 5, 6)]
    df = spark.createDataFrame(contacts, "a bigint, b bigint, t bigint")
    best = {0: 1}
    for _ in range(6):
        for a, b, t in contacts:
            for x, y in ((a, b), (b, a)):
                if x in best and t >= best[x]:
                    best[y] = min(best.get(y, 99), t)
    assert {r.peer_id: r.t_arrival for r in network.epidemic_arrival(df, 0).collect()} == best


# Reshaping.


@pytest.mark.parametrize("agg", [*reshape.DISTRIBUTIVE, *reshape.ALGEBRAIC, *reshape.SET_VALUED, *reshape.BY_ORDER])
def test_states_merge_to_the_whole(spark, agg):
    df = spark.createDataFrame([(i, i % 3, float((i * 7) % 11) - 3, float((i * 5) % 13)) for i in range(60)] + [(61, 1, None, 2.0)], "id int, g int, x double, y double")
    got = reshape.run_in_parts(df, F.col("id") % 7, ["g"], {"r": agg}, "x", "y").orderBy("g").collect()
    one = reshape.run_in_parts(df, F.lit(0), ["g"], {"r": agg}, "x", "y").orderBy("g").collect()
    for a, b in zip(got, one, strict=True):
        assert sorted(a.r) == sorted(b.r) if isinstance(a.r, list) else a.r == pytest.approx(b.r, rel=1e-9)


def test_direct_aggregates_agree(spark):
    df = spark.createDataFrame([(i, float((i * 7) % 11), float((i * 5) % 13)) for i in range(50)], "id int, x double, y double")
    direct = df.agg(F.var_samp("x"), F.stddev_pop("x"), F.corr("x", "y"), F.covar_samp("x", "y"), F.regr_slope("y", "x"), F.regr_intercept("y", "x"), F.skewness("x"), F.avg("x")).first()
    names = ("var_samp", "stddev_pop", "corr", "covar_samp", "regr_slope", "regr_intercept", "skewness", "avg")
    got = reshape.run_in_parts(df, F.col("id") % 5, [], {n: n for n in names}, "x", "y").first()
    assert list(got) == pytest.approx(list(direct), rel=1e-9)


def test_holistic_aggregates_are_refused():
    for a in reshape.HOLISTIC:
        with pytest.raises(reshape.NotReshapable):
            reshape.decompose(a)


def test_conditions(spark):
    schema = "age int, x double"
    ok = lambda p: reshape.predicate_is_partitionable(spark, p, schema)
    assert ok("age > 65") and ok("age IN (1, 2) OR x IS NULL") and not ok("median(age) < 10") and not ok("x > (SELECT 1)") and not ok("rank() OVER (ORDER BY age) < 3")
    with pytest.raises(Exception):
        ok("nothing_of_that_name > 1")


# Iteration.

P0, P1 = [["a", "b"], ["a", "b"], ["a"], ["b"]], [["a", "b"], ["c"], ["c"], ["c"]]


@pytest.fixture(scope="module")
def tiny(spark):
    return spark.createDataFrame([(i, p, s) for p, part in enumerate((P0, P1)) for i, s in enumerate(part)], "basket_id int, part_id int, items array<string>")


def test_itemsets_by_hand(tiny):
    local = {(r.part_id, "".join(r.itemset)): r.support for r in itemsets.local_frequent(tiny, 0.5).collect()}
    assert local == {(0, "a"): 3, (0, "b"): 3, (0, "ab"): 2, (1, "c"): 3}
    sizes = itemsets.part_sizes(tiny)
    assert itemsets.combine_itemsets(itemsets.local_frequent(tiny, 0.5), sizes, 0.5).isEmpty()
    known = itemsets.candidate_supports(tiny, itemsets.local_frequent(tiny, 0.5))
    final = {"".join(r.itemset): r.support for r in itemsets.combine_itemsets(known, sizes, 0.5).collect()}
    assert final == {"a": 4, "b": 4} == {"".join(r.itemset): r.support for r in itemsets.apriori(tiny, 0.5).collect()}
    assert itemsets.apriori_validity(known, itemsets.local_frequent(tiny, 0.5), sizes).first().exact
    rules = spark_rules(tiny)
    assert rules == {("a", "b"): 0.75, ("b", "a"): 0.75}
    bound = itemsets.combine_itemsets(itemsets.local_frequent(tiny, 0.5), sizes, 0.25, partial="bound")
    assert {"".join(r.itemset) for r in bound.collect()} == {"a", "b", "ab", "c"}


def spark_rules(tiny):
    all_sets = itemsets.apriori(tiny, 0.3)
    return {("".join(r.antecedent), "".join(r.consequent)): r.confidence for r in itemsets.association_rules(all_sets, F.lit(8.0), 0.5).collect()}


def test_itemsets_by_brute_force_and_fp_growth(spark):
    baskets = [(i, i % 3, sorted({f"i{(i * k) % 7}" for k in (1, 2, 3, 5)})) for i in range(60)]
    df = spark.createDataFrame(baskets, "basket_id int, part_id int, items array<string>")
    want = {}
    for k in (1, 2, 3):
        for s in itertools.combinations([f"i{j}" for j in range(7)], k):
            n = sum(set(s) <= set(b[2]) for b in baskets)
            if n >= 60 * 0.2:
                want[s] = n
    assert {tuple(r.itemset): r.support for r in itemsets.apriori(df, 0.2).collect()} == want
    assert {tuple(r.itemset): r.support for r in itemsets.two_phase_itemsets(df, 0.2).collect()} == want
    from pyspark.ml.fpm import FPGrowth

    fp = FPGrowth(itemsCol="items", minSupport=0.2).fit(df).freqItemsets
    assert {tuple(sorted(r["items"])): r["freq"] for r in fp.collect() if len(r["items"]) <= 3} == want


def test_clusters_by_hand(spark):
    pts = [(0, 0, 0.0), (1, 0, 2.0), (2, 0, 10.0), (3, 1, 1.0), (4, 1, 11.0), (5, 1, 13.0)]
    points = spark.createDataFrame(pts, "point_id int, part_id int, x0 double")
    init = spark.createDataFrame([(0, 0.0), (1, 12.0)], "cluster int, x0 double")
    algo = heartbeat.ClusterBeats(points, init, max_steps=10)
    known = algo.local(algo.init())
    assert {(r.part_id, r.cluster): r.x0 for r in known.collect()} == {(0, 0): 1, (0, 1): 10, (1, 0): 1, (1, 1): 12}
    uniform, size = clustering.combine_centroids(known), clustering.combine_centroids(known, "size")
    assert [r.x0 for r in uniform.orderBy("cluster").collect()] == [1, 11]
    assert [r.x0 for r in size.orderBy("cluster").collect()] == pytest.approx([1, 34 / 3])
    central_run = clustering.kmeans(points, init)
    a, b = clustering.inertia(points, central_run).first().inertia, clustering.inertia(points, uniform).first().inertia
    assert a == pytest.approx(20 / 3, abs=1e-3) and b == 7


def test_full_delivery_by_size_is_a_central_step(spark):
    points = spark.createDataFrame([(i, i % 4, float(i * i % 17), float(i % 5)) for i in range(80)], "point_id int, part_id int, x0 double, x1 double")
    init = clustering.initial_centroids(points, 3)
    each = points.select("part_id").distinct().join(init)
    combined = clustering.combine_centroids(clustering.local_step(points, each), "size").orderBy("cluster").collect()
    whole = clustering.local_step(points, init, ()).orderBy("cluster").collect()
    for a, b in zip(combined, whole, strict=True):
        assert (a.x0, a.x1) == pytest.approx((b.x0, b.x1), abs=1e-7)


def test_empty_clusters_keep_their_centre(spark):
    points = spark.createDataFrame([(0, 0, 1.0), (1, 0, 2.0)], "point_id int, part_id int, x0 double")
    init = spark.createDataFrame([(0, 0, 1.5), (0, 1, 99.0)], "part_id int, cluster int, x0 double")
    assert {r.cluster: (r.x0, r.weight) for r in clustering.local_step(points, init).collect()} == {0: (1.5, 2), 1: (99.0, 0)}


def test_beats():
    assert heartbeat.beats_for(600, 60) == 9 and heartbeat.beats_for(30, 60) == 0


def test_late_messages_can_come_a_beat_later(spark):
    m = heartbeat.deliveries(spark, 5, 2, 0.5)
    now = heartbeat.heard_in(m, 2).count()
    assert heartbeat.heard_in(m, 2, "next").count() >= now


def test_lost_parts_at_the_end(spark):
    points = spark.createDataFrame([(i, i % 3, float(i)) for i in range(9)], "point_id int, part_id int, x0 double")
    algo = heartbeat.ClusterBeats(points, clustering.initial_centroids(points, 2), 2)
    m = heartbeat.deliveries(spark, 3, 1, 0.5)
    assert heartbeat.run_heartbeat(algo, m, 1, 2, final_lost=(0,)).status == "ok"
    assert heartbeat.run_heartbeat(algo, m, 1, 3, final_lost=(0,)).status == "aborted"


def test_rules_converge_with_beats(spark):
    rows = {(r.ratio, r.lost, r.beat): r for r in QUERIES["exp3_apriori"](spark, MIDDLE).collect()}
    assert len(rows) == 3 * 2 * 11 and all(r.runs == 300 and r.precision in (None, 1.0) for r in rows.values())
    for lost in (0, 4):
        for ratio in (0.8, 0.9, 0.95):
            curve = [rows[ratio, lost, b].recall for b in range(11)]
            assert curve == sorted(curve) and 0.4 < curve[0] < 0.65
        assert rows[0.8, lost, 4].recall > 0.999 and rows[0.9, lost, 5].recall > 0.995 and rows[0.95, lost, 8].recall > 0.985 > 0.9 > rows[0.95, lost, 3].recall
        assert rows[0.9, 4, 1].recall > rows[0.9, 0, 1].recall  # fewer parts have less to agree on


def test_inertia_falls_below_the_central_run(spark):
    """Means of 20 runs: no iteration is worst, more late messages are slower, and the parts beyond n make the difference."""
    rows = {(r.late, r.lost, r.eval_on, r.beat): r for r in QUERIES["exp3_kmeans"](spark, MIDDLE).collect()}
    assert len(rows) == 3 * 2 * 3 * 11
    pci = lambda late, beat, on="universe", lost=0: rows[late, lost, on, beat].pci
    for late in (0.8, 0.9, 0.95):
        assert pci(late, 0) > 10 > pci(late, 5) > pci(late, 10) and rows[late, 0, "universe", 0].better == 0
    assert pci(0.8, 8) < 0 and pci(0.8, 4) < pci(0.95, 4) and pci(0.8, 10) < pci(0.8, 10, "reference")


def test_unrolled_distances_are_those_of_the_loop(spark):
    points = spark.createDataFrame([(i, i % 3, float(i * 7 % 11), float(i % 5)) for i in range(60)], "point_id int, part_id int, x0 double, x1 double")
    init = clustering.initial_centroids(points, 4).withColumn("run", F.explode(F.array(F.lit(1), F.lit(2))))
    fast, slow = (sorted(map(tuple, clustering.assign(points, c, ("run",)).collect())) for c in (clustering.on_driver(init), init))
    assert fast == slow and len(fast) == 120


def test_messages_beyond_the_bound_are_replayed_by_joins(spark):
    m = heartbeat.deliveries_of_runs(spark, 5, 3, (0.5, 0.8), 2)
    a, b = (sorted(map(tuple, heartbeat.informed(m, 5, 3, ("ratio", "seed"), most).collect())) for most in (5_000_000, 3))
    assert a == b and len(a) > 4 * 5 * 4
    alone = sorted(map(tuple, heartbeat.informed(heartbeat.deliveries(spark, 5, 3, 0.5, "beats1"), 5, 3).collect()))
    assert alone == sorted(r[2:] for r in a if r[:2] == (0.5, 1))


def test_wanted_sets_are_counted_either_way(spark):
    rows = [(i % 2, [w for w in "abcdef" if (i * 7 + ord(w)) % 3]) for i in range(40)]
    df = spark.createDataFrame(rows, "part_id int, items array<string>")
    all_pairs = itemsets.count_itemsets(df, 2)
    want = sorted(map(tuple, all_pairs.filter("itemset[0] < 'c'").select("part_id", F.concat_ws("", "itemset"), "support").collect()))
    wanted = all_pairs.select("part_id", "itemset").filter("itemset[0] < 'c'")
    for most in (1_000_000, 1):
        assert sorted(map(tuple, itemsets.count_wanted(df, wanted, 2, most).select("part_id", F.concat_ws("", "itemset"), "support").collect())) == want
    level = spark.createDataFrame([(0, ["a", "b"]), (0, ["a", "c"]), (0, ["b", "c"]), (0, ["b", "d"])], "part_id int, itemset array<string>")
    assert [r.itemset for r in itemsets.grown(level, 3).collect()] == [["a", "b", "c"]]


def hours(spark, rows):
    return spark.createDataFrame(rows, "event_id long, user_id long, event_type string, h int").selectExpr("event_id", "user_id", "event_type", "timestamp_ntz'2024-01-01 00:00:00' + make_dt_interval(0, h) AS ts").coalesce(1)


def test_beats_go_on_after_a_restart(spark, tmp_path):
    from peerplan.streaming import messages

    schema, out = "event_id long, user_id long, event_type string, ts timestamp_ntz", f"{tmp_path}/beats"
    for i, rows in enumerate([[(1, 1, "a", 0), (2, 2, "b", 0)], [(3, 1, "a", 1)], [(4, 1, "c", 2)]]):
        hours(spark, rows).write.parquet(f"{tmp_path}/in/{i}-events.parquet")
        stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in/*-events.parquet")
        assert messages.beats_stream(stream, out) == 1  # each call is a new query from the same checkpoint
    assert {r.event_type: r.n for r in messages.knowledge_after(spark, out).collect()} == {"a": 2, "b": 1, "c": 1}


def test_timers_go_on_after_a_restart(spark, tmp_path):
    from peerplan.streaming import messages

    got = []
    for i, rows in enumerate([[(1, 1, "a", 0), (2, 2, "a", 0)], [(3, 2, "a", 5)], [(4, 2, "a", 20), (5, 3, "a", 21)]]):
        hours(spark, rows).write.parquet(f"{tmp_path}/in/{i}-events.parquet")
        stream = spark.readStream.schema("event_id long, user_id long, event_type string, ts timestamp_ntz").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in/*-events.parquet")
        told = messages.timeouts(messages.with_event_time(stream), 10 * 3600)
        q = told.writeStream.foreachBatch(lambda batch, _: got.extend((r.user_id, (r.silent_from.day - 1) * 24 + r.silent_from.hour) for r in batch.collect())).option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).start()
        q.awaitTermination()
    assert sorted(got) == [(1, 0), (2, 5)]


def test_open_silences_are_suspected(spark):
    from peerplan.streaming import messages

    events = messages.with_event_time(hours(spark, [(1, 1, "a", 0), (2, 2, "a", 0), (3, 2, "a", 30), (4, 3, "a", 25)]))
    got = {(r.user_id, r.until is None) for r in messages.suspects(events, "10 HOURS").collect()}
    assert got == {(1, True), (2, False)}


def test_stop_rules_run_on_all_points(spark, monkeypatch):
    seen = []

    def run(algo, *_, **__):
        seen.append(algo.points.count())
        return heartbeat.HeartbeatRun(algo.start, algo.start, [], "ok", 0)

    monkeypatch.setattr(heartbeat, "run_heartbeat", run)
    QUERIES["heartbeat_stop_rules"](spark, MIDDLE)
    assert seen == [Tables(spark, MIDDLE).events.count()] * 3


# Plans.


def plan_of(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_first_arrivals_are_cut_before_the_shuffle(spark):
    assert "WindowGroupLimit" in plan_of(QUERIES["snapshot_first_arrivals"](spark, SMALL))


def test_filters_and_columns_reach_the_scan(spark):
    plan = plan_of(QUERIES["scan_parquet"](spark, SMALL))
    assert "GreaterThan(o_totalprice,100000.0)" in plan and "o_orderpriority" not in plan


@pytest.mark.parametrize("name", ["w1_surplus", "w1_backup", "exp1_grid", "exp2_success", "itemsets_local", "kmeans_local", "surplus_run"])
def test_no_python_and_no_products_on_the_way(spark, name):
    plan = plan_of(QUERIES[name](spark, SMALL))
    assert "Python" not in plan and "CartesianProduct" not in plan


def test_peers_that_never_come_back_are_suspected(spark, tmp_path):
    from peerplan.streaming import messages

    hour = lambda *rows: spark.createDataFrame(rows, "event_id long, user_id long, h int").selectExpr("event_id", "user_id", "timestamp_ntz'2024-01-01 00:00:00' + make_dt_interval(0, h) AS ts").coalesce(1)
    for i, rows in enumerate([[(1, 1, 0), (2, 2, 0), (3, 2, 5)], [(4, 2, 20), (5, 3, 21)], [(6, 3, 30), (7, 1, 31)]]):
        hour(*rows).write.parquet(f"{tmp_path}/{i}-events.parquet")
    stream = spark.readStream.schema("event_id long, user_id long, ts timestamp_ntz").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/*-events.parquet")
    got = messages.run_to_table(messages.timeouts(messages.with_event_time(stream), 10 * 3600)).collect()
    at = lambda t: (t.day - 1) * 24 + t.hour
    assert sorted((r.user_id, at(r.silent_from), at(r.suspected_at)) for r in got) == [(1, 0, 10), (2, 5, 15), (2, 20, 30)]
