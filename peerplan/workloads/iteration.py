"""Itemsets, rules and clusters: in parts, over the whole, and through beats."""

from __future__ import annotations

from pyspark.sql import functions as F

from peerplan.functions.hashing import h48, h48_sql, part_of, part_of_sql, threshold
from peerplan.operators import clustering, heartbeat, itemsets
from peerplan.sources.sinks import checkpointed
from peerplan.sources.tables import BASKETS_SQL, POINTS_SQL, Tables, event_points, word_baskets
from peerplan.workloads.registry import query

N, M = 10, 4
PARTS = N + M
SUPPORT, CONFIDENCE, MAX_LEN = 0.16, 0.4, 3
RATIOS = (0.8, 0.9, 0.95)
BEATS, SEEDS, CLUSTER_SEEDS = 10, 300, 20


def parted_baskets(spark, sf_dir):
    return word_baskets(Tables(spark, sf_dir)).withColumn("part_id", part_of(F.col("basket_id"), PARTS))


# SQL mirror: all itemsets of up to three words of every basket, counted per part.

SETS_SQL = f"""WITH {BASKETS_SQL}, b AS (SELECT *, {part_of_sql('basket_id', PARTS)} AS part_id FROM baskets),
sizes AS (SELECT part_id, count(*) AS n_baskets FROM b GROUP BY 1),
w AS (SELECT basket_id, part_id, unnest(items) AS i FROM b),
sets AS (
  SELECT part_id, [i] AS itemset FROM w
  UNION ALL SELECT x.part_id, [x.i, y.i] FROM w x JOIN w y ON x.basket_id = y.basket_id AND x.i < y.i
  UNION ALL SELECT x.part_id, [x.i, y.i, z.i] FROM w x JOIN w y ON x.basket_id = y.basket_id AND x.i < y.i JOIN w z ON z.basket_id = y.basket_id AND y.i < z.i),
counts AS (SELECT part_id, itemset, count(*) AS support FROM sets GROUP BY ALL),
frequent AS (SELECT part_id, itemset, support, n_baskets FROM counts JOIN sizes USING (part_id) WHERE support * 25 >= n_baskets * 4),
candidates AS (SELECT DISTINCT itemset FROM frequent),
supports AS (SELECT s.part_id, c.itemset, coalesce(k.support, 0) AS support, s.n_baskets FROM sizes s CROSS JOIN candidates c LEFT JOIN counts k ON k.part_id = s.part_id AND k.itemset = c.itemset),
totals AS (SELECT itemset, sum(support) AS support, (SELECT sum(n_baskets) FROM sizes) AS n FROM supports GROUP BY 1),
exact AS (SELECT itemset, CAST(support AS BIGINT) AS support, n FROM totals WHERE support * 25 >= n * 4)"""


@query(SETS_SQL + " SELECT part_id, array_to_string(itemset, ' ') AS itemset, support, n_baskets FROM frequent")
def itemsets_local(spark, sf_dir):
    return itemsets.local_frequent(parted_baskets(spark, sf_dir), SUPPORT, MAX_LEN).select("part_id", F.array_join("itemset", " ").alias("itemset"), "support", "n_baskets")


@query(SETS_SQL + " SELECT part_id, array_to_string(itemset, ' ') AS itemset, support, n_baskets FROM supports")
def itemsets_heard(spark, sf_dir):
    """Every part's own counts of what is frequent in any part."""
    b = parted_baskets(spark, sf_dir)
    return itemsets.candidate_supports(b, itemsets.local_frequent(b, SUPPORT, MAX_LEN)).select("part_id", F.array_join("itemset", " ").alias("itemset"), "support", "n_baskets")


def arrived_sql(ratio: float, beat: str, src: str, dst: str, seed: str = "'beats'") -> str:
    return f"{h48_sql(repr('deliver'), seed, src, dst, beat)} >= {threshold(ratio)}"


@query(SETS_SQL + f", heard AS (SELECT a.i AS src, b.i AS dst FROM range({PARTS}) AS a(i), range({PARTS}) AS b(i) WHERE a.i = b.i OR {arrived_sql(0.8, '1', 'a.i', 'b.i')}) SELECT CAST(dst AS INTEGER) AS part_id, count(DISTINCT itemset) AS known FROM heard JOIN frequent ON part_id = src GROUP BY 1")
def itemsets_sync(spark, sf_dir):
    """How many itemsets each part knows after one beat with 80 % late messages."""
    frequent = itemsets.local_frequent(parted_baskets(spark, sf_dir), SUPPORT, MAX_LEN)
    who = heartbeat.informed(heartbeat.deliveries(spark, PARTS, 1, 0.8), PARTS, 1).filter("beat = 1")
    return who.join(frequent.select(F.col("part_id").alias("src"), "itemset"), "src").groupBy(F.col("dst").alias("part_id")).agg(F.count_distinct("itemset").alias("known"))


@query(SETS_SQL + f", common AS (SELECT itemset, sum(support) AS support, count(*) AS parts FROM frequent GROUP BY 1) SELECT array_to_string(itemset, ' ') AS itemset, CAST(support AS BIGINT) AS support, parts FROM common WHERE parts = {PARTS} AND support * 25 >= (SELECT sum(n_baskets) FROM sizes) * 4")
def itemsets_combine(spark, sf_dir):
    """Without a beat: what all parts found on their own."""
    b = parted_baskets(spark, sf_dir)
    return itemsets.combine_itemsets(itemsets.local_frequent(b, SUPPORT, MAX_LEN), itemsets.part_sizes(b), SUPPORT).select(F.array_join("itemset", " ").alias("itemset"), "support", "parts")


@query(SETS_SQL + f" SELECT (SELECT count(*) FROM candidates) * {PARTS} - (SELECT count(*) FROM frequent) AS missing_pairs, (SELECT count(*) FROM candidates) * {PARTS} = (SELECT count(*) FROM frequent) AS exact")
def itemsets_validity(spark, sf_dir):
    """The a-posteriori check without a beat: which counts are missing."""
    b = parted_baskets(spark, sf_dir)
    found = itemsets.local_frequent(b, SUPPORT, MAX_LEN)
    return itemsets.apriori_validity(found, found, itemsets.part_sizes(b))


@query(SETS_SQL + " SELECT array_to_string(itemset, ' ') AS itemset, support FROM exact")
def apriori_central(spark, sf_dir):
    return itemsets.apriori(word_baskets(Tables(spark, sf_dir)), SUPPORT, MAX_LEN).select(F.array_join("itemset", " ").alias("itemset"), "support")


@query(SETS_SQL + " SELECT array_to_string(itemset, ' ') AS itemset, support FROM exact")
def two_phase_itemsets(spark, sf_dir):
    return itemsets.two_phase_itemsets(parted_baskets(spark, sf_dir), SUPPORT, MAX_LEN).select(F.array_join("itemset", " ").alias("itemset"), "support")


RULES_SQL = """rules AS (
  SELECT x.itemset[k] AS antecedent, x.itemset[3 - k] AS consequent, x.support, a.support AS sa, c.support AS sc, x.n
  FROM (SELECT *, unnest([1, 2]) AS k FROM exact WHERE len(itemset) = 2) x JOIN exact a ON a.itemset = [x.itemset[k]] JOIN exact c ON c.itemset = [x.itemset[3 - k]] WHERE x.support * 5 >= a.support * 2)"""


@query(SETS_SQL + f", {RULES_SQL} SELECT antecedent, consequent, support, round(support / sa, 6) AS confidence, round(support / sa / (sc / n), 6) AS lift FROM rules")
def rules_generate(spark, sf_dir):
    b = word_baskets(Tables(spark, sf_dir))
    rules = itemsets.association_rules(itemsets.apriori(b, SUPPORT, MAX_LEN), F.lit(b.count()).cast("double"), CONFIDENCE)
    return rules.select(F.array_join("antecedent", " ").alias("antecedent"), F.array_join("consequent", " ").alias("consequent"), "support", "confidence", "lift")


@query(f"SELECT CAST(a AS INTEGER) AS src, CAST(b AS INTEGER) AS dst, CAST(t AS INTEGER) AS beat, {arrived_sql(0.9, 't', 'a', 'b')} AS arrived FROM range({PARTS}) AS x(a), range({PARTS}) AS y(b), range(1, 4) AS z(t) WHERE a <> b")
def deliveries(spark, sf_dir):
    return heartbeat.deliveries(spark, PARTS, 3, 0.9)


@query(" UNION ALL ".join(f"SELECT CAST({r} AS DOUBLE) AS target, count(*) AS messages, round(avg(CASE WHEN {arrived_sql(r, 't', 'a', 'b')} THEN 0.0 ELSE 1.0 END), 6) AS late_ratio FROM range({PARTS}) AS x(a), range({PARTS}) AS y(b), range(1, 11) AS z(t) WHERE a <> b" for r in RATIOS))
def late_ratio(spark, sf_dir):
    out = None
    for r in RATIOS:
        got = heartbeat.late_ratio(heartbeat.deliveries(spark, PARTS, BEATS, r)).select(F.lit(r).alias("target"), "messages", "late_ratio")
        out = got if out is None else out.unionByName(got)
    return out


@query(f"""WITH RECURSIVE held(beat, src, dst) AS (SELECT 0, i, i FROM range({PARTS}) AS t(i) UNION SELECT h.beat + 1, h.src, CASE WHEN x.d = h.dst OR {arrived_sql(0.9, 'h.beat + 1', 'h.dst', 'x.d')} THEN x.d END FROM held h, range({PARTS}) AS x(d) WHERE h.beat < 4 AND h.dst IS NOT NULL)
SELECT CAST(beat AS INTEGER) AS beat, count(DISTINCT src * 100 + dst) AS pairs FROM held WHERE dst IS NOT NULL GROUP BY 1""")
def heartbeat_trace(spark, sf_dir):
    """How far knowledge has spread after each beat at 90 % late messages."""
    who = heartbeat.informed(heartbeat.deliveries(spark, PARTS, 4, 0.9), PARTS, 4)
    return who.groupBy("beat").agg(F.count("*").alias("pairs"))


LOST = (0, M)


def lost_parts(seed, lost):
    """The parts whose final knowledge does not arrive: as many as ``lost``, drawn by the run's seed."""
    order = F.array_sort(F.transform(F.sequence(F.lit(0), F.lit(PARTS - 1)), lambda p: F.struct(h48("final", seed, p).alias("h"), p.alias("p"))))
    return F.transform(F.slice(order, F.lit(1), lost), lambda x: x["p"])


def rule_table(frequent, supports, sizes):
    """(rule, sets, parts): every rule that any candidate set gives, with its three sets' bits of the parts where they are frequent, and supports by part."""
    wide = supports.groupBy("itemset").agg(F.transform(F.array_sort(F.collect_list(F.struct("part_id", "support"))), lambda x: x["support"]).alias("supports"))
    bits = frequent.groupBy("itemset").agg(F.bit_or(F.expr("shiftleft(1L, part_id)")).alias("bits"))
    sets = checkpointed(wide.join(bits, "itemset"))
    split = itemsets.association_rules(sets.select("itemset", F.lit(1).cast("bigint").alias("support")), None, 0.0).select("antecedent", "consequent")
    split = split.withColumn("itemset", F.array_sort(F.concat("antecedent", "consequent")))
    for name, key in (("whole", "itemset"), ("left", "antecedent"), ("right", "consequent")):
        split = split.join(F.broadcast(sets.select(F.col("itemset").alias(key), F.struct("supports", "bits").alias(name))), key)
    return checkpointed(split.select("antecedent", "consequent", "whole", "left", "right"))


_FINAL_SQL = f"SELECT s AS seed, p, row_number() OVER (PARTITION BY s ORDER BY {h48_sql(repr('final'), 's', 'p')}, p) AS turn FROM range({SEEDS}) AS x(s), range({PARTS}) AS y(p)"


@query(SETS_SQL.replace("WITH ", "WITH RECURSIVE ", 1) + f""", msgs AS (SELECT ratio, s AS seed, a AS src, b AS dst, t AS beat FROM (SELECT s, a, b, t, {h48_sql("'deliver'", "'beats' || s", 'a', 'b', 't')} AS draw FROM range({SEEDS}) AS q(s), range({PARTS}) AS x(a), range({PARTS}) AS y(b), range(1, {BEATS + 1}) AS z(t) WHERE a <> b), (VALUES {', '.join(f'(CAST({r} AS DOUBLE), {threshold(r)})' for r in RATIOS)}) AS w(ratio, least) WHERE draw >= least),
held(ratio, seed, beat, src, dst) AS (
  SELECT r, s, 0, p, p FROM (SELECT unnest([{', '.join(f'CAST({r} AS DOUBLE)' for r in RATIOS)}]) AS r), range({SEEDS}) AS q(s), range({PARTS}) AS x(p)
  UNION SELECT h.ratio, h.seed, h.beat + 1, h.src, unnest(list_concat([h.dst], coalesce(m.heard, []))) FROM held h LEFT JOIN (SELECT ratio, seed, beat, src, list(dst) AS heard FROM msgs GROUP BY ALL) m ON m.ratio = h.ratio AND m.seed = h.seed AND m.beat = h.beat + 1 AND m.src = h.dst WHERE h.beat < {BEATS}),
masks AS (SELECT ratio, seed, beat, dst, bit_or(1::BIGINT << src) AS mask FROM held GROUP BY ALL),
final AS (SELECT lost, seed, p FROM ({_FINAL_SQL}), (SELECT unnest({list(LOST)}) AS lost) WHERE turn > lost),
ids AS (SELECT itemset, row_number() OVER (ORDER BY itemset) AS id, bits FROM (SELECT itemset, bit_or(1::BIGINT << part_id) AS bits FROM frequent GROUP BY 1)),
need AS (SELECT lost, seed, sum(n_baskets) AS n FROM final JOIN sizes ON part_id = p GROUP BY ALL),
small AS (SELECT part_id, id, support FROM supports JOIN ids USING (itemset)),
good AS (SELECT lost, seed, id, support FROM (SELECT lost, seed, id, sum(support) AS support FROM final JOIN small ON part_id = p GROUP BY ALL) JOIN need USING (lost, seed) WHERE support * 25 >= n * 4),
sides AS (SELECT itemset, id, unnest(range(1, (1 << len(itemset)) - 1)) AS k FROM ids WHERE len(itemset) >= 2),
split AS (SELECT s.id, a.id AS a, c.id AS c FROM (SELECT id, list_filter(itemset, lambda x, i: (k >> (i - 1)) & 1 = 1) AS a, list_filter(itemset, lambda x, i: (k >> (i - 1)) & 1 = 0) AS c FROM sides) s JOIN ids a ON a.itemset = s.a JOIN ids c ON c.itemset = s.c),
truth AS (SELECT g.lost, g.seed, g.id, s.a, s.c FROM good g JOIN split s USING (id) JOIN good ga ON ga.lost = g.lost AND ga.seed = g.seed AND ga.id = s.a WHERE g.support * 5 >= ga.support * 2),
used AS (SELECT DISTINCT lost, seed, unnest([id, a, c]) AS id FROM truth),
known AS (SELECT m.ratio, m.seed, m.beat, f.lost, u.id, bool_and(m.mask & b.bits <> 0) AS found FROM masks m JOIN final f ON f.seed = m.seed AND f.p = m.dst JOIN used u ON u.seed = f.seed AND u.lost = f.lost JOIN ids b ON b.id = u.id GROUP BY ALL),
hits AS (SELECT k.ratio, k.seed, k.beat, k.lost, count(*) AS rules, count(*) FILTER (k.found AND ka.found AND kc.found) AS found FROM truth t JOIN known k ON k.seed = t.seed AND k.lost = t.lost AND k.id = t.id
  JOIN known ka ON ka.ratio = k.ratio AND ka.seed = k.seed AND ka.beat = k.beat AND ka.lost = k.lost AND ka.id = t.a JOIN known kc ON kc.ratio = k.ratio AND kc.seed = k.seed AND kc.beat = k.beat AND kc.lost = k.lost AND kc.id = t.c GROUP BY ALL)
SELECT ratio, CAST(lost AS INTEGER) AS lost, CAST(beat AS INTEGER) AS beat, count(*) AS runs, round(avg(found / rules), 6) AS recall, CASE WHEN sum(found) > 0 THEN 1.0::DOUBLE END AS precision FROM hits GROUP BY ALL""")
def exp3_apriori(spark, sf_dir):
    """Recall and precision of association rules against beats, by ratio of late messages and by parts lost at the end, means of 300 runs.

    The baskets are scanned for the local itemsets and once more for the candidates' counts. All runs and beats are replayed on
    bits: a set is common to all received parts if each is informed by a part in which it is frequent. The truth
    of a run is a central run over the parts it received; supports are exact, so a rule that is found and not true
    could only be one whose confidence falls short, which the combiner sees as well.
    """
    baskets = checkpointed(parted_baskets(spark, sf_dir))
    frequent = checkpointed(itemsets.local_frequent(baskets, SUPPORT, MAX_LEN))
    supports, sizes = checkpointed(itemsets.candidate_supports(baskets, frequent)), itemsets.part_sizes(baskets)
    keys = ("ratio", "seed")
    held = checkpointed(heartbeat.heard_masks(heartbeat.informed(heartbeat.deliveries_of_runs(spark, PARTS, BEATS, RATIOS, SEEDS), PARTS, BEATS, keys), keys))
    counts = sizes.agg(F.transform(F.array_sort(F.collect_list(F.struct("part_id", "n_baskets"))), lambda x: x["n_baskets"]).alias("n"))
    # What each final set of parts gives centrally: rules of frequent sets that are confident.
    finals = spark.range(SEEDS).select(F.col("id").cast("int").alias("seed")).withColumn("lost", F.explode(F.array(*map(F.lit, LOST))))
    finals = finals.withColumn("kept", F.array_except(F.sequence(F.lit(0), F.lit(PARTS - 1)), lost_parts(F.col("seed"), F.col("lost"))))
    total = lambda by: F.aggregate(F.transform("kept", lambda p: F.get(by, p)), F.lit(0).cast("bigint"), lambda a, x: a + x)
    rules = finals.join(F.broadcast(counts)).join(F.broadcast(rule_table(frequent, supports, sizes)))
    rules = rules.select("seed", "lost", "kept", "whole.bits", F.col("left.bits").alias("left_bits"), F.col("right.bits").alias("right_bits"), total("n").alias("n"), *[total(F.col(f"{x}.supports")).alias(f"s_{x}") for x in ("whole", "left", "right")])
    rules = checkpointed(rules.filter("s_whole * 25 >= n * 4 AND s_whole * 5 >= s_left * 2"))
    met = rules.join(F.broadcast(held), "seed")
    common = lambda bits: F.forall("kept", lambda p: F.get("held", p).bitwiseAND(F.col(bits)) != 0)
    each = met.select("ratio", "seed", "beat", "lost", (common("bits") & common("left_bits") & common("right_bits")).alias("found")).groupBy("ratio", "seed", "beat", "lost").agg(F.count("*").alias("rules"), F.count_if("found").alias("found"))
    precision = F.when(F.sum("found") > 0, 1.0)
    return each.groupBy("ratio", "lost", "beat").agg(F.count("*").alias("runs"), F.round(F.avg(F.col("found") / F.col("rules")), 6).alias("recall"), precision.alias("precision"))


@query()
def heartbeat_stop_rules(spark, sf_dir):
    """The rejected rules beside the clock: beats done and inertia, on all points."""
    points, init = cluster_setting(spark, sf_dir)
    rows = []
    for stop in ("clock", "fixed", "local"):
        run = heartbeat.run_heartbeat(heartbeat.ClusterBeats(points, init, 2), heartbeat.deliveries(spark, PARTS, 3, 0.95), 3, N, stop=stop)
        rows.append((stop, run.beats, run.status, clustering.inertia(points, run.result).first().inertia))
    return spark.createDataFrame(rows, "stop string, beats int, status string, inertia double")


# Clusters.

K = 8


def parted_points(spark, sf_dir):
    return event_points(Tables(spark, sf_dir)).withColumn("part_id", part_of(F.col("point_id"), PARTS))


def cluster_setting(spark, sf_dir):
    points = checkpointed(parted_points(spark, sf_dir))
    return points, clustering.on_driver(clustering.initial_centroids(points, K))


INIT_SQL = f"WITH {POINTS_SQL}, init AS (SELECT CAST(row_number() OVER (ORDER BY h, point_id) - 1 AS INTEGER) AS cluster, x0, x1 FROM (SELECT {h48_sql(repr('init'), repr('init'), 'point_id')} AS h, * FROM points ORDER BY h, point_id LIMIT {K}))"


@query(INIT_SQL + " SELECT cluster, x0, x1 FROM init")
def kmeans_init(spark, sf_dir):
    return clustering.initial_centroids(event_points(Tables(spark, sf_dir)), K)


def step_sql(parts: int) -> str:
    part = part_of_sql("point_id", parts) if parts > 1 else "CAST(0 AS INTEGER)"
    return INIT_SQL + f""", near AS (SELECT p.point_id, {part} AS part_id, p.x0, p.x1, arg_min(c.cluster, (p.x0 - c.x0) * (p.x0 - c.x0) + (p.x1 - c.x1) * (p.x1 - c.x1)) AS cluster, min((p.x0 - c.x0) * (p.x0 - c.x0) + (p.x1 - c.x1) * (p.x1 - c.x1)) AS d2 FROM points p, init c GROUP BY ALL),
moved AS (SELECT part_id, cluster, avg(x0) AS a, avg(x1) AS b, count(*) AS weight FROM near GROUP BY 1, 2),
stepped AS (SELECT CAST(p AS INTEGER) AS part_id, i.cluster, round(coalesce(a, i.x0), 5) AS x0, round(coalesce(b, i.x1), 5) AS x1, coalesce(a, i.x0) AS r0, coalesce(b, i.x1) AS r1, coalesce(weight, 0) AS weight FROM range({parts}) AS t(p) CROSS JOIN init i LEFT JOIN moved m ON m.part_id = p AND m.cluster = i.cluster)"""


def _shown(df, *keys):
    return df.select(*keys, "cluster", F.round("x0", 5).alias("x0"), F.round("x1", 5).alias("x1"), "weight")


def first_step(spark, sf_dir):
    points = parted_points(spark, sf_dir)
    init = clustering.initial_centroids(points, K)
    each = points.select("part_id").distinct().join(F.broadcast(init))
    return clustering.local_step(points, each)


@query(step_sql(PARTS) + " SELECT part_id, cluster, x0, x1, weight FROM stepped")
def kmeans_local(spark, sf_dir):
    return _shown(first_step(spark, sf_dir), "part_id")


@query(step_sql(1) + " SELECT cluster, x0, x1, weight FROM stepped")
def kmeans_central_step(spark, sf_dir):
    points = event_points(Tables(spark, sf_dir))
    return _shown(clustering.local_step(points, clustering.initial_centroids(points, K), ()))


def _sync_sql(weight: str) -> str:
    w = "1" if weight == "uniform" else "weight"
    mean = lambda x: f"round(round(coalesce(sum({x} * {w}) / nullif(sum({w}), 0), avg({x})), 9), 5)"
    return step_sql(PARTS) + f", heard AS (SELECT a.i AS src, b.i AS dst FROM range({PARTS}) AS a(i), range({PARTS}) AS b(i) WHERE a.i = b.i OR {arrived_sql(0.8, '1', 'a.i', 'b.i')}) SELECT CAST(dst AS INTEGER) AS part_id, cluster, {mean('r0')} AS x0, {mean('r1')} AS x1, CAST(sum(weight) AS BIGINT) AS weight FROM heard JOIN stepped ON part_id = src GROUP BY dst, cluster"


@query(_sync_sql("uniform"))
def kmeans_sync(spark, sf_dir):
    heard = heartbeat.heard_in(heartbeat.deliveries(spark, PARTS, 1, 0.8), 1)
    return _shown(clustering.merge_centroids(first_step(spark, sf_dir), heard), "part_id")


@query(_sync_sql("size"))
def kmeans_sync_weighted(spark, sf_dir):
    heard = heartbeat.heard_in(heartbeat.deliveries(spark, PARTS, 1, 0.8), 1)
    return _shown(clustering.merge_centroids(first_step(spark, sf_dir), heard, "size"), "part_id")


@query(step_sql(PARTS) + " SELECT cluster, round(avg(r0), 5) AS x0, round(avg(r1), 5) AS x1, CAST(sum(weight) AS BIGINT) AS weight FROM stepped GROUP BY 1")
def kmeans_combine(spark, sf_dir):
    return _shown(clustering.combine_centroids(first_step(spark, sf_dir)))


@query(step_sql(1) + " SELECT count(*) AS points, round(sum(d2), 2) AS inertia FROM near")
def inertia(spark, sf_dir):
    points = event_points(Tables(spark, sf_dir))
    return clustering.inertia(points, clustering.initial_centroids(points, K)).select("points", F.round("inertia", 2).alias("inertia"))


@query()
def exp3_kmeans(spark, sf_dir):
    """Percentage change of inertia against a central run over n parts, by late ratio, parts lost at the end, beats and points it is measured on.

    Ratios and seeds are keys of one job a local step. Every seed draws its own first centroids, messages and lost parts;
    shown are means over the seeds, and the share of runs that end better than the central one.
    """
    # Work a point is large: spread over all cores, however few files the points come from.
    points = checkpointed(parted_points(spark, sf_dir).repartition(2 * spark.sparkContext.defaultParallelism))
    runs = ("ratio", "seed")
    init = clustering.on_driver(clustering.first_centroids(points, K, CLUSTER_SEEDS))
    ratios = spark.createDataFrame([(r,) for r in RATIOS], "ratio double")
    central = clustering.kmeans(points.filter(F.col("part_id") < N).drop("part_id"), init, runs=("seed",))
    messages = checkpointed(heartbeat.deliveries_of_runs(spark, PARTS, BEATS, RATIOS, CLUSTER_SEEDS).filter("arrived"))
    start = clustering.on_driver(init.join(F.broadcast(ratios)).join(F.broadcast(points.select("part_id").distinct())).withColumn("weight", F.lit(0).cast("bigint")))
    knowledge = clustering.local_kmeans(points, start, 3, runs=runs)
    results = None
    for beat in range(BEATS + 1):
        if beat:
            merged = clustering.merge_centroids(knowledge, messages.filter(F.col("beat") == beat), "size", runs=runs)
            knowledge = clustering.local_kmeans(points, merged, 3, runs=runs)
        final = knowledge.withColumn("lost", F.explode(F.array(*map(F.lit, LOST)))).withColumn("gone", lost_parts(F.col("seed"), F.col("lost"))).filter(~F.array_contains("gone", F.col("part_id")))
        got = clustering.combine_centroids(final, "size", (*runs, "lost", "gone")).withColumn("beat", F.lit(beat))
        results = got if results is None else results.unionByName(got)
    base = central.withColumn("lost", F.explode(F.array(*map(F.lit, LOST)))).withColumn("gone", lost_parts(F.col("seed"), F.col("lost")))
    base = base.withColumns({"ratio": F.lit(0.0), "beat": F.lit(-1)}).select(results.columns)
    measured = checkpointed(clustering.inertia_on(points, clustering.on_driver(results.unionByName(base)), (*runs, "lost", "beat"), N, "gone"))
    central = measured.filter("beat < 0").select("seed", "lost", "eval_on", F.col("inertia").alias("central"))
    pci = 100 * (F.col("inertia") - F.col("central")) / F.col("central")
    each = measured.filter("beat >= 0").join(F.broadcast(central), ["seed", "lost", "eval_on"]).withColumn("pci", pci)
    return each.groupBy(F.col("ratio").alias("late"), "lost", "eval_on", "beat").agg(F.count("*").alias("runs"), F.round(F.avg("pci"), 4).alias("pci"), F.round(F.avg((F.col("pci") < 0).cast("double")), 4).alias("better"))
