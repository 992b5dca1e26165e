"""Frequent itemsets in parts, over a whole set, and through the heartbeat protocol; association rules."""

from __future__ import annotations

from collections.abc import Iterable
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from peerplan.sources.sinks import checkpointed


def _reaches(count: Column, size: Column, support: float) -> Column:
    """count / size >= support, in integers."""
    f = Fraction(support).limit_denominator(1_000_000)
    return count * f.denominator >= size * f.numerator


def _combinations(items: Column, k: int) -> Column:
    """All sorted k-subsets of a sorted array, as an expression."""
    if k == 1:
        return F.transform(items, lambda x: F.array(x))
    smaller = lambda x, i: F.transform(_combinations(F.slice(items, i + 2, F.size(items)), k - 1), lambda s: F.concat(F.array(x), s))
    return F.flatten(F.transform(items, smaller))


def count_itemsets(baskets: DataFrame, k: int) -> DataFrame:
    """(part_id, itemset, support) of all k-itemsets in the baskets; counted map-side first."""
    return baskets.filter(F.size("items") >= k).select("part_id", F.explode(_combinations(F.col("items"), k)).alias("itemset")).groupBy("part_id", "itemset").agg(F.count("*").alias("support"))


def grown(level: DataFrame, k: int) -> DataFrame:
    """(part_id, itemset): sets of ``k`` of which all subsets of one item less are in ``level``, per part.

    Two sets that differ in the last item alone are joined by what they share; each is then held against the level.
    """
    head = F.slice("itemset", F.lit(1), k - 2)
    a = level.select("part_id", head.alias("head"), F.get("itemset", F.lit(k - 2)).alias("x"))
    b = level.select("part_id", head.alias("head"), F.get("itemset", F.lit(k - 2)).alias("y"))
    met = a.join(b, ["part_id", "head"]).filter("x < y").select("part_id", F.concat("head", F.array("x", "y")).alias("itemset"))
    if k == 2:
        return met
    parts = met.select("part_id", "itemset", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("i")).select("part_id", F.col("itemset").alias("whole"), F.filter("itemset", lambda x, j: j != F.col("i")).alias("itemset"))
    return parts.join(level.select("part_id", "itemset"), ["part_id", "itemset"]).groupBy("part_id", F.col("whole").alias("itemset")).agg(F.count("*").alias("n")).filter(F.col("n") == k).drop("n")


def count_wanted(baskets: DataFrame, wanted: DataFrame, k: int, broadcast_rows: int = 1_000_000) -> DataFrame:
    """(part_id, itemset, support) of the (part_id, itemset) wanted that occur; all have ``k`` items.

    A basket looks through its part's wanted sets or through its own combinations, whichever are fewer. Beyond the bound of
    rows sent to all tasks, its combinations meet the wanted sets by key.
    """
    if wanted.count() > broadcast_rows:
        return count_itemsets(baskets, k).join(wanted, ["part_id", "itemset"])
    own = wanted.groupBy("part_id").agg(F.collect_list("itemset").alias("_wanted"))
    n = F.size("items")
    ways = F.lit(1.0)
    for i in range(k):
        ways = ways * (n - i) / (i + 1)
    held = F.filter("_wanted", lambda w: F.size(F.array_except(w, F.col("items"))) == 0)
    mine = F.when(F.size("_wanted") <= ways, held).otherwise(F.array_intersect(_combinations(F.col("items"), k), F.col("_wanted")))
    rows = baskets.filter(n >= k).join(F.broadcast(own), "part_id").select("part_id", F.explode(mine).alias("itemset"))
    return rows.groupBy("part_id", "itemset").agg(F.count("*").alias("support"))


def part_sizes(baskets: DataFrame) -> DataFrame:
    return baskets.groupBy("part_id").agg(F.count("*").alias("n_baskets"))


def local_frequent(baskets: DataFrame, support: float, max_len: int = 3) -> DataFrame:
    """(part_id, itemset, support, n_baskets): level-wise in all parts at once, a scan per level.

    A level's candidates are grown from the frequent sets of the level before, which are stored, and items that are in
    none of them are taken out of the baskets. Store ``baskets`` themselves if they are costly to make.
    """
    sizes = checkpointed(part_sizes(baskets))
    rows, out, level = baskets.select("part_id", F.array_sort(F.array_distinct("items")).alias("items")), None, None
    for k in range(1, max_len + 1):
        if k == 1:
            counted = count_itemsets(rows, 1)
        else:
            useful = level.select("part_id", F.explode("itemset").alias("i")).groupBy("part_id").agg(F.collect_set("i").alias("useful"))
            few = rows.join(F.broadcast(useful), "part_id").select("part_id", F.array_intersect("items", "useful").alias("items"))
            counted = count_wanted(few, checkpointed(grown(level, k)), k)
        level = checkpointed(counted.join(F.broadcast(sizes), "part_id").filter(_reaches(F.col("support"), F.col("n_baskets"), support)))
        out = level if out is None else out.unionByName(level)
    return out


def local_supports(baskets: DataFrame, wanted: DataFrame, broadcast_rows: int = 1_000_000) -> DataFrame:
    """(part_id, itemset, support, n_baskets) of the (part_id, itemset) wanted, zero included.

    Counted by the itemsets' lengths from the baskets' combinations of wanted items, against a small table; beyond its
    bound the same join is shuffled.
    """
    need = checkpointed(wanted.select("part_id", "itemset").distinct())
    items = F.broadcast(need.select("part_id", F.explode("itemset").alias("i")).groupBy("part_id").agg(F.collect_set("i").alias("useful")))
    rows = baskets.join(items, "part_id").select("part_id", F.array_sort(F.array_intersect(F.array_distinct("items"), "useful")).alias("items"))
    lengths = [r[0] for r in need.select(F.size("itemset")).distinct().collect()]  # as many as lengths
    counted = None
    for k in sorted(lengths):
        level = count_wanted(rows, need.filter(F.size("itemset") == k), k, broadcast_rows)
        counted = level if counted is None else counted.unionByName(level)
    sizes = F.broadcast(part_sizes(baskets))
    if counted is None:
        return need.withColumn("support", F.lit(0).cast("bigint")).join(sizes, "part_id")
    return need.join(counted, ["part_id", "itemset"], "left").select("part_id", "itemset", F.coalesce("support", F.lit(0).cast("bigint")).alias("support")).join(sizes, "part_id")


def candidate_supports(baskets: DataFrame, frequent: DataFrame) -> DataFrame:
    """Supports in every part of whatever is frequent in at least one: local supports never change, so one pass serves all beats."""
    candidates = frequent.select("itemset").distinct()
    wanted = part_sizes(baskets).select("part_id").join(F.broadcast(candidates))
    return local_supports(baskets, wanted)


def apriori(baskets: DataFrame, support: float, max_len: int = 3) -> DataFrame:
    """(itemset, support, n_baskets) over the whole set."""
    return local_frequent(baskets.withColumn("part_id", F.lit(0)), support, max_len).drop("part_id")


def two_phase_itemsets(baskets: DataFrame, support: float, max_len: int = 3) -> DataFrame:
    """The exact two-phase method: candidates from the parts, one count of all of them."""
    baskets = checkpointed(baskets)
    counted = candidate_supports(baskets, local_frequent(baskets, support, max_len))
    return counted.groupBy("itemset").agg(F.sum("support").alias("support"), F.sum("n_baskets").alias("n_baskets")).filter(_reaches(F.col("support"), F.col("n_baskets"), support))


def combine_itemsets(knowledge: DataFrame, sizes: DataFrame, support: float, keys: Iterable[str] = (), partial: str = "drop") -> DataFrame:
    """(keys, itemset, support, parts): local supports summed at the combiner, infrequent ones dropped.

    ``drop`` takes itemsets that all received knowledges hold; ``bound`` also reports the others with the support known
    so far, which is a lower bound.
    """
    keys = list(keys)
    totals = sizes.groupBy(*keys).agg(F.sum("n_baskets").alias("_total"), F.count("*").alias("_parts"))
    summed = knowledge.groupBy(*keys, "itemset").agg(F.sum("support").alias("support"), F.count("*").alias("parts"))
    joined = summed.join(F.broadcast(totals), keys) if keys else summed.join(F.broadcast(totals))
    kept = joined.filter(_reaches(F.col("support"), F.col("_total"), support))
    if partial == "drop":
        kept = kept.filter(F.col("parts") == F.col("_parts"))
    return kept.select(*keys, "itemset", "support", "parts")


def apriori_validity(knowledge: DataFrame, frequent: DataFrame, received: DataFrame) -> DataFrame:
    """(missing_pairs, exact): a-posteriori check that every candidate's support in every received part is known."""
    candidates = frequent.join(received, "part_id", "left_semi").select("itemset").distinct()
    pairs = received.select("part_id").join(F.broadcast(candidates))
    missing = pairs.join(knowledge.select("part_id", "itemset"), ["part_id", "itemset"], "left_anti")
    return missing.agg(F.count("*").alias("missing_pairs")).withColumn("exact", F.col("missing_pairs") == 0)


def association_rules(itemsets: DataFrame, total: Column | None, confidence: float, keys: Iterable[str] = ()) -> DataFrame:
    """(keys, antecedent, consequent, support, confidence, lift): every split of every frequent itemset into two sides."""
    keys = list(keys)
    own = itemsets.filter(F.size("itemset") >= 2)
    masks = F.expr("sequence(1, shiftleft(1, size(itemset)) - 2)")
    side = lambda bit: F.filter("itemset", lambda x, i: (F.pmod(F.floor(F.col("mask") / F.pow(F.lit(2.0), i)), F.lit(2)) == bit))
    split = own.select(*keys, "itemset", "support", F.explode(masks).alias("mask")).select(*keys, "support", side(1).alias("antecedent"), side(0).alias("consequent"))
    known = itemsets.select(*keys, F.col("itemset").alias("_set"), F.col("support").alias("_support"))
    a = known.withColumnRenamed("_set", "antecedent").withColumnRenamed("_support", "_a")
    c = known.withColumnRenamed("_set", "consequent").withColumnRenamed("_support", "_c")
    joined = split.join(a, [*keys, "antecedent"]).join(c, [*keys, "consequent"])
    conf = F.col("support") / F.col("_a")
    f = Fraction(confidence).limit_denominator(1_000_000)
    out = joined.filter(F.col("support") * f.denominator >= F.col("_a") * f.numerator).withColumn("confidence", F.round(conf, 6))
    lift = F.round(conf / (F.col("_c") / total), 6) if total is not None else F.lit(None).cast("double")
    return out.select(*keys, "antecedent", "consequent", "support", "confidence", lift.alias("lift"))


def precision_recall(found: DataFrame, truth: DataFrame, on: list[str], keys: Iterable[str] = ()) -> DataFrame:
    """(keys, found, truth, both, precision, recall); ``truth`` is the same for all keys. Precision of nothing is null."""
    keys = list(keys)
    hit = found.select(*keys, *on).join(F.broadcast(truth.select(*on).withColumn("_t", F.lit(1))), on, "left")
    n = F.broadcast(truth.agg(F.count("*").alias("truth")))
    got = hit.groupBy(*keys).agg(F.count("*").alias("found"), F.count("_t").alias("both")).join(n)
    return got.select(*keys, "found", "truth", "both", F.round(F.col("both") / F.when(F.col("found") > 0, F.col("found")), 6).alias("precision"), F.round(F.col("both") / F.col("truth"), 6).alias("recall"))
