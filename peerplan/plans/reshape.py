"""Which aggregates can be pushed into parts: partial, merge and finish of each, and what stays at the root."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_D = "decimal(38,4)"


class NotReshapable(ValueError):
    """The aggregate, condition or join needs the whole set in one place."""


@dataclass(frozen=True)
class Decomposition:
    partials: dict[str, Column]
    merge: dict[str, Column]
    finish: Column


def _exact(c: str) -> Column:
    return F.sum(F.col(c).cast(_D))


def decompose(agg: str, x: str = "x", y: str = "y", prefix: str = "s") -> Decomposition:
    """Partial states over a part, their merge, and the result from the merged state."""
    n = lambda k: f"{prefix}_{k}"
    add = lambda *ks: {n(k): F.sum(n(k)).alias(n(k)) for k in ks}
    state = lambda **kw: {n(k): v.alias(n(k)) for k, v in kw.items()}
    c = lambda k: F.col(n(k)).cast("double")
    d = lambda col: F.col(col).cast("double")
    both = d(x).isNotNull() & d(y).isNotNull()
    if agg in ("count_all", "count", "count_if"):
        part = {"count_all": F.count("*"), "count": F.count(x), "count_if": F.count(F.when(F.col(x) > 0, 1))}[agg]
        return Decomposition(state(n=part), add("n"), F.col(n("n")))
    if agg == "sum":
        return Decomposition(state(t=_exact(x)), add("t"), F.col(n("t")))
    if agg in ("min", "max", "bool_and", "bool_or", "bit_or", "bit_and", "bit_xor"):
        f = {"min": F.min, "max": F.max, "bool_and": F.bool_and, "bool_or": F.bool_or, "bit_or": F.bit_or, "bit_and": F.bit_and, "bit_xor": F.bit_xor}[agg]
        arg = F.col(x) > 0 if agg.startswith("bool") else F.col(x).cast("bigint") if agg.startswith("bit") else F.col(x)
        return Decomposition(state(v=f(arg)), {n("v"): f(n("v")).alias(n("v"))}, F.col(n("v")))
    if agg == "avg":
        return Decomposition(state(n=F.count(x), t=_exact(x)), add("n", "t"), c("t") / c("n"))
    if agg in ("var_pop", "var_samp", "stddev_pop", "stddev_samp"):
        var = (c("q") - c("t") * c("t") / c("n")) / (c("n") - (1 if agg.endswith("samp") else 0))
        return Decomposition(state(n=F.count(x), t=F.sum(d(x)), q=F.sum(d(x) * d(x))), add("n", "t", "q"), F.sqrt(F.greatest(var, F.lit(0.0))) if agg.startswith("std") else var)
    if agg in ("covar_pop", "covar_samp", "corr", "regr_slope", "regr_intercept"):
        parts = state(n=F.count(F.when(both, 1)), a=F.sum(F.when(both, d(x))), b=F.sum(F.when(both, d(y))), ab=F.sum(F.when(both, d(x) * d(y))), aa=F.sum(F.when(both, d(x) * d(x))), bb=F.sum(F.when(both, d(y) * d(y))))
        sxy, sxx, syy = c("ab") - c("a") * c("b") / c("n"), c("aa") - c("a") * c("a") / c("n"), c("bb") - c("b") * c("b") / c("n")
        # y is the dependent variable of the regressions
        finish = {"covar_pop": sxy / c("n"), "covar_samp": sxy / (c("n") - 1), "corr": sxy / F.sqrt(sxx * syy), "regr_slope": sxy / sxx, "regr_intercept": (c("b") - sxy / sxx * c("a")) / c("n")}[agg]
        return Decomposition(parts, add("n", "a", "b", "ab", "aa", "bb"), finish)
    if agg == "skewness":
        parts = state(n=F.count(x), a=F.sum(d(x)), b=F.sum(d(x) ** 2), c=F.sum(d(x) ** 3))
        mean = c("a") / c("n")
        m2 = c("b") / c("n") - mean**2
        m3 = c("c") / c("n") - 3 * mean * c("b") / c("n") + 2 * mean**3
        return Decomposition(parts, add("n", "a", "b", "c"), m3 / F.pow(m2, 1.5))
    if agg == "weighted_avg":
        return Decomposition(state(t=F.sum(d(x) * d(y)), w=F.sum(d(y))), add("t", "w"), c("t") / c("w"))
    if agg in ("collect_set", "count_distinct_bounded"):
        merged = {n("v"): F.array_sort(F.array_distinct(F.flatten(F.collect_list(n("v"))))).alias(n("v"))}
        return Decomposition(state(v=F.collect_set(x)), merged, F.col(n("v")) if agg == "collect_set" else F.size(n("v")).cast("bigint"))
    if agg in ("max_by", "min_by"):
        f = F.max if agg == "max_by" else F.min
        return Decomposition(state(v=f(F.struct(F.col(y).alias("k"), F.col(x).alias("v")))), {n("v"): f(n("v")).alias(n("v"))}, F.col(n("v"))["v"])
    if agg == "approx_distinct":
        return Decomposition(state(h=F.hll_sketch_agg(x)), {n("h"): F.hll_union_agg(n("h")).alias(n("h"))}, F.hll_sketch_estimate(n("h")))
    if agg == "approx_median":
        return Decomposition(state(k=F.call_function("kll_sketch_agg_double", d(x))), {n("k"): F.call_function("kll_merge_agg_double", F.col(n("k"))).alias(n("k"))}, F.call_function("kll_sketch_get_quantile_double", F.col(n("k")), F.lit(0.5).cast("double")))
    raise NotReshapable(f"{agg} needs all values in one place: use backups, or a histogram over a small declared domain")


DISTRIBUTIVE = ("count_all", "count", "count_if", "sum", "min", "max", "bool_and", "bool_or", "bit_or", "bit_and", "bit_xor")
ALGEBRAIC = ("avg", "var_pop", "var_samp", "stddev_pop", "stddev_samp", "covar_pop", "covar_samp", "corr", "regr_slope", "regr_intercept", "skewness", "weighted_avg")
SET_VALUED, BY_ORDER, SKETCH = ("collect_set", "count_distinct_bounded"), ("max_by", "min_by"), ("approx_distinct", "approx_median")
HOLISTIC = ("median", "percentile", "mode", "count_distinct")


def catalog(spark: SparkSession) -> DataFrame:
    """Every aggregate with its class and whether it can be pushed into parts."""
    groups = {"distributive": DISTRIBUTIVE, "algebraic": ALGEBRAIC, "set": SET_VALUED, "by order": BY_ORDER, "sketch": SKETCH, "holistic": HOLISTIC}

    def legal(a: str) -> bool:
        try:
            decompose(a)
        except NotReshapable:
            return False
        return True

    return spark.createDataFrame([(a, k, legal(a)) for k, names in groups.items() for a in names], "aggregate string, kind string, reshapable boolean")


def run_in_parts(df: DataFrame, part: Column, keys: list[str], aggs: dict[str, str], x: str, y: str) -> DataFrame:
    """All of ``aggs`` (name to aggregate) by ``keys``, through one state per part and key."""
    parts = {name: decompose(a, x, y, f"s_{name}") for name, a in aggs.items()}
    states = df.withColumn("part_id", part).groupBy("part_id", *keys).agg(*[c for d in parts.values() for c in d.partials.values()])
    merged = states.groupBy(*keys).agg(*[c for d in parts.values() for c in d.merge.values()])
    return merged.select(*keys, *[d.finish.alias(name) for name, d in parts.items()])


def predicate_is_partitionable(spark: SparkSession, predicate: str, schema) -> bool:
    """Whether a condition can be told of each row alone: no aggregate, window or subquery in it, as the analyser sees it."""
    from pyspark.errors import AnalysisException

    empty = spark.createDataFrame([], schema)
    try:
        plan = empty.filter(predicate)._jdf.queryExecution().analyzed().toString()
    except AnalysisException as e:
        # Names and types that don't exist are mistakes; whatever else the analyser refuses in a row's condition isn't one.
        if (e.getCondition() or "").split(".")[0] in ("UNRESOLVED_COLUMN", "UNRESOLVED_ROUTINE", "PARSE_SYNTAX_ERROR", "DATATYPE_MISMATCH"):
            raise
        return False
    return not any(w in plan for w in ("scalar-subquery", "exists#", "list#", "Aggregate", "Window"))
