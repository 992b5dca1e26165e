"""k-means in parts: local steps of all parts in one job, merging of centroids, inertia, a central run."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from peerplan.functions.hashing import h48
from peerplan.sources.sinks import checkpointed


def dimensions(points: DataFrame) -> list[str]:
    return sorted((c for c in points.columns if c[0] == "x" and c[1:].isdigit()), key=lambda c: int(c[1:]))


def initial_centroids(points: DataFrame, k: int, seed: str = "init") -> DataFrame:
    """(cluster, x0, x1, …): the k points of least hash, the same for every part."""
    xs = dimensions(points)
    top = points.select(h48("init", seed, F.col("point_id")).alias("h"), "point_id", *xs).orderBy("h", "point_id").limit(k)
    return top.agg(F.array_sort(F.collect_list(F.struct("h", "point_id", *xs))).alias("c")).select(F.posexplode("c").alias("cluster", "p")).select("cluster", *[F.col(f"p.{x}").alias(x) for x in xs])


def first_centroids(points: DataFrame, k: int, seeds: int) -> DataFrame:
    """(seed, cluster, x0, x1, …): ``initial_centroids`` of the seeds init0, init1, …, in one scan."""
    xs = dimensions(points)
    drawn = points.withColumn("seed", F.explode(F.sequence(F.lit(0), F.lit(seeds - 1)))).withColumn("h", h48("init", F.concat(F.lit("init"), "seed"), F.col("point_id")))
    rank = F.row_number().over(W.partitionBy("seed").orderBy("h", "point_id"))
    return drawn.withColumn("cluster", rank - 1).filter(F.col("cluster") < k).select("seed", "cluster", *xs)


def _packed(centroids: DataFrame, xs: list[str], keys: list[str]) -> DataFrame:
    """One row per key: its centroids in an array, k times d numbers."""
    return centroids.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("cluster", *xs))).alias("_c"))


def _nearest(xs: list[str]) -> Column:
    """(distance, cluster) of the nearest centroid, ties to the least number; plain arithmetic per centroid."""
    dist = lambda c: sum(((F.col(x) - c[x]) * (F.col(x) - c[x]) for x in xs[1:]), (F.col(xs[0]) - c[xs[0]]) * (F.col(xs[0]) - c[xs[0]]))
    return F.array_min(F.transform("_c", lambda c: F.struct(dist(c).alias("d"), c["cluster"].alias("cluster"))))


def assign(points: DataFrame, centroids: DataFrame, keys: tuple[str, ...] = ("part_id",)) -> DataFrame:
    """``points`` with (cluster, d2). Centroids are a few rows a part and are sent to the points.

    Keys that the points lack tell runs apart: every run's centroids meet all points.
    """
    xs, runs, on = dimensions(points), [k for k in keys if k not in points.columns], [k for k in keys if k in points.columns]
    rows = getattr(centroids, "_rows", [])
    names = sorted({r.cluster for r in rows})
    if not 0 < len(names) <= UNROLLED or len(rows) % len(names):
        packed = F.broadcast(_packed(centroids, xs, list(keys)))
        joined = points.join(packed, on) if on else points.join(packed)
        return joined.select("*", _nearest(xs).alias("_n")).select(*points.columns, *runs, F.col("_n.cluster").alias("cluster"), F.col("_n.d").alias("d2"))
    # A few clusters known by number: their coordinates are columns, and the distances plain code.
    own: dict[tuple, dict] = {}
    for r in rows:
        own.setdefault(tuple(tuple(r[k]) if isinstance(r[k], list) else r[k] for k in keys), {}).update({(r.cluster, x): r[x] for x in xs})
    kinds = dict(centroids.dtypes)
    schema = ", ".join([f"`{k}` {kinds[k]}" for k in keys] + [f"`_{c}{x}` double" for c in names for x in xs])
    wide = centroids.sparkSession.createDataFrame([(*map(_listed, key), *[float(at[c, x]) for c in names for x in xs]) for key, at in own.items()], schema)
    joined = points.join(F.broadcast(wide), on) if on else points.join(F.broadcast(wide))
    far = joined.select(*points.columns, *runs, *[sum((_square(x, c) for x in xs[1:]), _square(xs[0], c)).alias(f"_d{c}") for c in names])
    near = far.withColumn("d2", F.least(*[F.col(f"_d{c}") for c in names]) if len(names) > 1 else F.col(f"_d{names[0]}"))
    which = F.lit(names[-1])
    for c in reversed(names[:-1]):
        which = F.when(F.col(f"_d{c}") == F.col("d2"), c).otherwise(which)
    return near.select(*points.columns, *runs, which.cast("int").alias("cluster"), "d2")


def _sums(points: DataFrame, centroids: DataFrame, keys: tuple[str, ...], by: tuple[str, ...]) -> DataFrame | None:
    """(keys, by, cluster, _x…, _w, _d): sums of the coordinates, counts and squared distances of the points nearest to each centroid.

    Centroids known on the driver meet the points of a batch as arrays, with the distances and ties of ``assign``; each task
    gives its sums once. Points that lack a coordinate have no nearest centroid. None where centroids are not known on the
    driver, or their keys differ in clusters.
    """
    xs, on = dimensions(points), [k for k in keys if k in points.columns]
    rows = getattr(centroids, "_rows", [])
    names = sorted({r.cluster for r in rows})
    groups: dict[tuple, dict] = {}
    for r in rows:
        groups.setdefault(tuple(_frozen(r[k]) for k in keys), {})[r.cluster] = [r[x] for x in xs]
    if not rows or any(len(g) < len(names) for g in groups.values()) or len(on) > 1:
        return None
    # By the key that points have, if any: the numbers of its groups and their centroids.
    at: dict = {}
    for n, key in enumerate(groups):
        at.setdefault(key[keys.index(on[0])] if on else None, []).append(n)
    centres = np.array([[g[c] for c in names] for g in groups.values()], float)
    k, d = len(names), len(xs)

    def add_nearest(total: np.ndarray, x: np.ndarray, centres: np.ndarray) -> None:
        """Adds (x…, 1, squared distance) of every point to its nearest centroid's row of ``total`` (groups times clusters), in every group."""
        shape = (len(centres), x.shape[1])
        best, which, far, gap = np.empty(shape), np.zeros(shape, np.intp), np.empty(shape), np.empty(shape)
        for c in range(k):
            out = far if c else best
            for i in range(d):
                to = gap if i else out
                np.subtract(x[i], centres[:, c, i, None], out=to)
                np.multiply(to, to, out=to)
                if i:
                    np.add(out, gap, out=out)
            if c:
                np.copyto(which, c, where=far < best)
                np.minimum(best, far, out=best)
        which += np.arange(len(centres))[:, None] * k
        which = which.ravel()
        for i in range(d):
            total[:, i] += np.bincount(which, np.broadcast_to(x[i], shape).ravel(), len(total))
        total[:, d] += np.bincount(which, minlength=len(total))
        total[:, d + 1] += np.bincount(which, best.ravel(), len(total))

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict = {}
        for batch in batches:
            cols = {c: batch.column(c).to_numpy(zero_copy_only=False) for c in batch.schema.names}
            x = np.stack([cols[c] for c in xs]).astype(float)
            cell = np.stack([cols[c] for c in (*on, *by)]) if on or by else np.zeros((1, x.shape[1]), int)
            kept = ~np.isnan(x).any(axis=0)
            kinds, own = np.unique(cell[:, kept], axis=1, return_inverse=True)
            own, x = own.ravel(), x[:, kept]
            for i, kind in enumerate(kinds.T.tolist()):
                mine = at.get(kind[0] if on else None, [])
                if not mine:
                    continue
                total = sums.setdefault(tuple(kind), np.zeros((len(mine) * k, d + 2)))
                here = x[:, own == i]
                size = max(1, 60_000 // len(mine))
                for start in range(0, here.shape[1], size):
                    add_nearest(total, here[:, start : start + size], centres[mine])
        out = [(n * k + j, *kind[len(on) : len(on) + len(by)], *total[m * k + j].tolist()) for kind, total in sums.items() for m, n in enumerate(at[kind[0] if on else None]) for j in range(k) if total[m * k + j, d]]
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), [pa.int64()] * (1 + len(by)) + [pa.float64()] * (d + 2), strict=True)], names=["_n", *by, *[f"_{x}" for x in xs], "_w", "_d"])

    fields = ", ".join(["_n bigint", *[f"`{b}` bigint" for b in by], *[f"`_{x}` double" for x in xs], "_w double", "_d double"])
    got = points.select(*dict.fromkeys((*on, *by)), *xs).mapInArrow(task, fields)
    got = got.groupBy("_n", *by).agg(*[F.sum(c).alias(c) for c in (*[f"_{x}" for x in xs], "_w", "_d")])
    kinds = dict(centroids.dtypes)
    schema = ", ".join(["_n bigint", *[f"`{c}` {kinds[c]}" for c in keys], "cluster int"])
    named = centroids.sparkSession.createDataFrame([(n * k + j, *map(_listed, key), c) for n, key in enumerate(groups) for j, c in enumerate(names)], schema)
    return got.join(F.broadcast(named), "_n").select(*keys, *[F.col(b).cast(dict(points.dtypes)[b]) for b in by], F.col("cluster").cast(kinds["cluster"]), *[f"_{x}" for x in xs], F.col("_w").cast("bigint").alias("_w"), "_d")


def _frozen(value):
    return tuple(value) if isinstance(value, list) else value


UNROLLED = 32


def _listed(key):
    return list(key) if isinstance(key, tuple) else key


def _square(x: str, cluster: int) -> Column:
    gap = F.col(x) - F.col(f"_{cluster}{x}")
    return gap * gap


def local_step(points: DataFrame, centroids: DataFrame, keys: tuple[str, ...] = ("part_id",)) -> DataFrame:
    """(keys, cluster, x…, weight) after one step in every part; an empty cluster keeps its centre with weight 0."""
    xs, k = dimensions(points), list(keys)
    own = _sums(points, centroids, keys, ())
    if own is None:
        own = assign(points, centroids, keys).groupBy(*k, "cluster").agg(*[F.avg(x).alias(f"_{x}") for x in xs], F.count("*").alias("_w"))
    else:
        own = own.select(*k, "cluster", *[(F.col(f"_{x}") / F.col("_w")).alias(f"_{x}") for x in xs], "_w")
    return centroids.select(*k, "cluster", *xs).join(own, [*k, "cluster"], "left").select(*k, "cluster", *[F.round(F.coalesce(f"_{x}", x), 9).alias(x) for x in xs], F.coalesce("_w", F.lit(0).cast("bigint")).alias("weight"))


def merge_centroids(knowledge: DataFrame, heard: DataFrame, weight: str = "uniform", own: str = "include", runs: tuple[str, ...] = ()) -> DataFrame:
    """(runs, part_id, cluster, x…, weight): per cluster the barycentre of a part's own centre and those heard of.

    ``heard`` is (runs, src, dst). Weights are ``uniform`` or by ``size`` of the clusters; ``replace`` leaves a part's own centre
    out where it has heard any.
    """
    xs = [c for c in knowledge.columns if c[0] == "x" and c[1:].isdigit()]
    links = heard.select(*runs, "src", F.col("dst").alias("part_id"), F.lit(True).alias("other"))
    self_links = knowledge.select(*runs, F.col("part_id").alias("src"), "part_id").distinct().withColumn("other", F.lit(False))
    got = links.unionByName(self_links).join(knowledge.withColumnRenamed("part_id", "src"), [*runs, "src"])
    if own == "replace":
        any_other = links.groupBy(*runs, "part_id").agg(F.lit(True).alias("_any"))
        got = got.join(F.broadcast(any_other), [*runs, "part_id"], "left").filter(F.col("other") | F.col("_any").isNull())
    return _barycentre(got, [*runs, "part_id", "cluster"], xs, weight)


def _barycentre(rows: DataFrame, keys: list[str], xs: list[str], weight: str) -> DataFrame:
    if weight not in ("uniform", "size"):
        raise ValueError(f"unknown weight {weight!r}")
    w = F.lit(1.0) if weight == "uniform" else F.col("weight").cast("double")
    mean = lambda x: F.coalesce(F.sum(F.col(x) * w) / F.when(F.sum(w) > 0, F.sum(w)), F.avg(x))
    return rows.groupBy(*keys).agg(*[F.round(mean(x), 9).alias(x) for x in xs], F.sum("weight").alias("weight"))


def combine_centroids(knowledge: DataFrame, weight: str = "uniform", runs: tuple[str, ...] = ()) -> DataFrame:
    """(runs, cluster, x…, weight): the combiner's barycentre over all received parts."""
    xs = [c for c in knowledge.columns if c[0] == "x" and c[1:].isdigit()]
    return _barycentre(knowledge, [*runs, "cluster"], xs, weight)


def inertia(points: DataFrame, centroids: DataFrame) -> DataFrame:
    """One row: (points, inertia)."""
    return assign(points, centroids, ()).agg(F.count("*").alias("points"), F.round(F.sum("d2"), 4).alias("inertia"))


def on_driver(centroids: DataFrame, most: int = 1_000_000) -> DataFrame:
    """The same few rows as a literal table: parts times k times d numbers, read once, so plans don't grow with steps.

    More rows than ``most`` are stored in files instead.
    """
    rows = centroids.limit(most + 1).collect()
    if len(rows) > most:
        return checkpointed(centroids)
    table = centroids.sparkSession.createDataFrame(rows, centroids.schema)
    table._rows = rows
    return table


def kmeans(points: DataFrame, init: DataFrame, max_steps: int = 20, tolerance: float = 1e-4, runs: tuple[str, ...] = ()) -> DataFrame:
    """(runs, cluster, x…, weight) of a central run, to convergence or ``max_steps``."""
    return _stepped(points, init, runs, max_steps, tolerance)


def _stepped(points: DataFrame, centroids: DataFrame, keys: tuple[str, ...], max_steps: int, tolerance: float) -> DataFrame:
    now = on_driver(centroids)
    for _ in range(max_steps):
        after = on_driver(local_step(points, now, keys))
        moved = _moved(now, after, keys)
        now = after
        if moved <= tolerance:
            break
    return now


def _moved(a: DataFrame, b: DataFrame, keys: tuple[str, ...]) -> float:
    """Greatest move of any coordinate between two tables of the same centroids."""
    xs = [c for c in a.columns if c[0] == "x" and c[1:].isdigit()]
    on = [*keys, "cluster"]
    if hasattr(a, "_rows") and hasattr(b, "_rows"):
        old = {tuple(r[k] for k in on): [r[x] for x in xs] for r in a._rows}
        return max((abs(x - y) for r in b._rows for x, y in zip(old[tuple(r[k] for k in on)], [r[x] for x in xs], strict=True)), default=0.0)
    old = a.select(*on, *[F.col(x).alias(f"_{x}") for x in xs])
    far = F.greatest(*[F.abs(F.col(x) - F.col(f"_{x}")) for x in xs], F.lit(0.0))
    return b.join(old, on).agg(F.max(far)).first()[0] or 0.0


def local_kmeans(points: DataFrame, centroids: DataFrame, max_steps: int, tolerance: float = 1e-4, runs: tuple[str, ...] = ()) -> DataFrame:
    """Steps in all parts (of all runs) until none moves, or the beat is over; a job a step."""
    return _stepped(points, centroids, (*runs, "part_id"), max_steps, tolerance)


def inertia_on(points: DataFrame, centroids: DataFrame, runs: tuple[str, ...], reference: int, lost: str | None = None) -> DataFrame:
    """(runs, eval_on, inertia) of many runs in one scan, on the points of ``reference`` parts, of the parts received, and of all.

    ``lost`` names a column of the centroids: an array of the parts that a run did not receive, the same for its clusters.
    """
    keys = [*runs, *([lost] if lost else [])]
    received = ~F.array_contains(lost, F.col("part_id")) if lost else F.lit(True)
    near = _sums(points, centroids, tuple(keys), ("part_id",))
    near = assign(points, centroids, tuple(keys)) if near is None else near.withColumnRenamed("_d", "d2")
    sums = near.groupBy(*runs).agg(*[F.round(F.sum(F.when(c, F.col("d2"))), 4).alias(n) for n, c in (("reference", F.col("part_id") < reference), ("received", received), ("universe", F.lit(True)))])
    return sums.unpivot(list(runs), ["reference", "received", "universe"], "eval_on", "inertia")
