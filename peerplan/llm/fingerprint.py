"""Document fingerprints by a randomised edit embedding.

A shared random walk turns a text into a longer sequence: at step ``j`` the walk emits the current character and moves
on to the next one, or stays, as a random bit of (``j``, class of the character) says. Two texts a few edits apart walk
into step again after each edit, so their sequences differ in few places: edit distance becomes Hamming distance.

A fingerprint keeps a shared random sample of the places. Place ``j`` has a level drawn like the number of heads in a
row; a text keeps the places of at least the level that leaves it between ``places`` and twice as many over its whole
walk, so long and short texts alike are sampled evenly from end to end, and the coarser of two fingerprints is a
sub-sample of the finer. Likeness is the agreement over the longer walk, corrected for chance agreement.

The walk is run six characters at a time through a composed transition table; places are resolved in bulk. The table
is why characters have four classes and the bits repeat after 1,024 steps: it takes 8 MB. Two walks out of step meet again
after some tens of steps, far below the period, and classes only decide when the walk stays, not what it emits.

Near groups: the walk is cut into windows of fixed steps, the same for all texts, and the first few sampled places of a
window are a band. Texts with a band in common are compared by likeness, and those alike enough are linked.

Defined cases: null is the empty text, whose fingerprint is empty; two empty texts are alike (1), an empty one and
another are not (0); equal texts have equal fingerprints and one group; texts of fewer steps than a band has places
are grouped by equality alone; repeated ids are ordered by the hash of their text; a lone document is its own successor;
a group without any id has none for a name; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from peerplan.llm.common import join_small, stash

PLACES, PERIOD, JOINED, CLASSES = 128, 1024, 6, 4
_LEVELS = 48


def _mix(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


@cache
def _tables() -> tuple[np.ndarray, list[list[int]]]:
    """Steps spent on a character of each class from each phase, and the same for every six classes in a row."""
    bits = (_mix(np.arange(CLASSES * PERIOD)).reshape(CLASSES, PERIOD) & np.uint64(1)).astype(bool)
    one = np.zeros((CLASSES, PERIOD), np.int32)
    for c in range(CLASSES):
        ahead = np.flatnonzero(np.concatenate([bits[c], bits[c]]))
        one[c] = ahead[np.searchsorted(ahead, np.arange(PERIOD))] - np.arange(PERIOD) + 1
    joined = one
    for _ in range(JOINED - 1):
        phase = (np.arange(PERIOD) + joined) % PERIOD
        joined = np.concatenate([joined + one[c][phase] for c in range(CLASSES)])
    # Row index: the first character's class is the lowest digit.
    return one, joined.astype(np.uint16)


@cache
def _joined_rows() -> list:
    return [memoryview(row) for row in np.ascontiguousarray(_tables()[1])]


_sampled: dict[int, np.ndarray] = {}


def _places(level: int, upto: int) -> np.ndarray:
    """Sampled steps of at least this level, below ``upto``; all fingerprints share them."""
    have = _sampled.get(level)
    if have is None or have[0] < upto:
        limit = max(1 << 16, 1 << (upto - 1).bit_length())
        h = _mix(np.arange(limit, dtype=np.uint64) ^ np.uint64(0xABCDEF))
        _sampled[level] = have = np.concatenate([[limit], np.flatnonzero(h & np.uint64((1 << level) - 1) == 0)])
    return have[1 : 1 + np.searchsorted(have[1:], upto)]


class Walk:
    """Where the walk stands after every six characters of ``text``; ``prefix`` is a walk that it shares from the start."""

    def __init__(self, text: str, prefix: Walk | None = None, shared: int = 0) -> None:
        one, _ = _tables()
        self.points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
        self.classes = (self.points * np.uint32(2654435761) >> np.uint32(30)).astype(np.intp)
        whole = len(self.points) // JOINED
        blocks = self.classes[: whole * JOINED].reshape(-1, JOINED) @ (CLASSES ** np.arange(JOINED))
        skip = min(shared // JOINED, whole)
        self.steps = prefix.steps[: skip + 1] if prefix else [0]
        j, rows, steps = self.steps[-1], _joined_rows(), []
        for s in blocks[skip:].tolist():
            j += rows[s][j & (PERIOD - 1)]
            steps.append(j)
        self.steps = self.steps + steps
        for c in self.classes[whole * JOINED :].tolist():
            j += int(one[c, j & (PERIOD - 1)])
        self.length = j

    def characters(self, places: np.ndarray) -> np.ndarray:
        """A byte drawn from the character that the walk emits at each of these steps."""
        if not len(places):
            return np.zeros(0, np.uint8)
        one, _ = _tables()
        steps = np.array(self.steps, np.int64)
        block = np.searchsorted(steps, places, side="right") - 1
        at, j = block * JOINED, steps[block].copy()
        last = len(self.points) - 1
        for _ in range(JOINED - 1):
            ahead = j + one[self.classes[np.minimum(at, last)], j & (PERIOD - 1)]
            go = (ahead <= places) & (at < last)
            j, at = np.where(go, ahead, j), at + go
        return (_mix(self.points[np.minimum(at, last)]) >> np.uint64(17)).astype(np.uint8)

    def fingerprint(self) -> str:
        """Level, length of the walk, then a byte for each sampled place, in hexadecimal."""
        if not self.length:
            return ""
        level = max(0, (self.length // PLACES).bit_length() - 1)
        return f"{level:02x}{self.length:010x}" + self.characters(_places(level, self.length)).tobytes().hex()


def _parts(fp: str) -> tuple[int, int, np.ndarray]:
    return int(fp[:2], 16), int(fp[2:12], 16), np.frombuffer(bytes.fromhex(fp[12:]), np.uint8)


def likeness(x: str, y: str) -> float:
    """Share of the longer walk on which two fingerprints agree, without chance agreement; 0 to 1."""
    if x == y:
        return 1.0
    if not x or not y:
        return 0.0
    (lx, nx, vx), (ly, ny, vy) = _parts(x), _parts(y)
    level, both = max(lx, ly), min(nx, ny)
    vx, vy = (v if lv == level else v[np.isin(_places(lv, n), _places(level, n), assume_unique=True)] for lv, n, v in ((lx, nx, vx), (ly, ny, vy)))
    m, longest = min(len(vx), len(vy)), max(len(vx), len(vy))
    if not longest:
        return 0.0
    same = (vx[:m] == vy[:m]).sum() if both else 0
    return float(max(0.0, (same - m / 64) / (longest - m / 64)))


_LOW = -(2**63)


def _boundaries(keys: list[int]) -> list[tuple[int, int]]:
    """(key, hash) boundaries from keys at equal ranks; a key that spans several ranges is cut by the hash."""
    out = []
    for k in sorted(set(keys)):
        n = keys.count(k)
        out += [(k, _LOW + 2**64 * i // n) for i in range(1, n)] + [(k, 2**63 - 1)]
    return out[:-1]


def _by_order(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, text, k, h): rows in the order of (k, h), the id (none first), then the text's hash."""
    rows = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    return rows.withColumns({"k": F.coalesce("doc_id", F.lit(_LOW)), "h": F.xxhash64("text")})


def _part(bounds: list[tuple[int, int]]) -> Column:
    """Number of boundaries below the row's (k, h)."""
    if not bounds:
        return F.lit(0)
    long = lambda x: "(-9223372036854775807L - 1L)" if x == _LOW else f"{x}L"
    table = F.expr("array(" + ",".join(f"struct({long(a)} AS a,{long(b)} AS b)" for a, b in bounds) + ")")
    return F.size(F.filter(table, lambda c: (c["a"] < F.col("k")) | ((c["a"] == F.col("k")) & (c["b"] < F.col("h")))))


def _packed(text: Column) -> Column:
    @F.arrow_udf("binary")
    def packed(texts: pa.Array) -> pa.Array:
        pack = zstandard.ZstdCompressor(level=1).compress
        return pa.array([pack(t.as_py().encode("utf-8", "surrogatepass")) for t in texts], pa.binary())

    return packed(text)


def with_successor(docs: DataFrame, id_col: str, text_col: str, ranges: int) -> DataFrame:
    """(part, doc_id, text, k, h, own, wraps): whole ranges of the order, each with the first row of the next range added, texts packed.

    The boundaries come from the ids alone; each text crosses the network once, but for one row a range. An id (or none)
    that many rows share is spread over ranges by the hash of the text.
    """
    rows = _by_order(docs, id_col, text_col)
    keys = rows.agg(F.percentile_approx("k", F.array(*[F.lit((i + 1) / ranges) for i in range(ranges)]), 10_000)).first()[0] or []
    bounds = _boundaries(keys)
    marked = rows.withColumn("part", _part(bounds))
    heads = {r.part: (r.first.k, r.first.h) for r in marked.groupBy("part").agg(F.min(F.struct("k", "h")).alias("first")).collect()}
    used = sorted(heads)
    if not used:
        return marked.select("part", "doc_id", _packed(F.col("text")).alias("text"), "k", "h", F.lit(True).alias("own"), F.lit(False).alias("wraps"))
    before = {p: used[i - 1] for i, p in enumerate(used)}  # the range that a range's first row also goes to; the first's to the last
    of_part = lambda i: F.create_map(*[F.lit(x) for p in used for x in (p, heads[p][i])])[F.col("part")]
    is_head = (F.col("k") == of_part(0)) & (F.col("h") == of_part(1))
    target = F.create_map(*[F.lit(x) for p in used for x in (p, before[p])])[F.col("part")]
    copies = F.array(F.struct(F.col("part").alias("to"), F.lit(True).alias("own"), F.lit(False).alias("wraps")))
    extra = F.array(F.struct(target.alias("to"), F.lit(False).alias("own"), (F.col("part") == used[0]).alias("wraps")))
    # Texts travel and are sorted packed.
    marked = marked.withColumn("text", _packed(F.col("text")))
    both = marked.withColumn("copy", F.explode(F.when(is_head, F.concat(copies, extra)).otherwise(copies)))
    return both.select(F.col("copy.to").alias("part"), "doc_id", "text", "k", "h", F.col("copy.own").alias("own"), F.col("copy.wraps").alias("wraps"))


RESULT = "doc_id bigint, n_chars bigint, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def fingerprint_with_edits(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", ranges: int | None = None) -> DataFrame:
    """Fingerprint every text, and the text whose last quarter is replaced by the start of the next document."""
    ranges = ranges or max(1, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    parts = with_successor(docs, id_col, text_col, ranges)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import hashlib

        done, held, unpack = [], None, zstandard.ZstdDecompressor().decompress

        def result(doc_id, text, walk, fp, after, after_fp):
            keep = len(text) - len(text) // 4
            edited = text[:keep] + after[: len(text) // 4]
            edited_fp = Walk(edited, walk, keep).fingerprint() if edited != text else fp
            return (doc_id, len(text), hashlib.sha256(edited.encode("utf-8", "surrogatepass")).hexdigest(), fp, edited_fp, round(likeness(fp, edited_fp), 6), round(likeness(fp, after_fp), 6))

        for batch in batches:
            cols = [batch.column(c) for c in ("part", "doc_id", "text", "own")]
            for i in range(batch.num_rows):
                part, doc_id, text, own = (c[i].as_py() for c in cols)
                text = unpack(text).decode("utf-8", "surrogatepass")
                walk = Walk(text)
                fp = walk.fingerprint()
                if held and held[0] == part:
                    done.append(result(*held[1:], text, fp))
                held = (part, doc_id, text, walk, fp) if own else None
                if len(done) >= 500:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*done, strict=True), TYPES, strict=True)], names=NAMES)
                    done = []
        if done:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*done, strict=True), TYPES, strict=True)], names=NAMES)

    NAMES = [x.split()[0] for x in RESULT.split(", ")]
    TYPES = [{"bigint": pa.int64(), "string": pa.string(), "double": pa.float64()}[x.split()[1]] for x in RESULT.split(", ")]
    ordered = parts.repartitionById(ranges, "part").sortWithinPartitions("part", "wraps", "k", "h", F.desc("own"))
    return ordered.select("part", "doc_id", "text", "own").mapInArrow(run, RESULT)


def fingerprints(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fingerprint) of every text."""

    @F.pandas_udf("string")
    def of(texts):
        import pandas as pd

        return pd.Series([Walk(t or "").fingerprint() for t in texts])

    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), of(F.col(text_col)).alias("fingerprint"))


def bands_of(fp: str, bands: int, width: int) -> np.ndarray:
    """Keys of the walk's windows: two of ``width`` sampled places each, or one of both together at the finest level.

    Windows are fixed steps of the shared walk, ``bands`` to twice as many in a text, whatever its length, with twice
    ``width`` places each on average. They are taken at the fingerprint's own level, and at the next one too if a text a quarter
    longer would have that.
    """
    if not fp:
        return np.zeros(0, np.int64)
    level, length, values = _parts(fp)
    out = []
    for coarse in (level, level + 1) if 5 * length >= 4 * (2 * PLACES << level) else (level,):
        places = _places(coarse, length)
        own = values if coarse == level else values[np.isin(_places(level, length), places, assume_unique=True)]
        window = places // ((PLACES // bands) << coarse)
        start = np.flatnonzero(np.diff(window, prepend=-1))
        size = np.diff(np.append(start, len(window)))
        for first, n in ((0, 2 * width),) if coarse == 0 else ((0, width), (width, width)):
            at = start[size >= first + n] + first
            key = (window[at].astype(np.uint64) * np.uint64(64) + np.uint64(coarse)) * np.uint64(2) + np.uint64(first > 0)
            for i in range(n):
                key = _mix(key * np.uint64(256) + own[at + i])
            out.append((key >> np.uint64(1)).astype(np.int64))
    return np.concatenate(out)


def near_groups(prints: DataFrame, least: float, bands: int = 8, width: int = 8, block: int = 1024) -> DataFrame:
    """(doc_id, mark, near_group, size): the least id of every document's group; ``mark`` is the MD5 of its fingerprint, ``size`` the group's number of documents.

    Equal fingerprints are one node. In each band all nodes are compared with the least first, which joins most of a group
    by as many pairs as it has members. Then members of a band that are in different groups are compared (long bands in blocks
    against blocks), so no proposed link is lost.
    """
    from peerplan.llm.components import connected_components

    kept = prints.select(F.monotonically_increasing_id().alias("uid"), "doc_id", F.unhex(F.md5(F.col("fingerprint").cast("binary"))).alias("mark"), F.unhex("fingerprint").alias("fp"))
    kept = stash(kept, "prints")
    classes = stash(kept.groupBy("mark").agg(F.min("uid").alias("node"), F.min("doc_id").alias("first"), F.count("*").alias("size")), "classes")
    nodes = join_small(kept.select("uid", "fp"), classes.select("node"), F.col("uid") == F.col("node"), "left_semi").withColumnRenamed("uid", "node")

    @F.pandas_udf("array<bigint>")
    def banded(fps):
        import pandas as pd

        return pd.Series([bands_of(bytes(f).hex(), bands, width) for f in fps])

    @F.pandas_udf("double")
    def alike(x, y):
        import pandas as pd

        return pd.Series([likeness(bytes(a).hex(), bytes(b).hex()) for a, b in zip(x, y, strict=True)])

    def verified(pairs: DataFrame) -> DataFrame:
        pairs = stash(pairs, "pairs")
        ends = pairs.select(F.explode(F.array("a", "b")).alias("e")).distinct()
        own = stash(join_small(nodes, ends, F.col("node") == F.col("e"), "left_semi"), "ends")
        side = lambda c: own.select(F.col("node").alias(c), F.col("fp").alias(f"fp_{c}"))
        return pairs.join(side("a"), "a").join(side("b"), "b").filter(alike("fp_a", "fp_b") >= least).select("a", "b")

    # Most bands are one node's; they are worked out again rather than stored, and the few others kept.
    posted = nodes.select("node", F.explode(F.array_distinct(banded("fp"))).alias("band"))
    heads = stash(posted.groupBy("band").agg(F.min("node").alias("head"), F.count("*").alias("n")).filter("n > 1").withColumnRenamed("band", "_band"), "heads")
    posted = stash(join_small(posted, heads, F.col("band") == F.col("_band"), "inner").drop("_band"), "bands")
    first = stash(verified(posted.filter("node <> head").select(F.col("node").alias("a"), F.col("head").alias("b")).distinct()), "links")
    label = connected_components(first)
    marked = posted.join(label, "node", "left").select("band", "node", F.coalesce("label", "node").alias("label"), F.ceil(F.col("n") / block).cast("int").alias("blocks"))
    marked = stash(marked, "marked")
    mixed = stash(marked.groupBy("band").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).filter("lo < hi").select("band"), "mixed")
    rest = marked.join(mixed, "band", "left_semi")
    left = rest.select("band", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int").alias("block"), F.col("node").alias("a"), F.col("label").alias("label_a"))
    right = rest.select("band", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"), F.col("node").alias("b"), F.col("label").alias("label_b"))
    across = left.join(right, ["band", "block"]).filter("a < b AND label_a <> label_b").select("a", "b").distinct()
    label = stash(connected_components(first.unionByName(verified(across))), "labels")
    labelled = stash(classes.join(label, "node", "left").select("mark", "first", "size", F.coalesce("label", "node").alias("label")), "labelled")
    names = stash(labelled.groupBy("label").agg(F.min("first").alias("near_group"), F.sum("size").alias("size")), "names")
    named = stash(labelled.select("mark", "label").join(names, "label").select(F.col("mark").alias("_mark"), "near_group", "size"), "named")
    return join_small(kept.select("doc_id", "mark"), named, F.col("mark") == F.col("_mark"), "left").select("doc_id", "mark", "near_group", "size")
