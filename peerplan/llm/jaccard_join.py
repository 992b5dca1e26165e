"""N-gram Jaccard join with adaptive multi-match prefixes.

Every text becomes the set of its word shingles, hashed. Tokens have one global order, rarest first. If two sets
reach the threshold, then for every ``l`` their *l-prefixes* (as many tokens as may differ, plus ``l``) share ``l``
tokens. A document whose prefix meets long posting lists takes a longer prefix and asks for more matches, as an
estimate of its candidates' cost says; a pair is held to the smaller of its two numbers. What passes is verified on
the whole sets.

1. *Token stage.* Documents are read in batches; each sends its tokens, seven bytes each, to the token's part of
   the hash space. A token of several documents of a batch is sent once, with their number, so a token that stands
   everywhere is one entry a batch. There the documents of each token are counted over the whole corpus; what occurs in
   one document only is dropped, the rest goes back to its batch with its count. Parts are sized by tokens: about a
   million each, up to 131,072 parts (a corpus of about a terabyte; beyond that, parts grow). Lone tokens come first in the order,
   so a document with more of them than its prefix is long can have no partner and is done.
2. *Hubs.* In every prefix token's list the document with the fewest lone tokens is the hub; each of the others is
   verified against the hub that it meets most often. Most members of a group of near copies are joined here, one pair each.
3. *The rest.* Pairs that share prefix tokens but no component yet are formed (long lists are split by size, since partners differ
   little in it, and in blocks against blocks), filtered by size, by tokens that can be shared and by the number of matches, and verified. All
   pairs between components are covered, so no link is lost.

Exact copies are one node from the start. Token identity has 50 bits or more, growing with the corpus. Rows that come
from an exchange are stored first, so that a task run again makes the same batches.

Defined cases: a text of fewer words than a shingle is one shingle; null, empty or wordless texts have an empty set
and are linked with nothing; every row is answered, repeated ones too; a null id is never a component's
name unless there is no other; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from peerplan.llm.common import give_back, join_small, settled, stash
from peerplan.llm.components import connected_components

_LOWER = bytes(i + 32 if 65 <= i < 91 else i for i in range(256))
_word = lru_cache(1 << 14)(xxhash.xxh3_64_intdigest)


def shingles(text: str | None, width: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles; words are parted by ASCII white space, A-Z lower-cased."""
    words = text.encode("utf-8", "surrogatepass").translate(_LOWER).split() if text else []
    if not words:
        return np.zeros(0, np.uint64)
    w = np.fromiter(map(_word, words), np.uint64, len(words))
    n = min(width, len(w))
    h = np.full(len(w) - n + 1, 0x9E3779B97F4A7C15 + n, np.uint64)
    for i in range(n):
        h = (h ^ w[i : len(w) - n + 1 + i]) * np.uint64(0xFF51AFD7ED558CCD)
        h ^= h >> np.uint64(32)
    return np.unique(h)


@dataclass(frozen=True)
class JaccardJoin:
    """Two sets link when ``den * |intersection| >= num * |union|``."""

    num: int = 90
    den: int = 100
    width: int = 3
    max_matches: int = 8
    verify_cost: float = 8.0
    batch_tokens: int = 400_000
    block: int = 1024

    def least_overlap(self, n):
        """Tokens that a set of n must share with any partner."""
        if isinstance(n, Column):
            return F.ceil(self.num * n / F.lit(self.den))
        return -(-self.num * n // self.den)

    def matches(self, counts: np.ndarray, free: int) -> int:
        """How many matches to ask for: the number that makes reading lists plus verifying candidates cheapest.

        ``counts`` are the documents of the tokens in order, ``free`` how many of them the 1-prefix holds.
        """
        best, least = 1, None
        for k in range(1, self.max_matches + 1):
            if free + k - 1 > len(counts):
                break
            lists = float(counts[: free + k - 1].sum())
            cost = lists * (1 + self.verify_cost / k)
            if least is None or cost < least * 0.95:
                best, least = k, cost
        return best


def _code(count: np.ndarray) -> np.ndarray:
    """A count of documents in one byte, monotone."""
    return np.minimum(255, 1 + np.floor(8 * np.log2(count))).astype(np.uint8)


_WIRE = "part int, batch string, rows binary, tokens binary, counts binary"
_WIRE_TYPES = [pa.int32(), pa.string(), pa.binary(), pa.binary(), pa.binary()]
_WIRE_NAMES = ["part", "batch", "rows", "tokens", "counts"]


_MANY, _WIDE = 65_535, np.uint64(40)


def _wire(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), _WIRE_TYPES, strict=True)], names=_WIRE_NAMES)


def _narrow(token: np.ndarray) -> bytes:
    """Five bytes of each token."""
    return token.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :5].tobytes()


def _widen(raw: bytes) -> np.ndarray:
    out = np.zeros((len(raw) // 5, 8), np.uint8)
    out[:, :5] = np.frombuffer(raw, np.uint8).reshape(-1, 5)
    return out.view("<u8").ravel()


def _spans_of(start: np.ndarray, times: np.ndarray) -> np.ndarray:
    """The numbers start, start + 1, ... of every run, in a row."""
    ends = np.cumsum(times)
    return np.arange(ends[-1] if len(ends) else 0) - np.repeat(ends - times - start, times)


def _send(how: JaccardJoin, bits: int):
    """Texts to (part, batch, local row numbers, tokens); and for each batch one row of its documents, part -1.

    A token of one document of the batch carries its row number, one of several a mark, with their number in
    ``counts``; the batch's own row keeps which they are.
    """
    tokens_held = max(how.batch_tokens, 32 << bits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        task, number = TaskContext.get().partitionId(), 0
        uids, ids, sizes, marks, sets, local = [], [], [], [], [], {}

        def flush() -> Iterator[pa.RecordBatch]:
            name = f"{task}-{number}"
            sent = [s for s in sets if s is not None]
            key = np.concatenate([*sent, np.zeros(0, np.uint64)]) >> (np.uint64(64 - bits) - _WIDE)
            row = np.repeat(np.flatnonzero([s is not None for s in sets]), [len(s) for s in sent]).astype(np.uint16)
            order = np.argsort(key, kind="stable")
            key, row = key[order], row[order]
            start = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
            times = np.diff(np.concatenate([start, [len(key)]]))
            key, many = key[start], times > 1
            first = np.where(many, _MANY, row[start]).astype(np.uint16)
            shown = np.minimum(times, _MANY).astype(np.uint16)
            cuts = np.searchsorted(key, np.arange((1 << bits) + 1, dtype=np.uint64) << _WIDE)
            rows = [(int(p), name, first[a:b].tobytes(), _narrow(key[a:b]), shown[a:b][many[a:b]].tobytes()) for p, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)) if b > a]
            docs = np.array([uids, [x or 0 for x in ids], [x is None for x in ids], sizes], np.int64)
            held = np.concatenate([[many.sum()], key[many], times[many]]).astype(np.uint64).tobytes() + row[_spans_of(start[many], times[many])].tobytes()
            rows.append((-1, name, docs.tobytes(), b"".join(marks), held))
            for i in range(0, len(rows), 512):
                yield _wire(rows[i : i + 512])

        tokens = 0
        for batch in batches:
            for uid, doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                s = shingles(text.as_py(), how.width)
                mark = xxhash.xxh3_128_digest(s.tobytes()) if len(s) else bytes(16)
                uids.append(uid)
                ids.append(doc_id)
                sizes.append(len(s))
                marks.append(mark)
                fresh = len(s) and mark not in local
                sets.append(s if fresh else None)
                if fresh:
                    local[mark] = True
                    tokens += len(s)
                if tokens >= tokens_held or len(uids) == _MANY:
                    yield from flush()
                    number, tokens = number + 1, 0
                    uids, ids, sizes, marks, sets, local = [], [], [], [], [], {}
        if uids:
            yield from flush()
        uids, ids, sizes, marks, sets, local = [], [], [], [], [], {}
        give_back()

    return run


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by part: count each token's documents, send those of two or more back; document rows pass."""

    def finish(held: list[tuple]) -> Iterator[pa.RecordBatch]:
        token = _widen(b"".join(r[3] for r in held))
        source = np.repeat(np.arange(len(held), dtype=np.int32), [len(r[3]) // 5 for r in held])
        row = np.frombuffer(b"".join(r[2] for r in held), np.uint16)
        weight = np.ones(len(row), np.int64)
        weight[row == _MANY] = np.frombuffer(b"".join(r[4] for r in held), np.uint16)
        order = np.argsort(token, kind="stable")
        token, source, row, weight = token[order], source[order], row[order], weight[order]
        start = np.flatnonzero(np.concatenate([[True], token[1:] != token[:-1]]))
        entries, count = np.diff(np.concatenate([start, [len(token)]])), np.add.reduceat(weight, start)
        keep = np.repeat(count > 1, entries)
        code = np.repeat(_code(count), entries)[keep]
        token, source, row = token[keep], source[keep], row[keep]
        order = np.argsort(source, kind="stable")
        cuts = np.searchsorted(source[order], np.arange(len(held) + 1))
        out = [(held[i][0], held[i][1], row[o].tobytes(), _narrow(token[o]), code[o].tobytes()) for i, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)) if b > a for o in [order[a:b]]]
        for i in range(0, len(out), 512):
            yield _wire(out[i : i + 512])

    held: list[tuple] = []
    for batch in batches:
        for r in zip(*(batch.column(c).to_pylist() for c in _WIRE_NAMES), strict=True):
            if r[0] < 0:
                yield _wire([r])
                continue
            if held and held[0][0] != r[0]:
                yield from finish(held)
                held = []
            held.append(r)
    if held:
        yield from finish(held)
    held = []
    give_back()


_SETS = "uid bigint, doc_id bigint, n bigint, mark binary, shared int, matches int, tokens array<bigint>"


def _collect(how: JaccardJoin):
    """Rows sorted by batch: every document; with its shared tokens in global order if it can have a partner."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def finish(held: list[tuple]) -> pa.RecordBatch:
            docs = next(r for r in held if r[0] < 0)
            uid, ids, null, n = np.frombuffer(docs[2], np.int64).reshape(4, -1)
            found = [r for r in held if r[0] >= 0]
            row = np.frombuffer(b"".join(r[2] for r in found), np.uint16)
            token = _widen(b"".join(r[3] for r in found)) | (np.repeat(np.array([r[0] for r in found], np.uint64), [len(r[3]) // 5 for r in found]) << _WIDE)
            code = np.frombuffer(b"".join(r[4] for r in found), np.uint8)
            # Entries of several documents stand for all of them, which the batch's own row tells.
            several = int(np.frombuffer(docs[4][:8], np.uint64)[0])
            keys, times = np.frombuffer(docs[4][8 : 8 + 16 * several], np.uint64).reshape(2, -1)
            times = times.astype(np.int64)
            own, many = np.frombuffer(docs[4][8 + 16 * several :], np.uint16), row == _MANY
            at = np.searchsorted(keys, token[many])
            spread, begin = times[at], (np.cumsum(times) - times)[at]
            row = np.concatenate([row[~many], own[_spans_of(begin, spread)]])
            token, code = (np.concatenate([x[~many], np.repeat(x[many], spread)]) for x in (token.astype(np.int64), code))
            order = np.lexsort((token, code, row))
            row, token, code = row[order], token[order], code[order]
            cuts = np.searchsorted(row, np.arange(len(uid) + 1))
            shared, matches, sets = np.diff(cuts), np.ones(len(uid), np.int32), [None] * len(uid)
            least = how.least_overlap(n)
            for i in np.flatnonzero((shared >= least) & (shared > 0)):
                a, b = cuts[i], cuts[i + 1]
                matches[i] = how.matches(2.0 ** ((code[a:b].astype(float) - 1) / 8), int(shared[i] - least[i] + 1))
                sets[i] = token[a:b][np.concatenate([[True], token[a + 1 : b] != token[a : b - 1]])]
            marks = [docs[3][i : i + 16] for i in range(0, len(docs[3]), 16)]
            cols = (uid, pa.array(ids, mask=null == 1), n, marks, shared.astype(np.int32), matches, sets)
            return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.int32(), pa.int32(), pa.list_(pa.int64())), strict=True)], names=["uid", "doc_id", "n", "mark", "shared", "matches", "tokens"])

        held: list[tuple] = []
        for batch in batches:
            for r in zip(*(batch.column(c).to_pylist() for c in _WIRE_NAMES), strict=True):
                if held and held[0][1] != r[1]:
                    yield finish(held)
                    held = []
                held.append(r)
        if held:
            yield finish(held)
        held = []
        give_back()

    return run


def shared_token_sets(rows: DataFrame, how: JaccardJoin) -> DataFrame:
    """(uid, doc_id, n, mark, shared, matches, tokens) of every row (uid, doc_id, text); tokens only where a partner is possible."""
    spark = rows.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    bits = min(17, max(10, (size // 6 >> 20).bit_length()))  # a token for about six bytes
    sent = rows.mapInArrow(_send(how, bits), _WIRE)
    # Document rows travel along, spread by their batch.
    key = F.when(F.col("part") >= 0, F.col("part")).otherwise(F.hash("batch"))
    counted = sent.repartition(parts, key).sortWithinPartitions("part").mapInArrow(_count, _WIRE)
    return counted.repartition(parts, "batch").sortWithinPartitions("batch").mapInArrow(_collect(how), _SETS)


def _verified(pairs: DataFrame, sets: DataFrame, how: JaccardJoin) -> DataFrame:
    side = lambda c: sets.select(F.col("uid").alias(c), F.col("n").alias(f"n_{c}"), F.col("tokens").alias(f"t_{c}"))
    both = pairs.select("a", "b").join(side("a"), "a").join(side("b"), "b")
    common = F.size(F.array_intersect("t_a", "t_b"))
    return both.filter(how.den * common >= how.num * (F.col("n_a") + F.col("n_b") - common)).select("a", "b")


def _may_link(how: JaccardJoin) -> Column:
    """Size filter, and whether enough tokens that others have are there at all."""
    na, nb = F.col("n_a"), F.col("n_b")
    sizes = (how.den * na >= how.num * nb) & (how.den * nb >= how.num * na)
    return sizes & ((how.num + how.den) * F.least("m_a", "m_b") >= how.num * (na + nb))


def _room(how: JaccardJoin) -> Column:
    """Whether the tokens from the common one on can be enough, if it is the first that two sets share."""
    left_over = F.least(*[F.col(f"m_{s}") - F.col(f"at_{s}") for s in "ab"])
    return (how.num + how.den) * left_over >= how.num * (F.col("n_a") + F.col("n_b"))


def link_sets(sets: DataFrame, how: JaccardJoin) -> DataFrame:
    """Links (a, b) between different sets, enough of them to give all components; every pair across is covered."""
    least = how.least_overlap(F.col("n"))
    free = (F.col("m") - least + 1).cast("int")
    posted = sets.select("uid", "n", "m", "matches", F.posexplode(F.slice("tokens", F.lit(1), free + F.col("matches") - 1)).alias("at", "token"))
    # Heads are stored, so that Spark can split the join's hot tokens.
    heads = posted.groupBy("token").agg(F.count("*").alias("length"), F.max_by(F.struct("uid", "n", "m", "at"), F.struct(F.col("m") / F.col("n"), -F.col("uid"))).alias("hub")).filter("length > 1")
    heads = stash(heads, "heads")
    posted = stash(posted.join(heads, "token").select(*posted.columns, "length", "hub"), "postings")
    met_hub = posted.filter("uid <> hub.uid").select(F.col("uid").alias("a"), F.col("hub.uid").alias("b"), *[F.col(c).alias(f"{c}_a") for c in ("n", "m", "at")], *[F.col(f"hub.{c}").alias(f"{c}_b") for c in ("n", "m", "at")])
    # Each document is verified against the hub that it meets most often; what that leaves open is formed as pairs below.
    times = met_hub.filter(_may_link(how) & _room(how)).groupBy("a", "b").agg(F.count("*").alias("times"))
    to_hub = times.groupBy("a").agg(F.max_by("b", F.struct("times", -F.col("b"))).alias("b"))
    first = stash(_verified(to_hub, sets, how), "links")
    label = connected_components(first).withColumnRenamed("node", "uid")
    marked = posted.drop("hub").join(label, "uid", "left").withColumn("label", F.coalesce("label", "uid"))
    mixed = marked.groupBy("token").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).filter("lo < hi").select("token")
    mixed = stash(mixed, "mixed")
    # Lists across components. Long ones are split by size, in steps that partners differ by one of at most, and in
    # blocks against blocks: a row goes to one block of its step and meets all of its own step and the next ones. A pair
    # is formed at its first common token alone, where the whole prefixes tell the number of matches.
    prefix = sets.select("uid", F.slice("tokens", F.lit(1), free + F.col("matches") - 1).alias("prefix"))
    blocks = F.ceil(F.col("length") / how.block).cast("int")
    step = F.floor(F.log(F.col("n").cast("double")) / (math.log(how.den / how.num) * 1.0001)).cast("int") if how.num < how.den else F.col("n").cast("int")
    rest = marked.join(mixed, "token", "left_semi").withColumn("blocks", blocks).withColumn("step", F.when(F.col("blocks") > 1, step).otherwise(0)).join(prefix, "uid")
    own = ("n", "m", "matches", "label", "at", "prefix")
    left = rest.select("token", "step", F.pmod(F.xxhash64("uid"), F.col("blocks")).cast("int").alias("block"), *[F.col(c).alias(f"{c}_a") for c in own], F.col("uid").alias("a"))
    steps = F.when(F.col("blocks") > 1, F.sequence(F.col("step") - 1, F.col("step") + 1)).otherwise(F.array(F.lit(0)))
    right = rest.withColumn("step", F.explode(steps)).select("token", "step", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"), *[F.col(c).alias(f"{c}_b") for c in own], F.col("uid").alias("b"))
    need = F.least("matches_a", "matches_b")
    held = lambda s: F.slice(f"prefix_{s}", F.lit(1), (F.col(f"m_{s}") - how.least_overlap(F.col(f"n_{s}")) + need).cast("int"))
    common = F.array_intersect(held("a"), held("b"))
    other = (F.col("a") < F.col("b")) & (F.col("label_a") != F.col("label_b")) & _may_link(how) & _room(how)
    pairs = left.join(right, ["token", "step", "block"]).filter(other & (F.size(common) >= need) & (F.get(common, F.lit(0)) == F.col("token"))).select("a", "b")
    return first.unionByName(_verified(pairs, sets, how))


def _place(docs: DataFrame, id_col: str, text_col: str, how: JaccardJoin) -> DataFrame:
    """(uid, doc_id, mark, n, label, component_id) of every row.

    Names of components are worked out over classes of equal sets; rows then meet their class's stored name, a join
    whose hot keys (a group of copies) Spark can split.
    """
    given = settled(docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text")), "given")
    rows = given.select(F.monotonically_increasing_id().alias("uid"), "doc_id", "text")
    sets = stash(shared_token_sets(rows, how), "sets")
    classes = sets.filter("n > 0").groupBy("mark").agg(F.coalesce(F.min(F.when(F.col("shared") >= how.least_overlap(F.col("n")), F.col("uid"))), F.min("uid")).alias("node"), F.min("doc_id").alias("first"))
    classes = stash(classes, "classes")
    # One set of each class goes on; the few others with tokens are told by their ids, so that no set moves for it.
    able = sets.filter("tokens IS NOT NULL")
    again = stash(able.select("uid", "mark").join(classes.select("mark", "node"), "mark").filter("uid <> node").select(F.col("uid").alias("_again")), "again")
    candidates = join_small(able, again, F.col("uid") == F.col("_again"), "left_anti").select("uid", "n", F.col("shared").alias("m"), "matches", "tokens")
    label = connected_components(link_sets(stash(candidates, "candidates"), how))
    labelled = classes.select("mark", "node", "first").join(label, "node", "left").select("mark", "first", F.coalesce("label", "node").alias("label"))
    names = stash(labelled.groupBy("label").agg(F.min("first").alias("component_id")), "names")
    of_class = stash(labelled.select("mark", "label").join(names, "label"), "named")
    placed = sets.select("uid", "doc_id", "mark", "n").join(of_class, "mark", "left")
    return placed.select("uid", "doc_id", "mark", "n", F.coalesce("label", "uid").alias("label"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def jaccard_components(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", how: JaccardJoin = JaccardJoin()) -> DataFrame:
    """Every row: (doc_id, n_shingles, component_id, row); the component is named by its least id.

    ``row`` numbers the rows, so that repeated and null ids can be told apart.
    """
    return _place(docs, id_col, text_col, how).select("doc_id", F.col("n").alias("n_shingles"), "component_id", F.col("uid").alias("row"))


def keep_one_of_each(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", how: JaccardJoin = JaccardJoin()) -> DataFrame:
    """``docs`` with one row of every component: that of the least id; rows with an empty set all stay.

    Rows with an id of their own are kept or dropped by it. Of rows that share an id or have none, those are told apart
    by their sets, and of rows equal in both one is taken.
    """
    placed = _place(docs, id_col, text_col, how)
    chosen = placed.groupBy("label").agg(F.min_by("uid", F.struct(F.col("doc_id").isNull(), "doc_id", "uid")).alias("uid")).select("uid", F.lit(True).alias("stays"))
    judged = stash(placed.join(chosen, "uid", "left").withColumn("stays", F.coalesce("stays", F.lit(False))), "judged")
    odd = stash(judged.groupBy("doc_id").agg(F.count("*").alias("times")).filter("times > 1 OR doc_id IS NULL").select(F.col("doc_id").alias("_odd")), "odd")
    gone = judged.filter(~F.col("stays") & F.col("doc_id").isNotNull()).select(F.col("doc_id").alias("_gone")).distinct()
    key = F.col(id_col).cast("bigint")
    if odd.isEmpty():
        return join_small(docs, gone, key == F.col("_gone"), "left_anti")
    plain = join_small(join_small(docs, odd, key.eqNullSafe(F.col("_odd")), "left_anti"), gone, key == F.col("_gone"), "left_anti")

    @F.pandas_udf("binary")
    def mark(texts):
        import pandas as pd

        sets = [shingles(t, how.width) for t in texts]
        return pd.Series([xxhash.xxh3_128_digest(s.tobytes()) if len(s) else bytes(16) for s in sets])

    staying = judged.filter("stays").join(odd, F.col("doc_id").eqNullSafe(F.col("_odd")), "left_semi").select(F.col("doc_id").alias("_id"), F.col("mark").alias("_set"), (F.col("n") > 0).alias("_full")).distinct()
    shared = join_small(docs, odd, key.eqNullSafe(F.col("_odd")), "left_semi").withColumn("_mark", mark(F.col(text_col)))
    found = shared.join(staying, key.eqNullSafe(F.col("_id")) & (F.col("_mark") == F.col("_set")))
    order = W.partitionBy(key, "_mark").orderBy(F.xxhash64(*[F.col(c) for c in docs.columns]))
    one = found.withColumn("_turn", F.row_number().over(order)).filter(~F.col("_full") | (F.col("_turn") == 1))
    return plain.unionByName(one.select(*docs.columns))
