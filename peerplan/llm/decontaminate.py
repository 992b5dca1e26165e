"""Benchmark decontamination: a document-partitioned positional inverted index, searched rarest term first.

The index is a table of *segments*. A segment holds some documents (their ids and word counts) and, for every term
in them (packed into one value each: terms, counts, positions), the ascending positions of that term in the segment's word sequence; documents are kept apart by a gap, so no
phrase runs from one into the next. Segments are built where the documents lie, without a shuffle, bounded by a number
of words, and each is searched on its own, as search clusters do: the test items go to the segments, never the other
way round. The index knows nothing of the test items, so one that is stored serves any number of test sets whose
windows are no longer than the gap.

Every phrase is filed under its rarest term, by counts over the whole index, so a segment looks only at the phrases whose
rarest term it holds. An exact phrase is found by taking the shortest posting list of its terms, shifting it to the
phrase's start and intersecting it with the shifted lists of the other terms, rarest first, until nothing is left. A
proximity match asks for every term of the phrase within a given distance of the rarest one.

Defined cases: null, empty or wordless texts have no words and are never hit; a document larger than a segment has a
segment of its own; repeated rows are judged each; repeated item ids count once; an item whose id is null marks words and contaminates
like any other but adds no id to ``items``; an item without words has no window; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from peerplan.llm.common import give_back, join_small, small_batches, stash

#: Word bytes are 0-9, a-z (A-Z after lower-casing) and everything beyond ASCII; all others part words.
_WORDS = bytes(i if 48 <= i < 58 or 97 <= i < 123 or i >= 128 else i + 32 if 65 <= i < 91 else 32 for i in range(256))
SEGMENT_SCHEMA = "gap int, doc_ids array<bigint>, n_words array<int>, terms binary, counts binary, postings binary"
_SEGMENT_TYPES = [pa.int32(), pa.list_(pa.int64()), pa.list_(pa.int32()), pa.binary(), pa.binary(), pa.binary()]
_SEGMENT_NAMES = ["gap", "doc_ids", "n_words", "terms", "counts", "postings"]


def words_of(text: str | None) -> list[bytes]:
    """Maximal runs of word characters, A-Z lower-cased, as UTF-8."""
    return text.encode().translate(_WORDS).split() if text else []


@dataclass
class Phrases:
    """The windows of all test items; at most as large as the test set."""

    window: int
    items: list[str] = field(default_factory=list)
    windows: dict[tuple[bytes, ...], set[int]] = field(default_factory=dict)

    def add(self, item: str | None, words: list[bytes]) -> None:
        """The windows of an item; one without an id owns none of its windows."""
        if words:
            own = set() if item is None else {len(self.items)}
            self.items += [] if item is None else [item]
            for i in range(max(1, len(words) - self.window + 1)):
                self.windows.setdefault(tuple(words[i : i + self.window]), set()).update(own)

    def terms(self) -> set[bytes]:
        return {t for w in self.windows for t in w}


def phrases_of(benchmark: DataFrame, id_col: str, text_col: str, window: int, max_bytes: int = 256 << 20) -> Phrases:
    """Windows of the test items. The set is a given one and doesn't grow with the corpus; its size is checked."""
    size = benchmark.agg(F.sum(F.octet_length(text_col))).first()[0] or 0
    if size > max_bytes:
        raise ValueError(f"the test items hold {size} bytes, more than the {max_bytes} that may be broadcast: pass them in parts")
    found = Phrases(window)
    for row in benchmark.select(F.col(id_col).cast("string"), text_col).toLocalIterator():
        found.add(row[0], words_of(row[1]))
    return found


def build_index(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", gap: int = 10, segment_words: int = 300_000) -> DataFrame:
    """The segments over all documents, with the postings of all their terms. Nothing is shuffled or collected."""

    def segments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        doc_ids, counts, codes, starts, length, terms = [], [], [], [], 0, {}

        def flush() -> pa.RecordBatch:
            code, start = np.concatenate(codes), np.concatenate(starts)
            postings = start[np.argsort(code, kind="stable")].astype("<i4").tobytes()
            row = (gap, doc_ids, counts, b" ".join(terms), np.bincount(code, minlength=len(terms)).astype("<i4").tobytes(), postings)
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, _SEGMENT_TYPES, strict=True)], names=_SEGMENT_NAMES)

        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                words = words_of(text.as_py())
                if length and length + len(words) > segment_words:
                    yield flush()
                    doc_ids, counts, codes, starts, length, terms = [], [], [], [], 0, {}
                codes.append(np.fromiter((terms.setdefault(w, len(terms)) for w in words), np.int32, len(words)))
                starts.append(np.arange(length, length + len(words), dtype=np.int32))
                doc_ids.append(doc_id)
                counts.append(len(words))
                length += len(words) + gap
        if doc_ids:
            yield flush()
        doc_ids, counts, codes, starts, terms = [], [], [], [], {}
        give_back()

    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(segments, SEGMENT_SCHEMA)


def _terms(batch: pa.RecordBatch, i: int) -> pa.Array:
    raw = batch.column("terms")[i].as_py()
    return pa.array(raw.split(b" ") if raw else [], pa.binary())


def _counts(batch: pa.RecordBatch, i: int) -> np.ndarray:
    return np.frombuffer(batch.column("counts")[i].as_py(), "<i4")


def _lists(batch: pa.RecordBatch, i: int, terms: pa.Array) -> dict[bytes, np.ndarray]:
    """Positions of those of the terms that the segment holds."""
    at, counts = pc.index_in(terms, value_set=_terms(batch, i)), _counts(batch, i)
    ends, postings = np.cumsum(counts, dtype=np.int64), np.frombuffer(batch.column("postings")[i].as_py(), "<i4")
    return {terms[k].as_py(): postings[ends[x] - counts[x] : ends[x]].astype(np.int64) for k, x in enumerate(at.to_pylist()) if x is not None}


def _phrase_starts(lists: list[tuple[np.ndarray, int]], distance: int) -> np.ndarray:
    """Starts of a phrase given (positions, offset) of each term, rarest first; ``distance`` 0 means exact."""
    lists = sorted(lists, key=lambda x: len(x[0]))
    anchors = lists[0][0] - lists[0][1]
    for positions, offset in lists[1:]:
        want = anchors + (lists[0][1] if distance else offset)
        after = np.searchsorted(positions, want)
        if distance:
            near = np.minimum(np.abs(positions[np.minimum(after, len(positions) - 1)] - want), np.abs(want - positions[np.maximum(after - 1, 0)]))
            anchors = anchors[near <= distance]
        else:
            anchors = anchors[(after < len(positions)) & (positions[np.minimum(after, len(positions) - 1)] == want)]
        if not len(anchors):
            break
    return anchors


def by_rarest_term(index: DataFrame, phrases: Phrases) -> dict[bytes, list[tuple[bytes, ...]]]:
    """Windows by the term of theirs with the fewest postings in the index; those with a term that has none are left out."""
    sent = index.sparkSession.sparkContext.broadcast(sorted(phrases.terms()))

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        terms = pa.array(sent.value, pa.binary())
        total = np.zeros(len(terms), np.int64)
        for batch in batches:
            for i in range(batch.num_rows):
                at = pc.index_in(terms, value_set=_terms(batch, i))
                own = np.flatnonzero(at.is_valid().to_numpy(zero_copy_only=False))
                total[own] += _counts(batch, i)[at.drop_null().to_numpy()]
        own = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([terms.take(pa.array(own)), pa.array(total[own])], names=["term", "n"])

    lists = index.select("terms", "counts").mapInArrow(counted, "term binary, n bigint")
    with small_batches(index.sparkSession, 2):  # rows are segments
        counts = {bytes(r.term): r.n for r in lists.groupBy("term").agg(F.sum("n").alias("n")).collect()}  # at most the test set's terms
    filed: dict[bytes, list[tuple[bytes, ...]]] = {}
    for w in phrases.windows:
        if all(t in counts for t in w):
            filed.setdefault(min(w, key=lambda t: (counts[t], t)), []).append(w)
    return filed


def search_index(index: DataFrame, phrases: Phrases, distance: int = 0) -> DataFrame:
    """Every indexed document: (doc_id, n_words, n_hit, items).

    With ``distance`` 0, words inside exact occurrences of a window are hit. Otherwise a window occurs where all its
    terms lie within ``distance`` words of its rarest term, which is the word that counts as hit. A window must be no
    longer than the gap between the index's documents.
    """
    sent = index.sparkSession.sparkContext.broadcast((phrases, by_rarest_term(index, phrases)))

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p, filed = sent.value
        terms = pa.array(sorted(p.terms()), pa.binary())
        for batch in batches:
            for i in range(batch.num_rows):
                lists, gap = _lists(batch, i, terms), batch.column("gap")[i].as_py()
                if p.window > gap:
                    raise ValueError(f"windows of {p.window} words need an index with a gap of as many, not {gap}")
                n = batch.column("n_words")[i].values.to_numpy().astype(np.int64)
                ends = np.cumsum(n + gap)
                firsts = ends - n - gap
                hit = np.zeros(int(ends[-1]) + p.window + 1, bool)
                items: dict[int, set[str]] = {}
                for w in (w for t in lists for w in filed.get(t, ())):
                    if not all(t in lists for t in w):
                        continue
                    owners = p.windows[w]
                    at = _phrase_starts([(lists[t], i) for i, t in enumerate(w)], distance)
                    if not len(at):
                        continue
                    if distance:
                        rare = min(range(len(w)), key=lambda k: len(lists[w[k]]))
                        hit[at + rare] = True
                        at = at + rare
                    else:
                        for k in range(len(w)):
                            hit[at + k] = True
                    for d in np.unique(np.searchsorted(ends, at, side="right")):
                        items.setdefault(int(d), set()).update(p.items[o] for o in owners)
                sums = np.concatenate([[0], np.cumsum(hit)])
                n_hit = sums[firsts + n] - sums[firsts]
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_ids")[i].values, pa.array(n), pa.array(n_hit.astype(np.int64)), pa.array([sorted(items.get(d, ())) for d in range(len(n))], pa.list_(pa.string()))],
                    names=["doc_id", "n_words", "n_hit", "items"],
                )

    return index.mapInArrow(search, "doc_id bigint, n_words bigint, n_hit bigint, items array<string>")


def find_contamination(docs: DataFrame, benchmark: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = 10, distance: int = 0) -> DataFrame:
    """Index the documents, store the index, and search it."""
    index = stash(build_index(docs, id_col, text_col, gap=window), "index")
    return search_index(index, phrases_of(benchmark, item_col, item_text_col, window), distance)


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, *, text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = 10) -> DataFrame:
    """``docs`` without the rows whose text holds a window of a test item. The verdict is the text's, so it is met by its hash."""
    keyed = docs.select(F.xxhash64(F.col(text_col)).alias("key"), F.col(text_col))
    found = find_contamination(keyed, benchmark, id_col="key", text_col=text_col, item_col=item_col, item_text_col=item_text_col, window=window)
    bad = stash(found.filter("n_hit > 0").select(F.col("doc_id").alias("_bad")).distinct(), "contaminated", batch_rows=2)
    return join_small(docs, bad, F.xxhash64(F.col(text_col)) == F.col("_bad"), "left_anti")
