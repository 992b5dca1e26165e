"""Quality classification by co-training two views of a document.

The *content* view is the set of the text's words and word beginnings, hashed, with a few ratios of its characters; the *page* view is what
is known of the page without reading it: language, source, length, number and length of lines. A logistic
classifier is fitted to each on the labelled rows. In every round all unlabelled rows of the corpus are scored; each view
labels those it is surest of, in the proportion of the labelled classes, and hands them to the other. In the end each view's margin is calibrated on labelled rows
kept out of the fitting, the calibrated views are combined by a third classifier fitted there, and all documents are scored.

Every whole text is read once, for its hashed features, which are stored; the rounds and the scores read those. Up to
``sample_rows`` labelled rows all take part in the fitting; of more, a sample by hash, in which rare classes are kept and
weighted back to their share. Only the features of these and of the bounded number of rows handed over reach the driver, where
they stay packed: a fit unpacks a block of rows at a time and keeps of each only the features that take part.

Defined cases: null and empty texts are scored as texts without words; null metadata is a value of its own; a
label given twice for a document counts as the mean; of rows with one id, one at most is handed over in a round; if one class has no label, its rate is the score of all; repeated
rows are scored each; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import lru_cache
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from peerplan.llm.common import give_back, join_small, stash

SIZE = 1 << 18
_FAR, _LEVELS, _CHUNK, _BLOCK = 65535, 2048, 2000, 1000
_WORDS = bytes(i if 97 <= i < 123 or i >= 128 else i + 32 if 65 <= i < 91 else 32 for i in range(256))


@lru_cache(1 << 18)
def _slot(word: bytes) -> int:
    return crc32(word) % (SIZE - 4096) + 4096


def _level(name: int, value: float, steps: int = 16) -> int:
    """A slot below 4,096 for a ratio from 0 to 1, finer near 0."""
    return name * 32 + int(min(max(value, 0.0), 1.0) ** 0.5 * steps)


def content_features(text: str | None) -> np.ndarray:
    """Slots of the words, of their beginnings and of the text's ratios; a feature is there or not."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    words = raw.translate(_WORDS).split()
    times = Counter(words)
    own = set(times)
    n, letters = max(1, len(raw)), len(raw.translate(None, bytes(range(65)) + bytes(range(91, 97)) + bytes(range(123, 128))))
    upper = len(raw) - len(raw.translate(None, bytes(range(65, 91))))
    marks = len(raw) - len(raw.translate(None, b"|#$%&*!@^~=+<>{}[]\\/_"))
    top = max(times.values(), default=0)
    # Once for each of several names, so that a ratio can outweigh single words.
    ratios = [_level(i, v) for i, v in enumerate((1 - letters / n, upper / max(1, letters), marks / n, len(own) / max(1, len(words)), top / max(1, len(words)), min(1.0, len(words) / 2000)))]
    parts = own | {w[:k] + b"*" for w in own for k in (4, 6) if len(w) > k}
    return np.array(sorted({_slot(w) for w in parts} | {r + k * 512 for r in ratios for k in range(4)}), np.int32)


def page_features(text: str | None, lang: str | None, source: str | None, n_chars: int | None) -> np.ndarray:
    """Slots of the page's metadata and line structure."""
    t = text or ""
    lines = t.count("\n") + 1
    size = int(math.log2((n_chars or 0) + 1) * 2)
    names = [f"lang={lang}", f"source={source}", f"size={size}", f"lines={int(math.log2(lines) * 2)}", f"line={int(math.log2(len(t) / lines + 1) * 2)}", f"long={int(math.log2(max(map(len, t.split('\n'))) + 1) * 2)}"]
    return np.array(sorted({crc32(x.encode("utf-8", "surrogatepass")) % SIZE for x in names}), np.int32)


def _logit(p: np.ndarray | float):
    return np.log(np.clip(p, 1e-6, 1 - 1e-6) / (1 - np.clip(p, 1e-6, 1 - 1e-6)))


def _sigmoid(z):
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


@dataclass
class Rows:
    """Sparse rows of features that are there or not."""

    at: np.ndarray
    start: np.ndarray

    @classmethod
    def of(cls, parts: list[np.ndarray]) -> Rows:
        return cls(np.concatenate([*parts, np.zeros(0, np.int32)]).astype(np.int32, copy=False), np.concatenate([[0], np.cumsum([len(p) for p in parts])]).astype(np.int64))

    def each(self, rows: np.ndarray) -> list[np.ndarray]:
        return [self.at[self.start[i] : self.start[i + 1]] for i in rows]

    def take(self, rows: np.ndarray) -> Rows:
        return Rows.of(self.each(rows))

    def margin(self, w: np.ndarray) -> np.ndarray:
        sums = np.concatenate([[0.0], np.cumsum(w[self.at])])
        return sums[self.start[1:]] - sums[self.start[:-1]]


def pack(slots: np.ndarray) -> bytes:
    """Ascending slots as gaps of two bytes; a gap of 65,535 or more is led by marks of 65,535 each."""
    marks, gaps = np.divmod(np.diff(slots, prepend=0), _FAR)
    out = np.full(len(gaps) + int(marks.sum()), _FAR, "<u2")
    out[np.arange(len(gaps)) + np.cumsum(marks)] = gaps
    return out.tobytes()


def unpack(packed: list[bytes]) -> Rows:
    gaps = np.frombuffer(b"".join(packed), "<u2")
    ends = np.concatenate([[0], np.cumsum([len(x) // 2 for x in packed])]).astype(np.int64)
    sums = np.concatenate([[0], np.cumsum(gaps, dtype=np.int64)])
    keep = gaps != _FAR
    at = sums[1:] - np.repeat(sums[ends[:-1]], np.diff(ends))
    return Rows(at[keep].astype(np.int32), np.concatenate([[0], np.cumsum(keep)])[ends])


@dataclass
class Packed:
    """Rows that are unpacked when they are taken."""

    rows: list[bytes]
    of = staticmethod(unpack)

    def take(self, rows: np.ndarray) -> Rows:
        return unpack([self.rows[i] for i in rows])


def blocks(x: Rows | Packed, rows: np.ndarray, more: list) -> Iterator[Rows]:
    """The given rows of ``x``, then ``more`` of its kind, by ``_BLOCK``."""
    for i in range(0, len(rows), _BLOCK):
        yield x.take(rows[i : i + _BLOCK])
    for i in range(0, len(more), _BLOCK):
        yield x.of(more[i : i + _BLOCK])


def fit_logistic(x: Callable[[], Iterator[Rows]], y: np.ndarray, weight: np.ndarray, steps: int = 100, rate: float = 0.1, l2: float = 1e-4, prior: float = 1.0, least: float = 12.0) -> tuple[np.ndarray, float]:
    """Weights and bias by Adagrad over all rows; ``x`` gives them in blocks, and is asked twice.

    Only features whose chi-square against the class reaches ``least`` take part, each scaled by its smoothed
    log-odds: the few that tell the classes apart are not drowned by the many that happen to differ.
    """
    seen, hit, ends = np.zeros(SIZE, np.int64), np.zeros(SIZE, np.int64), [0]
    for part in x():
        ends.append(ends[-1] + len(part.start) - 1)
        seen += np.bincount(part.at, minlength=SIZE)
        hit += np.bincount(part.at[np.repeat(y[ends[-2] : ends[-1]] == 1, np.diff(part.start))], minlength=SIZE)
    mean = float(np.average(y, weights=weight))
    want = seen * mean
    share = (hit + prior * mean) / (seen + prior)
    odds = np.abs(_logit(share) - _logit(mean))
    left = np.maximum(len(y) - seen, 1)
    chi = (hit - want) ** 2 / np.maximum(want * (1 - mean) * left / len(y), 1e-9)
    often = (seen > 1) & (chi >= least)
    used = np.flatnonzero(often)
    rank = np.zeros(SIZE, np.uint16 if len(used) <= 1 << 16 else np.int32)
    rank[used] = np.arange(len(used))
    kept = []
    for part in x():
        keep = often[part.at]
        kept.append((rank[part.at[keep]], np.concatenate([[0], np.cumsum(keep)])[part.start]))
    scale, g, total = odds[used], np.zeros(len(y)), weight.sum()
    w, g2, b, gb2 = np.zeros(len(used)), np.full(len(used), 1e-8), _logit(mean), 1e-8
    for _ in range(steps):
        gw, scaled = np.zeros(len(used)), w * scale
        for (at, start), i, j in zip(kept, ends[:-1], ends[1:], strict=True):
            z, some = np.full(j - i, b), start[1:] > start[:-1]
            z[some] += np.add.reduceat(scaled[at], start[:-1][some])
            g[i:j] = (_sigmoid(z) - y[i:j]) * weight[i:j] / total
            gw += np.bincount(at, np.repeat(g[i:j], np.diff(start)), len(used))
        gw = gw * scale + l2 * w
        g2 += gw * gw
        gb2 += g.sum() ** 2
        w -= rate * gw / np.sqrt(g2)
        b -= rate * g.sum() / np.sqrt(gb2) * 0.1
    full = np.zeros(SIZE)
    full[used] = w * scale
    return full, float(b)


def calibrate(z: np.ndarray, y: np.ndarray, weight: np.ndarray, steps: int = 200) -> np.ndarray:
    """Logistic regression of y on the columns of z and a constant, by Newton steps with a weak prior."""
    x = np.column_stack([z, np.ones(len(y))])
    c = np.zeros(x.shape[1])
    for _ in range(min(steps, 30)):
        p = _sigmoid(x @ c)
        h = (x * (weight * p * (1 - p))[:, None]).T @ x + 1e-3 * np.eye(x.shape[1])
        c -= np.linalg.solve(h, x.T @ (weight * (p - y)) + 1e-3 * c)
    return c


@dataclass
class CoTrained:
    content: tuple[np.ndarray, float]
    page: tuple[np.ndarray, float]
    scales: list[np.ndarray]  # of each view's margin
    combined: np.ndarray
    passed: list[tuple[int, int]]  # pseudo-labels handed over in each round: by content, by page
    threshold: float = 0.5  # of the score: the best F1 on the rows kept out of the fitting

    def scores(self, content: Rows, page: Rows) -> np.ndarray:
        return self.of_margins([x.margin(w) + b for x, (w, b) in ((content, self.content), (page, self.page))])

    def of_margins(self, margins: list[np.ndarray]) -> np.ndarray:
        views = [np.column_stack([z, np.ones(len(z))]) @ s for z, s in zip(margins, self.scales, strict=True)]
        return _sigmoid(np.column_stack([*views, np.ones(len(views[0]))]) @ self.combined)


class Fitting:
    """One target's views: what they learn from, the labelled rows kept out, and what was handed over. ``y`` is NaN where there is no label."""

    def __init__(self, content: Rows | Packed, page: Rows | Packed, y: np.ndarray, weight: np.ndarray) -> None:
        rows = np.flatnonzero(~np.isnan(y))
        self.x, self.y, self.weight, self.n = (content, page), y, weight, len(rows)
        out = np.arange(len(rows)) % 4 == 0
        self.held, self.own = (rows[out], rows[~out]) if len(rows) >= 40 else (rows, rows)
        self.rate = float(np.average(y[rows], weights=weight[rows])) if len(rows) else 0.5
        self.open = len(self.own) > 0 and y[self.own].min() != y[self.own].max()
        self.handed: list[list[tuple]] = [[], []]  # rows of the view's kind and their labels
        self.views: list = [None, None]
        self.passed: list[tuple[int, int]] = []

    def refit(self) -> None:
        for v, x in enumerate(self.x):
            more = [row for row, _ in self.handed[v]]
            y = np.concatenate([self.y[self.own], [label for _, label in self.handed[v]]])
            weight = np.concatenate([self.weight[self.own], np.full(len(more), 0.5)])
            self.views[v] = fit_logistic(lambda x=x, more=more: blocks(x, self.own, more), y, weight)
        give_back()

    def most(self, label: int, share: float) -> int:
        """Rows that a view may hand over with this label in a round."""
        return max(1, int(self.n * share * (self.rate if label else 1 - self.rate)))

    def model(self) -> CoTrained:
        if not self.open:
            zero = np.zeros(SIZE)
            return CoTrained((zero, 0.0), (zero, 0.0), [np.zeros(2), np.zeros(2)], np.array([0, 0, _logit(self.rate)]), [])
        y, weight = self.y[self.held], self.weight[self.held]
        z = [np.concatenate([part.margin(w) for part in blocks(x, self.held, [])]) + b for x, (w, b) in zip(self.x, self.views, strict=True)]
        scales = [calibrate(m[:, None], y, weight) for m in z]
        logits = np.column_stack([m * s[0] + s[1] for m, s in zip(z, scales, strict=True)])
        model = CoTrained(self.views[0], self.views[1], scales, calibrate(logits, y, weight), self.passed)
        p, steps = model.of_margins(z), np.arange(0.1, 0.91, 0.05)
        f1 = [2 * weight[(p >= s) & (y == 1)].sum() / max(1e-9, weight[p >= s].sum() + weight[y == 1].sum()) for s in steps]
        best = np.flatnonzero(np.array(f1) >= max(f1) - 1e-9)
        model.threshold = float(steps[best[np.abs(steps[best] - 0.5).argmin()]])
        return model


def co_train(content: Rows, page: Rows, y: np.ndarray, rounds: int, share: float, sure: float) -> CoTrained:
    """``y`` holds 0, 1 or NaN (unlabelled). A row is handed over once, by the view surest of it, if that is at least ``sure``."""
    x = (content, page)
    fit, free = Fitting(content, page, y, np.ones(len(y))), set(map(int, np.flatnonzero(np.isnan(y))))
    for r in range(rounds + 1 if fit.open else 0):
        fit.refit()
        if r == rounds or not free:
            break
        pool, moved = np.array(sorted(free)), [0, 0]
        for v in range(2):
            p = _sigmoid(x[v].take(pool).margin(fit.views[v][0]) + fit.views[v][1])
            for label, q in ((1, p), (0, 1 - p)):
                for i in np.argsort(-q, kind="stable")[: fit.most(label, share)]:
                    if q[i] >= sure and int(pool[i]) in free:
                        free.discard(int(pool[i]))
                        fit.handed[1 - v].append((x[1 - v].each([pool[i]])[0], float(label)))
                        moved[v] += 1
        fit.passed.append(tuple(moved))
        if not any(moved):
            break
    return fit.model()


COLUMNS = ("text", "lang", "source", "n_chars")


TARGETS = ("quality", "toxic")


def _features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for i in range(0, batch.num_rows, _CHUNK):
            part = batch.slice(i, _CHUNK)
            rows = list(zip(*(part.column(c).to_pylist() for c in COLUMNS), strict=True))
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array([pack(content_features(r[0])) for r in rows], pa.binary()), pa.array([pack(page_features(*r)) for r in rows], pa.binary())], names=["doc_id", "content", "page"])


def features_of(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(doc_id, content, page, quality, toxic) of every row, stored; the targets are means of the labels, null without one."""
    mean = labels.groupBy(F.col(id_col).alias("label_id")).agg(*[F.avg(t).cast("double").alias(t) for t in TARGETS]).filter(" OR ".join(f"{t} IS NOT NULL" for t in TARGETS))
    rows = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), *COLUMNS).mapInArrow(_features, "doc_id bigint, content binary, page binary")
    return stash(join_small(rows, stash(mean, "labels"), F.col("doc_id") == F.col("label_id"), "left").drop("label_id"), "features")


def _labelled(features: DataFrame, sample_rows: int) -> tuple[list, dict[tuple, float]]:
    """The labelled rows that are fitted, and the share taken of each class; a class keeps a twelfth of the bound if it has that many."""
    kind = [F.when(F.col(t).isNotNull(), (F.col(t) >= 0.5).cast("int")).otherwise(-1) for t in TARGETS]
    known = features.filter(" OR ".join(f"{t} IS NOT NULL" for t in TARGETS))
    counts = {(r[0], r[1]): r[2] for r in known.groupBy(*kind).count().collect()}
    share = min(1.0, sample_rows / max(1, sum(counts.values())))
    shares = {k: max(share, min(1.0, sample_rows / 12 / n)) for k, n in counts.items()}
    limit = F.lit(0)
    for (a, b), x in shares.items():
        limit = F.when((kind[0] == a) & (kind[1] == b), int(1_000_000 * x)).otherwise(limit)
    got = known.filter(F.pmod(F.xxhash64(F.lit("co"), F.col("doc_id")), F.lit(1_000_000)) < limit).collect()
    return sorted(got, key=lambda r: (r.doc_id, r.content)), shares


def _tie(ids: np.ndarray) -> np.ndarray:
    """32 bits of an id's hash, which order the rows that a view is equally sure of."""
    x = ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return (x >> np.uint64(32)).astype(np.int64)


def _sure_rows(part: pa.RecordBatch, views: dict, taken: dict, sure: float) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """(group, rows, level of confidence, tie) of the unlabelled rows that a view is sure of; a group is a target, a view and a label."""
    ids = part.column("doc_id").fill_null(-(2**63)).to_numpy(zero_copy_only=False)
    x = [unpack(part.column(c).to_pylist()) for c in ("content", "page")]
    tie, least = _tie(ids), _logit(sure)
    for t, target in enumerate(TARGETS):
        if target not in views:
            continue
        free = ~part.column(target).is_valid().to_numpy(zero_copy_only=False) & ~np.isin(ids, taken[target])
        for v, (w, b) in enumerate(views[target]):
            margin = x[v].margin(w) + b
            for label in (0, 1):
                z = margin if label else -margin
                rows = np.flatnonzero(free & (z >= least))
                yield t * 4 + v * 2 + label, rows, np.minimum(z[rows] * 64, _LEVELS - 1).astype(np.int64), tie[rows]


def best_offers(features: DataFrame, fits: dict[str, Fitting], taken: dict[str, np.ndarray], share: float, sure: float) -> dict[int, list]:
    """By group, the unlabelled rows of the whole corpus that are surest, as many as may be handed over.

    Confidence is counted in levels of 1/64 of the log-odds and found by a first pass; a second one brings the rows above
    the level that fills the number, and as many of that level as are missing, by the hash of their id.
    """
    spark = features.sparkSession
    sent = spark.sparkContext.broadcast(({t: f.views for t, f in fits.items()}, taken))
    most = {t * 4 + v * 2 + label: fits[target].most(label, share) for t, target in enumerate(TARGETS) if target in fits for v in (0, 1) for label in (0, 1)}

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = np.zeros((8, _LEVELS), np.int64)
        for batch in batches:
            for i in range(0, batch.num_rows, _CHUNK):
                for g, _, level, _ in _sure_rows(batch.slice(i, _CHUNK), *sent.value, sure):
                    n[g] += np.bincount(level, minlength=_LEVELS)
        g, level = np.nonzero(n)
        yield pa.RecordBatch.from_arrays([pa.array(g.astype(np.int32)), pa.array(level.astype(np.int32)), pa.array(n[g, level])], names=["g", "level", "n"])

    at = np.zeros((8, _LEVELS), np.int64)
    for r in features.mapInArrow(count, "g int, level int, n bigint").groupBy("g", "level").agg(F.sum("n").alias("n")).collect():
        at[r.g, r.level] = r.n
    cuts = {}
    for g, k in most.items():
        above = np.cumsum(at[g][::-1])[::-1]  # rows of this level or higher
        level = int(np.flatnonzero(above >= k).max(initial=0))
        need = k - (above[level] - at[g][level])
        cuts[g] = (level, int(2**32 * min(1.0, (need + 6 * need**0.5 + 20) / max(1, at[g][level]))))

    def choose(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, _CHUNK):
                part = batch.slice(i, _CHUNK)
                for g, rows, level, tie in _sure_rows(part, *sent.value, sure):
                    keep = (level > cuts[g][0]) | ((level == cuts[g][0]) & (tie < cuts[g][1]))
                    got = part.take(pa.array(rows[keep]))
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(got.num_rows, g, np.int32)), pa.array(level[keep]), pa.array(tie[keep]), *(got.column(c) for c in ("doc_id", "content", "page"))], names=["g", "level", "tie", "doc_id", "content", "page"])

    offers: dict[int, list] = {g: [] for g in most}
    for r in features.mapInArrow(choose, "g int, level bigint, tie bigint, doc_id bigint, content binary, page binary").dropDuplicates(["g", "doc_id"]).collect():
        offers[r.g].append(r)
    return {g: sorted(rows, key=lambda r: (-r.level, r.tie, r.content))[: most[g]] for g, rows in offers.items()}


def train_on(features: DataFrame, *, sample_rows: int = 24_000, rounds: int = 3, share: float = 0.1, sure: float = 0.95) -> dict[str, CoTrained]:
    """A model for each target, from the labelled rows and, by rounds, the whole unlabelled corpus."""
    got, shares = _labelled(features, sample_rows)
    views = [Packed([bytes(r[v]) for r in got]) for v in ("content", "page")]
    y = {t: np.array([np.nan if r[t] is None else float(r[t] >= 0.5) for r in got]) for t in TARGETS}
    weight = np.array([min(shares.values()) / shares[tuple(-1 if r[c] is None else int(r[c] >= 0.5) for c in TARGETS)] for r in got])
    del got
    fits = {t: Fitting(*views, y[t], weight) for t in TARGETS}
    active, taken = {t: f for t, f in fits.items() if f.open}, {t: np.zeros(0, np.int64) for t in TARGETS}
    for f in active.values():
        f.refit()
    for _ in range(rounds):
        if not active:
            break
        offers = best_offers(features, active, taken, share, sure)
        for t, f in list(active.items()):
            used, moved = set(), [0, 0]
            for v, label in ((0, 1), (0, 0), (1, 1), (1, 0)):
                for r in offers[TARGETS.index(t) * 4 + v * 2 + label]:
                    if r.doc_id not in used:
                        used.add(r.doc_id)
                        f.handed[1 - v].append((bytes(r["page" if v == 0 else "content"]), float(label)))
                        moved[v] += 1
            f.passed.append(tuple(moved))
            taken[t] = np.concatenate([taken[t], np.array([-(2**63) if i is None else i for i in used], np.int64)])
            if any(moved):
                f.refit()
            else:
                del active[t]
    return {t: f.model() for t, f in fits.items()}


def train(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", **how) -> dict[str, CoTrained]:
    return train_on(features_of(docs, labels, id_col), **how)


def _verdicts(ids: pa.Array, content: Rows, page: Rows, models: dict[str, CoTrained]) -> pa.RecordBatch:
    q, t = (np.round(models[k].scores(content, page), 6) for k in TARGETS)
    good, bad = (v >= models[k].threshold for v, k in zip((q, t), TARGETS, strict=True))
    return pa.RecordBatch.from_arrays([ids, *map(pa.array, (q, t, good, bad, good & ~bad))], names=["doc_id", *TARGETS, "is_good", "is_toxic", "keep"])


VERDICTS = "doc_id bigint, quality double, toxic double, is_good boolean, is_toxic boolean, keep boolean"


def classify_documents(docs: DataFrame, labels: DataFrame, **how) -> DataFrame:
    """Train on the documents and score them all, reading every text once; columns as of ``score_documents``."""
    features = features_of(docs, labels)
    sent = docs.sparkSession.sparkContext.broadcast(train_on(features, **how))
    give_back()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, _CHUNK):
                part = batch.slice(i, _CHUNK)
                yield _verdicts(part.column("doc_id"), *(unpack(part.column(c).to_pylist()) for c in ("content", "page")), sent.value)

    return features.select("doc_id", "content", "page").mapInArrow(run, VERDICTS)


def score_documents(docs: DataFrame, models: dict[str, CoTrained], *, id_col: str = "doc_id") -> DataFrame:
    """(doc_id, quality, toxic, is_good, is_toxic, keep): calibrated probabilities, each against its own threshold."""
    sent = docs.sparkSession.sparkContext.broadcast(models)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = list(zip(*(batch.column(c).to_pylist() for c in COLUMNS), strict=True))
            content, page = Rows.of([content_features(r[0]) for r in rows]), Rows.of([page_features(*r) for r in rows])
            yield _verdicts(batch.column("doc_id"), content, page, sent.value)

    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), *COLUMNS).mapInArrow(run, VERDICTS)
