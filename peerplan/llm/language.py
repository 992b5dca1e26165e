"""Language identification by error-correcting output codes.

Every language gets a codeword of bits; a binary classifier over hashed character n-grams predicts each bit. A text's
language is the one whose codeword is nearest when each bit's disagreement is weighted by a loss of its margin; the
distance to the runner-up is the confidence, and a small one flags the text as ambiguous.

The classifiers are fitted on a bounded sample of labelled rows (``sample_rows``, a parameter); prediction reads every
whole text. Texts become n-gram counts where they lie; only the sample's counts reach the driver.

Defined cases: a null text, or one without a letter, is ``und`` with score 0; rows without a label are never learned
from; repeated rows are predicted each; with one language every text is of it; without labelled rows all are ``und``;
an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from peerplan.llm.common import give_back

UNKNOWN = "und"


def codewords(n: int, seed: int = 7) -> np.ndarray:
    """n rows of ±1: all ways to split the languages in two where they are few, else random ones chosen far apart."""
    if n <= 1:
        return np.ones((n, 1), np.int8)
    if n <= 5:
        cols = [[1 if i == 0 or not (m >> (i - 1)) & 1 else -1 for i in range(n)] for m in range(1, 2 ** (n - 1))]
        return np.array(cols, np.int8).T
    rng, bits, best, least = np.random.default_rng(seed), int(np.ceil(10 * np.log2(n))), None, -1
    for _ in range(50):
        c = rng.choice([-1, 1], (n, bits)).astype(np.int8)
        apart = min((c[i] != c[j]).sum() for i in range(n) for j in range(i))
        split = np.abs(c.sum(0)).max() < n
        if apart > least and split:
            best, least = c, apart
    return best


def ngram_counts(text: str, size: int) -> np.ndarray:
    """Counts of hashed 1-, 2- and 3-grams of the lower-cased letters and spaces."""
    cp = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint32)
    out = np.bincount((cp * np.uint32(2654435761) >> np.uint32(7)) % np.uint32(size), minlength=size)
    h = cp * np.uint32(0x9E3779B1)
    for n in (1, 2):
        if len(cp) > n:
            h = (h[:-1] ^ (h[:-1] >> np.uint32(15))) * np.uint32(0x85EBCA6B) + cp[n:] * np.uint32(0xC2B2AE35)
            out += np.bincount((h >> np.uint32(9)) % np.uint32(size), minlength=size)
    return out


def _unit(counts: np.ndarray, rows: int = 256) -> np.ndarray:
    """Roots of the counts, every row of length one; worked out in blocks, since the fitting's rows lie on the driver."""
    x = counts.astype(np.float32)
    for lo in range(0, len(x), rows):
        part = x[lo : lo + rows]
        np.sqrt(part, out=part)
        part /= np.maximum(np.linalg.norm(part, axis=-1, keepdims=True), 1e-9)
    return x


@dataclass
class LanguageModel:
    languages: list[str]
    codes: np.ndarray
    weights: np.ndarray  # (size, bits)
    bias: np.ndarray
    trust: np.ndarray  # a bit counts by how well its classifier does on rows kept out of its fitting
    scale: float

    @property
    def size(self) -> int:
        return self.weights.shape[0]

    def losses(self, counts: np.ndarray) -> np.ndarray:
        """Loss-weighted distance of each row to each codeword: log(1+exp(-code*margin)), weighted by trust."""
        margin = (_unit(counts) @ self.weights + self.bias) * self.scale
        each = np.logaddexp(0, -margin[:, None, :] * self.codes[None])
        return (each * self.trust).sum(-1) / self.trust.sum()

    def predict(self, texts: pa.Array, near: float) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Language, score and doubt of each text; one text is unpacked at a time."""
        names, score, doubt = [UNKNOWN] * len(texts), np.zeros(len(texts)), np.zeros(len(texts), bool)
        for lo in range(0, len(texts), 64):
            part, counts = [], []
            for i in range(lo, min(len(texts), lo + 64)):
                t = texts[i].as_py()
                if t and self.languages and any(map(str.isalpha, t)):
                    part.append(i)
                    counts.append(ngram_counts(t, self.size))
            if not part:
                continue
            loss = self.losses(np.stack(counts))
            p = np.exp(-loss * self.codes.shape[1])
            p /= p.sum(1, keepdims=True)
            top = np.sort(p, 1)
            for k, i in enumerate(part):
                names[i], score[i] = self.languages[int(loss[k].argmin())], float(p[k].max())
                doubt[i] = p.shape[1] > 1 and top[k, -1] - top[k, -2] < near
        return names, score, doubt


def fit(counts: np.ndarray, labels: list[str], epochs: int = 30, rate: float = 1.0, seed: int = 3) -> LanguageModel:
    """Logistic classifiers for all bits at once, by Adagrad; a fifth of the rows is kept out to weigh the bits."""
    languages = sorted(set(labels))
    codes = codewords(len(languages))
    y = codes[[languages.index(x) for x in labels]].astype(np.float32) if labels else np.zeros((0, 1), np.float32)
    size, bits = counts.shape[1], codes.shape[1] if languages else 1
    w, b, g2, gb2 = (np.zeros(s, np.float32) for s in ((size, bits), bits, (size, bits), bits))
    rng, n = np.random.default_rng(seed), len(labels)
    held = rng.random(n) < 0.2 if n >= 50 else np.zeros(n, bool)
    x, train = _unit(counts), np.flatnonzero(~held)
    for _ in range(epochs if n else 0):
        for part in np.array_split(rng.permutation(train), max(1, len(train) // 128)):
            z = x[part] @ w + b
            g = -y[part] / (1 + np.exp(np.clip(y[part] * z, -30, 30))) / len(part)
            gw, gb = x[part].T @ g + 1e-6 * w, g.sum(0)
            g2 += gw * gw
            gb2 += gb * gb
            w -= rate * gw / np.sqrt(g2 + 1e-8)
            b -= rate * gb / np.sqrt(gb2 + 1e-8)
    test = np.flatnonzero(held) if held.any() else train
    right = ((x[test] @ w + b) * y[test] > 0).mean(0) if len(test) else np.ones(bits)
    right = np.clip(right, 0.01, 0.99)
    return LanguageModel(languages, codes if languages else np.zeros((0, 1)), w, b, np.maximum(np.log(right / (1 - right)), 0.01), 1.0)


def sample_counts(rows: DataFrame, sample_rows: int, size: int) -> tuple[np.ndarray, list[str]]:
    """N-gram counts and labels of about ``sample_rows`` of the labelled rows (text, lang, key), chosen by the key's hash."""
    n = rows.count()
    share = min(1.0, sample_rows / max(1, n))

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at, val = [], []
            for t in batch.column(0):
                c = ngram_counts(t.as_py() or "", size)
                nz = np.flatnonzero(c)
                at.append(nz.astype("<i4").tobytes())
                val.append(c[nz].astype("<i4").tobytes())
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.array(at, pa.binary()), pa.array(val, pa.binary())], names=["lang", "at", "val"])

    chosen = rows.filter(F.abs(F.xxhash64(F.lit("sample"), "key") % 1_000_000) < int(share * 1_000_000)).select("text", "lang", "key")
    got = chosen.mapInArrow(counted, "lang string, at binary, val binary").collect()
    got.sort(key=lambda r: (r.lang, r.at, r.val))
    counts = np.zeros((len(got), size), np.uint16)
    for i, r in enumerate(got):
        counts[i, np.frombuffer(r.at, "<i4")] = np.minimum(np.frombuffer(r.val, "<i4"), 65535)
    return counts, [r.lang for r in got]


def train_language_model(docs: DataFrame, trained_on: Column, *, text_col: str = "text", lang_col: str = "lang", key_col: str = "doc_id", sample_rows: int = 4000, size: int = 4096) -> LanguageModel:
    """Fit on a sample of the rows where ``trained_on`` holds and text and label are given."""
    rows = docs.filter(trained_on & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(text_col).alias("text"), F.col(lang_col).alias("lang"), F.col(key_col).alias("key"))
    model = fit(*sample_counts(rows, sample_rows, size))
    give_back()
    return model


def predict_languages(docs: DataFrame, model: LanguageModel, text_col: str, near: float = 0.2) -> DataFrame:
    """``docs`` with lang_pred, score and ambiguous appended, computed from the text alone; columns of these names are replaced."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    @F.arrow_udf("struct<lang_pred:string,score:double,ambiguous:boolean>")
    def predict(texts: pa.Array) -> pa.Array:
        names, score, doubt = sent.value.predict(texts, near)
        return pa.StructArray.from_arrays([pa.array(names, pa.string()), pa.array(np.round(score, 6)), pa.array(doubt)], names=["lang_pred", "score", "ambiguous"])

    # One generator, so that the model runs once per row however many fields are read.
    tag = "_" * (1 + max(map(len, docs.columns)))
    kept = [c for c in docs.columns if c not in ("lang_pred", "score", "ambiguous")]
    return docs.withColumn(tag, predict(F.col(text_col))).select(*kept, *[F.col(tag)[c].alias(c) for c in ("lang_pred", "score", "ambiguous")])


def keep_known(docs: DataFrame, model: LanguageModel, text_col: str, least: float = 0.5) -> DataFrame:
    """The rows of ``docs`` whose text is in a learned language, with a score of at least ``least``."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    @F.arrow_udf("boolean")
    def known(texts: pa.Array) -> pa.Array:
        names, score, _ = sent.value.predict(texts, 0.0)
        return pa.array([n != UNKNOWN and s >= least for n, s in zip(names, score, strict=True)], pa.bool_())

    return docs.filter(known(F.col(text_col)))
