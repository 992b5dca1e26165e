"""SentencePiece encoding and decoding by a max-plus parallel scan.

A text's segmentation is the best path through the lattice of its pieces. A giant text is cut into chunks
anywhere. What a chunk needs to know of its left is how far the last piece hangs over into it: a *boundary state*, fewer than
the longest piece has characters. Each chunk yields the matrix of best scores from every state at its start to every
state at its end; matrices combine by the max-plus product, which is associative, so a scan (within blocks of
chunks, over the blocks, and into the blocks again) gives every chunk the true scores at its start. From
them each chunk runs and backtraces on its own, for every state at its end; a last look along the chunks' small
state tables picks the one. The pieces are those of the uncut text, ties included. Texts that aren't giant are a single
chunk, for which the library's own Viterbi search is used.

The model file given holds pieces in merge order, which has no lattice; its pieces get log-probabilities by
Zipf's law of their rank, in eighths, so that sums are exact in any order and precision. The vocabulary, ids, byte fallback and
white-space marks are the file's; the segmentation is that of a unigram model, not of merging.

Decoding maps ids to bytes; byte pieces give back what the vocabulary lacks, the white-space mark itself included, so
decoding the encoding gives the text.

Defined cases: null and empty texts have no tokens and decode to the empty text; texts of any length and script are
encoded whole; repeated rows are encoded each; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from peerplan.llm.common import stash

MARK = "▁"
NEVER = -(1 << 50)  # the score of a state that cannot be reached; sums of two stay far from overflow


@dataclass
class PieceModel:
    """The library's model file with unigram scores in its pieces' places; sent to the executors as bytes."""

    proto: bytes

    @classmethod
    def from_file(cls, path: str) -> PieceModel:
        from sentencepiece import sentencepiece_model_pb2 as pb

        with open(path, "rb") as f:
            model = pb.ModelProto.FromString(f.read())
        model.trainer_spec.model_type = pb.TrainerSpec.UNIGRAM
        for rank, piece in enumerate(model.pieces):
            if piece.type == pb.ModelProto.SentencePiece.NORMAL:
                piece.score = -round(8 * float(np.log(rank + 10))) / 8
        return cls(model.SerializeToString())

    def __getstate__(self) -> dict:
        return {"proto": self.proto}

    @cached_property
    def library(self):
        import sentencepiece

        return sentencepiece.SentencePieceProcessor(model_proto=self.proto)

    @cached_property
    def _tables(self) -> tuple[dict[str, tuple[int, int] | None], list[bytes], list[int], int, int]:
        """Pieces and all their beginnings; bytes of each id; ids of the bytes; score of an unknown character; longest piece."""
        sp = self.library
        pieces: dict[str, tuple[int, int] | None] = {}
        out, byte_ids, longest, least = [], [0] * 256, 1, 0
        for i in range(sp.get_piece_size()):
            p = sp.id_to_piece(i)
            if sp.is_byte(i):
                byte_ids[int(p[3:5], 16)] = i
                out.append(bytes([int(p[3:5], 16)]))
            elif sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i):
                out.append(b"")
            else:
                out.append(p.replace(MARK, " ").encode())
                score = round(sp.get_score(i) * 8)
                longest, least = max(longest, len(p)), min(least, score)
                pieces[p] = (score, i)
                for k in range(1, len(p)):
                    pieces.setdefault(p[:k], None)
        return pieces, out, byte_ids, least - 80, longest

    @property
    def states(self) -> int:
        return self._tables[4]

    # A path's next piece starts at a place; a boundary state is that place less the boundary's.

    def edges(self, text: str, size: int) -> list[list[tuple[int, int, int]]]:
        """For every start below ``size``: (end, score, id) of its pieces, shortest first; id -1 is an unknown character."""
        pieces, _, _, unknown, longest = self._tables
        n, found = len(text), []
        for p in range(size):
            own, single = [], False
            for e in range(p + 1, min(p + longest, n) + 1):
                sub = text[p:e]
                if sub not in pieces:
                    break
                hit = pieces[sub]
                if hit:
                    own.append((e, *hit))
                    single |= e == p + 1
            if not single:
                own.append((p + 1, unknown, -1))
            found.append(own)
        return found

    def matrix(self, text: str, size: int) -> np.ndarray:
        """Best scores from each state at the start to each at the end of the chunk; ``text`` holds what pieces may hang over into.

        Paths from different states soon share all their nodes: from there on they differ by a constant, and one is run.
        """
        s, edges = self.states, self.edges(text, size)

        def run(start: int, base: list[int] | None) -> tuple[list[int], int | None]:
            best, shift, steady = [NEVER] * (size + s), None, 0
            best[start] = 0
            for p in range(start, size):
                here = best[p]
                if base is not None:
                    d = here - base[p]
                    steady, shift = (steady + 1, d) if d == shift else (1, d)
                    if steady > s and here > NEVER // 2:
                        return best, shift
                if here > NEVER // 2:
                    for e, score, _ in edges[p]:
                        if here + score > best[e]:
                            best[e] = here + score
            return best, None

        first, _ = run(0, None)
        out = np.full((s, s), NEVER, np.int64)
        out[0] = first[size:]
        for i in range(1, s):
            if i >= size:
                out[i, i - size] = 0
                continue
            best, shift = run(i, first)
            out[i] = [v + shift if v > NEVER // 2 else NEVER for v in first[size:]] if shift is not None else best[size:]
        return out

    def backtrace(self, text: str, size: int, start: np.ndarray) -> tuple[list[int], list[list[int]]]:
        """For each state at the end: the state at the start that its best path comes from (-1: none), and its ids."""
        s, edges = self.states, self.edges(text, size)
        best, back = [NEVER] * (size + s), [None] * (size + s)
        best[: len(start)] = [int(x) for x in start][: size + s]
        for p in range(size):
            here = best[p]
            if here > NEVER // 2:
                for e, score, i in edges[p]:
                    if here + score > best[e]:
                        best[e], back[e] = here + score, (p, i)
        _, _, byte_ids, _, _ = self._tables
        entries, ids = [], []
        for e in range(size, size + s):
            if best[e] <= NEVER // 2:
                entries.append(-1)
                ids.append([])
                continue
            path = []
            while back[e] is not None:
                p, i = back[e]
                path.append([i] if i >= 0 else [byte_ids[b] for b in text[p].encode("utf-8", "surrogatepass")])
                e = p
            entries.append(e)
            ids.append([x for part in reversed(path) for x in part])
        return entries, ids

    def escaped(self, text: str) -> tuple[str, str]:
        """The text as the lattice sees it, and the stand-in for white-space marks that the text holds itself."""
        stand_in = ""
        if MARK in text:
            stand_in = next(c for c in map(chr, range(0xF0000, 0xFFFFE)) if c not in text)
            text = text.replace(MARK, stand_in)
        return text, stand_in

    def restored(self, ids: list[int], stand_in: str) -> list[int]:
        """Byte ids of the stand-in become those of the mark."""
        if not stand_in:
            return ids
        byte_ids = self._tables[2]
        old, new = ([byte_ids[b] for b in c.encode()] for c in (stand_in, MARK))
        out, i = [], 0
        while i < len(ids):
            if ids[i : i + len(old)] == old:
                out += new
                i += len(old)
            else:
                out.append(ids[i])
                i += 1
        return out

    def encode(self, text: str | None) -> list[int]:
        """One text in one piece, by the library's search over the same lattice."""
        if not text:
            return []
        plain, stand_in = self.escaped(text)
        return self.restored(self.library.encode(plain), stand_in)

    def decode(self, ids, first: bool = True) -> str:
        """The text of some ids; the first chunk of a text begins with a white-space mark that isn't the text's."""
        table = self._tables[1]
        raw = b"".join([table[i] for i in ids])
        return (raw[1:] if first and raw else raw).decode("utf-8", "surrogatepass")


def max_plus(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The max-plus product of two matrices, or of a vector and a matrix."""
    return np.maximum((a[..., :, None] + b[None] if a.ndim == 2 else a[:, None] + b).max(-2), NEVER)


@dataclass(frozen=True)
class Scan:
    giant: int = 65_536  # characters; longer texts are cut
    chunk: int = 16_384
    block: int = 256  # chunks


def _slices(batches: Iterator[pa.RecordBatch], rows: int = 128) -> Iterator[pa.RecordBatch]:
    """Few rows at a time: tokens of a whole batch, as Python objects, are many times its text."""
    for batch in batches:
        for i in range(0, len(batch), rows):
            yield batch.slice(i, rows)


def encode_documents(docs: DataFrame, model: PieceModel, *, id_col: str = "doc_id", text_col: str = "text", how: Scan = Scan()) -> DataFrame:
    """(row, doc_id, chunk, chunks, text, ids): one row for each text, or for each chunk of a giant one.

    ``row`` numbers the rows of ``docs``; ``text`` is what the row's ids stand for, so a text's rows in order make it up.
    """
    rows = docs.select(F.monotonically_increasing_id().alias("row"), F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        for part in _slices(batches):
            ids = pa.array([np.array(m.encode(t.as_py()), np.int32) for t in part.column("text")], pa.list_(pa.int32()))
            one = lambda v, n=len(part): pa.array([v] * n, pa.int32())
            yield pa.RecordBatch.from_arrays([part.column("row"), part.column("doc_id"), one(0), one(1), part.column("text"), ids], names=["row", "doc_id", "chunk", "chunks", "text", "ids"])

    kind = dict(rows.dtypes)["doc_id"]
    short = rows.filter(F.length("text") <= how.giant).mapInArrow(whole, f"row bigint, doc_id {kind}, chunk int, chunks int, text string, ids array<int>")
    return short.unionByName(_giants(rows.filter(F.length("text") > how.giant), sent, how))


def _giants(rows: DataFrame, sent, how: Scan) -> DataFrame:
    s = sent.value.states

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        for batch in batches:
            for row, doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                plain, stand_in = m.escaped(text.as_py())
                plain = MARK + plain.replace(" ", MARK)
                n = -(-len(plain) // how.chunk)
                for lo in range(0, n, 64):
                    ks = range(lo, min(n, lo + 64))
                    own = [plain[k * how.chunk : (k + 1) * how.chunk] for k in ks]
                    over = [plain[(k + 1) * how.chunk : (k + 1) * how.chunk + s - 1] for k in ks]
                    cols = ([row] * len(ks), [doc_id] * len(ks), list(ks), [n] * len(ks), own, over, [stand_in] * len(ks))
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), batch.column(1).type, pa.int32(), pa.int32(), pa.string(), pa.string(), pa.string()), strict=True)], names=["row", "doc_id", "chunk", "chunks", "own", "over", "stand_in"])

    kind = dict(rows.dtypes)["doc_id"]
    pieces = stash(rows.mapInArrow(cut, f"row bigint, doc_id {kind}, chunk int, chunks int, own string, over string, stand_in string"), "chunks")
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    spread = lambda d: d.repartition(parts, F.xxhash64("row", "chunk"))

    def matrix(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        for part in _slices(batches, 8):
            got = [m.matrix(a + b, len(a)).tobytes() for a, b in zip(part.column("own").to_pylist(), part.column("over").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([part.column("row"), part.column("chunk"), part.column("block"), pa.array(got, pa.binary())], names=["row", "chunk", "block", "m"])

    block = (F.col("chunk") / how.block).cast("int").alias("block")
    matrices = stash(spread(pieces).select("row", "chunk", block, "own", "over").mapInArrow(matrix, "row bigint, chunk int, block int, m binary"), "matrices")
    read = lambda x: np.frombuffer(x, np.int64).reshape(s, s)

    def product(pdf):
        total = None
        for x in pdf.sort_values("chunk").m:
            total = read(x) if total is None else max_plus(total, read(x))
        return pdf.head(1)[["row", "block"]].assign(m=[total.tobytes()])

    def starts(pdf):  # a text holds at most 2 GiB, so its blocks are a few hundred
        at, out = np.array([0] + [NEVER] * (s - 1), np.int64), []
        pdf = pdf.sort_values("block")
        for x in pdf.m:
            out.append(at.tobytes())
            at = max_plus(at, read(x))
        return pdf[["row", "block"]].assign(start=out)

    def inner(pdf):
        pdf = pdf.sort_values("chunk")
        at, out = np.frombuffer(pdf.start.iloc[0], np.int64), []
        for x in pdf.m:
            out.append(at.tobytes())
            at = max_plus(at, read(x))
        return pdf[["row", "chunk"]].assign(start=out)

    of_blocks = matrices.groupBy("row", "block").applyInPandas(product, "row bigint, block int, m binary").groupBy("row").applyInPandas(starts, "row bigint, block int, start binary")
    at_start = matrices.join(of_blocks, ["row", "block"]).groupBy("row", "block").applyInPandas(inner, "row bigint, chunk int, start binary")

    def paths(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        for part in _slices(batches, 4):
            entries, heads, tails = [], [], []
            for own, over, start in zip(part.column("own").to_pylist(), part.column("over").to_pylist(), part.column("start").to_pylist(), strict=True):
                e, ids = m.backtrace(own + over, len(own), np.frombuffer(start, np.int64))
                # The paths to all states at the end soon run together: what they share is kept once.
                reached = [np.array(i, np.int32) for i, x in zip(ids, e, strict=True) if x >= 0]
                n = min(map(len, reached))
                apart = np.flatnonzero(np.any([r[:n] != reached[0][:n] for r in reached], axis=0))
                n = int(apart[0]) if len(apart) else n
                entries.append(e)
                heads.append(reached[0][:n])
                tails.append([i[n:] for i in ids])
            cols = [pa.array(entries, pa.list_(pa.int32())), pa.array(heads, pa.list_(pa.int32())), pa.array(tails, pa.list_(pa.list_(pa.int32())))]
            yield pa.RecordBatch.from_arrays([*(part.column(c) for c in kept), *cols], names=[*kept, "entries", "head", "tails"])

    kept = ("row", "doc_id", "chunk", "chunks", "own", "over", "stand_in")
    inputs = spread(pieces.join(at_start, ["row", "chunk"])).select(*kept, "start")
    traced = stash(inputs.mapInArrow(paths, f"row bigint, doc_id {kind}, chunk int, chunks int, own string, over string, stand_in string, entries array<int>, head array<int>, tails array<array<int>>"), "paths")

    def choose(pdf):  # some bytes for each chunk; a text holds at most 2 GiB
        pdf = pdf.sort_values("chunk", ascending=False)
        state, out = 0, []
        for entries in pdf.entries:
            out.append(state)
            state = int(entries[state])
        return pdf[["row", "chunk"]].assign(state=out)

    ends = traced.select("row", "chunk", "entries").groupBy("row").applyInPandas(choose, "row bigint, chunk int, state int")
    # A chunk's ids stand for its characters from the end of the piece that hung over into it to the end of its last.
    entry = F.get("entries", F.col("state"))
    text = F.substr(F.concat("own", "over"), entry + 1, F.length("own") + F.col("state") - entry)
    text = F.translate(text, MARK, " ")
    text = F.when(F.col("stand_in") == "", text).otherwise(F.replace(text, F.col("stand_in"), F.lit(MARK)))
    text = F.when(F.col("chunk") == 0, F.substr(text, F.lit(2))).otherwise(text)
    chosen = traced.join(ends, ["row", "chunk"]).select("row", "doc_id", "chunk", "chunks", text.alias("text"), "stand_in", F.concat("head", F.get("tails", F.col("state"))).alias("ids"))

    @F.pandas_udf("array<int>")
    def restored(ids, stand_in):
        import pandas as pd

        m = sent.value
        return pd.Series([m.restored(i.tolist(), c) for i, c in zip(ids, stand_in, strict=True)])

    ids = F.col("ids")
    if not traced.filter("stand_in <> ''").isEmpty():
        ids = F.when(F.col("stand_in") == "", ids).otherwise(restored("ids", "stand_in"))
    return chosen.select("row", "doc_id", "chunk", "chunks", "text", ids.alias("ids"))


def decode_documents(encoded: DataFrame, model: PieceModel) -> DataFrame:
    """``encoded`` with the text that each row's ids stand for, as ``decoded``."""
    sent = encoded.sparkSession.sparkContext.broadcast(model)

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        for part in _slices(batches):
            text = [m.decode(i.as_py() or (), k == 0) for i, k in zip(part.column("ids"), part.column("chunk").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*part.columns, pa.array(text, pa.string())], names=[*part.schema.names, "decoded"])

    return encoded.mapInArrow(decode, ", ".join(f"`{c}` {t}" for c, t in encoded.dtypes) + ", decoded string")


def round_trips(encoded: DataFrame, model: PieceModel) -> DataFrame:
    """(row, doc_id, n_chars, n_tokens, n_chunks, token_sum, round_trip) of every text; each row is decoded where it lies."""
    add = lambda a, x: a + x
    own = decode_documents(encoded, model).select("row", "doc_id", "chunks", F.length("text").alias("n"), F.size("ids").alias("t"), F.aggregate("ids", F.lit(0).cast("bigint"), add).alias("s"), (F.col("text") == F.col("decoded")).alias("same"))
    return own.groupBy("row", "doc_id").agg(
        F.sum("n").alias("n_chars"), F.sum("t").alias("n_tokens"), F.max("chunks").alias("n_chunks"), F.sum("s").alias("token_sum"), (F.bool_and("same") & (F.count("*") == F.max("chunks"))).alias("round_trip")
    )
