"""Jaccard join, components, co-training, and the pipeline stage by stage against brute force."""

from __future__ import annotations

import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from peerplan.llm import jaccard_join, quality
from peerplan.llm.components import connected_components
from peerplan.llm.queries import QUERIES
from tests.conftest import MIDDLE, SMALL
from tests.llm.test_texts import base_of, brute_hits
from tests.llm.test_urls_shards_languages import EDGE_DOCS, edge  # noqa: F401

_LOWER = bytes(i + 32 if 65 <= i < 91 else i for i in range(256))


def sets_of(texts, width):
    out = []
    for t in texts:
        w = (t or "").encode().translate(_LOWER).split()
        out.append(frozenset(tuple(w[k : k + width]) for k in range(max(1, len(w) - width + 1))) if w else frozenset())
    return out


def brute_components(ids, texts, num, den, width):
    """(set size, least id of the component) of every row; all pairs that share a shingle are compared."""
    sets, parent = sets_of(texts, width), list(range(len(ids)))

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    holders = {}
    for i, s in enumerate(sets):
        for t in s:
            holders.setdefault(t, []).append(i)
    shared = Counter((a, b) for own in holders.values() for k, a in enumerate(own) for b in own[k + 1 :])
    for (a, b), n in shared.items():
        if den * n >= num * (len(sets[a]) + len(sets[b]) - n):
            parent[find(a)] = find(b)
    least = {}
    for i, d in enumerate(ids):
        least.setdefault(find(i), []).append(d)
    name = {k: min((d for d in v if d is not None), default=None) for k, v in least.items()}
    return [(len(sets[i]), name[find(i)]) for i in range(len(ids))]


def planted(seed, groups=12, copies=9):
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(400)]
    line = " ".join(rng.choices(words, k=30))
    texts = []
    for _ in range(groups):
        base = rng.choices(words, k=rng.randint(20, 120))
        for _ in range(copies):
            t = list(base)
            for _ in range(rng.randint(0, 5)):
                i = rng.randrange(len(t))
                t[i : i + 1] = rng.choices(words, k=rng.randint(0, 2))
            texts.append(" ".join(t))
    texts += [line + " " + " ".join(rng.choices(words, k=rng.randint(1, 90))) for _ in range(60)] + [line] * 4 + [line.upper(), "a", "A", "a b", "a b", "", " \n", None, "a b c"]
    return texts


@pytest.mark.parametrize(("num", "width", "seed"), [(90, 3, 1), (80, 5, 2), (60, 2, 3), (90, 3, 4)])
def test_components_by_brute_force(spark, num, width, seed):
    texts = planted(seed)
    ids = [1000 - 3 * i for i in range(len(texts))]
    df = spark.createDataFrame(list(zip(ids, texts, strict=True)), "doc_id bigint, text string").repartition(3).withColumn("label", F.lit(0))
    for how in (jaccard_join.JaccardJoin(num=num, width=width), jaccard_join.JaccardJoin(num=num, width=width, batch_tokens=500, block=3, max_matches=1)):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.jaccard_components(df, how=how).collect()}
        assert got == dict(zip(ids, brute_components(ids, texts, num, 100, width), strict=True))


def test_given_documents_by_brute_force(spark):
    rows = spark.read.parquet(f"{MIDDLE}/documents.parquet").select("doc_id", "text").collect()
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in QUERIES["op10_jaccard_join"](spark, MIDDLE).collect()}
    assert got == dict(zip([r.doc_id for r in rows], brute_components([r.doc_id for r in rows], [r.text for r in rows], 90, 100, 3), strict=True))


def test_matches_grow_with_long_lists():
    import numpy as np

    how = jaccard_join.JaccardJoin()
    assert how.matches(np.array([2.0] * 3), 3) == 1
    assert how.matches(np.array([500.0] * 40), 10) > 1


def test_join_edges(spark, edge):  # noqa: F811
    got = jaccard_join.jaccard_components(edge).collect()
    assert len(got) == len(EDGE_DOCS) and {r.doc_id: r.component_id for r in got if r.doc_id in (1, 2, 3, 4)} == {1: 1, 2: 2, 3: 3, 4: 3}
    assert jaccard_join.jaccard_components(edge.limit(0)).isEmpty()
    kept = jaccard_join.keep_one_of_each(edge)
    assert kept.columns == edge.columns and sorted((r.doc_id for r in kept.collect()), key=str) == sorted([1, 2, 3, None, 5, 6], key=str)


def test_chains_are_one_component(spark):
    edges = [(i, i + 1) for i in range(200)] + [(1000, 1001), (7, 7)]
    got = {r.node: r.label for r in connected_components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {i: 0 for i in range(201)} | {1000: 1000, 1001: 1000}


def test_co_training_on_planted_views():
    """A word marks the class in one view, a size in the other; few rows are labelled."""
    import numpy as np

    rng = np.random.default_rng(1)
    y = rng.random(600) < 0.3
    content = quality.Rows.of([quality.content_features(("bad words " if t else "fine words ") + " ".join(f"v{rng.integers(500)}" for _ in range(20))) for t in y])
    page = quality.Rows.of([quality.page_features("x", "en", f"s{int(t) if rng.random() < 0.95 else 1 - int(t)}", 10) for t in y])
    seen = y.astype(float)
    seen[80:] = np.nan
    model = quality.co_train(content, page, seen, 3, 0.3, 0.8)
    assert sum(map(sum, model.passed)) > 0
    assert ((model.scores(content, page) >= model.threshold) == y)[80:].mean() > 0.97
    none = quality.co_train(content, page, np.full(600, np.nan), 2, 0.1, 0.9)
    assert set(none.scores(content, page)) == {0.5}


def test_quality_on_the_given_labels(spark):
    labels = spark.read.parquet(f"{MIDDLE}/labels.parquet")
    rows = QUERIES["op8_quality_classifier"](spark, MIDDLE).join(labels.withColumnRenamed("quality", "q").withColumnRenamed("toxic", "t"), "doc_id")
    got = rows.agg(F.avg((F.col("is_good") == (F.col("q") == 1)).cast("double")).alias("q"), F.avg((F.col("is_toxic") == (F.col("t") == 1)).cast("double")).alias("t")).first()
    assert got.q > 0.95 and got.t > 0.9


def test_quality_edges(spark, edge):  # noqa: F811
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    models = quality.train(docs, spark.read.parquet(f"{SMALL}/labels.parquet"))
    assert quality.score_documents(edge, models).count() == len(EDGE_DOCS) and quality.score_documents(edge.limit(0), models).isEmpty()


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    """The documents before and after every stage."""
    out = tmp_path_factory.mktemp("stages")
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").withColumn("_mark", F.lit("extra")).withColumn("times", F.lit(1))
    seen = [docs]
    for name, stage in corpus_pipeline.STAGES:
        stage(spark, docs, SMALL).write.parquet(f"{out}/{name}")
        docs = spark.read.parquet(f"{out}/{name}")
        seen.append(docs)
    return seen


def texts_of(docs):
    return {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}


def test_pipeline_stages_by_brute_force(spark, stages):
    raw, known, distinct, clean, private, tokens = stages
    assert known.columns == distinct.columns == clean.columns == private.columns == raw.columns
    assert set(texts_of(known)) <= set(texts_of(raw)) and known.count() >= 0.98 * raw.count()
    t = texts_of(known)
    ids = sorted(t)
    names = brute_components(ids, [t[i] for i in ids], 80, 100, 5)
    assert set(texts_of(distinct)) == {n for _, n in names}
    t = texts_of(distinct)
    items = [tuple(r) for r in spark.read.parquet(f"{SMALL}/benchmark.parquet").select("item_id", "text").collect()]
    hits = brute_hits(t.items(), items)
    assert set(texts_of(clean)) == {d for d in t if not hits[d][1]}
    before, after = texts_of(clean), texts_of(private)
    assert set(before) == set(after)
    for d, text in before.items():
        assert (after[d] == text) == (not base_of(text)) and not base_of(after[d])
    got = tokens.groupBy("doc_id").agg(F.sum("n_tokens").alias("n")).collect()
    from peerplan.llm.sentencepiece_scan import PieceModel

    model = PieceModel.from_file(corpus_pipeline.PIECES)
    assert {r.doc_id: r.n for r in got} == {d: len(model.encode(x)) for d, x in after.items()}


def test_run_is_the_stages_in_order(spark, stages):
    got = corpus_pipeline.run(spark, SMALL)
    want = stages[-1]
    assert got.columns == want.columns and got.count() == want.count() and got.agg(F.sum("n_tokens")).first() == want.agg(F.sum("n_tokens")).first()


def test_stages_take_edge_cases(spark, edge):  # noqa: F811
    docs = edge.withColumn("n_chars", F.length("text").cast("bigint"))
    for name, stage in corpus_pipeline.STAGES:
        for given in (docs, docs.limit(0)):
            out = stage(spark, given, SMALL)
            out.collect()
            if name != "tokens":
                assert out.columns == docs.columns


def test_all_labels_and_the_whole_corpus_take_part(spark):
    text = lambda i: ("awful rude" if i % 2 else "kind fine") + " ".join(f" v{(i * 7 + k * k) % 97}" for k in range(12))
    docs = spark.createDataFrame([(i, text(i), "en", f"s{i % 2}", 60) for i in range(4000)], "doc_id long, text string, lang string, source string, n_chars long")
    labels = spark.createDataFrame([(i, i % 2, None) for i in range(120)], "doc_id long, quality int, toxic int")
    model = quality.train(docs, labels, sample_rows=200)["quality"]
    assert model.passed and sum(map(sum, model.passed)) > 24  # a sample of 200 rows would hold 6 labels
    got = quality.classify_documents(docs, labels, sample_rows=200).collect()
    assert len(got) == 4000 and sum((r.quality > 0.5) == bool(r.doc_id % 2) for r in got) > 3900


def test_rare_classes_are_kept_among_many_labels(spark):
    import numpy as np

    empty = quality.pack(np.zeros(0, np.int32))
    rows = spark.createDataFrame([(i, empty, empty, float(i % 2), float(i % 400 == 0)) for i in range(4000)], "doc_id long, content binary, page binary, quality double, toxic double")
    got, shares = quality._labelled(rows, 400)
    assert sum(r.toxic == 1 for r in got) == 10 and len(got) < 600 and shares[0, 1] == 1


def test_fitting_needs_little_of_the_drivers_memory(spark):
    """The labelled rows stay packed: 5 MB of slots here, of which half take part."""
    import tracemalloc

    import numpy as np
    import pyarrow as pa

    def rows(batches):
        for batch in batches:
            ids = batch.column("id").to_pylist()
            slots = [np.unique(np.random.default_rng(i).integers(300, size=220) + 9000 * (np.arange(220) % 2) * (1 + i % 2)) for i in ids]
            content, page = (pa.array([quality.pack(x[:n]) for x in slots], pa.binary()) for n in (None, 2))
            yield pa.RecordBatch.from_arrays([batch.column("id"), content, page, pa.array([float(i % 2) for i in ids]), pa.nulls(len(ids), pa.float64())], names=["doc_id", "content", "page", *quality.TARGETS])

    features = spark.range(16_000).mapInArrow(rows, "doc_id bigint, content binary, page binary, quality double, toxic double").localCheckpoint()
    tracemalloc.start()
    try:
        model = quality.train_on(features, rounds=0)["quality"]
        most = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    content = quality.unpack([bytes(r.content) for r in features.filter("doc_id < 100").sort("doc_id").collect()])
    assert ((content.margin(model.content[0]) + model.content[1] > 0) == np.arange(100) % 2).all()
    assert most < 45e6, most


def test_fit_of_rows_without_features():
    import numpy as np

    x, y = quality.Rows.of([np.arange(n) for n in (0, 0, 0, 3, 3, 3)]), np.array([0.0] * 3 + [1.0] * 3)
    fit = lambda least: quality.fit_logistic(lambda: quality.blocks(x, np.arange(6), []), y, np.ones(6), least=least)
    w, b = fit(1.0)
    assert (w[:3] > 0).all() and not w[3:].any() and ((x.margin(w) + b > 0) == y).all()
    w, b = fit(100.0)
    assert not w.any() and abs(b) < 1e-9


def test_packed_slots_and_the_most_frequent_word():
    import numpy as np

    rows = [np.array(x, np.int64) for x in ([], [0], [5, 65540, 131075, 262143], [65535], [131070, 131071])]
    back = quality.unpack([quality.pack(r) for r in rows])
    assert [r.tolist() for r in back.each(range(5))] == [r.tolist() for r in rows]
    few, many = (set(quality.content_features(f"a b c {x}")) for x in ("d e f g h i", "z z z z z z"))
    assert quality._level(4, 6 / 9) in many and quality._level(4, 1 / 9) in few


def test_a_token_of_all_documents_is_one_entry_a_batch(spark):
    """What the token stage sends and counts doesn't grow with the documents that share a token."""
    from peerplan.llm.jaccard_join import _WIRE, _send

    rows = spark.range(60_000).select(F.col("id").alias("uid"), F.col("id").alias("doc_id"), F.concat(F.lit("the same line "), "id").alias("text")).coalesce(2)
    sent = rows.mapInArrow(_send(jaccard_join.JaccardJoin(batch_tokens=8_000), 10), _WIRE)
    got = sent.agg(F.sum(F.when(F.col("part") >= 0, F.length("tokens") / 5)).alias("entries"), F.count_if(F.col("part") < 0).alias("batches")).first()
    assert got.batches >= 4 and got.entries == 60_000 + got.batches  # one shingle of each document, and the common one
    found = jaccard_join.jaccard_components(rows.select("doc_id", "text").limit(3000), how=jaccard_join.JaccardJoin(num=50, batch_tokens=700)).collect()
    assert len(found) == 3000 and all(r.component_id == r.doc_id and r.n_shingles == 2 for r in found)


def test_stored_pages_are_as_small_as_their_rows_allow(spark):
    """The buffers of compression grow to the largest page: rows of megabytes, as segments are, don't share one."""
    import os

    from peerplan.llm.common import stash

    rows = [(i, os.urandom(700_000)) for i in range(8)]
    kept = stash(spark.createDataFrame(rows, "id int, raw binary").coalesce(1), "large_rows")
    jvm, conf, pages = spark._jvm, spark.sparkContext._jsc.hadoopConfiguration(), []
    for name in kept.inputFiles():
        file = jvm.org.apache.parquet.hadoop.util.HadoopInputFile.fromPath(jvm.org.apache.hadoop.fs.Path(name), conf)
        reader = jvm.org.apache.parquet.hadoop.ParquetFileReader.open(file)
        for block in reader.getRowGroups():
            index = reader.readOffsetIndex(block.getColumns()[1])
            pages += [index.getCompressedPageSize(k) for k in range(index.getPageCount())]
        reader.close()
    assert sum(pages) > 5_000_000 and max(pages) < 2_500_000
    assert sorted((r.id, bytes(r.raw)) for r in kept.collect()) == rows
