"""URL filter, sharding, language identification, fingerprints: brute force and edge cases."""

from __future__ import annotations

import random
import tracemalloc

import numpy as np
import pytest
from pyspark.sql import functions as F

from peerplan.llm import fingerprint, language, sharding, url_filter
from peerplan.llm.oracles import SQL
from peerplan.llm.queries import QUERIES, URL_RULES, held_out
from tests.conftest import MIDDLE, canonical, connect

EDGE_DOCS = [(1, None, None, None), (2, "", "en", "a"), (3, "x", None, None), (4, "x", "en", "b"), (4, "x", "en", "b"), (None, "y z", "en", None), (5, "wort " * 30_000, "de", "c"), (6, "123 456 !!", "en", None)]
EDGE_SCHEMA = "doc_id bigint, text string, lang string, source string"


@pytest.fixture(scope="module")
def edge(spark):
    """Nulls, empty and long texts, repeated rows, and extra columns named like inner ones."""
    return spark.createDataFrame(EDGE_DOCS, EDGE_SCHEMA).withColumns({c: F.lit(1) for c in ("size", "shard", "row", "uid", "key", "part", "order", "tokens", "n_chars")})


@pytest.mark.parametrize("name", sorted(SQL))
def test_sql_says_the_same(spark, name):
    got = QUERIES[name](spark, MIDDLE)
    want = connect(MIDDLE).sql(SQL[name])
    assert canonical([tuple(r) for r in got.collect()], got.columns) == canonical(want.fetchall(), want.columns)


def test_urls_by_brute_force(spark):
    rng = random.Random(1)
    hosts = ["com", "EXAMPLE.com", "a.example.com", "badexample.com", "x.net", "example.net", "b.example.net", "q.org", "org", "com.de", ""]
    urls = [f"{rng.choice(['http', 'https'])}://{rng.choice(hosts)}{rng.choice(['', '/', '/en/', '/en/7', '/en/73?x', '/de/', '/de/8#a', '/de/9', '/es/1', '?q=/en/'])}" for _ in range(400)]
    urls += [None, "", "no scheme", "://", "http://com/en/://x", "a\nb://com/en/"]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id int, url string").withColumn("host", F.lit("clash"))
    rules = url_filter.parse_rules(URL_RULES)

    def want(u):
        if u is None or "://" not in u:
            return "", "", None, "allow"
        rest = u.split("://", 1)[1]
        end = min([rest.find(c) for c in "/?#" if c in rest] or [len(rest)])
        host = "".join(c.lower() if c.isascii() else c for c in rest[:end])
        path = rest[end:]
        path = path[: min([path.find(c) for c in "?#" if c in path] or [len(path)])]
        fit = [r for r in rules if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
        best = max(fit, key=lambda r: len(r.key), default=None)
        return host, path, best and best.key, best.verdict if best else "allow"

    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.judge_urls(df, rules, id_col="page_id", url_col="url").collect()}
    assert got == {i: want(u) for i, u in enumerate(urls)}


def test_cascades_are_exact_on_their_universe(spark):
    keys = spark.range(3000).select(F.concat(F.lit("k"), "id").alias("key"))
    hashed = keys.select("key", url_filter.key_hashes(F.col("key")).alias("h")).select("key", "h.a", "h.b")
    listed = hashed.filter(F.xxhash64("key") % 5 == 0)
    cascade = url_filter.build_cascade(hashed, listed, 3000)
    rows, inside = hashed.collect(), {r.key for r in listed.collect()}
    assert len(cascade.levels) > 1
    a, b = np.array([r.a for r in rows]), np.array([r.b for r in rows])
    assert [bool(x) for x in cascade.holds(a, b)] == [r.key in inside for r in rows]


def test_no_rules_and_no_pages(spark):
    df = spark.createDataFrame([(1, "http://a.com/")], "page_id int, url string")
    assert [tuple(r)[3:5] for r in url_filter.judge_urls(df, [], id_col="page_id", url_col="url").collect()] == [(None, "allow")]
    assert url_filter.judge_urls(df.limit(0), url_filter.parse_rules(URL_RULES), id_col="page_id", url_col="url").isEmpty()


def check_shards(rows, shards):
    by = {}
    for r in rows:
        by.setdefault(r.shard, []).append(r)
    assert set(by) <= set(range(shards))
    for own in by.values():
        assert sorted(r.slot for r in own) == list(range(len(own)))
    return {s: sum(r["size"] for r in own) for s, own in by.items()}


def test_shards_are_even_with_a_hot_group(spark):
    df = spark.range(3000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, F.lit("same text " * 20)).otherwise(F.concat(F.lit("t"), "id", F.repeat(F.lit("y"), (F.col("id") % 37).cast("int")))).alias("text"))
    rows = sharding.shard_documents(df, 8, tolerance=0.01).collect()
    sizes = check_shards(rows, 8)
    assert len(rows) == 3000 and len(sizes) == 8
    assert max(sizes.values()) - min(sizes.values()) <= 0.02 * sum(sizes.values()) / 8 + 2 * 208


def test_shards_of_edge_cases(spark, edge):
    rows = sharding.shard_documents(edge, 24).collect()
    assert len(rows) == len(EDGE_DOCS) and sum(check_shards(rows, 24).values()) == 8 * len(EDGE_DOCS) + 0 + 0 + 1 + 1 + 1 + 3 + 150_000 + 10
    assert sharding.shard_documents(edge.limit(0), 24).isEmpty()
    one = sharding.shard_documents(edge.filter("doc_id = 1"), 24).collect()
    assert [(r["size"], r.text_crc32, r.slot) for r in one] == [(8, 0, 0)]


def test_shards_dont_depend_on_partitioning(spark):
    df = spark.read.parquet(f"{MIDDLE}/documents.parquet").select("doc_id", "text")
    a, b = (sorted(map(tuple, sharding.shard_documents(d, 24).collect())) for d in (df.coalesce(1), df.repartition(7)))
    assert a == b


def test_codewords_differ():
    for n in (2, 3, 4, 5, 9, 40):
        c = language.codewords(n)
        apart = min((c[i] != c[j]).sum() for i in range(n) for j in range(i))
        assert apart >= max(1, c.shape[1] // 4) and c.shape[0] == n


def test_unit_rows_need_little_memory_beside_themselves():
    counts = np.random.default_rng(1).integers(0, 9, (2000, 512)).astype(np.uint16)
    counts[7] = 0
    tracemalloc.start()
    got = language._unit(counts)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    x = np.sqrt(counts.astype(np.float32))
    assert (got == x / np.maximum(np.linalg.norm(x, axis=-1, keepdims=True), 1e-9)).all()
    assert peak < 1.5 * got.nbytes


def test_languages_on_held_out_rows(spark):
    docs = spark.read.parquet(f"{MIDDLE}/documents.parquet")
    got = QUERIES["op9_language_id"](spark, MIDDLE).join(docs.select("doc_id", "lang"), "doc_id").filter("held_out")
    right = got.agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("double"))).first()[0]
    assert right > 0.98


def test_language_edges(spark, edge):
    docs = spark.read.parquet(f"{MIDDLE}/documents.parquet")
    model = language.train_language_model(docs, ~held_out(F.col("doc_id")), sample_rows=300)
    rows = language.predict_languages(edge, model, "text").collect()
    assert len(rows) == len(EDGE_DOCS) and all(0 <= r.score <= 1 for r in rows)
    assert {r.doc_id: r.lang_pred for r in rows if r.doc_id in (1, 2, 6)} == {1: "und", 2: "und", 6: "und"}
    kept = language.keep_known(edge, model, "text")
    assert kept.columns == edge.columns and not {1, 2, 6} & {r.doc_id for r in kept.collect()}
    empty = language.train_language_model(docs, F.lit(False))
    assert {r.lang_pred for r in language.predict_languages(edge, empty, "text").collect()} == {"und"}
    assert language.predict_languages(edge.limit(0), model, "text").isEmpty()


def brute_walk(text):
    """The walk step by step from the table of single characters."""
    one, _ = fingerprint._tables()
    w, j, out = fingerprint.Walk(text), 0, []
    for c, p in zip(w.classes, w.points, strict=True):
        k = int(one[c, j % fingerprint.PERIOD])
        out += [p] * k
        j += k
    return np.array(out, np.uint32)


@pytest.mark.parametrize("text", ["a", "ab", "hello world", "äöü漢字🙂" * 9, "x" * 1000])
def test_walks_by_brute_force(text):
    w, want = fingerprint.Walk(text), brute_walk(text)
    assert w.length == len(want)
    got = w.characters(np.arange(w.length))
    assert (got == (fingerprint._mix(want) >> np.uint64(17)).astype(np.uint8)).all()
    half = text[: len(text) // 2] + "Q" * (len(text) - len(text) // 2)
    assert fingerprint.Walk(half, w, len(text) // 2).steps == fingerprint.Walk(half).steps


def test_likeness_follows_edits():
    rng = random.Random(3)
    text = "".join(rng.choice("abcdefgh ij") for _ in range(3000))
    fp = fingerprint.Walk(text).fingerprint()
    near = []
    for k in (0, 3, 30, 300):  # after an edit a walk takes a random time to come into step again: means of ten texts
        each = []
        for _ in range(10):
            t = list(text)
            for _ in range(k):
                i = rng.randrange(len(t))
                t[i : i + rng.randint(0, 1)] = [rng.choice("abcdefgh ij")] * rng.randint(0, 2)
            each.append(fingerprint.likeness(fp, fingerprint.Walk("".join(t)).fingerprint()))
        near.append(float(np.mean(each)))
    assert near[0] == 1 and near == sorted(near, reverse=True) and near[1] > 0.8 > near[3]
    other = fingerprint.Walk("".join(rng.choice("klmnopq rst") for _ in range(3000))).fingerprint()
    assert fingerprint.likeness(fp, other) < 0.1 and fingerprint.likeness("", "") == 1 and fingerprint.likeness("", fp) == 0


def test_successors_by_brute_force(spark, edge):
    import hashlib

    rows = {r.doc_id: r for r in QUERIES["op7_fingerprints"](spark, MIDDLE).collect()}
    texts = dict(spark.read.parquet(f"{MIDDLE}/documents.parquet").select("doc_id", "text").collect())
    ids = sorted(texts)
    for i, d in enumerate(ids):
        t, after = texts[d], texts[ids[(i + 1) % len(ids)]]
        k = len(t) // 4
        edited = t[: len(t) - k] + after[:k]
        assert rows[d].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest() and rows[d].n_chars == len(t)
        assert rows[d].edited_fingerprint == fingerprint.Walk(edited).fingerprint()
    assert np.mean([r.near_edited for r in rows.values()]) > 0.6 > 0.2 > np.mean([r.near_next for r in rows.values()])
    got = fingerprint.fingerprint_with_edits(edge)
    assert got.count() == len(EDGE_DOCS) and fingerprint.fingerprint_with_edits(edge.limit(0)).isEmpty()
    lone = fingerprint.fingerprint_with_edits(edge.filter("doc_id = 5")).collect()
    assert len(lone) == 1 and lone[0].near_next == 1.0


def test_near_pairs_of_fingerprints(spark):
    rng = random.Random(5)
    base = ["".join(rng.choice("abcdefghij klm") for _ in range(800)) for _ in range(30)]
    texts = base + [b[:400] + "?" + b[401:] for b in base[:10]] + [base[0]] * 5
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    prints = fingerprint.fingerprints(df)
    rows = fingerprint.near_groups(prints, 0.8).collect()
    labels = {r.doc_id: r.near_group for r in rows}
    assert {r.doc_id: r["size"] for r in rows if r.doc_id in (0, 1, 29, 44)} == {0: 7, 1: 2, 29: 1, 44: 7}
    for i in range(10):
        assert labels[30 + i] == labels[i]
    assert all(labels[40 + i] == labels[0] for i in range(5)) and len({labels[i] for i in range(30)}) == 30


def test_groups_of_edited_texts_by_brute_force(spark):
    """Insertions, deletions and longer tails: the groups of all pairs that are alike enough, of which bands must find nearly all links."""
    rng = random.Random(11)
    words = ["".join(rng.choice("abcdefghijklm") for _ in range(rng.randint(2, 8))) for _ in range(300)]
    texts = []
    for n in (4, 12, 40, 150, 600):
        for _ in range(8):
            base = rng.choices(words, k=n)
            texts.append(" ".join(base))
            for _ in range(6):
                t = list(base)
                for _ in range(rng.randint(1, max(1, n // 40))):
                    i = rng.randrange(len(t))
                    t[i : i + rng.randint(0, 1)] = rng.choices(words, k=rng.randint(0, 1))
                texts.append(" ".join(t + rng.choices(words, k=rng.randint(0, n // 12))))
    prints = [fingerprint.Walk(t).fingerprint() for t in texts]
    links = {(i, j) for i in range(len(texts)) for j in range(i) if fingerprint.likeness(prints[i], prints[j]) >= 0.8}
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = {r.doc_id: r.near_group for r in fingerprint.near_groups(fingerprint.fingerprints(df), 0.8).collect()}
    assert len(links) > 150 and sum(got[i] == got[j] for i, j in links) >= 0.95 * len(links)
    parent = list(range(len(texts)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, j in links:
        parent[max(find(i), find(j))] = min(find(i), find(j))
    assert all(find(i) == find(got[i]) for i in range(len(texts)))  # nothing is linked that is not alike


def test_hot_ids_are_spread_over_ranges(spark):
    rows = [(None, f"text {i} of none") for i in range(300)] + [(7, f"text {i} of seven") for i in range(300)] + [(100 + i, f"text {i}") for i in range(300)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    parts = fingerprint.with_successor(df, "doc_id", "text", 9)
    sizes = [r["count"] for r in parts.filter("own").groupBy("part").count().collect()]
    assert sum(sizes) == 900 and max(sizes) < 200
    got = fingerprint.fingerprint_with_edits(df, ranges=9).collect()
    want = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0))
    assert len(got) == 900 and sorted(r.doc_id or -1 for r in got) == sorted(r[0] or -1 for r in want)
