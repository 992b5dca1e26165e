"""PII, SentencePiece, HTML, decontamination: brute force, round trips and edge cases."""

from __future__ import annotations

import random
import re

import numpy as np
import pytest
import regex
from pyspark.sql import functions as F

from peerplan.llm import decontaminate, pii, sentencepiece_scan, wrapper_induction
from peerplan.llm.queries import PIECES, QUERIES
from tests.conftest import MIDDLE, SMALL
from tests.llm.test_urls_shards_languages import EDGE_DOCS, edge  # noqa: F401

BASE = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn(d):
    return sum(x - 9 * (x > 9) for i, c in enumerate(reversed(d)) for x in [int(c) * (1 + i % 2)]) % 10 == 0


def base_of(text):
    out = []
    for i, (kind, pattern) in enumerate(BASE.items()):
        for m in re.finditer(pattern, text, re.A):
            d = re.sub("[^0-9]", "", m[0])
            if kind == "email" or kind == "ip" and all(int(x) <= 255 for x in m[0].split(".")) or kind == "card" and 14 <= len(d) <= 19 and luhn(d) or kind == "phone" and 10 <= len(d) <= 15:
                out.append((m.start(), i, m.end(), kind))
    return [(s, e, k) for s, _, e, k in sorted(out)]


HARD = [
    "a@b.c", "x@y a@@b.c.d e.f@g-h.i_j@k.l", "é@b.co ä.b@c.de.", "1.2.3.4.5.6.7.8 256.1.1.1 01.002.3.4", "4111 1111 1111 1111 and 4111-1111-1111-1112", "4111111111111111 4111111111111111 5", "1 2 3 4 5 6 7 8 9 0 1 2 3 4 5 6 7 8 9 0 1 2 3",
    "+1 (555) 555-1234. +49 30 123456 +1+22 333 4444 555", "+12345678901234567", "漢字 a@b.cd 漢字 +1 555 555 5555", "a.b@c.d@e.f", "%%@x.y--@z.w", "12 - 34", "x" * 3000 + "@" + "y" * 3000 + ".z", "",
]


def test_base_spans_by_brute_force(spark):
    texts = HARD + [r.text for r in spark.read.parquet(f"{SMALL}/documents.parquet").select("text").collect()]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id int, text string")
    got = {r.doc_id: [(s.start, s.end, s.kind) for s in r.base] for r in pii.find_personal_data(df).collect()}
    for i, t in enumerate(texts):
        assert got[i] == base_of(t), t[:100]


def test_contexts_find_unseen_identifiers(spark):
    """A cue learned from addresses and numbers in known forms finds one in a form that no base pattern knows."""
    known = [(i, f"word{i} more. Reach me: user{i}@mail.example.com today and so on") for i in range(20)]
    unseen = [(100, "Hello there. Reach me: 555-0199-77, thanks"), (101, "the price of it is 55501 99 77123 units")]
    common = [(200 + i, "the price of it is 1234567 in the end of it all") for i in range(30)]
    df = spark.createDataFrame(known + unseen + common, "doc_id int, text string")
    got = {r.doc_id: [(s.start, s.end, s.value) for s in r.added] for r in pii.find_personal_data(df).collect()}
    assert got[100] == [(23, 34, "555-0199-77")]
    assert all(not v for k, v in got.items() if k != 100)


MARKS = "\"'=:,;()[]{}<>"
UNIT = regex.compile(rf"\+[0-9][ ().0-9-]*[0-9]|[0-9]++(?:[ -][0-9]++)+(?![\p{{L}}\p{{N}}_@])|[^ \t\n\x0b\f\r{re.escape(MARKS)}]++|[{re.escape(MARKS)}]")


def bare_of(unit):
    return regex.sub(r"^[^\p{L}\p{N}+]+|[^\p{L}\p{N}]+$", "", unit)


def brute_bootstrap(texts, support=3, confidence=0.7, rounds=3, cue=0.01):
    """Added spans of every text, by dictionaries over all places of all texts."""
    places, seeds, behind_cue, evidence = {}, set(), {}, {}
    kinds = ((r"[A-Z0-9]+", "upper"), (r"[a-z0-9]+", "lower"), (r"[A-Za-z0-9]+", "both"))

    def patterns(left, right, value):
        out = {("left", *(u.lower() for u in left[-k:])) for k in (1, 2, 3) if len(left) >= k}
        out |= {("sides", left[-1].lower(), right.lower())} if left and right is not None else set()
        if re.fullmatch("[A-Za-z0-9]{8,}", value) and re.search("[0-9]|^[A-Z]{16}", value) and re.search("[A-Za-z]", value[:4]):
            out.add(("affix", value[:4], next(k for p, k in kinds if re.fullmatch(p, value)), len(value)))
        return out

    def last_of(p):
        return p[-1] if p[0] == "left" else p[1]

    own_texts = sorted(set(texts))
    likely = {n for n, t in enumerate(own_texts) if re.search(pii._LIKELY, t)}
    for n, t in enumerate(own_texts):
        units = list(UNIT.finditer(t))
        for i, m in enumerate(units):
            if regex.search(r"[\p{L}\p{N}]", m[0]):
                own = patterns([u[0] for u in units[max(0, i - 3) : i]], units[i + 1][0] if i + 1 < len(units) else None, bare_of(m[0]))
                places[n, i] = (bare_of(m[0]).lower(), own)
                if n in likely:
                    word = units[i - 1][0].lower() if i else None
                    behind_cue[word] = behind_cue.get(word, 0) + 1
        base = base_of(t)
        runs = [(m.start(), m.end()) for m in re.finditer(r"(?<![A-Za-z0-9])[A-Za-z0-9]{16,}", t) if len(re.sub("[^0-9]", "", m[0])) >= 2 and len(re.sub("[0-9]", "", m[0])) >= 3]
        for s, e in [(s, e) for s, e, _ in base] + [x for x in runs if not any(a < x[1] and x[0] < b for a, b, _ in base)]:
            left = [u[0] for u in UNIT.finditer(re.sub(rf"[^ \t\n\x0b\f\r{re.escape(MARKS)}]+$", "", t[:s]))]
            right = UNIT.search(re.sub(rf"^[^ \t\n\x0b\f\r{re.escape(MARKS)}]+", "", t[e:]))
            seeds.add(t[s:e].lower())
            evidence[n, "seed", s, e] = (t[s:e].lower(), patterns(left[-3:], right and right[0], t[s:e]))
    behind = {}
    for at, (_, own) in places.items():
        for p in own:
            behind.setdefault(p, []).append(at)
    counted, sure, at_seeds = set(), {}, dict(evidence)
    cue = max(cue, 3 * len(evidence) / sum(behind_cue.values()))
    for _ in range(rounds):
        votes, cued, known = {}, {}, {v for v, _ in evidence.values()}
        for at, (value, own) in evidence.items():
            for p in own:
                votes.setdefault(p, []).append(value)
            for word in {last_of(p) for p in own if p[0] != "affix"}:
                cued[word] = cued.get(word, 0) + 1
        fresh = {p for p, v in votes.items() if len(set(v)) >= support and (p[0] == "affix" or cued[last_of(p)] >= cue * behind_cue.get(last_of(p), 0))} - counted
        counted |= fresh
        bad = {p: sum(at[0] in likely and places[at][0] not in known for at in behind.get(p, ())) for p in fresh}
        kept = set(sure) | {p for p in fresh if len(votes[p]) >= confidence * (len(votes[p]) + bad[p] + 1)}
        if not kept - set(sure):
            break
        good = {places[at][0]: float(places[at][0] in seeds) for p in kept for at in behind.get(p, ())}
        for _ in range(rounds):
            sure = {p: sum(good[places[at][0]] for at in behind.get(p, ())) / (len(behind.get(p, ())) + 1) for p in kept}
            over = {}
            for p in kept:
                for v in {places[at][0] for at in behind.get(p, ())} if sure[p] >= confidence else ():
                    over.setdefault(v, []).append(1 - min(sure[p], 0.999999))
            good = {v: 1.0 if v in seeds else 1 - np.prod(over.get(v, [1.0])) for v in good}
        found = {v for v, g in good.items() if g >= confidence and v not in seeds}
        if not found:
            break
        evidence = at_seeds | {at: x for at, x in places.items() if x[0] in found}
    best = {p for p, c in sure.items() if c >= confidence}
    out = []
    for t in texts:
        base, found, units = base_of(t), [], list(UNIT.finditer(t))
        for i, m in enumerate(units):
            value = bare_of(m[0])
            start = m.start() + len(m[0]) - len(regex.sub(r"^[^\p{L}\p{N}+]+", "", m[0]))
            own = patterns([u[0] for u in units[max(0, i - 3) : i]], units[i + 1][0] if i + 1 < len(units) else None, value)
            if regex.search(r"[\p{L}\p{N}]", m[0]) and own & best and not any(s < start + len(value) and start < e for s, e, _ in base):
                found.append((start, start + len(value), value))
        out.append(found)
    return out


def test_added_spans_by_brute_force(spark):
    """The given documents, and texts in which found instances seed a further pattern."""
    texts = [r.text or "" for r in spark.read.parquet(f"{MIDDLE}/documents.parquet").select("text").collect()]
    texts += [f"start of {w} my login is: user{w}@mail.example.com and more" for w in "abcdefghijklrstuvw"] + [f"so my login is: k{w}{w}99x{w} it" for w in "mnopqx"]
    texts += [f"then {w} badge no; k{w}{w}99x{w} it" for w in "mnopqx"] + ["at last badge no; 77-51 done"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id int, text string")
    got = {r.doc_id: [(s.start, s.end, s.value) for s in r.added] for r in pii.find_personal_data(df).collect()}
    want = brute_bootstrap(texts)
    for i, x in enumerate(want):
        assert got[i] == x, (i, texts[i][:80])
    assert got[len(texts) - 1] == [(18, 23, "77-51")]
    tokens = [m for i, t in enumerate(texts) for m in re.finditer('token = "([0-9a-f]{40})"', t) if (m.start(1), m.end(1), m[1]) in got[i]]
    assert len(tokens) >= 12 and sum(map(len, want[:1000])) == len(tokens)  # nothing but secrets is added


def test_cues_are_counted_over_all_texts(spark, monkeypatch):
    """What stands behind a unit is counted in all texts, each once, also in those that can hold no seed."""
    some = "abcdefghijklmnopqrst"
    texts = [f"Note: call. Reach me: user{w}@mail.example.com" for w in some] + [f"ask for one{w}@mail.example.com" for w in some] + [f"write to any{w}@mail.example.com" for w in some]
    texts += ["Hello there. Reach me: 555-0199-77, thanks", "please write to 555-0200-88 then", "please ask for 555-0300-99 then"]
    texts += [f"{w} and " + "for all of it " * 1000 for w in "uvw"] + ["go to it " * 800] * 3
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id int, text string").repartition(3)
    got = {r.doc_id: [(s.start, s.end, s.value) for s in r.added] for r in pii.find_personal_data(df).collect()}
    # Seeds are rare among all units, if not among those beside them: the colon is a cue. So is "to", which copies alone would make common; "for" is common.
    assert {i: x for i, x in got.items() if x} == {60: [(23, 34, "555-0199-77")], 61: [(16, 27, "555-0200-88")]}
    monkeypatch.setattr(pii, "_LIKELY", "")
    assert [got[i] for i in range(len(texts))] == brute_bootstrap(texts)


def test_pii_edges_and_redaction(spark, edge):  # noqa: F811
    assert pii.find_personal_data(edge).count() == len(EDGE_DOCS) and pii.find_personal_data(edge.limit(0)).isEmpty()
    docs = spark.createDataFrame([(1, "mail a@b.cd or 1.2.3.4 ok", 25), (1, "mail a@b.cd or 1.2.3.4 ok", 25), (2, "clean 漢字", None), (None, None, 7), (4, "", 0)], "doc_id bigint, text string, n_chars bigint").withColumn("start", F.lit(1))
    got = pii.redact(docs)
    assert got.columns == docs.columns
    assert sorted(map(repr, (tuple(r)[:3] for r in got.collect()))) == sorted(map(repr, [(1, "mail <email> or <ip> ok", 23)] * 2 + [(2, "clean 漢字", None), (None, None, None), (4, "", 0)]))


def test_texts_are_parted_only_where_a_search_can_find(spark, monkeypatch):
    """Texts without any wanted cue, affix or instance are not parted into units, and an instance is sought in one round only."""
    some = "abcdefghijklrstuvw"
    texts = [f"start of {w} my login is: user{w}@mail.example.com and more" for w in some] + [f"so my login is: k{w}{w}99x{w} it" for w in "mnopqx"]
    texts += [f"then {w} badge no; k{w}{w}99x{w} it" for w in "mnopqx"] + ["at last badge no; 77-51 done"] + [f"{w} and nothing else but words" for w in some * 5]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id int, text string")
    read, sought, each, places = [], [], pii._each_unit, pii.places_of
    monkeypatch.setattr(pii, "_each_unit", lambda docs, c: (read.append(docs.count()), each(docs, c))[1])
    monkeypatch.setattr(pii, "places_of", lambda docs, c, found, n: (sought.append({r.instance for r in found.collect()}), places(docs, c, found, n))[1])
    got = {r.doc_id: [(s.start, s.end, s.value) for s in r.added] for r in pii.find_personal_data(df).collect()}
    assert [got[i] for i in range(len(texts))] == brute_bootstrap(texts) and got[30] == [(18, 23, "77-51")]
    assert read and max(read) <= 31 < len(texts)
    assert len(sought) >= 2 and sum(map(len, sought)) == len(set().union(*sought)) == 7


@pytest.mark.parametrize("more", [0, 100, 200])
def test_texts_that_can_hold_words(spark, more):
    texts = ["ΟΔΟΣ'Α", "οδος", "\u212aelvin", "İstanbul", "say:", "Say 5", "WORD77", "ABCDEFGHIJKLMNOPQRST", "no", "", None, "w99", "n99 w199"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id int, text string")
    words = ["οδος", "οδοσ'α", "kelvin", "i\u0307stanbul", ":"] + [f"w{i}" for i in range(more)] + [f"{'n' * i}x" for i in range(1, more - 99)]
    sought = spark.createDataFrame([(w,) for w in words], "word string")
    got = {r.doc_id for r in pii._holding(df, "text", sought).collect()}
    assert got == [{0, 1, 2, 3, 4}, {0, 1, 2, 3, 4, 5, 6, 7, 11, 12}, set(range(len(texts)))][more // 100]
    assert {r.doc_id for r in pii._holding(df, "text", sought.select(F.lit(None).cast("string"))).collect()} == {5, 6, 7, 11, 12}
    assert pii._holding(df, "text", sought.limit(0)).isEmpty()


@pytest.fixture(scope="module")
def model():
    return sentencepiece_scan.PieceModel.from_file(PIECES)


STRANGE = ["", None, " ", "   a  b ", "▁", "a▁b ▁ c", "\n\t\x00", "日本語テキスト", "🙂🙃" * 40, "x" * 500, "the quick brown fox " * 40]


def test_round_trips(model):
    for t in STRANGE:
        assert model.decode(model.encode(t)) == (t or "")


def test_matrices_are_associative(model):
    text = "▁" + "some words▁and▁others " * 12
    size = 30
    ms = [model.matrix(text[k : k + size + model.states - 1], min(size, len(text) - k)) for k in range(0, len(text), size)]
    left = ms[0]
    for m in ms[1:]:
        left = sentencepiece_scan.max_plus(left, m)
    right = ms[-1]
    for m in reversed(ms[:-1]):
        right = sentencepiece_scan.max_plus(m, right)
    whole = model.matrix(text, len(text))
    assert left[0, 0] == right[0, 0] == whole[0, 0] and (left[0] == right[0]).all()


def test_matrix_by_brute_force(model):
    text, size = "▁hello▁worlds▁and▁more", 14
    s, edges = model.states, model.edges(text, size)
    for start in range(s):
        best = np.full(size + s, sentencepiece_scan.NEVER)
        if start < size:
            best[start] = 0
            for p in range(start, size):
                for e, score, _ in edges[p]:
                    if best[p] > sentencepiece_scan.NEVER // 2:
                        best[e] = max(best[e], best[p] + score)
            assert (model.matrix(text, size)[start] == best[size:]).all()


def test_giants_are_encoded_like_whole_texts(spark, model):
    texts = [*STRANGE, "▁x ▁" * 300] + [r.text for r in spark.read.parquet(f"{SMALL}/documents.parquet").select("text").limit(40).collect()]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id int, text string").withColumn("chunk", F.lit("clash"))
    for how in (sentencepiece_scan.Scan(giant=100, chunk=37, block=3), sentencepiece_scan.Scan(giant=100, chunk=5, block=2)):
        encoded = sentencepiece_scan.encode_documents(df, model, how=how)
        by = {}
        for r in encoded.collect():
            by.setdefault(r.doc_id, []).append(r)
        for i, t in enumerate(texts):
            rows = sorted(by[i], key=lambda r: r.chunk)
            assert [x for r in rows for x in r.ids] == model.encode(t) and "".join(r.text for r in rows) == (t or "")
        if how.chunk > 30:
            trips = sentencepiece_scan.round_trips(encoded, model).collect()
            assert len(trips) == len(texts) and all(r.round_trip for r in trips)


def test_encoding_edges(spark, model, edge):  # noqa: F811
    assert sentencepiece_scan.encode_documents(edge, model).select("row", "doc_id").distinct().count() == len(EDGE_DOCS)
    assert sentencepiece_scan.encode_documents(edge.limit(0), model).isEmpty()


PAGE = """<!doctype html><html><head><title>T</title><style>p{{}}</style></head><body><header><a href=/>Site</a></header><div class="main-menu">m</div><div id=cookie-banner>c</div>
<div class="layout"><div class="box intro">Welcome to our site</div><div class="content"><h1>{h} &amp; more</h1><p>{p}<p>second\n  line<br>of {p}<ul><li>one {h}<li>two {h}</ul></div><div class="note">All rights reserved by us</div><section class="comments"><p>nice</p></section></div>
<form><label>q</label><input></form><script>if (1<2) "</p>"</script><!-- hidden <p> --></body></html>"""


def test_templates_are_learned_from_pages_of_one_host(spark):
    pages = [(i, f"http://a.com/{i}", PAGE.format(h=f"Head {i}", p=f"text number {i}")) for i in range(12)]
    pages += [(50, "http://b.com/x", PAGE.format(h="Lone", p="page")), (51, None, None), (52, "http://c.com/", ""), (53, "http://c.com/", "<p>a<b>b</i>c"), (53, "http://c.com/", "<p>a<b>b</i>c")]
    df = spark.createDataFrame(pages, "page_id bigint, url string, html string").withColumn("host", F.lit("clash"))
    for bound in (32 << 20, 0):  # templates sent to the pages, and met by host
        rows = wrapper_induction.extract_pages(df, broadcast_bytes=bound).collect()
        got = {r.id: r.text for r in rows}
        assert len(rows) == len(pages)
        for i in range(12):
            assert got[i] == f"Head {i} & more\n\ntext number {i}\n\nsecond line of text number {i}\n\none Head {i}\n\ntwo Head {i}"
        assert "Welcome to our site" in got[50] and got[51] == got[52] == "" and got[53] == "abc"
    assert wrapper_induction.extract_pages(df.limit(0)).isEmpty()


def test_copies_of_a_page_are_no_template(spark):
    df = spark.createDataFrame([(i, "http://a.com/", "<article><h1>Same</h1><p>page again</p></article>") for i in range(9)], "page_id bigint, url string, html string")
    assert {r.text for r in wrapper_induction.extract_pages(df).collect()} == {"Same\n\npage again"}


def test_roles_are_left_out():
    html = "<body><nav>n</nav><main><article><header><h1>H</h1></header><p>x&nbsp;y &lt;b&gt; &#233;</p><aside>a</aside><div class='share-buttons'>s</div><p hidden>h</p><div role=complementary>r</div><pre>a\n b</pre></article><article class=comment>c</article></main><footer>f</footer>"
    assert wrapper_induction.page_text(html) == ["H", "x y <b> é", "a b"]
    assert wrapper_induction.page_text("<td>a<td>b<p>c < d & e</table>") == ["a", "b", "c < d & e"]
    assert wrapper_induction.page_text("<div " + 'a="' * 2000) == [] and wrapper_induction.page_text("<" * 5000) == ["<" * 5000]


def test_names_inside_an_article_are_weak_evidence():
    html = "<article><h1>T</h1><h2 id='related-work'>Related</h2><p id='consent'>We agree.</p><section id='navigation'>Stars</section><p>Let <math><mi>x</mi></math> be. End.</p><div id=comments><p>me too</p></div></article>"
    assert wrapper_induction.page_text(html) == ["T", "Related", "We agree.", "Stars", "Let x be. End."]
    text = "the text of it " * 9
    assert wrapper_induction.page_text(f"<article><p>teaser</p></article><div id=content><p>{text}</div>") == ["teaser", text.strip()]


def test_nesting_and_breadth_have_no_end():
    assert wrapper_induction.page_text("<p>" + "<font>" * 5000 + "x") == ["x"]
    assert wrapper_induction.page_text("<div>" * 5000 + "x<div>y") == ["x", "y"]
    tree = lambda s: wrapper_induction.outline(wrapper_induction.parse("".join(f"<div><p>{i * s}</p>{'<b>x</b><div>y</div>' * (i % s)}</div>" for i in range(20_000)))).tree
    assert len(wrapper_induction.align(tree(2), tree(3))) > 60_000

def plain_matching(a, b):
    """Simple tree matching without any shortcut: the size of a largest mapping, and the pairs that it takes last to first."""

    def match(i, j):
        if a.tags[i] != b.tags[j]:
            return 0, []
        x, y = a.kids[i], b.kids[j]
        best = {(p, q): (0, []) for p in range(len(x) + 1) for q in range(len(y) + 1) if not p or not q}
        for p in range(1, len(x) + 1):
            for q in range(1, len(y) + 1):
                n, pairs = match(x[p - 1], y[q - 1])
                both = (best[p - 1, q - 1][0] + n, best[p - 1, q - 1][1] + pairs)
                best[p, q] = max(best[p - 1, q], best[p, q - 1], both, key=lambda v: v[0])
        n, pairs = best[len(x), len(y)]
        return n + 1, [(i, j), *pairs]

    return match(0, 0)


def random_html(rng, depth=0):
    return "".join(f"<{t}>{rng.choice(['', 'a', 'b c'])}{random_html(rng, depth + 1) if depth < 3 else ''}</{t}>" for t in rng.choices(["div", "p", "ul", "h2"], k=rng.randint(0, 3)))


def test_alignment_by_brute_force():
    rng = random.Random(5)
    tree = lambda h: wrapper_induction.outline(wrapper_induction.parse(h)).tree
    for _ in range(150):
        a, b = tree(random_html(rng)), tree(random_html(rng))
        pairs = wrapper_induction.align(a, b)
        assert len(pairs) == plain_matching(a, b)[0] and len(wrapper_induction.align(a, b, cells=0)) <= len(pairs)
        for got in (pairs, wrapper_induction.align(a, b, cells=0)):
            assert all(a.tags[i] == b.tags[j] for i, j in got) and len({i for i, _ in got}) == len({j for _, j in got}) == len(got)
            assert [j for _, j in sorted(got)] == sorted(j for _, j in got)
            assert all((a.parent[i], b.parent[j]) in set(got) for i, j in got if i)
        assert tree("<p>x").loaded(a.dumped()).shape == a.shape


def test_wrappers_alone_give_the_articles_of_the_given_pages(spark):
    """Role lists switched off: what the wrapper of each host leaves, by a plain aligner over the whole table, and the articles."""
    rows = spark.read.parquet(f"{MIDDLE}/pages.parquet").collect()
    df = spark.createDataFrame([(r.page_id, r.url, r.html) for r in rows], "page_id bigint, url string, html string")
    by_host, want = {}, {}
    for r in sorted(rows, key=lambda r: r.page_id):
        by_host.setdefault(re.sub(r"(?s)^.*?://([^/?#]*).*", r"\1", r.url).lower(), []).append((r.page_id, wrapper_induction.outline(wrapper_induction.parse(r.html or ""))))
    for pages in by_host.values():
        reference, counts, others = pages[0][1].tree, {}, [p for _, p in pages if p.tree.dumped() != pages[0][1].tree.dumped()]
        for p in others:
            for i, j in plain_matching(p.tree, reference)[1]:
                c = counts.setdefault(j, [0, 0, 0, 0])
                c[:] = c[0] + 1, c[1] + (p.tree.mark[i] == reference.mark[j]), c[2] + p.tree.chars[i], c[3] + p.tree.links[i]
        template, margin = map(set, wrapper_induction.learn(reference, counts, len(others), 0.9)) if len(others) >= 5 else (set(), set())
        for page_id, p in pages:
            gone = set()
            for i, j in plain_matching(p.tree, reference)[1]:
                if j in margin and 2 * p.tree.chars[i] <= p.tree.chars[0]:
                    gone |= set(range(i, i + p.tree.size[i]))
                elif j in template and p.tree.mark[i] == reference.mark[j]:
                    gone.add(i)
            want[page_id] = "\n\n".join([r[1] for r in p.runs if r[0] not in gone] or [r[1] for r in p.runs])
    got = {r.id: r.text for r in wrapper_induction.extract_pages(df, roles=False).collect()}
    assert got == want
    articles = {r.page_id: "\n\n".join(wrapper_induction.page_text("<article>" + re.search("(?s)<article>(.*?)(</article>|$)", r.html)[1])) for r in rows}
    known = {i for pages in by_host.values() if len(pages) > 5 for i, _ in pages}
    assert len(known) > 100 and sum(got[i] == articles[i] for i in known) >= 0.98 * len(known)
    assert {r.page_id: r.text for r in QUERIES["op5_html_extraction"](spark, MIDDLE).collect()} == articles


def brute_hits(docs, items, window=10):
    windows = {}
    for i, t in items:
        w = decontaminate.words_of(t)
        for k in range(max(1, len(w) - window + 1)) if w else ():
            windows.setdefault(tuple(w[k : k + window]), set()).add(str(i))
    out = {}
    for d, t in docs:
        w, hit, own = decontaminate.words_of(t), set(), set()
        for k in range(len(w)):
            for n in {len(x) for x in windows}:
                got = windows.get(tuple(w[k : k + n]))
                if got and k + n <= len(w):
                    hit |= set(range(k, k + n))
                    own |= got
        out[d] = (len(w), len(hit), sorted(own))
    return out


def test_hits_by_brute_force(spark):
    items = [(1, "one two three four five six seven eight nine ten eleven twelve"), (2, "Short Item"), (10, "the the the the the the the the the the"), (3, None), (4, "!!!"), (5, "é2 b-c")]
    docs = [(1, "zero ONE two three four, five six seven eight nine ten and one two"), (2, "short item short. Item"), (3, "the " * 25), (4, None), (5, ""), (6, "x É2 é2 B c"), (7, "five six"), (8, "one two three four five six seven eight nine"), (9, "ten"), (9, "ten")]
    d = spark.createDataFrame(docs, "doc_id bigint, text string").withColumn("postings", F.lit(1))
    b = spark.createDataFrame(items, "item_id bigint, text string")
    for words in (1_000_000, 3):
        phrases = decontaminate.phrases_of(b, "item_id", "text", 10)
        found = decontaminate.search_index(decontaminate.build_index(d, "doc_id", "text", 10, words), phrases)
        assert sorted((r.doc_id, r.n_words, r.n_hit, r["items"]) for r in found.collect()) == sorted((k, *brute_hits(docs, items)[k]) for k, _ in docs)
    assert decontaminate.find_contamination(d.limit(0), b).isEmpty()
    assert {r.n_hit for r in decontaminate.find_contamination(d, b.limit(0)).collect()} == {0}
    left = decontaminate.drop_contaminated(d, b)
    assert left.columns == d.columns and sorted(r.doc_id for r in left.collect()) == [4, 5, 7, 8, 9, 9]


def test_proximity_allows_other_words_between(spark):
    b = spark.createDataFrame([(1, "alpha beta gamma")], "item_id bigint, text string")
    d = spark.createDataFrame([(1, "alpha x beta y gamma"), (2, "alpha " + "x " * 30 + "beta gamma"), (3, "gamma beta alpha")], "doc_id bigint, text string")
    near = {r.doc_id: r.n_hit > 0 for r in decontaminate.find_contamination(d, b, distance=4).collect()}
    exact = {r.doc_id: r.n_hit for r in decontaminate.find_contamination(d, b).collect()}
    assert near == {1: True, 2: False, 3: True} and exact == {1: 0, 2: 0, 3: 0}


def test_small_table_query(spark):
    assert QUERIES["op3_pii"](spark, SMALL).count() == 200 and QUERIES["op4_sentencepiece"](spark, SMALL).filter("round_trip").count() == 200


def test_items_without_an_id_contaminate(spark):
    words = " ".join(f"w{i}" for i in range(10))
    docs = spark.createDataFrame([(1, f"so {words} end"), (2, "nothing of it")], "doc_id long, text string")
    items = spark.createDataFrame([(None, words)], "item_id string, text string")
    got = {r.doc_id: (r.n_hit, r["items"]) for r in decontaminate.find_contamination(docs, items).collect()}
    assert got == {1: (10, []), 2: (0, [])}
    assert [r.doc_id for r in decontaminate.drop_contaminated(docs, items).collect()] == [2]


def test_a_stored_index_serves_any_test_set(spark):
    from peerplan.llm.common import stash

    docs = [(1, "alpha beta gamma delta"), (2, "beta gamma one two three"), (3, None), (4, "one two"), (None, "three alpha")]
    index = stash(decontaminate.build_index(spark.createDataFrame(docs, "doc_id bigint, text string"), gap=10), "index")
    for items in ([(1, "beta gamma")], [(7, "one two"), (8, "three"), (9, "zeta")]):
        phrases = decontaminate.phrases_of(spark.createDataFrame(items, "item_id bigint, text string"), "item_id", "text", 10)
        got = {r.doc_id: (r.n_words, r.n_hit, r["items"]) for r in decontaminate.search_index(index, phrases).collect()}
        assert got == brute_hits(docs, items)
    long = decontaminate.phrases_of(spark.createDataFrame([(1, "a b")], "item_id bigint, text string"), "item_id", "text", 11)
    with pytest.raises(Exception, match="gap"):
        decontaminate.search_index(index, long).collect()
