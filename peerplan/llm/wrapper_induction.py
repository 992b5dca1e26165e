"""HTML extraction by wrapper induction.

Every page is parsed into a tree of block elements whose leaves are text runs, scripts and styles left out. Same-host
trees are aligned, whole, by simple tree matching with the host's reference tree (its page of least id). What is learned
of a host is its *wrapper*, two sets of reference nodes:

* *template*: runs that nearly all pages of the host show unchanged in the aligned place;
* *margin*: regions whose varying text, links apart, is little beside the region next to them that holds most of it.
  They are found on the way from the root down to that region, which ends at an article or main. Headings, paragraphs,
  parts of tables, regions with a first-level heading, and lists but those of links are never margin.

A page's text is made of its runs that are aligned with neither. The roles of elements break ties: of what the wrapper
leaves, regions that are never content by their tag, role or class (menus, headers and footers of the page, sidebars,
notices, adverts, forms, comments) go, and where article regions, or else a main one, hold at least a third of the text,
only they stay. Inside an article names are weak evidence: an id alone marks a plain box at most, and no name marks a
heading, a paragraph or a list item. ``roles=False`` shows what the wrapper does alone.

A mapping is as large as can be while its tables stay within ``CELLS`` a page; beyond that, neighbours are paired by
their order among those of their tag. Nodes below ``DEEP`` levels count as their ancestor's at that level. A page is
parsed twice and never leaves the task that reads it; outlines (tags, hashes and sizes, no text) are stored between.

Defined cases: null or empty html, or html without content, gives the empty text; a host with fewer than five pages
that differ from its reference has no wrapper and is read by roles alone; pages without a host share the empty host; if
the wrapper leaves nothing, roles alone decide; repeated rows are extracted each; broken or unclosed tags are closed as
browsers do; elements may be nested to any depth; an empty table gives no rows.
"""

from __future__ import annotations

import json
import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from html import unescape

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from peerplan.llm.common import stash
from peerplan.llm.url_filter import url_parts

CELLS, DEEP = 200_000, 200
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = frozenset("script style noscript template textarea title iframe svg select button annotation annotation-xml".split())
_BLOCK = frozenset("address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul caption head".split())
#: Regions whose content is never the page's own text.
_ASIDE = frozenset("nav footer aside form header head menu dialog fieldset label".split())
_BAD_ROLE = frozenset("navigation banner contentinfo complementary search form menu menubar dialog alert alertdialog".split())
#: A class or id is an aside's if a part of it is one of these words ...
_BAD_PART = frozenset(
    "ad ads adv advert adverts advertisement advertisements sponsor sponsored promo promos nav navbar navigation menu menus breadcrumb breadcrumbs sidebar cookie cookies consent gdpr popup modal "
    "newsletter subscribe subscription signup login share sharing social related recommended recommendations comment comments replies disqus widget widgets toolbar pagination pager banner masthead paywall skip".split()
)
#: ... or if all of it is one of these, perhaps after a word for the whole page.
_BAD_WHOLE = re.compile(r"(?:(?:site|page|global|main|top|bottom|web)[-_]?)?(?:header|footer|head|foot|notice|notices|alert|alerts|aside|overlay|tags|hidden|respond|topbar|reply|side|rail|toc)", re.I)
#: Elements that names may mark inside an article, and ids that do so there.
_BOXES = frozenset("div section ul ol dl table span".split())
_BAD_ID = re.compile(r"comments?|comment[-_]list|disqus[-_]thread|respond|sidebar|newsletter|cookie[-_](?:banner|notice|consent)")
#: What is never margin, whatever it holds; and what the way down to the main region ends at.
_TEXTUAL = frozenset("#text article main h1 h2 h3 h4 h5 h6 p pre blockquote address li dt dd figure figcaption caption summary thead tbody tfoot td th tr hr".split())
#: Margin only if most of their text is in links.
_LISTS = frozenset("ul ol dl".split())
_CLOSES = {"p": frozenset(_BLOCK - {"html", "body", "head"}), "li": frozenset(["li"]), "dt": frozenset(["dt", "dd"]), "dd": frozenset(["dt", "dd"]), "tr": frozenset(["tr", "tbody"]), "td": frozenset(["td", "th", "tr"]), "th": frozenset(["td", "th", "tr"]), "option": frozenset(["option"]), "head": frozenset(_BLOCK - {"head"})}
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)(?:>|\Z|[\"'][^>]*(?:>|\Z))", re.S)
_ATTRIBUTE = re.compile(r"""([^\s=/"'>]+)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""")
_HIDDEN = re.compile(r"\bhidden\b(?!\s*=\s*[\"']?until)|display\s*:\s*none", re.I)
_SPACE = re.compile(r"\s+")


@dataclass(slots=True)
class Node:
    tag: str
    aside: bool = False
    inside: str = ""  # article or main, if it stands in one or is one
    children: list = field(default_factory=list)  # nodes, and texts as strings


def _is_aside(tag: str, attributes: str, inside: str) -> bool:
    if tag in _ASIDE:
        return not (tag == "header" and inside)
    if not attributes:
        return False
    found = {m[1].lower(): m[2] or m[3] or m[4] or "" for m in _ATTRIBUTE.finditer(attributes)}
    if found.get("role", "").lower() in _BAD_ROLE or found.get("aria-hidden") == "true" or _HIDDEN.search(re.sub(r"=\s*(\"[^\"]*\"|'[^']*')", "", attributes)) or "none" in found.get("style", "") and _HIDDEN.search(found["style"]):
        return True
    classes, own = found.get("class", "").lower().split(), found.get("id", "").lower()
    if tag in ("html", "body", "main"):
        return False
    if tag == "article":
        return any("comment" in x for x in (*classes, own))
    if inside == "article":
        names = classes if tag in _BOXES else []
        if tag == "div" and _BAD_ID.fullmatch(own):
            return True
    else:
        names = [*classes, *(own.split() if tag in _BOXES else ())]
    return any(_BAD_WHOLE.fullmatch(n) or not _BAD_PART.isdisjoint(re.split("[-_]", n)) for n in names)


def parse(html: str) -> Node:
    """A tree in which unclosed tags end where their parents do; raw elements (scripts, styles) are left out."""
    root = Node("#root")
    stack, opened = [root], Counter()
    at, lower = 0, None
    scan = _TOKEN.scanner(html)

    def close(i: int) -> None:
        opened.subtract(n.tag for n in stack[i:])
        del stack[i:]

    while m := scan.search():
        if m.start() < at:  # inside a raw element
            continue
        if m.start() > at:
            stack[-1].children.append(html[at : m.start()])
        at = m.end()
        if not m[2]:
            if m[0].startswith("<![CDATA["):
                stack[-1].children.append(m[0][9:-3].replace("&", "&amp;"))
            continue
        tag = m[2].lower()
        if m[1]:
            for i in range(len(stack) - 1, 0 if opened[tag] > 0 else len(stack), -1):
                if stack[i].tag == tag:
                    close(i)
                    break
                # An inline end tag doesn't close the block around it.
                if tag not in _BLOCK and stack[i].tag in _BLOCK:
                    break
            continue
        if tag in _RAW:
            lower = lower or html.lower()
            end = lower.find(f"</{tag}", at) if not m[3].endswith("/") else at
            if end < 0:
                at = len(html)
            elif end > at:
                after = html.find(">", end)
                at = after + 1 if after >= 0 else len(html)
            continue
        if tag in _BLOCK:
            # A new block ends an open paragraph or item of its kind, whatever inline tags stand open in it.
            for i in range(len(stack) - 1, 0, -1):
                if tag in _CLOSES.get(stack[i].tag, ()):
                    close(i)
                    break
                if stack[i].tag in _BLOCK:
                    break
        node = Node(tag, _is_aside(tag, m[3], stack[-1].inside if tag not in ("article", "main") else ""), tag if tag in ("article", "main") and stack[-1].inside != "article" else stack[-1].inside)
        stack[-1].children.append(node)
        if tag not in _VOID and not m[3].endswith("/"):
            stack.append(node)
            opened[tag] += 1
    if at < len(html):
        stack[-1].children.append(html[at:])
    return root


def _folded(parts: list[str]) -> str:
    return _SPACE.sub(" ", unescape("".join(parts))).strip()


class Tree:
    """A page's block elements and text runs in page order.

    ``parent`` is the number of the region that holds a node; ``text`` is there for runs alone. ``mark`` hashes a run's
    text, and a region's tags and runs; ``chars`` and ``links`` are the characters of a node's text, and those in links.
    """

    def __init__(self, tags: list[str], parent: list[int], mark: list[int], chars: list[int], links: list[int]) -> None:
        self.tags, self.parent, self.mark, self.chars, self.links = tags, parent, mark, chars, links
        n = len(tags)
        self.kids: list[list[int]] = [[] for _ in range(n)]
        for i in range(1, n):
            self.kids[parent[i]].append(i)
        self.size, self.shape = [1] * n, [0] * n
        for i in range(n - 1, 0, -1):
            self.size[parent[i]] += self.size[i]
        for i in range(n - 1, -1, -1):
            self.shape[i] = hash((tags[i], *[self.shape[x] for x in self.kids[i]]))  # compared within a process only

    def dumped(self) -> str:
        return json.dumps([" ".join(self.tags), self.parent, self.mark, self.chars, self.links], separators=(",", ":"))

    @classmethod
    def loaded(cls, text: str) -> Tree:
        tags, *rest = json.loads(text)
        return cls(tags.split(" "), *rest)


@dataclass
class Page:
    """An outline with what the text is chosen from: of each run its text, whether it is aside, and its article or main."""

    tree: Tree
    runs: list[tuple[int, str, bool, str]]  # node, text, aside, inside


def outline(root: Node) -> Page:
    """The page's tree, its block regions found through inline elements."""
    tags, parent, mark, chars, links, depth = ["#root"], [-1], [0], [0], [0], [0]
    runs: list[tuple[int, str, bool, str]] = []
    run: list[str] = []
    linked: list[str] = []

    def end(at: int, aside: int, inside: str) -> None:
        if run:
            text = _folded(run)
            if text:
                runs.append((len(tags), text, aside > 0, inside))
                tags.append("#text")
                parent.append(at)
                mark.append(xxhash.xxh3_64_intdigest(text.encode("utf-8", "surrogatepass")))
                chars.append(len(text))
                links.append(min(len(text), len(_folded(linked))) if linked else 0)
                depth.append(depth[at] + 1)
            run.clear()
            linked.clear()

    # aside: 1 in a form, which may hold the page's article; 2 in any other region that is never content.
    todo = [(root, iter(root.children), 0, 0, "", False, True)]
    while todo:
        _, rest, at, aside, inside, link, block = todo[-1]
        for c in rest:
            if isinstance(c, str):
                run.append(c)
                if link:
                    linked.append(c)
            elif c.tag == "br":
                run.append(" ")
            else:
                own = c.tag in _BLOCK or c.aside
                to = at
                if own:
                    end(at, aside, inside)
                    if depth[at] < DEEP:
                        to = len(tags)
                        for x, v in ((tags, c.tag), (parent, at), (mark, 0), (chars, 0), (links, 0), (depth, depth[at] + 1)):
                            x.append(v)
                deeper = max(aside, (1 if c.tag == "form" else 2) if c.aside else 0)
                if deeper == 1 and not c.aside and c.tag in ("article", "main"):
                    deeper = 0
                todo.append((c, iter(c.children), to, deeper, c.inside, link or c.tag == "a", own))
                break
        else:
            todo.pop()
            if block:
                end(at, aside, inside)
    below: list[list[int]] = [[] for _ in tags]
    for i in range(len(tags) - 1, 0, -1):
        if tags[i] != "#text":
            mark[i] = xxhash.xxh3_64_intdigest(repr((tags[i], below[i])))
        chars[parent[i]] += chars[i]
        links[parent[i]] += links[i]
        below[parent[i]].append(mark[i])
    return Page(Tree(tags, parent, mark, chars, links), runs)


def _in_order(x: list, y: list) -> list[tuple[int, int]]:
    """Pairs of equal labels, each the k-th of its label on both sides, of which a longest rising run is kept."""
    places: dict = {}
    for j, q in enumerate(y):
        places.setdefault(q, []).append(j)
    seen: dict = {}
    tops, ends, back, pairs = [], [], [], []
    for i, p in enumerate(x):
        k = seen.get(p, 0)
        seen[p] = k + 1
        if k < len(places.get(p, ())):
            j = places[p][k]
            at = bisect_left(tops, j)
            pairs.append((i, j))
            back.append(ends[at - 1] if at else -1)
            if at == len(tops):
                tops.append(j)
                ends.append(len(pairs) - 1)
            else:
                tops[at], ends[at] = j, len(pairs) - 1
    out, at = [], ends[-1] if ends else -1
    while at >= 0:
        out.append(pairs[at])
        at = back[at]
    return out[::-1]


def align(a: Tree, b: Tree, cells: int = CELLS) -> list[tuple[int, int]]:
    """Simple tree matching: pairs of a largest order-preserving mapping between equal tags, roots included.

    Neighbours of equal content, then of equal shape, are matched at once at both ends: such a pair weighs as much as
    either of them can, so the mapping is never made smaller. The table is filled for what lies between.
    """
    left = [cells]

    def whole(i: int, j: int) -> list[tuple[int, int]]:
        return [(i + k, j + k) for k in range(a.size[i])]

    def match(i: int, j: int) -> list[tuple[int, int]]:
        if a.tags[i] != b.tags[j]:
            return []
        if a.shape[i] == b.shape[j] and a.size[i] == b.size[j]:
            return whole(i, j)
        pairs, x, y = [(i, j)], a.kids[i], b.kids[j]
        lo, hx, hy = 0, len(x), len(y)
        for of_a, of_b in ((a.mark, b.mark), (a.shape, b.shape)):
            while lo < min(hx, hy) and of_a[x[lo]] == of_b[y[lo]] and a.shape[x[lo]] == b.shape[y[lo]]:
                pairs += whole(x[lo], y[lo])
                lo += 1
            while min(hx, hy) > lo and of_a[x[hx - 1]] == of_b[y[hy - 1]] and a.shape[x[hx - 1]] == b.shape[y[hy - 1]]:
                hx, hy = hx - 1, hy - 1
                pairs += whole(x[hx], y[hy])
        x, y = x[lo:hx], y[lo:hy]
        if not x or not y:
            return pairs
        left[0] -= len(x) * len(y)
        if left[0] < 0:
            for p, q in _in_order([a.tags[k] for k in x], [b.tags[k] for k in y]):
                pairs += match(x[p], y[q])
            return pairs
        score = [[0] * (len(y) + 1) for _ in range(len(x) + 1)]
        sub = {}
        for p, own in enumerate(x):
            for q, other in enumerate(y):
                got = 0
                if a.tags[own] == b.tags[other]:
                    sub[p, q] = match(own, other)
                    got = len(sub[p, q])
                score[p + 1][q + 1] = max(score[p][q + 1], score[p + 1][q], score[p][q] + got)
        p, q = len(x), len(y)
        while p and q:
            if score[p][q] == score[p - 1][q]:
                p -= 1
            elif score[p][q] == score[p][q - 1]:
                q -= 1
            else:
                p, q = p - 1, q - 1
                pairs += sub[p, q]
        return pairs

    return match(0, 0)


@dataclass
class Wrapper:
    tree: Tree
    template: set[int]
    margin: set[int]

    def dropped(self, page: Tree) -> set[int]:
        """The page's nodes that are template, or stand in a margin; what holds over half of a page is no margin there."""
        out: set[int] = set()
        for i, j in align(page, self.tree):
            if j in self.margin and 2 * page.chars[i] <= page.chars[0]:
                out.update(range(i, i + page.size[i]))
            elif j in self.template and page.mark[i] == self.tree.mark[j]:
                out.add(i)
        return out


#: Of a reference node: pages with a node aligned to it, those with the same content, their characters, and those in links.
Counts = dict[int, tuple[int, int, int, int]]


def learn(tree: Tree, counts: Counts, pages: int, share: float, little: float = 0.1) -> tuple[list[int], list[int]]:
    """(template, margin) of a reference tree, from what ``pages`` other pages show in the places of its nodes."""
    usual = {i for i, c in counts.items() if c[0] >= share * pages}
    template = {i for i in usual if tree.tags[i] == "#text" and counts[i][1] >= share * pages}
    varying, fixed, titled = [0] * len(tree.tags), [0] * len(tree.tags), [t == "h1" for t in tree.tags]
    for i in range(len(tree.tags) - 1, -1, -1):
        if i in template:
            fixed[i] = counts[i][2] - counts[i][3]
        if i in counts:
            varying[i] = counts[i][2] - counts[i][3] - fixed[i]
        if i:
            fixed[tree.parent[i]] += fixed[i]
            titled[tree.parent[i]] |= titled[i]

    def is_margin(k: int, main: int) -> bool:
        mostly_links = tree.tags[k] not in _LISTS or 2 * counts[k][3] > counts[k][2]
        return k != main and tree.tags[k] not in _TEXTUAL and not titled[k] and mostly_links and varying[k] < little * varying[main]

    margin, at = [], 0
    while True:
        kids = [k for k in tree.kids[at] if k in usual]
        main = max(kids, key=lambda k: (varying[k], -k), default=None)
        if main is None or varying[main] <= 0 or 2 * varying[main] < varying[at]:
            break
        if tree.tags[main] in _TEXTUAL and tree.tags[main] not in ("article", "main", "tbody", "tr", "td"):
            break
        margin += [k for k in kids if is_margin(k, main)]
        if tree.tags[main] in ("article", "main"):
            break
        at = main
    return sorted(template), margin


def page_text(html: str | None, wrapper: Wrapper | None = None, roles: bool = True) -> list[str]:
    """The content blocks of one page."""
    if not html:
        return []
    page = outline(parse(html))
    found = [r for r in page.runs if not (roles and r[2])]
    if wrapper:
        gone = wrapper.dropped(page.tree)
        found = [r for r in found if r[0] not in gone] or found
    if roles:
        every = sum(len(r[1]) for r in found)
        for region in (("article",), ("article", "main")):
            own = [r for r in found if r[3] in region]
            if own and 3 * sum(len(r[1]) for r in own) >= every:
                return [r[1] for r in own]
    return [r[1] for r in found]


def _met_by_host(rows: DataFrame, own: DataFrame, limit: int) -> tuple[DataFrame, object]:
    """``rows`` with a column ``own`` of their host's value, or without and a table sent to all tasks, if that fits in ``limit`` bytes."""
    size = own.agg(F.sum(F.octet_length("host") + F.octet_length("own"))).first()[0] or 0
    if size <= limit:
        return rows.withColumn("own", F.lit(None).cast("string")), rows.sparkSession.sparkContext.broadcast({r.host: r.own for r in own.collect()})
    return rows.join(own, "host", "left"), None


class _Known:
    """Parsed values of the hosts met last."""

    def __init__(self, sent, read) -> None:
        self.sent, self.read, self.values = sent, read, {}

    def get(self, host: str, own: str | None):
        if host not in self.values:
            text = self.sent.value.get(host) if self.sent else own
            if len(self.values) >= 256:
                self.values.clear()
            self.values[host] = self.read(text) if text else None
        return self.values[host]


def induce_wrappers(pages: DataFrame, id_col: str, url_col: str, html_col: str, share: float = 0.9, least: int = 5, broadcast_bytes: int = 32 << 20) -> DataFrame:
    """(host, own): the reference tree of each host with its template and margin nodes.

    ``share`` of the host's pages must show a node in its place, and at least ``least`` pages must differ from the
    reference at all; copies of the reference page itself don't count.
    """
    host = url_parts(F.col(url_col))[0]

    def outlines(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            trees = [outline(parse(h.as_py() or "")).tree.dumped() for h in batch.column("html")]
            yield pa.RecordBatch.from_arrays([batch.column("host"), batch.column("page"), pa.array(trees, pa.string())], names=["host", "page", "tree"])

    cut = pages.select(host.alias("host"), F.coalesce(F.col(id_col).cast("bigint"), F.lit(0)).alias("page"), F.col(html_col).alias("html"))
    trees = stash(cut.mapInArrow(outlines, "host string, page bigint, tree string"), "trees")
    first = stash(trees.groupBy("host").agg(F.min_by("tree", F.struct("page", "tree")).alias("own")), "references")
    together, sent = _met_by_host(trees.select("host", "tree"), first, broadcast_bytes)

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = _Known(sent, lambda text: (text, Tree.loaded(text)))
        for batch in batches:
            total: dict[str, dict[int, list[int]]] = {}
            for host, text, own in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                reference, theirs = known.get(host, own)
                if text == reference:
                    continue
                mine, sums = Tree.loaded(text), total.setdefault(host, {-1: [0, 0, 0, 0]})
                sums[-1][0] += 1
                for i, j in align(mine, theirs):
                    c = sums.setdefault(j, [0, 0, 0, 0])
                    c[0] += 1
                    c[1] += mine.mark[i] == theirs.mark[j]
                    c[2] += mine.chars[i]
                    c[3] += mine.links[i]
            flat = [(h, node, *c) for h, sums in total.items() for node, c in sums.items()]
            cols = zip(*flat, strict=True) if flat else [[]] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, [pa.string(), *[pa.int64()] * 5], strict=True)], names=["host", "node", "pages", "same", "chars", "links"])

    counts = together.mapInArrow(counted, "host string, node bigint, pages bigint, same bigint, chars bigint, links bigint")
    counts = counts.groupBy("host", "node").agg(*[F.sum(c).alias(c) for c in ("pages", "same", "chars", "links")])
    # As many rows for a host as its reference page has nodes.
    of_host = counts.groupBy("host").agg(F.collect_list(F.struct("node", "pages", "same", "chars", "links")).alias("counts")).join(first, "host")

    def learned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hosts, wrappers = [], []
            for host, own, each in zip(*(batch.column(c).to_pylist() for c in ("host", "own", "counts")), strict=True):
                by = {c["node"]: (c["pages"], c["same"], c["chars"], c["links"]) for c in each}
                n = by.pop(-1)[0]
                if n >= least:
                    hosts.append(host)
                    template, margin = learn(Tree.loaded(own), by, n, share)
                    wrappers.append(json.dumps([own, template, margin]))
            yield pa.RecordBatch.from_arrays([pa.array(hosts, pa.string()), pa.array(wrappers, pa.string())], names=["host", "own"])

    return of_host.select("host", "own", "counts").mapInArrow(learned, "host string, own string")


def _wrapper(text: str) -> Wrapper:
    tree, template, margin = json.loads(text)
    return Wrapper(Tree.loaded(tree), set(template), set(margin))


def extract_pages(pages: DataFrame, *, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", broadcast_bytes: int = 32 << 20, roles: bool = True) -> DataFrame:
    """(id, url, text, blocks) of every page: its content blocks joined by an empty line."""
    wrappers = stash(induce_wrappers(pages, id_col, url_col, html_col, broadcast_bytes=broadcast_bytes), "wrappers")
    keyed = pages.select(F.col(id_col).alias("id"), F.col(url_col).alias("url"), F.col(html_col).alias("html"), url_parts(F.col(url_col))[0].alias("host"))
    # Sent to the pages while they fit; beyond that, pages and wrappers meet by host.
    joined, sent = _met_by_host(keyed, wrappers, broadcast_bytes)

    def texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = _Known(sent, _wrapper)
        for batch in batches:
            blocks = []
            for host, html, own in zip(batch.column("host").to_pylist(), batch.column("html"), batch.column("own").to_pylist(), strict=True):
                blocks.append(page_text(html.as_py(), known.get(host, own), roles))
            yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("url"), pa.array(blocks, pa.list_(pa.string()))], names=["id", "url", "blocks"])

    kinds = dict(keyed.dtypes)
    found = joined.select("id", "url", "html", "host", "own").mapInArrow(texts, f"id {kinds['id']}, url {kinds['url']}, blocks array<string>")
    return found.select("id", "url", F.array_join("blocks", "\n\n").alias("text"), "blocks")
