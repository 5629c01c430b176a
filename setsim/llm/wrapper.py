"""Main-text extraction by wrapper induction.

Pages of a host are mostly made by one of few templates. Every page is parsed once to the tree of its blocks, without
parts whose tag, role, class or id says what they are (menus, notices, adverts, forms, comments). The path to the smallest node that holds all of a page's blocks is its layout. Of each host and
layout one page, the one with the smallest hash, is the reference, and all pages of the layout are aligned with it by
simple tree matching, equal texts deciding between alignments of as many nodes. Counts over all distinct pages then tell template from content: a node that matches with equal
texts on nearly all of them is template, one that varies is a slot. A page keeps its blocks but for the template ones;
blocks inside article or main always stay, and where these hold most of the text they alone are the main text. A page
of a layout with too few pages to tell keeps all its blocks by the same rules.
"""

from __future__ import annotations

import html as html_text
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from setsim.llm.common import broadcast_if_small, lean, stage, table

LEAST_PAGES = 4  # distinct pages before equal text counts as template
#: Share of a layout's distinct pages on which a template node has the reference's texts.
TEMPLATE_SHARE = 0.9
#: Unequal subtrees that are aligned one by one for one page; beyond it those of one depth are aligned together.
FEW_PAIRS = 50_000
#: Cells of an alignment whose whole table is kept for the way back; larger ones are halved.
TABLE_CELLS = 1 << 20

TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|</([a-zA-Z][^\s/>]*)[^>]*(?:>|\Z)"
    r"|<([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^>\"'])*+)(?:>|\Z)|[^<]+|<",
    re.S,
)
ATTRIBUTE = re.compile(r"([^\s=/>\"']+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?")

#: Element kinds of HTML.
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
RAW = set("script style textarea title xmp iframe noembed noframes".split())
INLINE = set("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
CLOSES_P = set("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
FENCES = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table", "tbody", "thead"}, "td": {"tr", "table"}, "th": {"tr", "table"}, "option": {"select"}}
LEAVES = set("p h1 h2 h3 h4 h5 h6 li pre blockquote dt dd figcaption".split())
#: Tags, roles and name parts of what is not main text.
ASIDE_TAGS = set("nav footer aside form script style noscript template iframe svg canvas object embed button select textarea input head title menu dialog audio video".split())
ASIDE_ROLES = set("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar".split())
ASIDE_NAMES = re.compile(
    r"(?:^|[-_\s])(?:nav|navbar|navigation|menu|footer|sidebar|side|aside|ads?|advert\w*|banner|sponsor\w*|promo\w*|cookies?|consent|gdpr|notice|alert|popup|modal"
    r"|comments?|commentlist|disqus|repl(?:y|ies)|respond|share|sharing|social|related|recommend\w*|newsletter|subscribe|signup|login|search|breadcrumbs?"
    r"|pagination|pager|widget|toolbar|legal|copyright|masthead)(?:[-_\s]|$)",
    re.I,
)
HEADER_NAMES = re.compile(r"(?:^|[-_\s])(?:header|topbar|site-title)(?:[-_\s]|$)", re.I)
#: Whole class names that set an article element aside.
ASIDE_ARTICLES = set("comment reply ad advert advertisement promo teaser related".split())


class Node:
    """path is a digest of the labels from the root, so deep trees cost no more than their nodes."""

    __slots__ = ("tag", "label", "aside", "children", "path", "article", "main")

    def __init__(self, tag: str, attrs: str, parent: Node | None):
        self.tag, self.children = tag, []
        self.article = tag == "article" or (parent is not None and parent.article)
        self.main = tag in ("article", "main") or (parent is not None and parent.main)
        name, self.aside = "", tag in ASIDE_TAGS
        within = parent is not None and parent.article
        if attrs.strip():
            found = {k.lower(): a or b or c or "" for k, a, b, c in ATTRIBUTE.findall(attrs)}
            classes = found.get("class", "")
            name = re.sub(r"\d+", "", classes.split()[0]) if classes.split() else ""
            words = f"{classes} {found.get('id', '')}"
            if tag == "article":
                self.aside |= not ASIDE_ARTICLES.isdisjoint(classes.lower().split())
            elif tag not in ("html", "body", "main"):
                self.aside |= (
                    found.get("role", "").lower() in ASIDE_ROLES
                    or bool(ASIDE_NAMES.search(words))
                    or "hidden" in found
                    or found.get("aria-hidden", "").lower() == "true"
                    or "display:none" in found.get("style", "").replace(" ", "").lower()
                )
            if HEADER_NAMES.search(words) and not within:
                self.aside = True
        if tag == "header" and not within:
            self.aside = True
        self.label = f"{tag}.{name}" if name else tag
        self.path = xxhash.xxh64_intdigest(self.label.encode("utf-8", "replace"), parent.path if parent else 0)


class Open:
    """The open elements, with the places of each tag and of all that are not inline, so that no search walks up."""

    def __init__(self, root: Node):
        self.nodes, self.at, self.blocks = [root], {}, [0]

    def push(self, node: Node) -> None:
        place = len(self.nodes)
        self.nodes.append(node)
        self.at.setdefault(node.tag, []).append(place)
        if node.tag not in INLINE:
            self.blocks.append(place)

    def cut(self, place: int) -> None:
        while len(self.nodes) > place:
            tag = self.nodes.pop().tag
            self.at[tag].pop()
            if tag not in INLINE:
                self.blocks.pop()

    def last(self, *tags: str) -> int:
        return max((self.at[t][-1] for t in tags if self.at.get(t)), default=0)


def parse(page: str | None) -> Node:
    """A tree of the page as tolerant as browsers where it matters for text: implied ends, stray ends, raw elements."""
    root = Node("#page", "", None)
    stack, at, page = Open(root), 0, page or ""
    while at < len(page):
        m = TOKEN.match(page, at)
        at = m.end()
        end, start = m.group(1), m.group(2)
        if start:
            tag = start.lower()
            if tag in CLOSES_P:
                p = stack.last("p")
                if p and stack.blocks[-1] == p:
                    stack.cut(p)
            elif tag in SIBLINGS:
                fence = stack.last(*FENCES[tag])
                same = stack.last(*SIBLINGS[tag])
                while same > fence:
                    stack.cut(same)
                    same = stack.last(*SIBLINGS[tag]) if tag == "tr" else 0
            if tag in ("html", "body") and stack.last(tag):
                continue
            attrs = m.group(3) or ""
            top = stack.nodes[-1]
            node = Node(tag, attrs, top)
            top.children.append(node)
            if tag in RAW:
                close = re.compile(rf"</{tag}(?=[\s/>])[^>]*(?:>|\Z)", re.I).search(page, at)
                stop = close.start() if close else len(page)
                node.children.append(html_text.unescape(page[at:stop]) if tag == "textarea" else "")
                at = close.end() if close else len(page)
            elif tag not in VOID and not attrs.rstrip().endswith("/"):
                stack.push(node)
        elif end:
            tag = end.lower()
            place = stack.last(tag)
            if place and tag not in ("html", "body") and (tag not in INLINE or place > stack.blocks[-1]):
                stack.cut(place)
        else:
            token, top = m.group(), stack.nodes[-1]
            if token.startswith("<![CDATA["):
                top.children.append(token[9:].removesuffix("]]>"))
            elif not token.startswith(("<!", "<?")):
                top.children.append(html_text.unescape(token))
    return root


def blocks(root: Node) -> list[tuple[Node, str]]:
    """(owner, text) of the blocks in page order, without aside parts. The owner is the innermost element not inline."""
    out: list[tuple[Node, str]] = []
    buffer: list[str] = []

    def flush(owner: Node) -> None:
        if buffer:
            text = " ".join("".join(buffer).split())
            if text:
                out.append((owner, text))
            buffer.clear()

    stack = [(root, iter(root.children), root)]
    while stack:
        node, rest, owner = stack[-1]
        for c in rest:
            if isinstance(c, str):
                buffer.append(c)
            elif c.tag in INLINE:
                if c.aside or c.tag in ("br", "img"):
                    buffer.append(" ")
                elif c.tag != "wbr":
                    stack.append((c, iter(c.children), owner))
                    break
            else:
                flush(owner)
                if not c.aside:
                    stack.append((c, iter(c.children), c))
                    break
        else:
            stack.pop()
            if node is owner:
                flush(owner)
    return out


class Tree:
    """The block tree of a page in level order: parent and label of every node, the blocks (node, path, text, whether
    inside article or main) and the layout."""

    def __init__(self, page: str | None):
        root = parse(page)
        found = blocks(root)
        count = {id(n): 0 for n, _ in found}
        for n, _ in found:
            count[id(n)] += 1
        order, inner = [root], {}
        for n in order:
            kids = [c for c in n.children if not isinstance(c, str) and not c.aside]
            inner[id(n)] = kids
            order.extend(kids)
        for n in reversed(order):
            count[id(n)] = count.get(id(n), 0) + sum(count[id(c)] for c in inner[id(n)])
        top = root
        while True:
            down = next((c for c in inner[id(top)] if count[id(c)] == len(found)), None)
            if not found or down is None or down.tag in LEAVES or down.tag in INLINE:
                break
            top = down
        self.layout = top.path
        self.parents, self.labels, nodes, place = [-1], [root.label], [root], {id(root): 0}
        for i, n in enumerate(nodes):
            for c in _block_children(n, inner):
                if count[id(c)]:
                    place[id(c)] = len(nodes)
                    self.parents.append(i)
                    self.labels.append(c.label)
                    nodes.append(c)
        self.owners = [place[id(n)] for n, _ in found]
        self.paths = [n.path for n, _ in found]
        self.texts = [t for _, t in found]
        self.main = [n.main for n, _ in found]


def _block_children(node: Node, inner: dict) -> Iterator[Node]:
    """Children that are not inline, those inside inline ones included."""
    todo = inner[id(node)][::-1]
    while todo:
        c = todo.pop()
        if c.tag in INLINE:
            todo.extend(inner[id(c)][::-1])
        else:
            yield c


class Shape:
    """A block tree ready for matching: children, subtree sizes, digests of subtrees by labels (kind) and with texts."""

    def __init__(self, parents: list[int], labels: list[int], texts: dict[int, list[str]] | None = None):
        n = len(parents)
        self.texts = texts or {}
        self.labels, self.children, self.size, self.kind, self.whole = labels, [[] for _ in range(n)], [1] * n, [0] * n, [0] * n
        for i in range(1, n):
            self.children[parents[i]].append(i)
        for i in range(n - 1, -1, -1):
            kids = self.children[i]
            self.size[i] += sum(self.size[c] for c in kids)
            seed = labels[i] & ((1 << 64) - 1)
            self.kind[i] = xxhash.xxh64_intdigest(np.array([self.kind[c] for c in kids], np.uint64).tobytes(), seed)
            own = "\n".join(self.texts.get(i, ())).encode("utf-8", "replace")
            self.whole[i] = xxhash.xxh64_intdigest(np.array([self.whole[c] for c in kids], np.uint64).tobytes() + own, seed)

    def depths(self) -> list[int]:
        out = [0] * len(self.children)
        for i, kids in enumerate(self.children):
            for c in kids:
                out[c] = out[i] + 1
        return out


class Matching:
    """Simple tree matching of two shapes: the largest number of nodes matched in order, level by level.

    Equal subtrees at the ends of two lists of children match each other in some best alignment, so only what lies
    between is aligned; subtrees are matched once a pair of kinds. Of alignments with as many nodes that with more
    equal subtrees, texts included, is taken. Nothing recurs, however deep the trees. Pages with more than few_pairs
    pairs of kinds have the same values in whole arrays, a depth at a time.
    """

    def __init__(self, a: Shape, b: Shape, few_pairs: int = FEW_PAIRS):
        self.a, self.b, self.memo, self.few_pairs = a, b, {}, few_pairs
        self.tables: list[tuple[dict[int, int], dict[int, int], np.ndarray]] | None = None
        self.depths: tuple[list[int], list[int]] = ([], [])

    def middle(self, x: int, y: int, texts: bool = False) -> tuple[list[tuple[int, int]], list[int], list[int]]:
        """Pairs of equal children at both ends, and the children between them. texts: equal with all their texts."""
        xs, ys = self.a.children[x], self.b.children[y]
        ka, kb = (self.a.whole, self.b.whole) if texts else (self.a.kind, self.b.kind)
        lo, top = 0, min(len(xs), len(ys))
        while lo < top and ka[xs[lo]] == kb[ys[lo]]:
            lo += 1
        hi = 0
        while hi < top - lo and ka[xs[-1 - hi]] == kb[ys[-1 - hi]]:
            hi += 1
        ends = list(zip(xs[:lo], ys[:lo])) + list(zip(xs[len(xs) - hi :], ys[len(ys) - hi :]))
        return ends, xs[lo : len(xs) - hi], ys[lo : len(ys) - hi]

    def known(self, x: int, y: int) -> int | None:
        """Matched nodes of two subtrees, if known without aligning their children."""
        a, b = self.a, self.b
        if a.labels[x] != b.labels[y]:
            return 0
        if a.kind[x] == b.kind[y]:
            return a.size[x]
        if not a.children[x] or not b.children[y]:
            return 1
        if self.tables is not None:
            return int(self.tabled(x, [y])[0])
        return self.memo.get((a.kind[x], b.kind[y]))

    def tabled(self, x: int, ys: list[int]) -> np.ndarray:
        rows, columns, table = self.tables[self.depths[0][x]]
        return table[rows[self.a.kind[x]], [columns[self.b.kind[y]] for y in ys]].astype(np.int64)

    def by_depth(self) -> None:
        """The values of all pairs of kinds of one depth, from the deepest up. Both trees' nodes are matched at one
        depth only; the children of all of b's kinds lie side by side, and a list's best totals are the greatest so far."""
        self.depths = tuple(s.depths() for s in (self.a, self.b))
        tables: list = []
        kinds = [[{} for _ in range(1 + max(d))] for d in self.depths]
        for shape, depth, found in zip((self.a, self.b), self.depths, kinds):
            for i, d in enumerate(depth):
                found[d].setdefault(shape.kind[i], i)
        below: tuple | None = None
        for d in range(min(len(k) for k in kinds) - 1, -1, -1):
            us, vs = (list(k[d].values()) for k in kinds)
            labels = np.array([self.b.labels[v] for v in vs])
            table = np.zeros((len(us), len(vs)), np.int32)
            lists = [self.b.children[v] if below else [] for v in vs]
            wide = np.array([len(c) for c in lists])
            ends = np.cumsum(wide)
            owner = np.repeat(np.arange(len(vs)), wide)
            if below:
                column = np.array([below[1][self.b.kind[c]] for cs in lists for c in cs], np.int64)
            heads = (ends - wide)[wide > 0]
            # totals of a later list are lifted above those of all before it
            lift = owner.astype(np.int64) * (1 << 32)
            for i, u in enumerate(us):
                best = np.zeros(len(owner), np.int64)
                for c in self.a.children[u] if below and len(owner) else []:
                    new = np.empty_like(best)
                    new[1:] = best[:-1]
                    new[heads] = 0
                    new += below[2][below[0][self.a.kind[c]], column]
                    best = np.maximum.accumulate(np.maximum(new, best) + lift) - lift
                total = np.ones(len(vs), np.int64)
                if len(owner):
                    total[wide > 0] += best[ends[wide > 0] - 1]
                table[i] = np.where(labels == self.a.labels[u], total, 0)
            below = ({k: i for i, k in enumerate(kinds[0][d])}, {k: i for i, k in enumerate(kinds[1][d])}, table)
            tables.append(below)
        self.tables = tables[::-1]

    def value(self, x: int, y: int) -> int:
        todo = [(x, y)]
        while todo:
            if len(self.memo) > self.few_pairs and self.tables is None:
                self.by_depth()
            if self.tables is not None:
                break
            u, v = todo[-1]
            if self.known(u, v) is not None:
                todo.pop()
                continue
            ends, us, vs = self.middle(u, v)
            kinds_u, kinds_v = ({k[i]: i for i in side} for k, side in ((self.a.kind, us), (self.b.kind, vs)))
            if len(kinds_u) * len(kinds_v) > self.few_pairs:
                self.by_depth()
                break
            open_ = [(p, q) for p in kinds_u.values() for q in kinds_v.values() if self.known(p, q) is None]
            if open_:
                todo.extend(open_)
                continue
            self.memo[self.a.kind[u], self.b.kind[v]] = 1 + sum(self.a.size[p] for p, _ in ends) + (int(self.rows(us, vs)[-1]) >> 24 if us and vs else 0)
        return self.known(x, y)  # type: ignore[return-value]

    def scores(self, us: list[int], vs: list[int]) -> Iterator[np.ndarray]:
        """For every u the matched nodes with each v."""
        whole = np.array([self.b.whole[v] for v in vs], np.uint64)
        kinds, which = np.unique(np.array([self.b.kind[v] for v in vs], np.uint64), return_inverse=True)
        first = {int(k): v for k, v in zip([self.b.kind[v] for v in vs], vs)}
        some = [first[int(k)] for k in kinds]
        rows: dict[int, np.ndarray] = {}
        for u in us:
            k = self.a.kind[u]
            if k not in rows:
                rows[k] = self.tabled(u, some) if self.tables is not None else np.array([self.known(u, v) for v in some], np.int64)
            yield (rows[k][which] << 24) + (whole == np.uint64(self.a.whole[u]))

    def rows(self, us: list[int], vs: list[int], keep: list | None = None) -> np.ndarray:
        """Best totals of all us with the first 0 .. len(vs) of vs."""
        best = np.zeros(len(vs) + 1, np.int64)
        for s in self.scores(us, vs):
            new = best.copy()
            new[1:] = np.maximum(best[1:], best[:-1] + s)
            best = np.maximum.accumulate(new)
            if keep is not None:
                keep.append(best)
        return best

    def aligned(self, us: list[int], vs: list[int]) -> list[tuple[int, int]]:
        """The pairs of a best alignment of two lists of siblings."""
        out, todo = [], [(us, vs)]
        while todo:
            us, vs = todo.pop()
            if not us or not vs:
                continue
            if len(us) * len(vs) > TABLE_CELLS and len(us) > 1:
                half = len(us) // 2
                front = self.rows(us[:half], vs)
                back = self.rows(us[half:][::-1], vs[::-1])[::-1]
                cut = int((front + back).argmax())
                todo += [(us[:half], vs[:cut]), (us[half:], vs[cut:])]
                continue
            keep = [np.zeros(len(vs) + 1, np.int64)]
            self.rows(us, vs, keep)
            i, j = len(us), len(vs)
            while i and j:
                if keep[i][j] == keep[i - 1][j]:
                    i -= 1
                elif keep[i][j] == keep[i][j - 1]:
                    j -= 1
                else:
                    i, j = i - 1, j - 1
                    out.append((us[i], vs[j]))
        return out

    def pairs(self) -> list[tuple[int, int]]:
        """All matched nodes, from the roots down."""
        out, todo = [], [(0, 0)] if self.a.labels[0] == self.b.labels[0] else []
        while todo:
            x, y = todo.pop()
            out.append((x, y))
            ends, us, vs = self.middle(x, y, True)
            todo += ends
            if us and vs:
                self.value(x, y)
                ps, qs = {self.a.kind[u]: u for u in us}.values(), {self.b.kind[v]: v for v in vs}.values()
                if len(ps) * len(qs) > self.few_pairs and self.tables is None:
                    self.by_depth()
                for p in ps if self.tables is None else ():
                    for q in qs:
                        self.value(p, q)
                todo += self.aligned(us, vs)
        return out


def match(a: Shape, b: Shape) -> int:
    """Number of nodes that simple tree matching matches."""
    return Matching(a, b).value(0, 0)


def _by_owner(owners: list[int], texts: list[str]) -> dict[int, list[str]]:
    out: dict[int, list[str]] = {}
    for o, t in zip(owners, texts):
        out.setdefault(o, []).append(t)
    return out


def same_nodes(reference: Shape, page: Shape) -> list[int]:
    """Nodes of the reference that match a node with the same texts on the page."""
    return [i for i, j in Matching(reference, page).pairs() if i in reference.texts and reference.texts[i] == page.texts.get(j)]


def label_number(label: str) -> int:
    return int(np.uint64(xxhash.xxh64_intdigest(label.encode("utf-8", "replace"))).view(np.int64))


def block_key(path: int, text: str) -> int:
    return int(np.uint64(xxhash.xxh64_intdigest(text.encode("utf-8", "replace"), path)).view(np.int64))


TREES = pa.schema(
    [
        ("page_id", pa.int64()), ("url", pa.string()), ("digest", pa.int64()), ("layout", pa.int64()), ("parents", pa.list_(pa.int32())), ("labels", pa.list_(pa.int64())),
        ("blocks", pa.list_(pa.struct([("node", pa.int32()), ("key", pa.int64()), ("main", pa.bool_()), ("text", pa.string())]))),
    ]
)
TREES_DDL = "page_id long, url string, digest long, layout long, parents array<int>, labels array<long>, blocks array<struct<node:int,key:long,main:boolean,text:string>>"


def tree_row(page: str | None) -> tuple[int, list, list, list]:
    t = Tree(page)
    rows = [{"node": o, "key": block_key(p, x), "main": m, "text": x} for o, p, m, x in zip(t.owners, t.paths, t.main, t.texts)]
    return int(np.uint64(t.layout).view(np.int64)), t.parents, [label_number(x) for x in t.labels], rows


def trees(pages: DataFrame) -> DataFrame:
    """Every page's block tree with its host: one row a page, parsed once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 200):
                part = batch.slice(i, 200)
                made = [tree_row(x) for x in part.column(3).to_pylist()]
                columns = [pa.array([m[k] for m in made], TREES.field(3 + k).type) for k in range(4)]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), part.column(2), *columns], schema=TREES)

    html = F.col("html").cast("string")
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.xxhash64(html).alias("digest"), html.alias("html"))
    return rows.mapInArrow(lean(run), TREES_DDL).withColumn("host", host(F.col("url")))


def host(url: Column) -> Column:
    return F.lower(F.coalesce(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", 1), F.lit("")))


SHAPE = ["parents", "labels", "blocks"]


def templates(parsed: DataFrame) -> DataFrame:
    """host, layout, template (keys of blocks): what is the same on nearly all distinct pages of a layout."""
    distinct = parsed.select("host", "layout", "digest").distinct()
    groups = distinct.groupBy("host", "layout").agg(F.count("*").alias("pages"), F.min("digest").alias("digest")).where(F.col("pages") >= LEAST_PAGES)
    groups = stage(groups, "wrapper-groups")
    n = groups.count()
    # equal digests are equal pages, so any of them will do
    chosen = parsed.join(broadcast_if_small(groups, n, 60), ["host", "layout", "digest"]).dropDuplicates(["host", "layout"])
    references = stage(chosen.select("host", "layout", "pages", *(F.col(c).alias(f"r_{c}") for c in SHAPE)), "wrapper-references")
    weight = F.sum(F.size("r_parents") * 12 + F.aggregate("r_blocks", F.lit(0), lambda s, b: s + F.length(b["text"]) * 2 + 16))
    size = references.agg(weight.alias("n")).first()["n"] or 0
    joined = parsed.join(broadcast_if_small(references, 1, size), ["host", "layout"])

    def ready(parents, labels, blocks_) -> Shape:
        return Shape(parents, labels, _by_owner([b["node"] for b in blocks_], [b["text"] for b in blocks_]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[tuple, Shape] = {}
        for batch in batches:
            for at in range(0, batch.num_rows, 200):
                part = batch.slice(at, 200)
                hosts, layouts, digests = (part.column(i).to_pylist() for i in range(3))
                out = []
                for i, key in enumerate(zip(hosts, layouts)):
                    if key not in known:
                        if len(known) > 1000:
                            known.clear()
                        known[key] = ready(*(part.column(6 + k)[i].as_py() for k in range(3)))
                    out.append(same_nodes(known[key], ready(*(part.column(3 + k)[i].as_py() for k in range(3)))))
                yield pa.RecordBatch.from_arrays([pa.array(hosts, pa.string()), pa.array(layouts, pa.int64()), pa.array(digests, pa.int64()), pa.array(out, pa.list_(pa.int32()))], names=["host", "layout", "digest", "same"])

    shapes = joined.select("host", "layout", "digest", *SHAPE, *(f"r_{c}" for c in SHAPE))
    same = shapes.mapInArrow(lean(run), "host string, layout long, digest long, same array<int>").dropDuplicates(["host", "layout", "digest"])
    counts = same.select("host", "layout", F.explode("same").alias("node")).groupBy("host", "layout", "node").agg(F.count("*").alias("n"))
    blocks_ = references.select("host", "layout", "pages", F.explode("r_blocks").alias("b")).where(~F.col("b.main"))
    found = blocks_.select("host", "layout", "pages", F.col("b.node").alias("node"), F.col("b.key").alias("key")).join(counts, ["host", "layout", "node"])
    return found.where(F.col("n") >= F.col("pages") * TEMPLATE_SHARE).groupBy("host", "layout").agg(F.collect_set("key").alias("template"))


def content(blocks_: Column, template: Column) -> Column:
    """Main text of a page's blocks: what is no template; only what article and main hold where that is half of it."""
    kept = F.filter(blocks_, lambda b: b["main"] | ~F.coalesce(F.array_contains(template, b["key"]), F.lit(False)))
    total = lambda rows: F.aggregate(rows, F.lit(0).cast("long"), lambda s, b: s + F.length(b["text"]))
    inside = F.filter(kept, lambda b: b["main"])
    best = F.when((F.size(inside) > 0) & (2 * total(inside) >= total(kept)), inside).otherwise(kept)
    return F.array_join(F.transform(best, lambda b: b["text"]), "\n")


def main_text(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars for every row. Null or empty html gives an empty text; a null url has no host and is
    wrapped with the other such pages; null page_ids are pages like any other; other columns are ignored; repeated rows
    repeat, and count once for the template; an empty table gives no row."""
    parsed = stage(trees(pages), "wrapper-trees")
    found = stage(templates(parsed), "wrapper-templates")
    size = found.agg(F.sum(F.size("template") * 8 + 100).alias("n")).first()["n"] or 0
    joined = parsed.select("page_id", "url", "host", "layout", "blocks").join(broadcast_if_small(found, 1, size), ["host", "layout"], "left")
    out = joined.select("page_id", "url", content(F.col("blocks"), F.col("template")).alias("text"))
    return out.withColumn("n_chars", F.length("text").cast("long"))


def op6_wrapper(spark: SparkSession, sf_dir: str) -> DataFrame:
    return main_text(table(spark, sf_dir, "pages", "page_id", "url", "html"))
