"""Main-text extraction by wrapper induction over the pages of a host.

A page becomes a folded tree of its block elements: neighbours of one label are one node that holds all their texts.
Trees of a host's pages are aligned by simple tree matching to a growing template. A text that most pages have at the
same template node is constant and belongs to the wrapper; the others fill slots. What a slot weighs is the mean of its
varying text outside links over all pages that have it: the content lies where, from the root down, one element outweighs
its siblings together. Inside it, slots made of links, records that repeat around a constant field, and constants go.

What tags, classes, ids and roles say only weighs: by a factor of HINT on hosts with enough pages, and more on hosts with
too few to tell slots from constants. Inside the content, an element that says it is a menu, an advert, comments and the
like goes unless it outweighs the rest. Hosts are dealt into groups of about GROUP_PAGES pages, each with a template of
its own, so that a large host is no single task.
"""

from __future__ import annotations

import html as html_entities
import math
import re
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

GROUP_PAGES = 128
#: Hosts with more than GROUP_PAGES pages whose counts may be broadcast (under 20 MB).
BROADCAST_HOSTS = 200_000
#: A text is constant if it stands in this share of the pages that have its node, and in at least so many.
CONSTANT_SHARE, CONSTANT_PAGES = 0.5, 4
#: Factor of what names say, on hosts with FEW pages or more and on others.
HINT, FEW, HINT_FEW = 2.0, 8, 32.0
#: A slot is made of links from this share of its characters on.
LINK_SHARE = 0.6
#: Cells of rows of weights that an alignment holds at a time.
ROW_CELLS = 1 << 22
#: Texts from this length on tell copies of one article.
LONG = 40
RESULT_SCHEMA = "page_id bigint, url string, text string, n_chars bigint"

# Element names of HTML by their role here.
_RAW = frozenset("script style noscript template textarea iframe object svg math title select option button canvas audio video".split())
_VOID = frozenset("area base br col embed hr img input link meta source track wbr param".split())
_BLOCK = frozenset(
    "html body main article section div p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd table thead tbody tfoot tr td th caption blockquote pre address figure "
    "figcaption header footer nav aside form fieldset details summary dialog center hr menu search legend head".split()
)
_DROPPED = frozenset("head nav header footer aside form menu dialog search fieldset".split())
_CLOSES_P = _BLOCK - {"html", "body", "head"}
_SIBLINGS = {"li": ("li", ("ul", "ol", "menu")), "dt": ("dt dd", ("dl",)), "dd": ("dt dd", ("dl",)), "tr": ("tr td th", ("table",)), "td": ("td th", ("tr", "table")), "th": ("td th", ("tr", "table"))}
_NOISE = frozenset(
    "ad ads adv advert adverts advertisement advertising banner promo promotion sponsor sponsored nav navbar navigation menu breadcrumb breadcrumbs sidebar "
    "footer header masthead comment comments disqus reply replies cookie cookies consent notice notices alert popup modal overlay share sharing social "
    "related recommended newsletter subscribe signup login widget pagination pager toolbar skip gdpr paywall complementary contentinfo navigation search form".split()
)

#: A quoted value may hold so many "<"; a tag whose quotes do not close ends at the next ">".
_VALUE = r"""(?:"[^"<]*+(?:<[^"<]*+){0,64}+"|'[^'<]*+(?:<[^'<]*+){0,64}+')"""
_TOKEN = re.compile(rf"""<!--.*?(?:-->|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*+)((?:[^>"']*+(?:{_VALUE}[^>"']*+)*+(?=>)|[^>]*+))>""", re.S)
_ATTRIBUTE = re.compile(r"""([^\s"'>/=]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
#: The page and its content are never noise themselves.
_CONTENT = frozenset("html body main article".split())
#: A noise name beside one of these says what an element has or lacks, not what it is.
_ABOUT = frozenset("no not without has have with is open closed enabled disabled".split())
_NAME_PART = re.compile(r"[A-Za-z]+")
_END_RAW = {tag: re.compile(rf"</{tag}\b[^>]*>", re.I) for tag in _RAW}
_HOST = r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)"


class Node:
    """An element, or neighbouring ones of one label: count tells how many."""

    __slots__ = ("label", "tag", "noise", "kids", "number", "parent", "count")

    def __init__(self, label: str, tag: str, noise: bool, number: int, parent: int):
        self.label, self.tag, self.noise, self.kids, self.number, self.parent, self.count = label, tag, noise, [], number, parent, 1


def _marks(attributes: str) -> tuple[str, bool]:
    """A label part, and whether class, id or role name what is no article."""
    label, noise = "", False
    for m in _ATTRIBUTE.finditer(attributes):
        name, value = m[1].lower(), m[2] or m[3] or m[4] or ""
        if name == "hidden" or name == "aria-hidden":
            noise = noise or name == "hidden" or value == "true"
        elif name in ("class", "id", "role"):
            label += "." + "-".join(p.lower() for p in _NAME_PART.findall(value))
            for word in value.lower().split():
                parts = _NAME_PART.findall(word)
                noise = noise or not _NOISE.isdisjoint(parts) and _ABOUT.isdisjoint(parts)
    return label, noise


class Page:
    """The folded block tree of a page and its texts in page order, as (node number, text, share of it in links).

    Nodes stand in order of creation, parents before children. Nothing here recurses: depth is bounded by memory alone.
    """

    def __init__(self, source: str):
        self.root = Node("#root", "", False, 0, 0)
        self.nodes, self.texts = [self.root], []
        self._open, self._count = [self.root], Counter()
        self._buffer: list[str] = []
        self._linked, self._in_link = 0, False
        at, end, last = 0, len(source), source.rfind(">")
        while at < end:
            m = _TOKEN.search(source, at) if at <= last else None
            if not m:
                self._add(source[at:].partition("<!--")[0])
                break
            if m.start() > at:
                self._add(source[at : m.start()])
            at = m.end()
            if m[2]:
                tag = m[2].lower()
                if m[1]:
                    self._close(tag)
                elif tag in _RAW:
                    close = _END_RAW[tag].search(source, at)
                    at = close.end() if close else end
                    self._buffer.append(" ")
                else:
                    self._start(tag, m[3])
        self._flush()

    def _add(self, raw: str) -> None:
        self._buffer.append(raw)
        if self._in_link:
            self._linked += len(raw)

    def _flush(self) -> None:
        if self._buffer:
            raw = "".join(self._buffer)
            self._buffer.clear()
            text = " ".join((html_entities.unescape(raw) if "&" in raw else raw).split())
            if text:
                self.texts.append((self._open[-1].number, text, min(1.0, self._linked / len(raw))))
            self._linked = 0

    def _pop_to(self, place: int) -> None:
        self._flush()
        self._count.subtract(n.tag for n in self._open[place:])
        del self._open[place:]

    def _last_open(self, tags: tuple[str, ...] | list[str], stop: tuple[str, ...] = ()) -> int:
        if not any(self._count[t] for t in tags):
            return 0
        for k in range(len(self._open) - 1, 0, -1):
            if self._open[k].tag in tags:
                return k
            if self._open[k].tag in stop:
                return 0
        return 0

    def _start(self, tag: str, attributes: str) -> None:
        if tag == "br":
            self._buffer.append(" ")
            return
        if tag == "a":
            self._in_link = True
        label, noise = _marks(attributes) if attributes else ("", False)
        noise = (noise or tag in _DROPPED) and tag not in _CONTENT
        if tag not in _BLOCK:
            return  # an inline element: its text belongs to the block around it
        if tag in _VOID:
            if tag == "hr":
                self._flush()
            return
        if tag in _CLOSES_P and (k := self._last_open(("p",), ("table", "td", "th", "article", "section", "div", "li"))):
            self._pop_to(k)
        if tag in _SIBLINGS and (k := self._last_open(_SIBLINGS[tag][0].split(), _SIBLINGS[tag][1])):
            self._pop_to(k)
        self._flush()
        above = self._open[-1]
        label = tag + label
        if above.kids and above.kids[-1].label == label:
            node = above.kids[-1]
            node.count += 1
        else:
            node = Node(label, tag, noise, len(self.nodes), above.number)
            above.kids.append(node)
            self.nodes.append(node)
        self._count[tag] += 1
        self._open.append(node)

    def _close(self, tag: str) -> None:
        if tag == "a":
            self._in_link = False
        if k := self._last_open((tag,)):
            self._pop_to(k)
        elif tag in _BLOCK:
            self._flush()

    def shape(self) -> tuple:
        """Labels and parents in order of creation: equal for pages of one tree."""
        return tuple((n.label, n.parent) for n in self.nodes)


class TemplateNode:
    __slots__ = ("label", "kids", "number")

    def __init__(self, label: str, number: int):
        self.label, self.kids, self.number = label, [], number


class _Shapes:
    """Subtrees by number, one for all that are equal: label, numbers of the children, nodes and height of each."""

    def __init__(self):
        self.label, self.kids, self.nodes, self.height = [], [], [], []
        self._known: dict[tuple, int] = {}

    def numbered(self, root) -> dict[int, int]:
        """Number of every node's subtree, by the node's id."""
        order, out = [root], {}
        for node in order:
            order.extend(node.kids)
        for node in reversed(order):
            kids = tuple(out[id(k)] for k in node.kids)
            number = self._known.setdefault((node.label, kids), len(self.label))
            if number == len(self.label):
                self.label.append(node.label)
                self.kids.append(kids)
                self.nodes.append(1 + sum(self.nodes[k] for k in kids))
                self.height.append(1 + max((self.height[k] for k in kids), default=0))
            out[id(node)] = number
        return out

    def open(self, p: int, q: int) -> bool:
        """Whether the size of the match of two subtrees with one label is to be found out."""
        return p != q and bool(self.kids[p]) and bool(self.kids[q])


class _Alignment:
    """The best order-preserving match of two lists of subtrees; size(p, q) is asked for equal labels only.

    Of the table of best sums by (left, right) children, rows stay at root distance, and those between are made again on
    the way back, so that wide lists need little memory.
    """

    def __init__(self, left: tuple[int, ...], right: tuple[int, ...], shapes: _Shapes, size):
        self.left, self.right, self.size, self.label = left, right, size, shapes.label
        self._rows: dict[int, np.ndarray] = {}
        places: dict[str, list[int]] = defaultdict(list)
        for j, q in enumerate(right):
            places[shapes.label[q]].append(j)
        self._places = {label: np.array(at) for label, at in places.items()}
        self._step = math.isqrt(len(left)) + 1

    def _weights(self, i: int) -> np.ndarray:
        p = self.left[i]
        if p not in self._rows:
            if len(self._rows) * len(self.right) > ROW_CELLS:
                self._rows.clear()
            row, at = np.zeros(len(self.right), np.int32), self._places.get(self.label[p])
            if at is not None:
                row[at] = [self.size(p, self.right[j]) for j in at.tolist()]
            self._rows[p] = row
        return self._rows[p]

    def _next(self, row: np.ndarray, i: int) -> np.ndarray:
        out = np.zeros_like(row)
        np.maximum.accumulate(np.maximum(row[1:], row[:-1] + self._weights(i)), out=out[1:])
        return out

    def total(self) -> int:
        row = np.zeros(len(self.right) + 1, np.int32)
        for i in range(len(self.left)):
            row = self._next(row, i)
        return int(row[-1])

    def pairs(self) -> list[tuple[int, int]]:
        """Matched places, from the last back."""
        row, kept = np.zeros(len(self.right) + 1, np.int32), []
        for i in range(len(self.left)):
            if i % self._step == 0:
                kept.append(row)
            row = self._next(row, i)
        out, i, j = [], len(self.left), len(self.right)
        first, rows = i, []  # rows of the table from first on
        while i and j:
            if i <= first:
                first = (i - 1) // self._step * self._step
                rows = [kept[first // self._step]]
                while first + len(rows) <= i:
                    rows.append(self._next(rows[-1], first + len(rows) - 1))
            best, above, own = rows[i - first][j], rows[i - 1 - first], self._weights(i - 1)[j - 1]
            if own and best == above[j - 1] + own:
                i, j = i - 1, j - 1
                out.append((i, j))
            elif best == above[j]:
                i -= 1
            else:
                j -= 1
        return out


def tree_match(a, b) -> tuple[int, list[tuple]]:
    """Simple tree matching: (size of the largest order-preserving match of two trees with equal roots, matched pairs).

    Sizes are found by pair of different subtrees, the lower ones first, so that records that repeat cost nothing more.
    Pairs of nodes are listed from the roots down.
    """
    if a.label != b.label:
        return 0, []
    shapes = _Shapes()
    mine, other = shapes.numbered(a), shapes.numbered(b)
    met = [(mine[id(a)], other[id(b)])]
    seen = set(met)
    for p, q in met:
        if not shapes.open(p, q):
            continue
        named: dict[str, list[int]] = defaultdict(list)
        for v in set(shapes.kids[q]):
            named[shapes.label[v]].append(v)
        for u in set(shapes.kids[p]):
            fresh = [(u, v) for v in named.get(shapes.label[u], ()) if (u, v) not in seen and shapes.open(u, v)]
            seen.update(fresh)
            met += fresh
    sizes: dict[tuple[int, int], int] = {}

    def size(p: int, q: int) -> int:
        if p == q:
            return shapes.nodes[p]
        return sizes.get((p, q), 1)  # one of them has no children

    def aligned(p: int, q: int) -> _Alignment:
        return _Alignment(shapes.kids[p], shapes.kids[q], shapes, size)

    for p, q in sorted(met, key=lambda m: shapes.height[m[0]]):
        if shapes.open(p, q):
            sizes[p, q] = aligned(p, q).total() + 1
    matched, chosen = [(a, b)], {}
    for x, y in matched:
        p, q = mine[id(x)], other[id(y)]
        if p == q:
            matched += reversed(list(zip(x.kids, y.kids)))
        elif shapes.open(p, q):
            if (p, q) not in chosen:
                chosen[p, q] = aligned(p, q).pairs()
            matched += [(x.kids[i], y.kids[j]) for i, j in chosen[p, q]]
    return size(*met[0]), matched


class Template:
    """The union of aligned trees; align() gives the template node of every page node."""

    def __init__(self):
        self.root, self.size = TemplateNode("#root", 0), 1
        self._known: dict[tuple, list[int]] = {}

    def align(self, page: Page) -> list[int]:
        shape = page.shape()
        if shape not in self._known:
            to = {id(b): a for a, b in tree_match(self.root, page.root)[1]}
            self._merge(page, to)
            self._known[shape] = [to[id(n)].number for n in page.nodes]
        return self._known[shape]

    def _merge(self, page: Page, to: dict) -> None:
        for other in page.nodes:
            own, place = to[id(other)], 0
            spots = {id(k): i for i, k in enumerate(own.kids)}
            fresh: dict[int, list[TemplateNode]] = defaultdict(list)
            for kid in other.kids:
                if id(kid) in to:
                    place = spots[id(to[id(kid)])] + 1
                else:
                    to[id(kid)] = TemplateNode(kid.label, self.size)
                    self.size += 1
                    fresh[place].append(to[id(kid)])
            if fresh:
                own.kids = [k for i in range(len(own.kids) + 1) for k in (*fresh.get(i, ()), *own.kids[i : i + 1])]


class Wrapper:
    """What the aligned pages of a host say about each template node."""

    def __init__(self, pages: list[Page | None], induce: bool = True, hints: bool = True):
        self.hints = hints
        template = Template()
        self.spots = [template.align(p) if p else [] for p in pages]
        some = [(p, s) for p, s in zip(pages, self.spots) if p]
        seen: dict[tuple[int, str], set[int]] = defaultdict(set)
        having = Counter()
        for number, (page, spot) in enumerate(some):
            for node, text, _ in page.texts:
                seen[spot[node], text].add(number)
            having.update({spot[n] for n, _, _ in page.texts})
        self.constant = {k for k, v in seen.items() if induce and len(v) >= max(CONSTANT_PAGES, CONSTANT_SHARE * having[k[0]])}
        self.factor = (HINT if len(some) >= FEW else HINT_FEW) if hints else 1.0
        self.weight, self.chars, self.linked, self.records, times = Counter(), Counter(), Counter(), Counter(), Counter()
        for page, spot in some:
            for t, (weight, chars, linked, records) in zip(spot, self._own(page, spot)):
                times[t] += 1
                self.weight[t] += weight
                self.chars[t] += chars
                self.linked[t] += linked
                self.records[t] += records
        for t, n in times.items():
            self.weight[t] /= n

    def _own(self, page: Page, spot: list[int]) -> list[list[float]]:
        """For each node's subtree: characters that vary and are no link, all, those in links, records around a constant."""
        out = [[0.0, 0, 0.0, 0] for _ in page.nodes]
        for node, text, link in page.texts:
            fixed = (spot[node], text) in self.constant
            row = out[node]
            row[0] += 0 if fixed else len(text) * (1 - link)
            row[1] += len(text)
            row[2] += len(text) * link
            # A field of several records has its constant several times in one page.
            row[3] += fixed
        for node in reversed(page.nodes[1:]):
            above = out[node.parent]
            for k in range(4):
                above[k] += out[node.number][k]
        return [[w, c, l, int(n.count > 1 and bool(n.kids) and r >= n.count)] for (w, c, l, r), n in zip(out, page.nodes)]

    def _value(self, node: Node, spot: list[int]) -> float:
        value = self.weight[spot[node.number]]
        if node.noise:
            return value / self.factor
        return value * self.factor if node.tag in ("article", "main") else value

    def content(self, page: Page, spot: list[int]) -> Node:
        """The element that holds the content: from the root down, while one child with children outweighs all others."""
        at = page.root
        texts = Counter()
        for node, text, link in page.texts:
            texts[node] += 0 if (spot[node], text) in self.constant else len(text) * (1 - link)
        while at.kids:
            values = [self._value(k, spot) for k in at.kids]
            best = max(range(len(values)), key=values.__getitem__)
            if not at.kids[best].kids or 2 * values[best] <= sum(values) + texts[at.number]:
                break
            at = at.kids[best]
        return at

    def dropped(self, page: Page, spot: list[int], top: Node) -> list[bool]:
        """Which nodes are outside the content, or inside and made of links, of records, or called something else."""
        inside, out = [False] * len(page.nodes), [True] * len(page.nodes)
        whole = self.weight[spot[top.number]]
        for node in page.nodes:
            inside[node.number] = node is top or node.number > 0 and inside[node.parent]
            if not inside[node.number]:
                continue
            t = spot[node.number]
            links = self.linked[t] > LINK_SHARE * self.chars[t] > 0
            named = self.hints and node.noise and 2 * self.weight[t] <= whole and not (node.tag == "header" and not links)
            out[node.number] = node is not top and (out[node.parent] or links or bool(self.records[t]) or named)
        return out

    def heading(self, page: Page, spot: list[int], top: Node) -> set[int]:
        """Heading nodes before the content, under its nearest ancestor that has any, if the content has none."""
        heads = [n for n in page.nodes if n.tag in ("h1", "h2")]
        if not heads or top.number == 0:
            return set()
        above, at = {}, top
        while at.number:
            above[at.parent] = len(above)
            at = page.nodes[at.parent]
        inside = [False] * len(page.nodes)
        for n in page.nodes:
            inside[n.number] = n is top or n.number > 0 and inside[n.parent]
        if any(inside[n.number] for n in heads):
            return set()
        near = [(above[n.parent], n.number) for n in heads if n.parent in above and n.number < top.number and n.tag == "h1" and not n.noise]
        return {n for d, n in near if d == min(near)[0]}


def _clusters(texts: list[set[str]]) -> list[int]:
    """Pages that share half of their long texts, directly or through others, have one number."""
    number = list(range(len(texts)))
    for i, own in enumerate(texts):
        for j in range(i):
            if number[i] != number[j] and own and texts[j] and 2 * len(own & texts[j]) >= min(len(own), len(texts[j])):
                old, new = number[i], number[j]
                number = [new if x == old else x for x in number]
    return number


def extract(sources: list[str | None], induce: bool = True, hints: bool = True) -> list[str]:
    """Main texts of pages of one host (null: empty); the pages' order decides only how the template grows.

    induce: False takes no text for constant. hints: False leaves tags, classes, ids and roles unread.
    """
    pages = [Page(s) if s else None for s in sources]
    wrapper = Wrapper(pages, induce, hints)
    slots: list[list[tuple[int, str]]] = []
    for page, spot in zip(pages, wrapper.spots):
        if not page:
            slots.append([])
            continue
        top = wrapper.content(page, spot)
        out, heads = wrapper.dropped(page, spot, top), wrapper.heading(page, spot, top)
        slots.append([(spot[n], t) for n, t, _ in page.texts if not out[n] or n in heads])
    if induce:
        # Copies of one article are one witness: they must not make it a constant.
        cluster = _clusters([{t for _, t in page if len(t) >= LONG} for page in slots])
        seen: dict[tuple[int, str], set[int]] = defaultdict(set)
        having: dict[int, set[int]] = defaultdict(set)
        for number, page in zip(cluster, slots):
            for n, t in page:
                seen[n, t].add(number)
                having[n].add(number)
        fixed = {k for k, v in seen.items() if len(v) >= max(CONSTANT_PAGES, CONSTANT_SHARE * len(having[k[0]]))}
        slots = [[(n, t) for n, t in page if (n, t) not in fixed] for page in slots]
    return ["\n\n".join(t for _, t in page) for page in slots]


def extract_pages(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every page.

    Null or empty html gives an empty text; pages without a host share the empty one. Rows that repeat a page_id each
    give a row. Extra columns are ignored. Pages of any depth and size pass; the work grows with their size. One shuffle of the pages; none of a host's pages need meet in one task.
    """
    slim = pages.select("page_id", "url", "html", F.coalesce(F.lower(F.regexp_extract("url", _HOST, 1)), F.lit("")).alias("host"))
    large = slim.groupBy("host").agg(F.count("*").alias("n")).where(F.col("n") > GROUP_PAGES)
    large = large.select("host", F.ceil(F.col("n") / GROUP_PAGES).cast("int").alias("groups"))
    if large.count() <= BROADCAST_HOSTS:
        large = F.broadcast(large)
    part = F.pmod(F.xxhash64("page_id", "url"), F.coalesce("groups", F.lit(1))).cast("int")
    dealt = slim.join(large, "host", "left").select("page_id", "url", "html", "host", part.alias("part"))

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by([("page_id", "ascending"), ("url", "ascending")])
        texts = extract(table["html"].to_pylist())
        return pa.table([table["page_id"], table["url"], pa.array(texts, pa.string()), pa.array(list(map(len, texts)), pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return dealt.groupBy("host", "part").applyInArrow(run, RESULT_SCHEMA)
