"""Main text of a page by composite text density over its element tree."""

from __future__ import annotations

import html as entities
import math
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Element names of the HTML standard by their role here.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template title textarea iframe xmp noembed noframes".split())
INLINE = frozenset(
    "a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark nobr q rb rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split()
)
#: By what they are, never article text.
BESIDE = frozenset("nav footer aside button select dialog menu svg math canvas audio video object embed head input option".split())
ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog menu menubar form".split())
CLOSES_P = frozenset(
    "address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section summary table ul".split()
)
# An element that opens closes these, as far as the list, table or control that it stands in.
CLOSES = {
    "li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "option": ("option",), "td": ("td", "th"), "th": ("td", "th"), "tr": ("tr", "td", "th"),
    "tbody": ("tbody", "thead", "tfoot", "tr", "td", "th"), "thead": ("tbody", "thead", "tfoot", "tr", "td", "th"), "tfoot": ("tbody", "thead", "tfoot", "tr", "td", "th"),
}
FRAMES = frozenset("ul ol menu dir dl table button object select".split())
SCOPES = frozenset("table button object select".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6 header hgroup".split())
# Words in class and id names that speak against article text, and names that speak for it.
MARKS = re.compile(
    r"(?:^|[_-])(?:ads?|adv|advert\w*|adbox|adsense|banner|breadcrumbs?|cookies?\w*|comments?|commentlist|consent|disqus|footer|foot|gdpr|header|masthead|menus?|modal|"
    r"nav|navbar|navigation|newsletter|notices?|notification|pagination|paywall|popup|promo\w*|recommend\w*|related|respond|replies|share|sharing|sidebar|side|skip|social|"
    r"sponsor\w*|subscribe|toolbar|topbar|widget)(?:$|[_-])",
    re.I,
)
SPARED = re.compile(r"(?:no|not|has|have|with|without|hide)[_-].*|(?:article|body|content|entry|main|page|post|story|text)(?:[_-]?(?:article|body|content|text))?", re.I)
HEADER = re.compile(r"(?:.*[_-])?(?:header|masthead)(?:[_-].*)?", re.I)

#: What text counts in an element whose name speaks against it, or that stands outside the elements that a page marks as article.
NAMED, OUTSIDE = 0.005, 0.05
#: The least base of the measure's logarithm: links make it, and at 1 there is none.
LEAST_BASE = 1.2

OPEN = re.compile(r"[a-zA-Z][^\s/>]*")
VALUE = re.compile(r">|=\s*([\"'])")
ATTRIBUTE = re.compile(r"(?:^|\s)(class|id|role|aria-hidden|hidden)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?(?=\s|/|$)", re.I)


class Node:
    """An element. weight: what a character of it counts; named: by element, role or name beside an article; article: the nearest article around it."""

    __slots__ = ("tag", "parent", "kids", "parts", "weight", "named", "article", "marked", "chars", "weighed", "tags", "lchars", "ltags", "density", "total", "inline", "scope", "frame")

    def __init__(self, tag: str, parent: Node | None):
        self.tag, self.parent = tag, parent
        self.kids: list[Node] = []
        self.parts: list[Node | str] = []
        self.weight, self.named, self.article, self.marked = 1.0, False, None, False
        self.chars = self.tags = self.lchars = self.ltags = 0
        self.weighed = 0.0
        self.density = self.total = 0.0


def _speaks_against(attrs: str, in_article: bool) -> bool:
    for m in ATTRIBUTE.finditer(attrs):
        name, value = m[1].lower(), m[2] or m[3] or m[4] or ""
        if name == "hidden" or name == "aria-hidden" and value.lower() == "true" or name == "role" and value.lower() in ROLES:
            return True
        if name in ("class", "id"):
            tokens = value.split()
            if any(SPARED.fullmatch(t) for t in tokens):
                continue
            if any(MARKS.search(t) and not (in_article and HEADER.fullmatch(t)) for t in tokens):
                return True
    return False


def _weigh(node: Node, attrs: str) -> None:
    up = node.parent
    node.article, node.weight, node.named = up.article, up.weight, up.named
    if node.tag in ("article", "main"):
        if up.tag == "form" and up.parent is not None:  # pages of some makers are one form
            node.weight, node.named = up.parent.weight, up.parent.named
        if node.tag == "article" and up.article is not None and up.article.tag == "article":
            node.weight = min(node.weight, OUTSIDE)  # the standard: an article in an article is a comment on it
        node.article = node
    if node.tag in BESIDE or node.tag == "header" and node.article is None:
        node.weight, node.named = 0.0, True
    elif node.tag in ("form", "fieldset") or attrs and node.tag not in ("article", "main") and _speaks_against(attrs, node.article is not None):
        node.weight, node.named = min(node.weight, NAMED), True


class _Tree:
    """Builds a tolerant tree in one pass: each step costs the same however deep or broken a page is.

    Open elements are counted by scope (tables and controls bound what an end tag can
    close), by frame (lists too bound what an opening tag closes) and, for inline ones,
    by the block they are in; a tag that has nothing to close is known at once.
    """

    def __init__(self):
        self.root = Node("html", None)
        self.root.inline, self.root.scope, self.root.frame = {}, {}, {}
        self.stack = [self.root]

    def text(self, s: str) -> None:
        self.stack[-1].parts.append(s)

    def push(self, tag: str, attrs: str, empty: bool) -> None:
        ends = CLOSES.get(tag, ("p",) if tag in CLOSES_P else ())
        frame = self.stack[-1].frame
        while any(frame.get(t) for t in ends):
            self.pop()
        up = self.stack[-1]
        node = Node(tag, up)
        _weigh(node, attrs)
        up.kids.append(node)
        up.parts.append(node)
        if empty:
            return
        node.scope = {} if tag in SCOPES else up.scope
        node.frame = {} if tag in FRAMES else up.frame
        node.inline = up.inline if tag in INLINE else {}
        for held in (node.scope, node.frame):
            held[tag] = held.get(tag, 0) + 1
        if tag in INLINE:
            node.inline[tag] = node.inline.get(tag, 0) + 1
        self.stack.append(node)

    def pop(self) -> Node:
        node = self.stack.pop()
        node.scope[node.tag] -= 1
        node.frame[node.tag] -= 1
        if node.tag in INLINE:
            node.inline[node.tag] -= 1
        return node

    def close(self, tag: str) -> None:
        top = self.stack[-1]
        if (top.inline if tag in INLINE else top.scope).get(tag):
            while self.pop().tag != tag:
                pass


def parse(page: str) -> Node:
    """The page's tree: implied ends of paragraphs, items and cells; ends that match nothing are passed over.

    An attribute's quote that never closes ends quoting for the rest of the page, and
    a tag that the page breaks off in is left out.
    """
    tree = _Tree()
    at, quotes = 0, True
    while True:
        start = page.find("<", at)
        if start < 0:
            if at < len(page):
                tree.text(page[at:])
            return tree.root
        name = OPEN.match(page, start + 1 + page.startswith("/", start + 1))
        if name is None and page[start + 1 : start + 2] not in ("!", "?", "/"):  # a lone sign
            tree.text(page[at : start + 1])
            at = start + 1
            continue
        if start > at:
            tree.text(page[at:start])
        if page.startswith("<!--", start):
            end = page.find("-->", start + 4)
            if end < 0:
                return tree.root
            at = end + 3
            continue
        if name is None:
            end = page.find(">", start)
        else:
            end = name.end()
            while quotes:
                m = VALUE.search(page, end)
                if m is None or m[1] is None:
                    end = m.start() if m else -1
                    break
                end = page.find(m[1], m.end()) + 1
                if not end:
                    quotes = False
            if not quotes:
                end = page.find(">", name.end())
        if end < 0:
            return tree.root
        at = end + 1
        if name is None:
            continue
        tag = name[0].lower()
        if tag in ("html", "body"):
            continue
        if page[start + 1] == "/":
            tree.close(tag)
        elif tag in RAW:
            m = re.compile(rf"</{tag}(?=[\s/>])", re.I).search(page, at)
            end = page.find(">", m.end()) if m else -1
            if end < 0:
                return tree.root
            at = end + 1
        else:
            attrs = page[name.end() : end]
            tree.push(tag, attrs, tag in VOID or attrs.endswith("/"))


def _measure(root: Node) -> list[Node]:
    """Counts from the leaves up; returns elements in page order, root first. No recursion: pages can nest deeply."""
    order, work = [], [root]
    while work:
        node = work.pop()
        order.append(node)
        work.extend(reversed(node.kids))
    # where a page marks its article, what stands outside counts less
    told = any(n.article is not None and n.weight == 1 and any(isinstance(p, str) and not p.isspace() for p in n.parts) for n in order)
    for node in reversed(order):
        if told and node.article is None:
            node.weight = min(node.weight, OUTSIDE)
        own = sum(len(w) for p in node.parts if isinstance(p, str) for w in p.split())
        node.chars += own
        node.weighed += own * node.weight
        for k in node.kids:
            node.chars += k.chars
            node.weighed += k.weighed
            node.tags += k.tags + 1
            node.lchars += k.lchars
            node.ltags += k.ltags
        if node.tag == "a":
            node.lchars, node.ltags = node.chars, node.ltags + 1
    return order


def composite_density(chars: int, tags: int, lchars: int, ltags: int, page_chars: int, page_lchars: int) -> float:
    """Characters per tag, times a logarithm that is small where much of the text is in links.

    Its argument is chars / link chars * tags / link tags; its base is itself the
    logarithm of chars / other chars * link chars + the page's link share * chars + e.
    Counts of nothing are taken as 1, and the base as at least LEAST_BASE.
    """
    if not chars:
        return 0.0
    tags = max(1, tags)
    share = page_lchars / page_chars if page_chars else 0.0
    plain = chars - lchars
    base = math.log(chars / (plain if plain > 0 else 1) * lchars + share * chars + math.e)
    inner = max(1.0, chars / (lchars or 1) * tags / (ltags or 1))
    return chars / tags * math.log(inner) / math.log(max(LEAST_BASE, base))


def _densities(root: Node, order: list[Node]) -> None:
    """Each element's density, times the mean weight of its characters; `total` adds up the blocks right below, and is the density itself where there are none.

    Inline elements are part of their block: emphasis in a paragraph makes it no list.
    """
    for node in reversed(order):
        if node.chars:
            node.density = composite_density(node.chars, node.tags, node.lchars, node.ltags, root.chars, root.lchars) * node.weighed / node.chars
        blocks = [k for k in node.kids if k.tag not in INLINE]
        node.total = sum(k.density for k in blocks) if blocks else node.density


def _text(node: Node, threshold: float) -> str:
    """What stands in a marked element, without elements of less weight that are named, or don't reach the threshold."""
    out: list[str] = []
    work: list[Node | str] = [node]
    while work:
        x = work.pop()
        if isinstance(x, str):
            out.append(entities.unescape(x) if "&" in x else x)
        elif x.weight >= node.weight or not x.named and x.density >= threshold:
            if x.tag == "br" or x.tag not in INLINE:
                out.append(" ")
                work.append(" ")
            work.extend(reversed(x.parts))
    return " ".join("".join(out).split())


def main_text(page: str | None) -> str:
    """The article of a page, empty if it has none.

    Every element of the page has a density. The block with the largest sum of its
    children's densities is the core; the least density on its path to the body is the
    threshold, and of each block at or above it the subtree of the largest sum is text.
    Names, roles and article elements set what a character counts in the densities
    (elements that are never article text, such as nav, count nothing); a block whose
    name speaks against it can be the core, where a page has no article element, but
    doesn't go with one. In text, other blocks of less weight go unless they reach the
    threshold. Titles that stand beside a piece of text, and in an article element what
    else of full weight stands beside it, stay with it.
    """
    if not page:
        return ""
    root = parse(page)
    order = _measure(root)
    _densities(root, order)
    blocks = [n for n in order if n.tag not in INLINE and n.chars]
    if not blocks:
        return ""
    depth: dict[int, int] = {}
    for n in order:
        depth[id(n)] = depth[id(n.parent)] + 1 if n.parent is not None else 0
    if any(n.tag in ("article", "main") for n in order):
        blocks = [n for n in blocks if not n.named]
    core = max(blocks, key=lambda n: (n.total, depth[id(n)]), default=None)
    if core is None or not core.total:
        return ""
    if not core.named:
        blocks = [n for n in blocks if not n.named]
    node, threshold = core, math.inf
    while node is not None:
        threshold = min(threshold, node.density)
        node = node.parent
    best: dict[int, Node] = {}  # block to the block of the largest sum in its subtree
    for n in reversed(blocks):
        top = n
        for k in n.kids:
            if (x := best.get(id(k))) is not None and (x.total, depth[id(x)]) > (top.total, depth[id(top)]):
                top = x
        best[id(n)] = top
    for n in blocks:
        if n.density >= threshold:
            best[id(n)].marked = True
    seen: set[int] = set()
    for n in [n for n in blocks if n.marked]:
        while n.parent is not None and n.parent.parent is not None and id(n.parent) not in seen:  # below the body
            n = n.parent
            seen.add(id(n))
            inside = n.article is not None and n.article.tag == "article"
            for k in n.kids:
                if k.weight >= n.weight and (inside or k.tag in HEADINGS) and k.density > 0:
                    k.marked = True
    texts, work = [], [root]
    while work:
        n = work.pop()
        if n.marked:
            texts.append(_text(n, threshold))
        else:
            work.extend(reversed(n.kids))
    return " ".join(t for t in texts if t)


def extract_pages(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars for each row of pages.

    A null html is an empty page: its text is empty. Repeated rows are extracted each;
    broken markup and any depth of nesting are read in time linear in the page; no
    other column is read.
    """
    kind = dict(pages.dtypes)

    def run(batches):
        for b in batches:
            texts = [main_text(h) for h in b.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column("page_id"), b.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())],
                names=["page_id", "url", "text", "n_chars"],
            )

    rows = pages.select("page_id", "url", F.col("html").cast("string").alias("html"))
    return rows.mapInArrow(run, f"page_id {kind['page_id']}, url {kind['url']}, text string, n_chars long")
