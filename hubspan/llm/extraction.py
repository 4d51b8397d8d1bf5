"""Main text of web pages by composite text density."""

from __future__ import annotations

import html
import math
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Kinds of elements, and the words in class, id or role that mark what is not the article.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
DROPPED = frozenset(
    "script style noscript template head title nav aside footer form button select option input textarea label fieldset iframe object embed svg canvas math audio video map dialog menu noembed noframes".split()
)
BLOCK = frozenset(
    "address article aside blockquote body br center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
CLOSES_P = BLOCK - {"br", "td", "th", "tr", "tbody", "thead", "tfoot", "html", "body"}
HINT = re.compile(
    r"(?:^|[-_\s])(?:ad|ads|adv|advert|adverts|advertisement|advertising|adsense|banner|breadcrumb|breadcrumbs|comment|comments|commentlist|cookie|cookies|consent|disqus|footer|footers|gdpr|menu|menus|menubar|modal|nav|navbar|navigation|topnav|subnav|sidenav|mainnav|leftnav|rightnav|newsletter|notice|notices|alert|pager|pagination|popup|promo|promoted|promotion|related|recommended|recommendations|replies|reply|respond|share|sharing|sidebar|sidebars|side|signup|skip|social|sponsor|sponsored|subscribe|subscription|toolbar|tooltip|topbar|bottombar|widget|widgets|overlay|login|search|complementary|contentinfo|dialog|hidden)(?:$|[-_\s\d])",
    re.I,
)
#: A header's mark counts outside of an article only.
HEADER = re.compile(r"(?:^|[-_\s])(?:header|headers|masthead|banner)(?:$|[-_\s\d])", re.I)
#: Such a mark holds even around or on an article element.
READERS = re.compile(r"(?:^|[-_\s])(?:comment|comments|commentlist|disqus|reply|replies|respond|related|recommended|recommendations|promo|promoted|sponsored|ad|ads|advert|advertisement)(?:$|[-_\s\d])", re.I)

TOKEN = re.compile(r"<!--.*?(?:-->|$)|<!\[CDATA\[(.*?)(?:\]\]>|$)|<[!?][^>]*(?:>|$)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*(?:\"|$)|'[^']*(?:'|$))*)(?:>|$)", re.S)
ATTRIBUTE = re.compile(r"([^\s=/\"'>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.S)
SPACE = re.compile(r"\s+")


class Node:
    """An element; `items` are its texts and elements in order."""

    __slots__ = ("chars", "density", "hidden", "items", "link_chars", "link_tags", "most", "name", "parent", "readers", "sum", "tags", "taken")

    def __init__(self, name: str, parent: Node | None, hidden: bool = False):
        self.name, self.parent, self.hidden, self.items = name, parent, hidden, []
        self.chars = self.tags = self.link_chars = self.link_tags = 0
        self.density = self.sum = self.most = 0.0
        self.taken = self.readers = False


HUMP = re.compile(r"(?<=[a-z0-9])(?=[A-Z])")
HEADINGS = frozenset(("h1", "h2", "h3", "h4", "h5", "h6", "article", "main"))


def _in_article(node: Node | None) -> bool:
    while node is not None:
        if node.name in ("article", "main"):
            return True
        node = node.parent
    return False


def _hidden(name: str, raw: str, parent: Node) -> bool:
    """Whether an element is none of the article's, by its kind and by what its class, id and role say."""
    if name in DROPPED:
        return True
    if name == "header":
        return not _in_article(parent)
    if not raw or name in ("html", "body"):
        return False
    hint = READERS if name in ("article", "main") else HINT
    for key, a, b, c in ATTRIBUTE.findall(raw):
        k = key.lower()
        if k in ("class", "id", "role"):
            said = HUMP.sub("-", a or b or c)
            if hint.search(said) or (HEADER.search(said) and name not in HEADINGS and not _in_article(parent)):
                return True
        elif k == "hidden" or (k == "aria-hidden" and (a or b or c).lower() == "true") or (k == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", a or b, re.I)):
            return True
    return False


_QUOTES = {ord(c): " " for c in "\"'="}


def _uncover(node: Node | None) -> None:
    """What holds an article is no sidebar or notice, whatever its class says; unless it holds readers' comments or adverts."""
    chain = []
    while node is not None:
        if node.hidden and (node.readers or node.name in DROPPED or node.name == "header"):
            return
        chain.append(node)
        node = node.parent
    for x in chain:
        x.hidden = False


def parse(page: str) -> Node:
    """A tree from markup as it comes: open paragraphs, items and cells are closed where they must be, and stray end tags are passed over."""
    root = now = Node("html", None)
    at, n = 0, len(page)
    lowered = None
    while at < n:
        m = TOKEN.search(page, at)
        if m is None:
            now.items.append(page[at:])
            break
        if m.start() > at:
            now.items.append(page[at : m.start()])
        at = m.end()
        name = m[3]
        if name is None:
            if m[1]:
                now.items.append(m[1])
            continue
        name = name.lower()
        if m[2]:
            up = now
            while up is not None and up.name != name:
                up = up.parent
            if name == "p" and up is None:
                continue
            if up is not None and up.parent is not None:
                # A stray inline end tag does not close blocks around it.
                if name not in BLOCK:
                    walk = now
                    while walk is not up:
                        if walk.name in BLOCK:
                            break
                        walk = walk.parent
                    if walk is not up:
                        continue
                now = up.parent
            continue
        raw = m[4].strip()
        if name in ("html", "body"):
            continue
        closing = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr",), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}.get(name)
        if closing or name in CLOSES_P:
            stop = {"li": ("ul", "ol", "menu"), "tr": ("table",), "td": ("tr", "table"), "th": ("tr", "table"), "dt": ("dl",), "dd": ("dl",), "option": ("select",)}.get(name, ())
            up = now
            while up is not None and up.name not in stop:
                if (closing and up.name in closing) or (not closing and up.name == "p"):
                    now = up.parent
                    break
                if not closing and up.name in BLOCK:
                    break
                up = up.parent
        child = Node(name, now, _hidden(name, raw, now))
        now.items.append(child)
        if name in ("article", "main") and not child.hidden:
            _uncover(now)
        elif child.hidden and READERS.search(raw.translate(_QUOTES)):
            child.readers = True
        if name in VOID or raw.endswith("/"):
            continue
        if name in RAW:
            lowered = lowered or page.lower()
            end = lowered.find(f"</{name}", at)
            if end < 0:
                break
            child.items.append(page[at:end])
            close = page.find(">", end)
            at = n if close < 0 else close + 1
            continue
        now = child
    return root


def _measure(root: Node) -> None:
    """Characters, tags, link characters and link tags of every visible element, bottom up, and then the densities."""
    order, stack = [], [root]
    while stack:
        node = stack.pop()
        order.append(node)
        stack += [x for x in node.items if isinstance(x, Node) and not x.hidden]
    for node in reversed(order):
        for x in node.items:
            if isinstance(x, str):
                node.chars += len(SPACE.sub(" ", x).strip())
            elif not x.hidden:
                node.chars += x.chars
                node.tags += x.tags + 1
                node.link_chars += x.link_chars
                node.link_tags += x.link_tags
        if node.name == "a":
            node.link_chars = node.chars
            node.link_tags += 1
    c, lc = max(root.chars, 1), root.link_chars
    for node in reversed(order):
        if node.chars:
            tags, links, link_tags = max(node.tags, 1), max(node.link_chars, 1), max(node.link_tags, 1)
            base = math.log(node.chars / max(node.chars - node.link_chars, 1) * node.link_chars + lc / c * node.chars + math.e)
            node.density = node.chars / tags * math.log(max(node.chars / links * tags / link_tags, 1.0)) / base
        inner = [x for x in node.items if isinstance(x, Node) and not x.hidden]
        node.sum = sum(x.density for x in inner)
        own = sum(len(x.strip()) for x in node.items if isinstance(x, str))
        if own and not node.sum:
            node.sum = node.density
        node.most = max([node.sum, *(x.most for x in inner)])


def _densest(node: Node, most: float) -> Node:
    """The outermost element of the subtree that has the given density sum."""
    queue = [node]
    for x in queue:
        if x.sum >= most:
            return x
        queue += [y for y in x.items if isinstance(y, Node) and not y.hidden]
    return node


def _mark(node: Node, threshold: float) -> None:
    stack = [node]
    while stack:
        x = stack.pop()
        if x.taken or not x.chars or x.density < threshold:
            continue
        _article(_densest(x, x.most)).taken = True
        stack += [y for y in x.items if isinstance(y, Node) and not y.hidden]


def _article(node: Node) -> Node:
    """The article element around a node, if there is one."""
    found, up = node, node
    while up is not None:
        if up.name == "article" or (up.name == "main" and found.name != "article"):
            found = up
        up = up.parent
    return found


def _within_article(node: Node) -> bool:
    stack = [node]
    while stack:
        x = stack.pop()
        if x.name == "article" and x.chars:
            return True
        stack += [y for y in x.items if isinstance(y, Node) and not y.hidden]
    return False


def main_text(page: str) -> str:
    """Article text of a page: blocks in order, one space between."""
    root = parse(page)
    _measure(root)
    if not root.chars:
        return ""
    best = _article(_densest(root, root.most))
    best.taken = True
    if not (best.name == "article" and _within_article(best)):
        threshold, up = best.density, best
        while up is not None:
            threshold = min(threshold, up.density)
            up = up.parent
        _mark(root, threshold)
    out: list[str] = []
    block: list[str] = []

    def flush() -> None:
        text = SPACE.sub(" ", html.unescape("".join(block))).strip()
        if text:
            out.append(text)
        block.clear()

    stack: list[tuple[object, bool]] = [(root, False)]
    while stack:
        x, inside = stack.pop()
        if x is None:
            flush()
        elif isinstance(x, str):
            if inside:
                block.append(x)
        elif not x.hidden:
            inside = inside or x.taken
            if x.name in BLOCK:
                flush()
                stack.append((None, inside))
            stack += [(y, inside) for y in reversed(x.items)]
    flush()
    return " ".join(out)


def extract(pages: DataFrame, html_col: str = "html", keep: tuple[str, ...] = ("page_id", "url")) -> DataFrame:
    """The columns `keep` and text: each page's article.

    Null and empty pages, and pages without visible text, give ''. Elements that are never the article's (menus, headers, footers, sidebars, notices, adverts, forms, scripts,
    styles, comments) leave the tree before the densities are taken; then the subtree with the largest sum of child densities is the article, with every other part whose
    density is no less than the least on the way from that subtree to the body. An article element around it is taken whole. Repeated rows stay; other columns are not read.
    """
    kinds = ", ".join(f"k{i} {pages.schema[c].dataType.simpleString()}" for i, c in enumerate(keep))

    def run(batches):
        for b in batches:
            texts = [main_text(x) if x else "" for x in b.column(len(keep)).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns[: len(keep)], pa.array(texts, pa.string())], [*(f"k{i}" for i in range(len(keep))), "text"])

    sent = pages.select(*[F.col(c).alias(f"k{i}") for i, c in enumerate(keep)], F.col(html_col).alias("html"))
    out = sent.mapInArrow(run, f"{kinds}, text string" if kinds else "text string")
    return out.select(*[F.col(f"k{i}").alias(c) for i, c in enumerate(keep)], "text")


def op3_extraction(spark, sf_dir: str) -> DataFrame:
    found = extract(spark.read.parquet(f"{sf_dir}/pages.parquet"))
    return found.withColumn("n_chars", F.char_length("text").cast("long"))
