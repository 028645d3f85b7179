"""Main text of HTML by tree scoring.

Paragraphs pass points for their length and commas to their parents and, halved, to
their grandparents and so on; every container's points are discounted by its link
density. The best container and those of its siblings that score or read like it are
the main text, with the headings, lists, quotes, figures and tables beside them.
"""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import require

# Element kinds of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template iframe textarea title svg math object xmp noembed noframes".split())
BLOCKS = frozenset(
    "address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 "
    "head header hgroup hr html legend li main menu nav ol optgroup option p pre section select summary table tbody td tfoot th thead tr ul".split()
)
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
#: Part of an article where they stand beside its body, without a score of their own.
BESIDE = HEADINGS | frozenset("ul ol dl blockquote figure table".split())
#: Never part of an article.
#: A form is dropped with them unless it is the frame of the page.
DROPPED = frozenset("nav footer aside button select option input menu dialog head".split())
ENDS_P = BLOCKS - {"body", "html", "option", "optgroup", "caption", "tbody", "td", "tfoot", "th", "thead", "tr", "head", "legend", "button"}
ENDS_SELF = {"li": "li", "dt": "dt|dd", "dd": "dt|dd", "tr": "tr|td|th", "td": "td|th", "th": "td|th", "option": "option"}
UNLIKELY = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|adslot|adbox|banner|sponsor\w*|promo\w*|cookie\w*|consent|gdpr|notice|alert|popup|modal|overlay|newsletter|subscri\w+|signup|"
    r"sidebar|side|rail|widget\w*|nav\w*|menu\w*|breadcrumbs?|pager|pagination|footer|foot|masthead|topbar|toolbar|header|skip|share|sharing|social|"
    r"comments?|commentlist|disqus|replies|respond|discussion|related|recommend\w*|recirc|outbrain|taboola|hidden|copyright|legal|login|search|tags|toc)(?:$|[\s_-])",
    re.I,
)
LIKELY = re.compile(r"(?:^|[\s_-])(?:article|articlebody|body|content|entry|main|post|story|text|blog|page)(?:$|[\s_-])", re.I)
ROLES = frozenset("navigation banner contentinfo complementary search form alert alertdialog dialog menu menubar toolbar".split())
_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^>\"'])*)(?:>|\Z)", re.S)
_ATTRIBUTE = re.compile(r"([^\s=/\"'>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
_SPACE = re.compile(r"\s+")


class Node:
    __slots__ = ("tag", "parent", "children", "dropped", "unlikely", "likely", "score", "length", "linked", "order")

    def __init__(self, tag: str, parent: "Node | None"):
        self.tag, self.parent, self.children = tag, parent, []
        self.dropped = self.unlikely = self.likely = False
        self.score = self.length = self.linked = 0.0


def _describe(node: Node, raw: str) -> None:
    """Marks from the tag and its class, id, role and visibility."""
    tag = node.tag
    node.dropped = tag in DROPPED or (tag == "header" and not _inside(node, "article", "main"))
    if not raw.strip():
        return
    names = []
    for name, a, b, c in _ATTRIBUTE.findall(raw):
        name, value = name.lower(), entities.unescape(a or b or c)
        if name in ("class", "id"):
            names.append(value)
        elif (name == "role" and value.lower() in ROLES) or name == "hidden" or (name == "aria-hidden" and value.lower() == "true"):
            node.dropped = True
        elif name == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I):
            node.dropped = True
    if names and tag not in ("html", "body", "article", "main"):
        joined = " ".join(names)
        node.likely = bool(LIKELY.search(joined))
        node.unlikely = bool(UNLIKELY.search(joined)) and tag not in ("p", "a", "span", "b", "i", "em", "strong") and not (node.likely and tag in ("div", "section"))
        if re.search(r"(?:^|[\s_-])(?:ads?|advert\w*|comments?|cookie\w*|sidebar|newsletter)(?:$|[\s_-])", joined, re.I):
            node.unlikely = True


def _inside(node: Node, *tags: str) -> bool:
    up = node.parent
    while up is not None:
        if up.tag in tags:
            return True
        up = up.parent
    return False


def parse(source: str) -> Node:
    """A forgiving tree: strings and nodes in page order; open elements end where HTML ends them."""
    root = Node("html", None)
    at, here, n = 0, root, len(source)
    while at < n:
        tag = _TAG.search(source, at)
        if tag is None:
            here.children.append(source[at:])
            break
        if tag.start() > at:
            here.children.append(source[at : tag.start()])
        at = tag.end()
        name = tag[2]
        if name is None:
            continue
        name = name.lower()
        if tag[1]:
            if name == "p" and not _open(here, "p"):
                continue
            up = here
            while up is not None and up.tag != name:
                if up.tag in BLOCKS and name not in BLOCKS:  # an inline end tag does not end a block
                    up = None
                    break
                up = up.parent
            if up is not None and up.parent is not None:
                here = up.parent
            continue
        if name in RAW:
            end = re.compile(rf"</{re.escape(name)}[\s/>]", re.I).search(source, at)
            close = source.find(">", end.end() - 1) if end else -1
            at = close + 1 if close >= 0 else n
            continue
        if name in ENDS_P:
            found = _open(here, "p")
            if found is not None:
                here = found.parent
        if name in ENDS_SELF:
            ends, up = ENDS_SELF[name].split("|"), here
            stops = {"li": ("ul", "ol"), "option": ("select",)}.get(name, ("table", "dl"))
            while up is not None and up.tag not in stops:
                if up.tag in ends:
                    here = up.parent
                    if name != "tr" or up.tag == "tr":
                        break
                up = up.parent
        if name in ("html", "body"):
            continue
        node = Node(name, here)
        _describe(node, tag[3] or "")
        here.children.append(node)
        if name not in VOID and not (tag[3] or "").rstrip().endswith("/"):
            here = node
    return root


def _open(here: Node, tag: str) -> "Node | None":
    """The open element of this kind, not looking beyond the block that holds it."""
    while here is not None:
        if here.tag == tag:
            return here
        if here.tag in BLOCKS:
            return None
        here = here.parent
    return None


def _drop_forms(root: Node) -> None:
    """Drops the forms, but for one that holds most of the page's paragraphs."""
    nodes, size, prose = [root], {}, {}
    for node in nodes:
        nodes += [c for c in node.children if not isinstance(c, str) and not (c.dropped or c.unlikely)]
    for node in reversed(nodes):
        size[id(node)] = sum(len(c.strip()) if isinstance(c, str) else size.get(id(c), 0) for c in node.children)
        prose[id(node)] = size[id(node)] if node.tag in ("p", "pre") else sum(prose.get(id(c), 0) for c in node.children if not isinstance(c, str))
    for node in nodes:
        if node.tag == "form" and 2 * prose[id(node)] <= prose[id(root)]:
            node.dropped = True


def _clean(text: str) -> str:
    return _SPACE.sub(" ", entities.unescape(text)).strip()


class Page:
    """Blocks of a page, scored containers, and the text of the best."""

    def __init__(self, source: str):
        self.root = parse(source)
        _drop_forms(self.root)
        self.blocks: list[tuple[Node, str]] = []
        self.nodes: list[Node] = []
        self._walk()

    def _walk(self) -> None:
        """Blocks in page order without what is dropped; text and link lengths per node."""
        buffer: list[str] = []
        owner = self.root

        def flush(next_owner: Node) -> None:
            nonlocal owner
            if buffer:
                text = _clean("".join(buffer))
                buffer.clear()
                if text:
                    self.blocks.append((owner, text))
            owner = next_owner

        stack: list[tuple[Node, Iterator]] = [(self.root, iter(self.root.children))]
        self.nodes.append(self.root)
        links = 0
        while stack:
            node, rest = stack[-1]
            child = next(rest, None)
            if child is None:
                stack.pop()
                links -= node.tag == "a"
                if node.parent is not None:
                    node.parent.length += node.length
                    node.parent.linked += node.linked
                    if node.tag in BLOCKS:
                        flush(stack[-1][0] if stack else self.root)
            elif isinstance(child, str):
                buffer.append(child)
                size = len(child.strip())
                node.length += size
                if links:
                    node.linked += size
            elif child.tag == "br" or child.tag == "hr":
                buffer.append(" ")
            elif not (child.dropped or child.unlikely):
                if child.tag in BLOCKS:
                    flush(child)
                links += child.tag == "a"
                self.nodes.append(child)
                stack.append((child, iter(child.children)))
            elif child.tag in BLOCKS:
                flush(owner)
        flush(self.root)

    def _score(self) -> None:
        for owner, text in self.blocks:
            if len(text) < 25 and owner.tag not in ("p", "pre"):
                continue
            points = 1 + text.count(",") + text.count("，") + text.count("、") + min(3, len(text) // 100)
            up = owner if owner.tag in ("article", "section", "div", "main", "body", "html", "td", "center") else owner.parent
            share, level = 1.0, 0
            while up is not None:
                up.score += points * share
                level += 1
                share = 1 / (2 * level) if level < 2 else 1 / (3 * level)
                up = up.parent
        for node in self.nodes:
            bonus = 25 * node.likely + {"article": 25, "main": 20, "div": 5, "td": 3, "pre": 3, "blockquote": 3}.get(node.tag, 0) if node.score else 0
            node.score = (node.score + bonus) * (1 - self._density(node))

    @staticmethod
    def _density(node: Node) -> float:
        return node.linked / node.length if node.length else 0.0

    def text(self) -> str:
        """Blocks of the best container and its like siblings, joined by an empty line."""
        self._score()
        holders = [n for n in self.nodes if n.score > 0 and n.tag not in ("p", "li", "ul", "ol", "tr", "dd", "dt", *HEADINGS)]
        if not holders:
            return "\n\n".join(t for _, t in self.blocks)
        best = max(holders, key=lambda n: n.score)
        kept = {id(best)}
        if best.parent is not None:
            least = max(10.0, best.score * 0.2)
            for sibling in best.parent.children:
                if isinstance(sibling, str) or sibling is best:
                    continue
                density = self._density(sibling)
                if (sibling.score >= least and density < 0.5) or (sibling.tag == "p" and ((sibling.length > 80 and density < 0.25) or (0 < sibling.length <= 80 and density == 0))):
                    kept.add(id(sibling))
            kept.update(self._beside([c for c in best.parent.children if not isinstance(c, str)], kept))
        out = []
        for owner, text in self.blocks:
            up = owner
            while up is not None and id(up) not in kept:
                up = up.parent
            if up is not None and not self._menu(owner):
                out.append(text)
        return "\n\n".join(out)

    def _beside(self, siblings: list[Node], kept: set[int]) -> set[int]:
        """Headings, lists, quotes, figures and tables between kept siblings, right before the
        first or, headings aside, right after the last; elements without text do not part them."""
        siblings = [n for n in siblings if n.length]
        at = [i for i, n in enumerate(siblings) if id(n) in kept]
        like = [n.tag in BESIDE and self._density(n) < 0.5 for n in siblings]
        first, last = at[0], at[-1]
        while first and like[first - 1]:
            first -= 1
        while last + 1 < len(siblings) and like[last + 1] and siblings[last + 1].tag not in HEADINGS:
            last += 1
        return {id(siblings[i]) for i in range(first, last + 1) if like[i]}

    def _menu(self, owner: Node) -> bool:
        """A list that is nearly all links."""
        while owner is not None and owner.tag not in ("ul", "ol"):
            owner = owner.parent
        return owner is not None and owner.length > 0 and self._density(owner) > 0.8


def extract(source: str | None) -> str:
    return Page(source).text() if source else ""


def main_text(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) per row, each page read whole where it lies.

    A null page counts as empty and gives ''; a page of any length is read whole; of
    containers with equal points the first in page order is the best; repeated rows give
    repeated results; an empty table gives none; other columns are ignored.
    """
    require(pages, "page_id", "url", "html")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [extract(h.as_py()) for h in batch["html"]]
            yield pa.RecordBatch.from_arrays([batch["page_id"], batch["url"], pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")
