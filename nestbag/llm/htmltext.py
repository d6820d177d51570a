"""HTML extraction by tree scoring.

A page becomes a tree, held as a flat list of events, so depth costs nothing.
Paragraphs earn points for their length and commas and pass them to their
ancestors, whole to the nearest, half to the next and less further up; an
element that only wraps another is passed through.  An ancestor's points are
discounted by the share of its text that stands in links and doubled for
elements that declare an article.  The best container is kept with those of its
siblings that score well or read like prose: the scores alone decide which.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from nestbag.llm.arrow import pieces

#: Element and class names (fixed values).
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template xmp iframe noembed noframes".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
CLOSES_P = BLOCKS - frozenset("body caption html tbody td tfoot th thead tr".split())
DROPPED = frozenset("script style noscript template head title nav footer aside form button select option textarea input label iframe object embed svg canvas audio video map dialog menu annotation annotation-xml noembed noframes xmp".split())
DROPPED_ROLES = frozenset("navigation banner complementary contentinfo search dialog alert alertdialog menu menubar toolbar note form status tooltip".split())
DROPPED_NAMES = frozenset(
    "ad ads adv advert adverts advertisement advertising adsense banner breadcrumb breadcrumbs comment comments commentlist cookie cookies consent disqus footer gdpr masthead menu menus modal nav navbar navigation newsletter notice notices overlay pager pagination paywall popup promo promoted promotion recommended related respond share sharebar sharing shoutbox sidebar sidebars sitemap skip social sponsor sponsored sponsors subscribe subscription toolbar topbar widget widgets login signup alert banners replies reactions".split()
)
#: Words that may stand beside a dropped name in one class without changing what the element is.
PLAIN_NAMES = frozenset(
    "site page main top bottom left right list box block wrapper wrap container inner outer bar link links post posts section area slot unit item items content header primary secondary global mobile desktop sticky fixed form button buttons icon icons group row column col text title reader user policy thread media google".split()
)
SCORED = frozenset("p pre td blockquote li dd h1 h2 h3 h4 h5 h6 div section article".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
DECLARED = frozenset(("article", "main"))

#: How much a declared article's points count.
BONUS = 2.1
#: Ancestors that a paragraph's points reach, and their shares.
SHARES = (1.0, 1 / 2, 1 / 6, 1 / 9, 1 / 12, 1 / 15)

_TAG = re.compile(r"<!--.*?(?:-->|$)|<!\[CDATA\[.*?(?:\]\]>|$)|<[!?][^>]*(?:>|$)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|$)", re.S)
_ATTRIBUTE = re.compile(r"([^\s=/>\"']+)(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+))?")
_NAME = re.compile(r"[A-Z]?[a-z]+|[A-Z]+|[0-9]+")
_HIDDEN = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden", re.I)
_SCOPE = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "tr": ("table",), "td": ("table",), "th": ("table",), "option": ("select",)}
_RIVALS = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
_P_SCOPE = ("button", "table", "td", "th", "caption", "object")


class Node:
    """An element; its events are ``tree.events[start:end]``."""

    __slots__ = ("tag", "attributes", "parent", "children", "start", "end", "home", "prose", "holder", "inside", "linked", "gone", "chars", "link_chars", "parts", "commas", "own", "score", "step")

    def __init__(self, tag: str, attributes: str = "", parent: "Node | None" = None, start: int = 0):
        self.tag, self.attributes, self.parent, self.start, self.end = tag, attributes, parent, start, -1
        self.children: list[Node] = []
        self.home = self if parent is None or tag in BLOCKS else parent.home
        self.prose = self.chars = self.link_chars = self.parts = self.commas = self.own = 0
        self.score = 0.0
        self.holder = self.gone = False
        self.inside = parent is not None and (parent.inside or parent.tag in DECLARED)
        self.linked = tag == "a" or parent is not None and parent.linked
        self.step: Node | None = None


class Tree:
    """All elements in page order, and the events: an element (its start), None (an end) or (element, text)."""

    def __init__(self, page: str):
        self.root = Node("#page")
        self.nodes: list[Node] = [self.root]
        self.events: list = []
        self._open: list[Node] = [self.root]
        self._at: dict[str, list[int]] = {}  # positions in _open of the open elements of a name
        self._blocks: list[int] = []
        self._read(page)
        self._close_to(1)
        self.root.end = len(self.events)

    def _read(self, page: str) -> None:
        at, n, events = 0, len(page), self.events
        while at < n:
            m = _TAG.search(page, at)
            if m is None:
                events.append((self._open[-1], page[at:]))
                break
            if m.start() > at:
                events.append((self._open[-1], page[at : m.start()]))
            at = m.end()
            tag = (m[2] or "").lower()
            if not tag:
                if m[0].startswith("<![CDATA["):
                    events.append((self._open[-1], html.escape(m[0][9:].removesuffix("]]>"))))
                continue
            if m[1]:
                self._end(tag)
                continue
            if tag in CLOSES_P:
                self._close(("p",), _P_SCOPE)
            if tag in _RIVALS:
                self._close(_RIVALS[tag], _SCOPE[tag])
            node = Node(tag, m[3] or "", self._open[-1], len(events))
            self._open[-1].children.append(node)
            self.nodes.append(node)
            events.append(node)
            if tag in RAW:
                end = re.compile(rf"</{re.escape(tag)}(?=[\s/>])[^>]*(?:>|$)", re.I).search(page, at)
                if tag != "noscript" or end is not None:
                    at = end.end() if end else n
            elif tag not in VOID and not (m[3] or "").endswith("/"):
                self._at.setdefault(tag, []).append(len(self._open))
                if tag in BLOCKS:
                    self._blocks.append(len(self._open))
                self._open.append(node)
                continue
            events.append(None)
            node.end = len(events)

    def _last(self, tags: Iterable[str]) -> int:
        return max((self._at[t][-1] for t in tags if self._at.get(t)), default=0)

    def _close_to(self, depth: int) -> None:
        while len(self._open) > depth:
            node = self._open.pop()
            self._at[node.tag].pop()
            if node.tag in BLOCKS:
                self._blocks.pop()
            self.events.append(None)
            node.end = len(self.events)

    def _close(self, tags: tuple[str, ...], scope: tuple[str, ...]) -> None:
        """Close the innermost open element named in ``tags``, if none of ``scope`` is in between."""
        at = self._last(tags)
        if at > self._last(scope):
            self._close_to(at)

    def _end(self, tag: str) -> None:
        at = self._last((tag,))
        if not at:
            return
        if tag not in BLOCKS and self._blocks and self._blocks[-1] > at:  # the end of an inline element does not reach out of its block
            return
        if tag in ("p", "div", "li", "section", "article") and self._last(("td", "th")) > at:
            return
        self._close_to(at)


def _attributes(node: Node) -> dict[str, str]:
    return {m[1].lower(): html.unescape((m[2] or "").strip("\"'")) for m in _ATTRIBUTE.finditer(node.attributes)} if node.attributes.strip(" /") else {}


def _named(a: dict[str, str]) -> bool:
    """A whole class or id says menu, footer, sidebar, notice, advert, share links or comments: of its words one is a
    dropped name and the others add nothing.  ``social-history``, ``ad-hoc`` and ``has-sidebar`` are other things."""
    for token in (a.get("class", "") + " " + a.get("id", "")).split():
        words = {w.lower() for w in _NAME.findall(token) if not w.isdigit()}
        if words & DROPPED_NAMES and words <= DROPPED_NAMES | PLAIN_NAMES:
            return True
    return False


def dropped(node: Node) -> bool:
    """Menus, page headers and footers, sidebars, notices, adverts, forms, comments, and whatever is hidden.

    A ``holder`` (of an article, or of most of the page's paragraphs) stays, whatever its class is and also if it is a form.
    """
    if node.tag in DROPPED and not (node.holder and node.tag == "form"):
        return True
    if node.tag == "header" and not node.inside and not node.holder:
        return True
    a = _attributes(node)
    if not a:
        return False
    if "hidden" in a or a.get("aria-hidden") == "true" or _HIDDEN.search(a.get("style", "")):
        return True
    if a.get("role", "").lower() in DROPPED_ROLES and not node.holder:
        return True
    if node.holder or node.tag in ("html", "body", "main", "p", "h1", "h2", "h3"):
        return False
    if node.tag == "article":
        return bool({"comment", "comments", "reply"} & {w.lower() for w in _NAME.findall(a.get("class", "") + " " + a.get("id", ""))})
    return _named(a)


def _mark_holders(tree: Tree) -> None:
    """Elements with more than half of the page's paragraph text, and those with an article or main element inside."""
    inside: dict[int, bool] = {}
    out: set[int] = set()
    for node in tree.nodes:  # paragraphs and what stands in them; what is dropped by its name counts for nothing
        up = node.parent
        inside[id(node)] = node.tag in ("p", "pre") or up is not None and inside[id(up)]
        if node.tag in DROPPED and node.tag != "form" or up is not None and id(up) in out:
            out.add(id(node))
    for e in tree.events:
        if type(e) is tuple and inside[id(e[0])] and id(e[0]) not in out:
            e[0].prose += len(e[1].strip())
    for node in reversed(tree.nodes):
        if node.parent is not None:
            node.parent.prose += node.prose
    whole = tree.root.prose
    for node in reversed(tree.nodes):
        node.holder = node.holder or 2 * node.prose > whole > 0
        if node.parent is not None and id(node) not in out and (node.holder and node.prose or node.tag in DECLARED and node.prose and not dropped(node)):
            node.parent.holder = True


def _measure(tree: Tree) -> list[Node]:
    """Sizes, links and commas of what is kept; points passed up.  The elements that got points."""
    for node in tree.nodes[1:]:
        node.gone = node.parent.gone or dropped(node)
    for e in tree.events:
        if type(e) is tuple and not e[0].gone and (size := len(e[1].strip())):
            node = e[0]
            node.chars += size
            node.link_chars += size if node.linked else 0
            node.own += size
            home = node.home
            if home.tag in SCORED:
                home.parts += size
                home.commas += e[1].count(",") + e[1].count("\u060c") + e[1].count("\u3001")
    filled: dict[int, int] = {}
    for node in reversed(tree.nodes):
        up = node.parent
        if up is not None and node.chars:
            up.chars += node.chars
            up.link_chars += node.link_chars
            filled[id(up)] = filled.get(id(up), 0) + 1
    wraps = lambda x: not x.own and filled.get(id(x), 0) == 1
    for node in tree.nodes[1:]:
        node.step = node.parent.step if wraps(node.parent) else node.parent
    scored = []
    for node in tree.nodes[1:]:
        if node.gone or not node.parts or node.tag not in SCORED:
            continue
        points = 0.5 if node.tag in HEADINGS else 1 + node.commas + min(node.parts / 100, 3)
        to = node if node.tag in ("div", "section", "article") else node.step
        for share in SHARES:
            if to is None or to is tree.root:
                break
            if not to.score:
                scored.append(to)
            to.score += points * share
            to = to.step
    for node in scored:
        top = node
        while not top.tag in DECLARED and top.parent is not None and top.parent is not node.step:
            top = top.parent
        if top.tag in DECLARED:
            node.score *= BONUS
    return scored


def _density(x: Node) -> float:
    return x.link_chars / x.chars if x.chars else 0.0


def _worth(x: Node) -> float:
    return x.score * (1 - _density(x))


def text_blocks(tree: Tree, nodes: list[Node]) -> list[str]:
    """Texts of the blocks below ``nodes`` in page order, without what was dropped."""
    out: list[list[str]] = [[]]
    for x in nodes:
        out.append([])
        open_: list[Node] = []
        for e in tree.events[x.start : x.end]:
            if type(e) is tuple:
                if not e[0].gone:
                    out[-1].append(e[1])
                continue
            node = e
            if e is None:
                if not open_:
                    continue
                node = open_.pop()
            else:
                open_.append(node)
            if not node.gone:
                if node.tag == "br":
                    out[-1].append(" ")
                elif node.tag in BLOCKS:
                    out.append([])
        out.append([])
    texts = (" ".join(html.unescape("".join(b)).split()) for b in out)
    return [t for t in texts if t]


def _reads_like_prose(tree: Tree, x: Node) -> bool:
    if x.tag != "p" or not x.chars:
        return False
    if x.chars > 80:
        return _density(x) < 0.25
    return not x.link_chars and bool(re.search(r"\.( |$)", " ".join(text_blocks(tree, [x]))))


def extract(page: str) -> str:
    """The article's text: blocks in page order, joined by line feeds."""
    tree = Tree(page)
    _mark_holders(tree)
    scored = _measure(tree)
    if not scored:
        return "\n".join(text_blocks(tree, [tree.root]))
    best = max(scored, key=_worth)  # of equals the first: the one whose paragraphs come first
    if best.tag in ("html", "body"):
        return "\n".join(text_blocks(tree, [best]))
    top = best
    while top.parent is not tree.root and top.parent is not best.step:
        top = top.parent
    floor = max(10.0, 0.2 * _worth(best))
    kept = []
    for x in top.parent.children:
        heading = x.tag in ("h1", "h2") and x.chars and _density(x) < 0.25
        if x is top or not x.gone and (x.score and _worth(x) >= floor or heading or _reads_like_prose(tree, x)):
            kept.append(x)
    return "\n".join(text_blocks(tree, kept))


def extract_pages(pages: DataFrame, html_col: str = "html", text_col: str = "text") -> DataFrame:
    """All columns of ``pages`` but the markup, and ``text_col`` (string, empty if there is none).

    Null and empty pages give empty texts; repeated rows and nulls elsewhere
    are kept; a column of ``pages`` named ``text_col`` is replaced.  Pages of
    any length and depth are read whole; of containers with equal scores the
    one whose first paragraph comes first wins.  An empty table gives an empty
    result.
    """
    kept = [c for c in pages.columns if c not in (html_col, text_col)]
    schema = T.StructType([*(pages.schema[c] for c in kept), T.StructField(text_col, T.StringType())])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            texts = [extract(x) if x else "" for x in batch.column(len(kept)).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(kept)], pa.array(texts, pa.string())], names=schema.names)

    return pages.select(*kept, html_col).mapInArrow(run, schema)
