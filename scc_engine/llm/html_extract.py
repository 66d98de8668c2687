"""The main text of a web page by tree scoring: paragraphs pass points for length and commas to their ancestors,
discounted by link density; the best container and those of its siblings that also score are kept."""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

#: A tag as it should be, and one that ends at the next angle bracket, for pages on which the first way fails LENIENT times.
_START = r"""<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>?|<(/?)([a-zA-Z][a-zA-Z0-9:-]*+)"""
TOKEN = re.compile(_START + r"""((?:[^>"']++|"[^"]*+"|'[^']*+')*+)>""", re.S)
LOOSE = re.compile(_START + r"""([^<>]*+)>?""", re.S)
OPENING = re.compile(r"<(?:[!?]|/?[a-zA-Z])")
LENIENT = 50
NAMES = re.compile(r"""\b(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
HIDDEN = re.compile(r"""(?:^|\s)hidden(?:\s|=|$)|aria-hidden\s*=\s*["']?true|display\s*:\s*none""", re.I)

#: Elements whose content is no markup.
RAW = {"script", "style", "textarea", "title", "xmp", "noembed", "noframes", "iframe"}
RAW_ENDS = {tag: re.compile(rf"</{tag}\s*>", re.I) for tag in RAW}
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
BLOCK = {"address", "article", "aside", "blockquote", "body", "caption", "center", "dd", "details", "dialog", "dir", "div", "dl", "dt", "fieldset", "figcaption", "figure", "footer", "form", "h1", "h2", "h3", "h4", "h5", "h6", "head", "header", "hgroup", "hr", "html", "legend", "li", "main", "menu", "nav", "ol", "p", "pre", "section", "summary", "table", "tbody", "td", "tfoot", "th", "thead", "tr", "ul"}
#: A start tag on the left ends an open element on the right.
ENDS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "tbody": {"tr", "td", "th", "thead"}}
#: How far an end that is implied may reach.
WALLS = {"table", "ul", "ol", "dl", "article", "section", "div", "main", "body", "td", "th", "blockquote", "aside", "nav", "footer", "header", "form"}

#: Elements that are never main text.
NOISE = {"nav", "footer", "aside", "form", "button", "select", "option", "noscript", "template", "svg", "canvas", "object", "audio", "video", "dialog", "menu", "head", "input", *RAW}
#: Words in class, id or role that mark what isn't main text; those ending in * also as beginnings.
MARKS = "ad ads adv advert* adsense banner* promo* sponsor* sidebar* menu* nav navbar* navigation breadcrumb* footer* header masthead* cookie* consent* gdpr* notice* popup* modal* overlay* newsletter* subscri* signup* login* share* sharing* social* related* recommend* comment* disqus* respons* widget* pager* pagination* copyright* legal* toolbar* skip outbrain* taboola* alert* search* complementary contentinfo".split()
EXACT = {m for m in MARKS if m[-1] != "*"}
STARTS = tuple(m[:-1] for m in MARKS if m[-1] == "*")
#: Marks with other meanings: an element that has no others is dropped only if its text is weak. Names of layout that marks begin.
SOFT = {"header", "alert", "legal", "notice", "overlay", "related", "search", "share", "social", "widget"}
LAYOUT = {"responsive"}
HEADINGS = {"h1", "h2", "h3", "h4", "h5", "h6"}
#: Text of fewer characters, or with a larger share in links, is weak, unless a heading is there.
STRONG, LINKED = 140, 0.33
#: Words there that speak for main text.
GOOD = {"article", "articlebody", "content", "main", "body", "post", "entry", "story", "text", "maincontent", "blog"}
CONTAINERS = {"article", "main", "section", "div", "body", "td", "blockquote", "html", "figure", "li", "ul", "ol", "table", "center"}
#: Containers around a paragraph that get points from it; what is farther away would get less than a hundredth of them.
CLIMB = 34
PARAGRAPHS = {"p", "pre", "td", "blockquote", "li", "h1", "h2", "h3", "h4", "h5", "h6", "dd", "dt"}


class Node:
    """An element. place: its number, parents before children. inside: whether an article or the main element is around it.
    holder: the next of CONTAINERS around it. article: whether an article or the main element is in it. most: whether it has over
    half of the page's text outside links."""

    __slots__ = ("tag", "names", "ids", "hidden", "parent", "parts", "score", "said", "linked", "headed", "unmarked", "place", "inside", "holder", "article", "most")

    def __init__(self, tag: str, attributes: str = "", parent: Node | None = None):
        self.tag, self.parent, self.parts, self.score = tag, parent, [], 0.0
        self.said, self.linked, self.headed, self.unmarked = 0, 0, False, False
        self.place, self.article, self.most = 0, False, False
        self.inside = parent is not None and (parent.inside or parent.tag in ("article", "main"))
        self.holder = parent if parent is None or parent.tag in CONTAINERS else parent.holder
        self.names, self.ids = [], []
        if "=" in attributes:
            for kind, *found in NAMES.findall(attributes):
                words = [w.lower() for w in re.findall(r"[A-Za-z][a-z0-9]*|[A-Z]+", "".join(found))]
                self.names += words
                if kind.lower() == "id":
                    self.ids += words
        self.hidden = bool(attributes and HIDDEN.search(attributes))

    def noisy(self) -> bool:
        if self.hidden or self.tag in NOISE:
            return True
        if self.tag in ("body", "html", "article", "main"):
            return False
        if self.tag == "header":
            return not self.inside
        if self.unmarked or not (marks := [w for w in self.names if w not in LAYOUT and (w in EXACT or w.startswith(STARTS))]):
            return False
        if (self.article or self.most) and not any(w.startswith(("comment", "disqus")) for w in marks):  # a layout's name
            return False
        if self.tag in HEADINGS and self.inside:
            return False
        if self.tag == "section" and self.ids and self.inside:  # anchors are made of titles
            marks = [w for w in marks if w not in self.ids]
        if not all(w in SOFT or w.startswith("widget") for w in marks):
            return True
        return bool(marks) and (self.linked > LINKED * self.said or not (self.said >= STRONG or self.headed))


def weigh(nodes: list[Node]) -> None:
    """Characters and linked ones below each node, and whether a heading is there; parents come before children."""
    for node in reversed(nodes):
        if node.hidden or node.tag in NOISE:
            node.said = node.linked = 0
            node.headed = False
            continue
        node.said += sum(len(p.strip()) for p in node.parts if isinstance(p, str))
        if node.tag == "a":
            node.linked = node.said
        node.headed |= node.tag in HEADINGS
        if node.parent is not None:
            node.parent.said += node.said
            node.parent.linked += node.linked
            node.parent.headed |= node.headed
            node.parent.article |= node.article or node.tag in ("article", "main")
    whole = nodes[0].said - nodes[0].linked
    for node in nodes:
        node.most = 2 * (node.said - node.linked) > whole


def _tokens(page: str) -> Iterator[re.Match]:
    """Tags, comments and the like, by LOOSE after LENIENT failures of TOKEN or where no > follows; text lies between them. After the
    start tag of an element in RAW its content is passed over."""
    at, fails, last = 0, 0, page.rfind(">")
    while found := OPENING.search(page, at):
        m = TOKEN.match(page, found.start()) if found.start() < last and fails < LENIENT else None
        if m is None:
            fails += found.start() < last
            m = LOOSE.match(page, found.start())
        at = m.end()
        yield m
        if m[2] and not m[1] and (tag := m[2].lower()) in RAW:
            end = RAW_ENDS[tag].search(page, at)
            at = end.end() if end else len(page)


def parse(page: str, marked: bool = True) -> Node:
    """The tree of a page, ends of elements being implied where they are left out; if not marked, marks count for nothing."""
    root = now = Node("html")
    nodes = [root]
    is_open: Counter = Counter()  # how many elements of each name are around `now`
    at = 0

    def leave(node: Node) -> None:
        """`now` is the parent of node from here."""
        nonlocal now
        while now is not node:
            is_open[now.tag] -= 1
            now = now.parent
        is_open[node.tag] -= 1
        now = node.parent

    def close(tags: set[str], walls: set[str]) -> None:
        if not any(is_open[t] for t in tags):
            return
        node = now
        while node is not root and node.tag not in tags:
            if node.tag in walls:
                return
            node = node.parent
        if node is not root:
            leave(node)

    for m in _tokens(page):
        if m.start() > at:
            now.parts.append(page[at : m.start()])
        at = m.end()
        if m[2] is None:
            if m[0].startswith("<![CDATA["):
                now.parts.append(m[0][9:].removesuffix("]]>"))
            continue
        tag = m[2].lower()
        if m[1]:
            if tag == "br":
                now.parts.append("\n")
            elif tag not in ("html", "body"):
                close({tag}, set() if tag in BLOCK else BLOCK)
            continue
        if tag == "html":
            continue
        if tag == "body":
            is_open.clear()
            now = root
        elif tag in BLOCK:
            close({"p"}, WALLS)
        if tag in ENDS:
            close(ENDS[tag], WALLS - ENDS[tag])
        if tag == "br":
            now.parts.append("\n")
            continue
        node = Node(tag, m[3], now)
        node.unmarked, node.place = not marked, len(nodes)
        nodes.append(node)
        now.parts.append(node)
        if tag in RAW:
            end = RAW_ENDS[tag].search(page, at)
            at = end.end() if end else len(page)
        elif tag not in VOID and not m[3].endswith("/"):
            now = node
            is_open[tag] += 1
    if at < len(page):
        now.parts.append(page[at:])
    weigh(nodes)
    return root


def clean(text: str) -> str:
    return " ".join(html.unescape(text).split())


def blocks(nodes: list[Node]) -> Iterator[tuple[Node, str, int]]:
    """(element, text, length of its linked text) of each block in these trees, in page order, without noise."""
    run: list[str] = []
    links: list[str] = []
    owner = nodes[0] if nodes else None
    stack: list = [(n, None) for n in reversed(nodes)]  # an element is there again, with the owner around it, for its end
    tops, in_link = set(nodes), 0

    def flush() -> Iterator[tuple[Node, str, int]]:
        if run and (text := clean("".join(run))):
            yield owner, text, len(clean("".join(links)))
        run.clear()
        links.clear()

    while stack:
        item, around = stack.pop()
        if isinstance(item, str):
            run.append(item)
            if in_link:
                links.append(item)
        elif around is not None:
            if item.tag in BLOCK:
                yield from flush()
                owner = around
            in_link -= item.tag == "a"
        elif not item.noisy():
            outer = owner
            if item.tag in BLOCK:
                yield from flush()
                owner = item
                if item in tops:
                    outer = item.parent or item
            in_link += item.tag == "a"
            stack.append((item, outer))
            stack += [(p, None) for p in reversed(item.parts)]
    yield from flush()


def main_text(page: str | None) -> str:
    """The text of the page's main container, a line for each block; empty if there is none. A page whose text is all
    marked as something else is read again without the marks."""
    return (_main_text(parse(page)) or _main_text(parse(page, marked=False))) if page else ""


def _main_text(root: Node) -> str:
    containers: dict[int, Node] = {}
    text: dict[int, list[float]] = {}
    for owner, said, linked in blocks([root]):
        points = (1 + said.count(",") + min(len(said) / 100, 3)) * (1 - linked / len(said))
        node = owner.parent or owner if owner.tag in PARAGRAPHS else owner
        node = node if node.tag in CONTAINERS else node.holder
        sums = text.setdefault(node.place, [0.0, 0.0])
        sums[0] += len(said)
        sums[1] += linked
        up = 0
        while node is not None and (up < CLIMB or node.place not in containers):
            containers[node.place] = node
            if up < CLIMB:
                node.score += points / (1 if up == 0 else 2 if up == 1 else 3 * up)
            up += 1
            node = node.holder
    scored = [containers[place] for place in sorted(containers, reverse=True)]
    if not scored:
        return ""
    for node in scored:  # children before parents
        whole, linked = text[node.place]
        if node.holder is not None:
            sums = text.setdefault(node.holder.place, [0.0, 0.0])
            sums[0] += whole
            sums[1] += linked
        bonus = {"article": 25.0, "main": 20.0}.get(node.tag, 0.0) + (10.0 if GOOD & {*node.names} else 0.0)
        node.score = (node.score + bonus) * (1 - linked / whole)
    best = max(reversed(scored), key=lambda n: n.score)
    kept = [best]
    if best.parent is not None and best.tag not in ("body", "html"):
        least = max(10.0, 0.2 * best.score)
        chosen = []
        for part in best.parent.parts:
            if part is best:
                chosen.append(part)
            elif isinstance(part, Node) and not part.noisy():
                if part.score >= least or part.tag == "article":
                    chosen.append(part)
                elif part.tag == "p" and best.tag not in ("article", "main"):
                    mine = list(blocks([part]))
                    length, linked = sum(len(t) for _, t, _ in mine), sum(n for _, _, n in mine)
                    if length > 80 and linked < 0.25 * length:
                        chosen.append(part)
        kept = chosen
    return "\n".join(t for _, t, _ in blocks(kept))


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url and text (the main text) of each page, from the whole html.

    Edge cases: a null or empty html, or one without text, gives an empty text; text outside any element counts
    as the body's; repeated rows stay; an empty table gives no rows; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = pa.array([main_text(x) for x in batch.column(2).to_pylist()], pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), texts], ["page_id", "url", "text"])

    kinds = dict(pages.dtypes)
    return pages.select("page_id", "url", "html").mapInArrow(run, f"page_id {kinds['page_id']}, url {kinds['url']}, text string")
