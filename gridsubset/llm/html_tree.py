"""Main text of web pages by scoring the tree of the page.

Each page becomes a light tree; elements that cannot hold the article (scripts, navigation, page headers and footers, asides, forms,
and anything whose class, id or role names an advert, a menu, a notice or comments) are left out. Every
remaining text block passes points to its parent, half of them to the grandparent, and a falling share to higher ancestors: one
point, one per comma, and up to three for length. A container's points are discounted by its link density. The best container
is kept, with sibling containers that score at least a fifth of it or hold prose with hardly a link, and other siblings (paragraphs, headings, lists, tables) that
are not mostly links. Inside what is kept, lists and tables go as a whole where most of their text is links, and so do other blocks but paragraphs and headings.
Every step is linear in the page.

Text is decoded, white space in a block (``<br>`` included) becomes one space, blocks are joined by an empty line. Nothing is capped.

Defined cases: null html reads as empty; a page without text blocks gives an empty string; unclosed and misnested elements are
closed where HTML implies it; repeated rows each get a row; an empty table gives no rows; columns besides page_id, url and html are ignored.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from gridsubset.session import ship
from gridsubset.tables import table

#: Element names.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset("address article aside blockquote body caption dd details div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html li main menu nav ol p pre section summary table tbody td tfoot th thead title tr ul".split())
GONE = frozenset("script style noscript nav footer aside form button select option textarea iframe svg canvas template dialog head object menu input label fieldset".split())
CONTAINER = frozenset("article body blockquote dd div main section td html figure details".split())
HEADING = frozenset("h1 h2 h3 h4 h5 h6".split())
LISTED = frozenset("ul ol dl table".split())
#: Link density from which a list or block counts as links, that up to which a sibling container counts as prose, and the least prose.
LINKED, DENSE, PROSE = 0.5, 0.1, 80
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
#: Words that name what is no article, as a whole part of a class, id or role.
UNWANTED = frozenset(
    "ad ads advert advertisement advertising adbox sponsor sponsored promo banner sidebar side menu nav navbar navigation breadcrumb breadcrumbs footer header masthead comment comments disqus respond reply replies "
    "share sharing social cookie cookies consent notice notices popup modal overlay newsletter subscribe subscription signup login related recommended widget pager pagination toolbar tags meta contentinfo complementary search dialog alert".split()
)
HOLDS = frozenset("article content main post entry story body text page".split())
PARTS = re.compile(r"[A-Z]?[a-z0-9]+|[A-Z]+")


class Node:
    __slots__ = ("tag", "parent", "kids", "gone", "points", "size", "links", "kept", "listed")

    def __init__(self, tag: str, parent: Node | None, gone: bool = False):
        self.tag, self.parent, self.gone = tag, parent, gone
        self.kids: list[Node | str] = []
        self.points, self.size, self.links = 0.0, 0, 0
        self.kept, self.listed = False, None


def _unwanted(tag: str, attrs: list[tuple[str, str | None]], inside_article: bool) -> bool:
    if tag in GONE or (tag == "header" and not inside_article):
        return True
    if tag in ("html", "body", "article", "main"):
        return False
    for k, v in attrs:
        if k == "hidden" or (k == "aria-hidden" and v == "true") or (k == "style" and v and "display:none" in v.replace(" ", "").lower()):
            return True
        if k in ("class", "id", "role") and v:
            names = {w.lower() for w in PARTS.findall(v)}
            if names & UNWANTED and not (names & HOLDS and not names & {"comment", "comments", "ad", "ads", "sidebar", "footer", "nav"}):
                return True
    return False


class Tree(HTMLParser):
    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.root = self.at = Node("html", None)
        self.nodes = [self.root]  # parents before children
        self.open: Counter[str] = Counter()

    def _close(self, names: set[str] | frozenset[str], stop: frozenset[str] = frozenset()) -> None:
        if not any(self.open[n] for n in names):
            return
        node = self.at
        while node.parent is not None and node.tag not in stop:
            if node.tag in names:
                while True:
                    done, self.at = self.at, self.at.parent
                    self.open[done.tag] -= 1
                    if done is node:
                        return
            node = node.parent

    def _add(self, tag: str, gone: bool) -> Node:
        node = Node(tag, self.at, gone)
        self.at.kids.append(node)
        self.nodes.append(node)
        return node

    def handle_starttag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        if tag == "html":
            return
        if tag in BLOCK:
            self._close({"p"}, CONTAINER - {"html"})
        if tag == "body":
            self._close({"head"})
        if tag in CLOSES:
            self._close(CLOSES[tag], frozenset({"ul", "ol", "dl", "table", "tbody", "select"}) if tag != "tr" else frozenset({"table"}))
        node = self._add(tag, _unwanted(tag, attrs, self.open["article"] > 0))
        if tag not in VOID:
            self.at = node
            self.open[tag] += 1

    def handle_startendtag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        self._add(tag, False)

    def handle_endtag(self, tag: str) -> None:
        if tag not in VOID and tag != "html":
            self._close({tag}, frozenset() if tag in BLOCK else BLOCK)

    def handle_data(self, data: str) -> None:
        self.at.kids.append(data)


def blocks(top: Node) -> list[tuple[Node, str, int]]:
    """(element, text, linked characters) of every text block below ``top`` in page order; the element is the nearest block element."""
    out: list[tuple[Node, str, int]] = []
    said: list[str] = []
    state = {"owner": top, "links": 0}

    def flush() -> None:
        if text := " ".join("".join(said).split()):
            out.append((state["owner"], text, state["links"]))
        said.clear()
        state["links"] = 0

    todo: list[tuple[str, Node | str, Node, bool]] = [("in", top, top, False)]
    while todo:
        what, x, owner, linked = todo.pop()
        if isinstance(x, str):
            if not said:
                state["owner"] = owner
            said.append(x)
            state["links"] += len(x.strip()) if linked else 0
        elif what == "out":
            flush()
        elif not x.gone:
            if x.tag == "br":
                said.append(" ")
                continue
            here = x.tag in BLOCK
            if here:
                flush()
                todo.append(("out", x, owner, linked))
            todo += [("in", k, x if here else owner, linked or x.tag == "a") for k in reversed(x.kids)]
    flush()
    return out


def _stays(sib: Node, worth: float, best: float) -> bool:
    """Whether a sibling of the best container belongs to the article."""
    if sib.gone or not sib.size:
        return False
    density = sib.links / sib.size
    if sib.tag in CONTAINER:
        return worth >= 0.2 * best or (density <= DENSE and sib.size >= PROSE)
    return sib.tag in BLOCK and (sib.tag in ("p", "pre", *HEADING) or density < LINKED)


def main_text(html: str | None) -> str:
    tree = Tree()
    tree.feed(html or "")
    tree.close()
    found = blocks(tree.root)
    for node, text, links in found:
        node.size += len(text)
        node.links += links
        points = (1 + text.count(",") + text.count("،") + min(len(text) / 100, 3)) * (1 - min(links / len(text), 1))
        up = node if node.tag in CONTAINER else node.parent or node
        for level in range(6):
            up.points += points * (1.0 if not level else 0.5 if level == 1 else 1 / (3 * level))
            up = up.parent
            if up is None:
                break
    for n in reversed(tree.nodes):
        if n.parent is not None:
            n.parent.size += n.size
            n.parent.links += n.links
    scored = [n for n in tree.nodes if n.size and n.tag in CONTAINER]
    if not scored:
        return "\n\n".join(t for _, t, _ in found)
    worth = lambda n: n.points * (1 - n.links / max(n.size, 1)) * (1.5 if n.tag in ("article", "main") else 1)
    best = max(scored, key=worth)
    while best.parent is not None and best.tag not in ("article", "main") and best.parent.tag in CONTAINER and best.parent.size == best.size:
        best = best.parent
    best.kept = True
    if best.parent is not None and best.tag not in ("article", "main"):
        for sib in best.parent.kids:
            if isinstance(sib, Node) and _stays(sib, worth(sib), worth(best)):
                sib.kept = True
    for n in tree.nodes[1:]:
        n.kept = n.kept or n.parent.kept
        n.listed = n if n.tag in LISTED else n.parent.listed
    text = []
    for n, t, links in found:
        whole = n.listed
        linked = whole.links >= LINKED * whole.size if whole is not None else links >= LINKED * len(t) and n.tag not in ("p", *HEADING)
        if n.kept and not linked:
            text.append(t)
    return "\n\n".join(text)


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text and n_chars of every page."""
    ship(pages.sparkSession)

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            text = [main_text(h) for h in b.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], ["page_id", "url", "text", "n_chars"])

    rows = pages.selectExpr("cast(page_id as long) page_id", "url", "html")
    return rows.mapInArrow(emit, "page_id long, url string, text string, n_chars long")


def op6_tree_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
