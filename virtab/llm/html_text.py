"""Main text of web pages by tree scoring.

A page becomes a light tree. Each paragraph of some length passes points, for its length and its
commas, to the block that holds it and half of them to every block above. A container's points are
discounted by its link density, and shifted by what its tag, class and id say. The best container is
kept, with those siblings that score near it or read like prose; a marked article or main part around
it takes its place where it scores at least half as much. What is left of menus, forms, adverts, notices,
comments and the like inside it is cut. Every step is linear in the page, whatever the nesting.

Class and id names are told by their words: a name is boilerplate if its last word is one of ``AWAY``
("cookie-notice"), or its first word is and the others only say what box it is ("share-buttons",
"sidebar-left"); "share-price" is neither.

Defined results: null and empty pages, and pages without any text outside such parts, give an empty
text and 0 characters; broken or cut markup is read as far as it goes: a quote inside an unquoted value is a
part of it; formulas and drawings keep their text; rows that repeat an id are extracted each on its own.
"""

from __future__ import annotations

import html as entities
import re
from collections import Counter
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import ship, table

#: Kinds of elements of the HTML standard.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style title textarea iframe noembed noframes noscript template".split())
BLOCK = frozenset(
    "address article aside blockquote body canvas caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset "
    "h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol optgroup option p pre search section summary table tbody td tfoot th thead tr ul".split())  # fmt: skip
STYLED = frozenset("b big code em font i nobr s small strike strong tt u".split())
CUT = frozenset("nav footer aside form menu dialog button select input object embed applet canvas fieldset search head datalist audio video map".split())
#: An open element of the first kind ends where one of the second begins.
CLOSED_BY = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "tbody", "tfoot"}, "td": {"td", "th", "tr", "tbody", "tfoot"}, "th": {"td", "th", "tr", "tbody", "tfoot"}, "option": {"option", "optgroup"}}
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
SCOPE = frozenset("ul ol dl table body html div article section main td".split())
#: Words for what is no part of an article, by kind: menus, headers, footers, sidebars, notices, adverts, forms, comments, sharing.
AWAY = frozenset(
    "nav navbar navigation sitenav topnav menu menus submenu breadcrumb breadcrumbs pager pagination toolbar header masthead topbar footer sidebar sidenav aside "
    "notice notices cookie cookies consent gdpr banner alert modal popup overlay paywall ad ads advert adverts advertisement advertisements sponsor sponsors sponsored promo promotion promotions "
    "form login signin signup register subscribe subscription newsletter search comment comments commentlist reply replies respond reactions feedback share sharing social related recommended recommendations trending".split())  # fmt: skip
#: Words that only say which box of such a kind it is.
BOXES = frozenset(
    "area bar block body bottom box button buttons center col column container content count form group head heading holder icon icons inner item items label left link links list main mobile outer panel posts "
    "primary right row secondary section side site sites slot space stories text thread title toggle top unit widget widgets wrap wrapper zone articles header footer".split())  # fmt: skip
LIKELY = re.compile(r"(?:^|[\s_-])(?:article|body|content|entry|main|post|story|text|blog|hentry|prose|page)(?:$|[\s_-])")
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar toolbar alertdialog".split())
_TOKEN = re.compile(r"""<!--.*?(?:-->|$)|<!\[CDATA\[(.*?)(?:\]\]>|$)|<[!?][^>]*>?|<(/?)([a-zA-Z][^\s/>]*)((?:[^>=]+|=\s*"[^"]*"|=\s*'[^']*'|=)*)(?:>|$)""", re.S)
_ATTR = re.compile(r"""([^\s=/"'>]+)\s*(?:=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>][^\s>]*)))?""")
_WORD = re.compile("[A-Z]?[a-z]+|[A-Z]+|[0-9]+")
_SPACE = re.compile(r"\s+")
_COMMA = re.compile("[,،、，]")


class Node:
    __slots__ = ("tag", "parent", "parts", "hint", "away", "gone", "hidden", "block", "within", "points", "below", "chars", "linked", "links")

    def __init__(self, tag: str, parent: Node | None, hint: str = "", away: bool = False, gone: bool = False):
        self.tag, self.parent, self.hint, self.away, self.gone = tag, parent, hint, away, gone
        self.parts: list[Node | str] = []
        self.points = self.below = 0.0
        self.chars = self.linked = self.links = 0


def boilerplate(names: str) -> bool:
    """Whether a class or id among the names stands for something that is no part of an article."""
    for name in names.split():
        words = [w.lower() for w in _WORD.findall(name)]
        rest = [w for w in words if not w.isdigit()]
        if rest and (rest[-1] in AWAY or rest[0] in AWAY and all(w in AWAY or w in BOXES for w in rest[1:])):
            return True
    return False


def _hint(attrs: str) -> tuple[str, bool, bool]:
    """Class and id in lower case, whether they stand for boilerplate, and whether the element is hidden or has a role that is no content."""
    if not attrs.strip(" /"):
        return "", False, False
    found = {m[1].lower(): m[2] or m[3] or m[4] or "" for m in _ATTR.finditer(attrs)}
    style = found.get("style", "").replace(" ", "").lower()
    gone = "hidden" in found or found.get("aria-hidden") == "true" or "display:none" in style or "visibility:hidden" in style or found.get("role", "").lower() in ROLES
    names = f"{found.get('class', '')} {found.get('id', '')}".strip()
    return names.lower(), bool(names) and boilerplate(names), gone


def parse(page: str) -> Node:
    root = Node("#", None)
    at, i, low = root, 0, None
    open_: Counter[str] = Counter()  # tags of the elements from the root to ``at``
    seen: set[str] = set()
    scan = _TOKEN.search

    def leave(to: Node) -> Node:
        """Closes what is open below ``to``: each element is closed once."""
        node = at
        while node is not to:
            open_[node.tag] -= 1
            node = node.parent
        return to

    while (m := scan(page, i)) is not None:
        if m.start() > i:
            at.parts.append(page[i : m.start()])
        i = m.end()
        if m[1] is not None:
            at.parts.append(m[1])
        if m[3] is None:
            continue
        tag = m[3].lower()
        if m[2]:
            if open_[tag] > 0:
                node = at
                while node.tag != tag and not (tag not in BLOCK and node.tag in BLOCK):
                    node = node.parent
                if node.tag == tag:
                    at = leave(node.parent)
            continue
        if tag in BLOCK or tag in CUT:
            while at.tag in STYLED or at.tag == "p":
                at = leave(at.parent)
            ends = next((k for k, v in CLOSED_BY.items() if at.tag == k and tag in v), None)
            if ends is None and any(tag in v and open_[k] > 0 for k, v in CLOSED_BY.items()):
                node = at
                while node.parent is not None and node.tag not in SCOPE and not (node.tag in CLOSED_BY and tag in CLOSED_BY[node.tag]):
                    node = node.parent
                if node.tag in CLOSED_BY and tag in CLOSED_BY[node.tag]:
                    at, ends = leave(node), node.tag
            if ends:
                at = leave(at.parent)
            if tag in ("html", "body"):
                if tag in seen:
                    continue
                seen.add(tag)
            if tag == "p" and open_["p"] > 0:  # a paragraph left open inside inline elements ends here too
                node = at
                while node.parent is not None and node.tag not in BLOCK:
                    node = node.parent
                if node.tag == "p":
                    at = leave(node.parent)
        if tag in VOID:
            if tag in ("br", "hr", "wbr", "img"):
                at.parts.append(Node(tag, at))
            continue
        node = Node(tag, at, *(_hint(m[4]) if m[4] else ()))
        at.parts.append(node)
        if m[4].endswith("/") and (open_["svg"] > 0 or open_["math"] > 0 or tag in ("svg", "math")):
            continue
        if tag in RAW:
            if low is None:
                low = page.lower() if page.isascii() else re.sub("[A-Z]", lambda x: x[0].lower(), page)
            end = low.find(f"</{tag}", i)
            i = len(page) if end < 0 else (page.find(">", end) + 1 or len(page))
            continue
        at = node
        open_[tag] += 1
    if i < len(page):
        at.parts.append(page[i:])
    return root


def _order(root: Node) -> list[Node]:
    out, todo = [], [root]
    while todo:
        n = todo.pop()
        out.append(n)
        todo.extend(p for p in reversed(n.parts) if not isinstance(p, str))
    return out


def _mark(nodes: list[Node]) -> None:
    """Cuts what is never content, unless it holds the page's article; tells each node its nearest block and whether it can be seen."""
    holds: set[int] = set()
    for n in nodes:
        if n.tag in ("article", "main", "h1"):
            u = n.parent
            while u is not None and id(u) not in holds:
                holds.add(id(u))
                u = u.parent
    for n in nodes:
        up = n.parent
        n.within = up is not None and (up.within or up.tag in ("article", "main", "section"))
        if n.tag in RAW or n.tag in CUT:
            n.gone = n.gone or not (n.tag == "form" and id(n) in holds)
        elif n.tag == "header":
            n.gone = n.gone or not (n.within and id(n) in holds)
        elif n.away and n.tag not in ("html", "body", "article", "main") and id(n) not in holds and not (n.within and n.tag in HEADINGS):
            n.gone = True
        n.hidden = n.gone or (up is not None and up.hidden)
        n.block = n if up is None or n.tag in BLOCK else up.block


def _measure(nodes: list[Node]) -> None:
    """Characters of text below each node, and those inside links."""
    for n in reversed(nodes):
        if n.gone:
            n.chars = n.linked = n.links = 0
            continue
        for p in n.parts:
            if isinstance(p, str):
                n.chars += len(p) if not p.isspace() else 0
            else:
                n.chars += p.chars
                n.linked += p.linked
                n.links += p.links
        if n.tag == "a":
            n.linked, n.links = n.chars, 1


def _plain(node: Node) -> str:
    return " ".join(blocks(node))


def blocks(node: Node) -> list[str]:
    """Text of each block below a node, in page order; white space runs become one space."""
    out: list[str] = []
    held: list[str] = []

    def flush():
        if held:
            s = _SPACE.sub(" ", entities.unescape("".join(held))).strip()
            held.clear()
            if s:
                out.append(s)

    todo: list[Node | str | None] = [node]
    while todo:
        p = todo.pop()
        if p is None:
            flush()
        elif isinstance(p, str):
            held.append(p)
        elif p.gone:
            if p.tag in BLOCK or p.tag in CUT:
                flush()
        elif p.tag in ("br", "img", "wbr"):
            held.append("" if p.tag == "wbr" else " ")
        else:
            if p.tag in BLOCK:
                flush()
                todo.append(None)
            todo.extend(reversed(p.parts))
    flush()
    return out


def _prior(n: Node) -> float:
    p = {"article": 30.0, "main": 25.0, "section": 3.0, "div": 5.0, "td": 3.0, "blockquote": 3.0, "pre": 3.0, "ul": -3.0, "ol": -3.0, "li": -3.0, "dl": -3.0, "th": -5.0}.get(n.tag, 0.0)
    return p + (25.0 if n.hint and LIKELY.search(n.hint) else 0.0)


def _density(n: Node) -> float:
    return n.linked / n.chars if n.chars else 0.0


PARAGRAPHS = frozenset("p pre td blockquote li dd".split())


def best_container(nodes: list[Node]) -> tuple[Node | None, dict[int, float]]:
    """The block of most points, and the points of all blocks that have any, discounted by link density."""
    given: dict[int, Node] = {}
    for n in nodes:
        if n.hidden or n.chars < 25:
            continue
        inline = [] if n.tag in PARAGRAPHS or n.tag == "#" else [p for p in n.parts if isinstance(p, str) and len(p.strip()) >= 25]
        if not inline and (n.tag not in PARAGRAPHS or any(not isinstance(p, str) and p.tag in BLOCK for p in n.parts)):
            continue
        text = "".join(inline) if inline else _plain(n)
        host = n.block if inline else n.parent.block
        if host.tag != "#":
            host.points += (1.0 + len(_COMMA.findall(text)) + min(len(text) / 100.0, 3.0)) * (1.0 - _density(n))
            given[id(host)] = host
    for n in reversed(nodes):  # children come before their parents here
        if n.parent is not None:
            n.parent.below += n.points + n.below
    best, scores = None, {}
    for n in nodes:
        if n.tag in BLOCK and (id(n) in given or n.below):
            scores[id(n)] = (_prior(n) + n.points + 0.5 * n.below) * (1.0 - _density(n))
            if best is None or scores[id(n)] > scores[id(best)]:
                best = n
    return best, scores


def _kept(best: Node, scores: dict[int, float]) -> list[Node]:
    """The container and the siblings that belong to it, in page order; or the marked article around it, if that scores near it."""
    u = best
    while u is not None:
        if u.tag in ("article", "main") and scores.get(id(u), 0.0) >= 0.5 * scores[id(best)]:
            return [u]
        u = u.parent
    if best.parent is None or best.tag in ("body", "html"):
        return [best]
    least = max(10.0, 0.2 * scores[id(best)])
    out = []
    for s in best.parent.parts:
        if isinstance(s, str) or s.gone:
            continue
        bonus = 0.2 * scores[id(best)] if s.hint and s.hint == best.hint else 0.0
        prose = s.tag == "p" and (s.chars > 80 and _density(s) < 0.25 or 0 < s.chars <= 80 and s.linked == 0 and re.search(r"[.!?](?:\s|$)", _plain(s)))
        if s is best or scores.get(id(s), -1e9) + bonus >= least or prose or s.tag in ("h1", "h2"):
            out.append(s)
    return out


def _prune(nodes: list[Node]) -> None:
    """Cuts unmarked menus: lists, tables and boxes of three short links or more, and hardly anything else. Longer linked texts are references."""
    for n in nodes:
        if not n.gone and n.tag in ("ul", "ol", "dl", "div", "section", "table") and n.links >= 3 and _density(n) > 0.8 and n.linked < 25 * n.links:
            n.gone = True


def main_text(page: str | None) -> str:
    if not page:
        return ""
    root = parse(page)
    nodes = _order(root)
    _mark(nodes)
    _measure(nodes)
    best, scores = best_container(nodes)
    if best is None:
        tops = [n for n in nodes if n.tag in ("article", "main") and not n.hidden][:1] or [n for n in nodes if n.tag == "body"][:1] or [root]
    else:
        tops = _kept(best, scores)
    for t in tops:
        if t.tag not in ("article", "main"):  # what an author marks as article is cut only where names or tags say so
            _prune(_order(t)[1:])
    return "\n".join(b for t in tops for b in blocks(t))


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Per page: id, url, text, n_chars."""
    ship(pages.sparkSession)

    @F.pandas_udf("string")
    def text_of(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for b in batches:
            yield pd.Series([main_text(h) for h in b], dtype=object)

    out = pages.select(F.col(id_col), F.col(url_col), text_of(F.col(html_col)).alias("text"))
    return out.withColumn("n_chars", F.char_length("text").cast("long"))


def op4_html_text(spark, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
