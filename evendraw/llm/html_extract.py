"""Main text of web pages by tree scoring.

A page is read into a tree of elements. Each paragraph gives points for itself, its
commas and its length to its parent in full, to its grandparent by half and to the
ancestors above by less; a container's points are discounted by its share of link
text. The best container and those of its siblings that score well, or are
paragraphs of prose, are the article; its blocks' texts are joined in page order.

Elements that are never main text go first, by tag, role or the words of class and
id: scripts, styles, menus, page headers and footers, sidebars, notices, adverts,
forms, reader comments. A word like "header" counts only where the whole name is page
furniture ("site-header", not "product-header"), and a form or a wrapper named so stays
if an ``article`` or ``main`` element is in it. Those two elements get a bonus, and the
nearest one around the best container takes its place, so that short paragraphs beside
long ones stay.

A page is read in one forward scan by the HTML standard's rules for tags, attributes,
comments and raw text; what is open is looked up by tag, so the time is linear in the
page's length, whatever it holds.

Cases: null or empty pages give the empty text; unclosed and stray tags follow the
usual rules (a paragraph ends where a block begins, open elements end with their
parent, the head ends with the first thing that cannot be in it); a page that ends
inside a tag, also inside an attribute whose quote never closes, loses all from that
tag on; repeated rows are rows of their own; an empty table gives an empty result;
extra columns are dropped.
"""

from __future__ import annotations

import gc
import html as htmllib
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .workspace import ship

ship(__name__)

# Element names and class words.
VOID = frozenset("area base basefont bgsound br col embed frame hr img input keygen link meta param source track wbr".split())
RAW = frozenset("script style textarea title iframe noembed noframes xmp".split())
DROP_TAGS = frozenset("head nav aside button select option fieldset dialog menu audio video map noscript template svg object math canvas".split()) | RAW
IN_HEAD = frozenset("meta link base basefont bgsound script style title noscript template".split())
BLOCKS = frozenset("address article aside blockquote body center dd details div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html li main nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
BREAKS = BLOCKS | {"br"}
ENDS = {"li": (("li",), ("ul", "ol")), "dd": (("dd", "dt"), ("dl",)), "dt": (("dd", "dt"), ("dl",)), "tr": (("tr",), ("table",)), "td": (("td", "th"), ("tr", "table")), "th": (("td", "th"), ("tr", "table")), "option": (("option",), ("select",)), "a": (("a",), ())}
DROP_ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog menu menubar form".split())
COMMENT_WORDS = frozenset("comment comments commentlist disqus".split())
STRONG_WORDS = frozenset("ad ads adsense cookie cookies consent gdpr sidebar nav navbar navigation menu breadcrumb breadcrumbs pagination pager popup modal newsletter subscribe toolbar topbar masthead".split())
WEAK_WORDS = frozenset("header footer foot banner notice notices promo promotion related share sharing social skip tags widget widgets respond reply replies".split())
FURNITURE = frozenset("site page global top bottom main bar box link links list button buttons icon icons wrap wrapper container area block section inner outer left right col column row item items sticky fixed mobile desktop primary secondary posts articles stories news reading media title logo to content 0 1 2 3 4".split())
PARTS = frozenset("article post entry story".split())
STATES = re.compile(r"^(?:has|with|no|without|is|not)-|-(?:open|closed|enabled|disabled|active)$")
PARAGRAPHS = frozenset("p pre td blockquote li dd".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
MARK = re.compile(r"<(?=[A-Za-z/!?])")
OPENING = re.compile(r"[A-Za-z][^\s/>]*")
GAP, KEY, EQUALS, BARE = re.compile(r"[\s/]*"), re.compile(r"=?[^\s/>=]*"), re.compile(r"\s*=\s*"), re.compile(r"[^\s>]*")
RAW_ENDS = {t: re.compile(rf"</{t}(?=[\s/>])", re.I) for t in RAW}
CAMEL = re.compile(r"(?<=[a-z])(?=[A-Z])")
SPACE = re.compile(r"\s+")
BONUS = 1.5
FIRM, SOFT = 2, 1


class Node:
    """An element. drop: FIRM if it is never main text, SOFT if it is none unless an
    article is in it."""

    __slots__ = ("tag", "up", "kids", "drop", "score", "link", "prose")

    def __init__(self, tag, up, drop=0):
        self.tag, self.up, self.kids, self.drop, self.score, self.link, self.prose = tag, up, [], drop, 0.0, (0, 0), False


def _named(names: str) -> int:
    """What the words of class and id say."""
    out = 0
    for name in CAMEL.sub("-", names).lower().split():
        if STATES.search(name):
            continue
        words = [w for w in re.split(r"[_-]+", name) if w]
        if COMMENT_WORDS.intersection(words):
            return FIRM
        if STRONG_WORDS.intersection(words) or any(w.startswith(("advert", "sponsor")) for w in words):
            out = SOFT
        elif weak := WEAK_WORDS.intersection(words):
            known = WEAK_WORDS | FURNITURE if "header" in weak else WEAK_WORDS | FURNITURE | PARTS
            if known.issuperset(words):
                out = SOFT
    return out


def _dropped(tag: str, attrs: dict[str, str], in_article: bool) -> int:
    if tag in DROP_TAGS:
        return FIRM
    if tag == "footer" or tag == "header" and not in_article:  # a heading of the article itself stays
        return FIRM
    if not attrs:
        return SOFT if tag == "form" else 0
    if attrs.get("role", "").lower() in DROP_ROLES or attrs.get("aria-hidden", "").lower() == "true" or "hidden" in attrs or "display:none" in attrs.get("style", "").replace(" ", "").lower():
        return FIRM
    named = _named(f"{attrs.get('class', '')} {attrs.get('id', '')}")
    if tag in ("article", "main"):
        return named if named == FIRM else 0
    return named or (SOFT if tag == "form" else 0)


def _attributes(page: str, pos: int) -> tuple[dict[str, str], int]:
    """The attributes from pos on and the place after the tag, or -1 if the page ends."""
    out: dict[str, str] = {}
    while True:
        pos = GAP.match(page, pos).end()
        if pos >= len(page):
            return out, -1
        if page[pos] == ">":
            return out, pos + 1
        key = KEY.match(page, pos)
        pos, value = key.end(), ""
        if m := EQUALS.match(page, pos):
            pos = m.end()
            quote = page[pos : pos + 1]
            if quote in ('"', "'"):
                end = page.find(quote, pos + 1)
                if end < 0:
                    return out, -1
                value, pos = page[pos + 1 : end], end + 1
            else:
                m = BARE.match(page, pos)
                value, pos = m[0], m.end()
        out.setdefault(key[0].lower(), value)


class Builder:
    """The tree and what is open in it: places on the stack by tag, and those of blocks."""

    def __init__(self):
        self.root = Node("html", None)
        self.stack, self.open, self.blocks, self.nodes = [self.root], {"html": [0]}, [0], [self.root]

    def cut(self, place: int) -> None:
        """Ends the open elements from a place on."""
        while len(self.stack) > place:
            self.open[self.stack.pop().tag].pop()
            if self.blocks[-1] == len(self.stack):
                self.blocks.pop()

    def last(self, tags) -> int:
        return max((p[-1] for t in tags if (p := self.open.get(t))), default=-1)

    def text(self, text: str) -> None:
        if self.open.get("head") and not text.isspace() and self.stack[-1].tag == "head":
            self.cut(self.open["head"][-1])
        self.stack[-1].kids.append(text)

    def end(self, tag: str) -> None:
        place = self.last((tag,))
        # the end of an inline element does not end a block inside it
        if place > 0 and (tag in BLOCKS or place > self.blocks[-1]):
            self.cut(place)

    def start(self, tag: str, attrs: dict[str, str]) -> None:
        if self.open.get("head") and tag not in IN_HEAD and self.stack[-1].tag == "head":
            self.cut(self.open["head"][-1])
        if tag in ("html", "body"):
            return
        if tag in BLOCKS and self.stack[self.blocks[-1]].tag == "p":
            self.cut(self.blocks[-1])
        if tag in ENDS:
            ended, within = ENDS[tag]
            place = self.last(ended)
            if place > self.last(within) and (tag != "a" or place > self.blocks[-1]):
                self.cut(place)
        node = Node(tag, self.stack[-1], _dropped(tag, attrs, bool(self.open.get("article") or self.open.get("main"))))
        self.stack[-1].kids.append(node)
        self.nodes.append(node)
        if tag not in VOID and tag not in RAW:
            if tag in BLOCKS:
                self.blocks.append(len(self.stack))
            self.open.setdefault(tag, []).append(len(self.stack))
            self.stack.append(node)

    def settle(self) -> None:
        """Elements dropped softly come back if an article is in them."""
        holds = set()
        for node in reversed(self.nodes):  # children come before their parents
            if node.tag in ("article", "main") and not node.drop or id(node) in holds:
                if node.drop == SOFT:
                    node.drop = 0
                if not node.drop and node.up is not None:
                    holds.add(id(node.up))

    def free(self) -> None:
        """Parents and children hold each other; this lets them go without a collector."""
        for node in self.nodes:
            node.up = None


def parse(page: str) -> Builder:
    out = Builder()
    pos, n = 0, len(page)
    while pos < n:
        mark = MARK.search(page, pos)
        at = mark.start() if mark else n
        if at > pos:
            out.text(page[pos:at])
        if at == n:
            break
        close = page.startswith("/", at + 1)
        name = OPENING.match(page, at + 1 + close)
        if name is None:
            if page.startswith("<!--", at):
                end = page.find("-->", at + 2)
                pos = end + 3 if end >= 0 else n
            else:
                end = page.find(">", at + 1)
                pos = end + 1 if end >= 0 else n
            continue
        tag = name[0].lower()
        pos = name.end()
        attrs, pos = ({}, pos + 1) if page.startswith(">", pos) else _attributes(page, pos)
        if pos < 0:
            break
        if close and tag != "br":
            out.end(tag)
            continue
        out.start(tag, attrs)
        if tag in RAW:
            end = RAW_ENDS[tag].search(page, pos)
            pos = _attributes(page, end.end())[1] if end else n
            if pos < 0:
                break
    out.settle()
    return out


def _visit(root: Node) -> list[Node]:
    """Kept elements in page order."""
    out, todo = [], [root]
    while todo:
        node = todo.pop()
        out.append(node)
        todo += [k for k in reversed(node.kids) if isinstance(k, Node) and not k.drop]
    return out


def block_texts(node: Node) -> list[str]:
    """Texts of the blocks below, in page order, white space folded."""
    out, run, todo = [], [], [node]

    def flush():
        if run and (text := SPACE.sub(" ", "".join(run)).strip()):
            out.append(text)
        run.clear()

    while todo:
        x = todo.pop()
        if x is None:
            flush()
        elif isinstance(x, str):
            run.append(htmllib.unescape(x) if "&" in x else x)
        elif not x.drop:
            block = x.tag in BREAKS
            if block:
                flush()
                todo.append(None)
            todo += reversed(x.kids)
        elif x.tag in BREAKS:  # a dropped inline element leaves no break, a block does
            flush()
    flush()
    return out


def _score(nodes: list[Node]) -> None:
    for node in reversed(nodes):  # children come before their parents
        text = sum(len(k.strip()) for k in node.kids if isinstance(k, str))
        inside = [k for k in node.kids if isinstance(k, Node) and not k.drop]
        chars, links = text + sum(k.link[0] for k in inside), sum(k.link[1] for k in inside)
        node.link = (chars, chars if node.tag == "a" else links)
        node.prose = node.tag in PARAGRAPHS | HEADINGS and chars > 0 or any(k.prose for k in inside)
    for node in nodes:
        own = "".join(k if isinstance(k, str) else "" for k in node.kids)
        if node.tag in PARAGRAPHS or node.tag in ("div", "section", "article", "main") and len(own.strip()) > 25:
            chars, links = node.link
            points = (1 + own.count(",") + own.count("،") + own.count("、") + min(chars / 100, 30)) * (1 - links / chars if chars else 0)
            up, share = (node.up if node.tag in PARAGRAPHS else node), 1.0
            depth = 0
            while up is not None and depth < 5:
                up.score += points * share
                depth += 1
                share = 0.5 if depth == 1 else 0.5 / (depth * 1.5)
                up = up.up


def _links(x: Node) -> float:
    return x.link[1] / x.link[0] if x.link[0] else 0.0


def _rated(x: Node) -> float:
    return x.score * (1 - _links(x)) * (BONUS if x.tag in ("article", "main") else 1.0)


def _beside(k: Node, best: Node) -> bool:
    """Whether a sibling of the best container is part of the article: it scores well, or
    is prose that is not mostly links."""
    return _rated(k) >= 0.2 * _rated(best) or k.prose and _links(k) < 0.25


def main_text(page: str | None) -> str:
    if not page:
        return ""
    collecting = gc.isenabled()
    gc.disable()  # it would walk the growing tree again and again
    try:
        built = parse(page)
        text = article_text(built.root)
        built.free()
        return text
    finally:
        if collecting:
            gc.enable()


def article_text(root: Node) -> str:
    nodes = _visit(root)
    _score(nodes)
    best = max(nodes, key=_rated)
    if best.score <= 0:
        return " ".join(block_texts(root))
    node = best
    while node is not None and node.tag not in ("article", "main"):
        node = node.up
    whole = node or best
    if node is None:  # alone in its parent, it stands for it
        while whole.up is not None and whole.up.up is not None and sum(isinstance(k, Node) and not k.drop and k.link[0] > 0 for k in whole.up.kids) == 1:
            whole = whole.up
    if whole.up is None:
        return " ".join(block_texts(whole))
    out, loose = [], Node("div", None)
    for k in [*whole.up.kids, None]:
        if isinstance(k, str) or k is not None and k.tag not in BREAKS and not k.drop and k is not whole:
            loose.kids.append(k)  # a line of text beside the container
            continue
        line = block_texts(loose)
        out += [x for x in line if len(x) > 25]
        loose.kids.clear()
        if k is not None and not k.drop and (k is whole or _beside(k, best)):
            out += block_texts(k)
    return " ".join(out)


def _rows(batches):
    for batch in batches:
        texts = [main_text(h) for h in batch.column("html").to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], ["page_id", "url", "text", "n_chars"])


def extract(pages: DataFrame, html_col: str = "html", id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """One row per row of pages: page_id, url, text, n_chars."""
    named = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).alias("html"))
    return named.mapInArrow(_rows, "page_id long, url string, text string, n_chars long")
