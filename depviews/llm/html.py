"""Main text of web pages by the distribution of line blocks.

Markup is stripped so that every block element ends a line. A line weighs its
text length; text of links counts only where a paragraph or heading is one
link, and lines of page furniture (menus, headers, footers, sidebars, notices,
adverts, forms, comments) weigh nothing. A line of an article or main element
weighs `inside` times as much. Weights are summed over a window of lines, and
the page's own mean of these sums, each weighted by its line, sets both
thresholds: text surges where a sum reaches `surge` of that mean, and dives
where a window of lines has a sum of at most `dive` of it (inside an article or
main element: none at all). The lines between two dives are a block; blocks that
surge are kept whole, with their lines of links between weighted lines. An
article or main element begins and ends a block. So a teaser article loses
against a long text beside it, and a stray line beside an article is dropped,
whatever their classes.

Null, empty and text-free pages give an empty text. Open elements are kept on a
stack: end tags that may be left out (p, li, dt, dd, head and table parts) follow
from the next start tag, and unclosed elements end with their parent. Furniture
ends where an unmarked article or main begins, but for articles inside an
article's marked parts (comments, teasers). Class, id and role mark furniture by
whole tokens: `no-sidebar` marks nothing, and inside an article or main element
words for headers mark nothing. Elements more than 512 deep are not
told apart from the one that holds them. An unclosed script, style or comment
takes the rest of the page, as in browsers. Time is linear in the page.
Repeated rows are treated one by one.
"""

from __future__ import annotations

import html as entities
import itertools
import re

from pyspark.sql import DataFrame

from depviews.llm.common import slices, table

#: Elements that end a line, and those whose whole content is furniture.
BLOCKS = frozenset("address article blockquote body caption center dd details dialog div dl dt fieldset figcaption figure h1 h2 h3 h4 h5 h6 hgroup hr html li main ol p pre section summary table tbody td tfoot th thead tr ul".split())
FURNITURE = frozenset("nav header footer aside form button select textarea menu dialog noscript template iframe object svg head title canvas audio video map".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Words of class, id and role attributes that mark furniture.
MARKS = frozenset("ad ads advert adverts advertisement advertising banner breadcrumb breadcrumbs comment comments consent contentinfo cookie cookies disqus footer header masthead menu modal nav navbar navigation newsletter notice popup promo promotion related replies respond search share sharing sidebar signup social sponsor sponsored subscribe toolbar widget complementary".split())

_TAG = re.compile(r"</?[a-zA-Z](?:[^>\"'=]|=\s*\"[^\"]*\"|=\s*'[^']*'|[=\"'])*+>", re.S)
_BARE = re.compile(r"</?[a-zA-Z][^>]*>", re.S)
_RAW_END = {name: re.compile(rf"</{name}\b[^>]*>", re.I) for name in ("script", "style")}
_NAME = re.compile(r"</?([a-zA-Z][a-zA-Z0-9-]*)")
_ATTRIBUTE = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""", re.I)
_HIDDEN = re.compile(r"""\s(?:hidden(?=[\s>/=])|aria-hidden\s*=\s*["']?true|style\s*=\s*["'][^"']*display\s*:\s*none)""", re.I)
_SPLIT = re.compile(r"[-_]+")
#: What may stand beside marks in a token (`site-footer`), and the deepest element kept on the stack.
PLACES = frozenset("bottom global main page primary secondary site top".split())
DEEPEST = 512

_TRACKED = BLOCKS | FURNITURE
_ENDS_P = BLOCKS - frozenset("body caption html summary tbody td tfoot th thead tr".split()) | frozenset("aside footer form header menu nav".split())
_P_SCOPE = frozenset("button caption object table td template th".split())
_ITEMS = {"li": ("li",), "dd": ("dd", "dt"), "dt": ("dd", "dt")}
_LOOSE = ("address", "div", "p")  # an item's start looks for the open item through these alone
_PARTS = {"caption": 1, "thead": 1, "tbody": 1, "tfoot": 1, "tr": 2, "td": 3, "th": 3}
_OUTER = ("article", "main", "body", "html")
_IN_HEAD = frozenset("base head link meta noscript script style template title".split())


#: Marks that a part of an article may carry.
HEADS = frozenset("banner header masthead".split())


def _marked(tag: str, inside: bool = False) -> bool:
    if "=" not in tag and "hidden" not in tag:
        return False
    tokens = (w for m in _ATTRIBUTE.finditer(tag) for w in (m[1] or m[2] or m[3] or "").lower().split())
    return any(_mark(t, inside) for t in tokens) or bool(_HIDDEN.search(tag))


def _mark(token: str, inside: bool = False) -> bool:
    """Whether a token is a mark, or made of marks and places alone."""
    words = [w for w in _SPLIT.split(token) if w]
    return any(w in MARKS and not (inside and w in HEADS) for w in words) and all(w in MARKS or w in PLACES for w in words)


def tags(page: str):
    """(text before, tag) of every tag in order; the last tag is empty. Comments, scripts and styles are left out."""
    text, at, n, pattern = 0, 0, len(page), _TAG
    before: list[str] = []

    def cut(end: int) -> None:
        if end > text:
            before.append(page[text:end])

    last = page.rfind(">")
    while True:
        at = page.find("<", at)
        if at < 0 or at > last:
            break
        mark = page[at + 1 : at + 2]
        if mark in ("!", "?"):
            close = "-->" if page.startswith("<!--", at) else "]]>" if page.startswith("<![CDATA[", at) else ">"
            end = page.find(close, at + (2 if close == "-->" else 1))
            cut(at)
            at = text = n if end < 0 else end + len(close)
            continue
        m = pattern.match(page, at)
        if not m and pattern is _TAG and _BARE.match(page, at):  # quotes that never close: from here on they mean nothing
            pattern = _BARE
            m = pattern.match(page, at)
        if not m:
            if page.startswith("</", at) and at < last:  # a comment in browsers
                cut(at)
                at = text = page.find(">", at) + 1
            else:
                at += 1
            continue
        cut(at)
        yield "".join(before), m[0]
        before.clear()
        at = text = m.end()
        raw = _NAME.match(m[0])[1].lower()
        if raw in _RAW_END and m[0][1] != "/" and not m[0].endswith("/>"):
            end = _RAW_END[raw].search(page, at)
            at = text = n if not end else end.end()
    cut(n)
    yield "".join(before), ""


class Stack:
    """Names of the open elements, without inline ones."""

    def __init__(self):
        self.names: list[str] = []
        self.open: dict[str, int] = {}

    def push(self, name: str) -> bool:
        if name not in _TRACKED or len(self.names) >= DEEPEST:
            return False
        self.names.append(name)
        self.open[name] = self.open.get(name, 0) + 1
        return True

    def cut(self, at: int) -> None:
        while len(self.names) > at:
            self.open[self.names.pop()] -= 1

    def start(self, name: str) -> None:
        """Ends what a start tag ends."""
        names, count = self.names, self.open
        if name not in _IN_HEAD and count.get("head"):
            self.cut(names.index("head"))
        if name in _ENDS_P and count.get("p"):
            for k in range(len(names) - 1, -1, -1):
                if names[k] == "p":
                    self.cut(k)
                    break
                if names[k] in _P_SCOPE:
                    break
        if name in _ITEMS:
            for k in range(len(names) - 1, -1, -1):
                if names[k] in _ITEMS[name]:
                    self.cut(k)
                    break
                if names[k] not in _LOOSE:
                    break
        elif name in _PARTS:
            at = len(names)
            for k in range(len(names) - 1, -1, -1):
                if names[k] == "table" or names[k] in _OUTER:
                    break
                if _PARTS.get(names[k], 0) >= _PARTS[name] or names[k] == "caption":
                    at = k
            self.cut(at)

    def end(self, name: str) -> None:
        """Ends an element and all that is open in it; an end tag without its element does nothing."""
        if not self.open.get(name):
            return
        part = name == "table" or name in _PARTS
        for k in range(len(self.names) - 1, -1, -1):
            x = self.names[k]
            if x == name:
                self.cut(k)
                return
            if name not in _OUTER and (x in _OUTER or x == "table" or not part and x in _PARTS or name == "li" and x in ("ol", "ul")):
                return


class Lines:
    """Lines of text: the text, its length outside menus of links, and whether an article or main element holds it."""

    def __init__(self):
        self.out: list[tuple[str, int, bool]] = []
        self.text: list[str] = []
        self.linked, self.links = 0, 0

    def end(self, prose: bool, inside: bool) -> None:
        line = " ".join(entities.unescape("".join(self.text)).split())
        if line:
            menu = self.linked if self.links > 1 or not prose else 0
            self.out.append((line, max(0, len(line) - menu), inside))
        self.text.clear()
        self.linked = self.links = 0

    def gap(self, lines: int) -> None:
        self.out += [("", 0, False)] * lines


_PROSE = frozenset("blockquote caption figcaption h1 h2 h3 h4 h5 h6 p".split())
#: Lines that part an article or main element from what surrounds it; no window is longer.
GAP = 16


def lines_of(page: str) -> list[tuple[str, int, bool]]:
    """The page's lines; furniture gives a line without text outside articles, and nothing inside them."""
    lines = Lines()
    inside = 0  # open article or main elements
    anchors = 0
    prose = False  # whether the open line began with a paragraph or heading
    stack = Stack()
    skip, depth = "", 0  # furniture element being left out; how often its name is open where the stack lacks it
    floor = 0  # the element ends when fewer are open

    for piece, tag in tags(page):
        if skip:
            if not inside and piece and not piece.isspace():
                lines.gap(1)
        elif piece:
            lines.text.append(piece)
            if anchors:
                lines.linked += len(" ".join(entities.unescape(piece).split()))
        if not tag:
            break
        name, closing = _NAME.match(tag)[1].lower(), tag[1] == "/"
        if name in ("script", "style"):
            continue
        single = closing or name in VOID or tag.endswith("/>")
        if skip:
            if closing:
                stack.end(name)
            elif name == "body" or name in ("article", "main") and (not inside or skip in FURNITURE) and not _marked(tag):
                skip = ""
            else:
                stack.start(name)
            if skip and len(stack.names) < floor:
                own, skip = closing and name == skip, ""
                if own:
                    continue
            elif skip:
                if depth and name == skip and not tag.endswith("/>"):
                    depth += -1 if closing else 1
                    if not depth:
                        skip = ""
                if not single:
                    stack.push(name)
                continue
        if name in BLOCKS:
            lines.end(prose, inside > 0)
            prose = not closing and name in _PROSE
        was = inside
        if closing:
            stack.end(name)
        else:
            stack.start(name)
        inside = stack.open.get("article", 0) + stack.open.get("main", 0)
        if not closing and name not in VOID and (name in FURNITURE and not (name == "header" and inside) or _marked(tag, inside > 0) and name not in ("html", "body", "article", "main")):
            lines.end(prose, inside > 0)
            if not single:
                skip, depth = name, 0 if stack.push(name) else 1
                floor = len(stack.names)
        else:
            if not single:
                stack.push(name)
                inside += name in ("article", "main")
            if name == "br":
                lines.text.append(" ")
            elif name == "a":
                anchors = max(0, anchors + (-1 if closing else 1))
                lines.links += not closing
        if bool(was) != bool(inside):
            lines.gap(GAP)
    lines.end(prose, inside > 0)
    return lines.out


def blocks(weights: list[float], held: list[bool], window: int, surge: float, dive: float) -> list[tuple[int, int]]:
    """(first, end) of the runs of lines between dives in which the window's sum surges."""
    n = len(weights)
    total = [0.0, *itertools.accumulate(weights)]
    sums = [total[min(n, i + window)] - total[i] for i in range(n)]
    mean = sum(w * x for w, x in zip(weights, sums)) / (total[-1] or 1.0)
    out, start, top = [], -1, 0.0
    for i in range(n + 1):
        low = 0 if i < n and held[i] or i + window > n else dive * mean
        if i == n or sums[i] <= low:
            if start >= 0 and top >= surge * mean:
                out.append((start, i))
            start, top = -1, 0.0
        else:
            if start < 0:
                if not weights[i]:
                    continue
                start = i
            top = max(top, sums[i])
    return out


def main_text(page: str, window: int = 3, surge: float = 0.3, dive: float = 0.02, inside: int = 8) -> str:
    """The text of the page's blocks of lines."""
    lines = lines_of(page)
    found = blocks([w * (inside if held else 1) for _, w, held in lines], [held for _, _, held in lines], window, surge, dive)
    return "\n\n".join(line for a, b in found for line, _, _ in lines[a:b] if line)


def _extract(batches):
    import pyarrow as pa

    for batch in batches:
        for b in slices(batch, "html"):
            texts = [main_text(h or "") for h in b.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every page."""
    return pages.select("page_id", "url", "html").mapInArrow(_extract, "page_id long, url string, text string, n_chars long")


def op10(spark, sf_dir: str) -> DataFrame:
    """Every page with its main text and that text's code points; null or empty pages have an empty text."""
    return extract(table(spark, sf_dir, "pages"))
