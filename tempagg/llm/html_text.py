"""Visible text of web pages, laid out as a reader sees it.

A tolerant tokenizer feeds a tree builder that supplies implied end tags; visibility rules leave out what is not shown;
rendering keeps block spacing, list markers and indents, preformatted text, and tables with aligned columns.
"""

from __future__ import annotations

import html
import re
import unicodedata

import pyarrow as pa
from pyspark.sql import DataFrame

from tempagg.runtime import ship

# Element classes of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
UNSEEN = frozenset("head title script style template noscript iframe object audio video canvas datalist".split())
# Parts of svg and math that are not drawn as they stand.
UNDRAWN = frozenset("desc metadata defs symbol clippath mask pattern marker lineargradient radialgradient filter annotation annotation-xml".split())
RAW = frozenset("script style textarea title noscript iframe xmp noembed noframes".split())
SPACED = frozenset("p h1 h2 h3 h4 h5 h6 ul ol dl table pre blockquote figure fieldset form article section hr".split())
BLOCK = SPACED | frozenset("html body div address aside details dialog dd dt figcaption footer header hgroup li main nav summary tr thead tbody tfoot caption center legend option optgroup select menu search".split())
ENDS_P = SPACED | frozenset("address aside center details dialog dir div footer header hgroup main menu nav search summary li dd dt".split())
# For an opening tag, what it ends, and the elements beyond which it does not look.
IMPLIED = {
    "li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}),
    "tr": ({"tr", "td", "th", "caption", "colgroup"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}),
    "thead": ({"tr", "td", "th", "thead", "tbody", "tfoot", "caption", "colgroup"}, {"table"}), "tbody": ({"tr", "td", "th", "thead", "tbody", "tfoot", "caption", "colgroup"}, {"table"}),
    "tfoot": ({"tr", "td", "th", "thead", "tbody", "tfoot", "caption", "colgroup"}, {"table"}), "option": ({"option"}, {"select", "datalist"}), "optgroup": ({"option", "optgroup"}, {"select"}), "body": ({"head"}, set()),
}
MAX_DEPTH = 300

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)", re.S)
_TELLING = re.compile(r"hidden|type|style|open|start|span", re.I)
_ATTRIBUTE = re.compile(r"([^\s\"'<>/=]+)(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'<>]+))?")
_NUMBER = re.compile(r"\s*(-?\d{1,9})")
_WHITE = re.compile(r"[ \t\n\r\f]+")


class Node:
    """An element.  ``hidden``: it takes no room, nor does what it holds; ``blank``: its own text is not shown, though it takes room."""

    __slots__ = ("attrs", "blank", "hidden", "kids", "tag")

    def __init__(self, tag: str, attrs: dict | None = None, hidden: bool = False, blank: bool = False):
        self.tag, self.attrs, self.hidden, self.blank, self.kids = tag, attrs or {}, hidden, blank, []

    def number(self, name: str) -> int:
        m = _NUMBER.match(self.attrs.get(name, ""))
        return int(m[1]) if m else 1


def attributes(raw: str) -> dict[str, str]:
    """Attributes by name, in lower case; of a repeated one the first counts.  Empty where no name that matters here occurs."""
    out: dict[str, str] = {}
    if _TELLING.search(raw):
        for name, value in _ATTRIBUTE.findall(raw):
            out.setdefault(name.lower(), html.unescape(value[1:-1] if value[:1] in ("'", '"') else value))
    return out


def _style(css: str) -> dict[str, str]:
    """The declarations of a style attribute that count: the last of a name, important ones before others."""
    out: dict[str, tuple[bool, str]] = {}
    for d in re.sub(r"/\*.*?\*/", "", css, flags=re.S).lower().split(";"):
        name, _, value = d.partition(":")
        value, bang, _ = value.partition("!")
        if bool(bang) >= out.get(name.strip(), (False, ""))[0]:
            out[name.strip()] = bool(bang), value.strip()
    return {k: v for k, (_, v) in out.items()}


def _hides(tag: str, attrs: dict[str, str]) -> bool:
    if tag in UNSEEN or "hidden" in attrs or tag == "dialog" and "open" not in attrs:
        return True
    if tag == "input" and attrs.get("type", "").strip().lower() == "hidden":
        return True
    return "style" in attrs and _style(attrs["style"]).get("display") == "none"


def _blanks(attrs: dict[str, str], parent: bool) -> bool:
    """Visibility is inherited, and a part of an invisible element may be made visible again."""
    said = _style(attrs["style"]).get("visibility") if "style" in attrs else None
    return parent if said in (None, "inherit", "unset", "revert") else said in ("hidden", "collapse")


def _drawing(stack: list[Node]) -> bool:
    """Whether tags read here are of svg or math, not of HTML."""
    return next((x.tag != "foreignobject" for x in reversed(stack) if x.tag in ("svg", "math", "foreignobject")), False)


def parse(source: str) -> Node:
    """The tree of a page; nesting beyond MAX_DEPTH is flattened, so no text is lost."""
    root = Node("html")
    stack, at, n = [root], 0, len(source)
    while at < n:
        m = _TOKEN.search(source, at)
        if m is None:
            stack[-1].kids.append(source[at:])
            break
        if m.start() > at:
            stack[-1].kids.append(source[at : m.start()])
        at = m.end()
        if m[2] is None:
            continue
        tag, attrs = m[2].lower(), m[3]
        if m[1]:
            if tag == "br" or tag == "p" and not any(x.tag == "p" for x in stack):
                stack[-1].kids.append(Node(tag, blank=stack[-1].blank))
                continue
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == tag:
                    del stack[i:]
                    break
                if stack[i].tag in ("td", "th", "table") and tag not in ("table", "tr", "td", "th", "tbody", "thead", "tfoot", "body", "html"):
                    break
            continue
        if tag == "html":
            continue
        ends, fence = IMPLIED.get(tag, (None, None))
        if ends:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag in fence:
                    break
                if stack[i].tag in ends:
                    del stack[i:]
        if tag in ENDS_P:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == "p":
                    del stack[i:]
                    break
                if stack[i].tag in ("td", "th", "table", "button", "li"):
                    break
        closed = attrs.endswith("/") and (tag in ("svg", "math") or _drawing(stack))
        known = attributes(attrs)
        node = Node(tag, known, _hides(tag, known) or tag in UNDRAWN and _drawing(stack), _blanks(known, stack[-1].blank))
        stack[-1].kids.append(node)
        if tag in VOID or closed:
            continue
        if tag in RAW:
            end = re.compile(rf"</{re.escape(tag)}(?=[\s/>]|\Z)[^>]*>?", re.I).search(source, at)
            body = source[at : end.start() if end else n]
            if tag == "textarea":
                node.kids.append(body)
            at = end.end() if end else n
            continue
        if len(stack) < MAX_DEPTH:
            stack.append(node)
    return root


def width(s: str) -> int:
    """Columns that a string takes: two for wide characters, none for marks that combine."""
    if s.isascii():
        return len(s)
    return sum(0 if unicodedata.combining(c) else 2 if unicodedata.east_asian_width(c) in "WF" else 1 for c in s)


class Page:
    """Lines of a page under way: inline text gathers in a line, blocks end it and may ask for a blank one."""

    def __init__(self):
        self.lines: list[str] = []
        self.line = ""
        self.indent, self.mark, self.gap, self.space = "", "", False, False

    def text(self, s: str) -> None:
        s = _WHITE.sub(" ", html.unescape(s)) if "&" in s else _WHITE.sub(" ", s)
        if not s:
            return
        if s[0] == " ":
            self.space = True
            s = s[1:]
        if not s:
            return
        tail = s[-1] == " "
        self.line += (" " if self.space and self.line else "") + (s[:-1] if tail else s)
        self.space = tail

    def flush(self, gap: bool = False) -> None:
        if self.line:
            self.put(self.line)
            self.line = ""
        self.space = False
        self.gap |= gap

    def put(self, s: str) -> None:
        if self.gap and self.lines and self.lines[-1]:
            self.lines.append("")
        self.gap = False
        lead = self.indent
        if self.mark:
            lead = lead[: len(lead) - len(self.mark)] + self.mark
            self.mark = ""
        self.lines.append((lead + s).rstrip())

    def done(self) -> str:
        self.flush()
        return "\n".join(self.lines).strip("\n")


def _has_cells(node: Node) -> bool:
    return any(not isinstance(k, str) and k.tag != "table" and (k.tag in ("tr", "td", "th") or _has_cells(k)) for k in node.kids)


def _cells(node: Node) -> tuple[list[list[Node]], list]:
    """Rows of a table's own cells, also those under a form or another wrapper, and what lies in it outside of cells."""
    rows: list = []
    stray: list = []

    def visit(x: Node, row: list | None) -> None:
        for k in x.kids:
            if isinstance(k, str):
                if not x.blank:
                    stray.append(k)
            elif k.hidden or k.tag == "caption" and x is node:
                continue
            elif k.tag == "tr":
                rows.append([])
                visit(k, rows[-1])
                stray.append(" ")
            elif k.tag in ("td", "th"):
                if row is None:
                    rows.append([k])
                else:
                    row.append(k)
            elif k.tag in ("thead", "tbody", "tfoot", "colgroup") or k.tag != "table" and _has_cells(k):
                visit(k, row)
            else:
                stray.append(k)

    visit(node, None)
    return rows, stray


def _placed(found: list[list[Node]]) -> list[list[tuple[int, int, list[str]]]]:
    """Each row's cells as (column, columns spanned, lines); places that a cell from above reaches down to are left free."""
    taken: dict[int, int] = {}  # column -> rows below that it is still taken for
    out = []
    for r in found:
        row, at, down = [], 0, {}
        for c in r:
            while taken.get(at, 0) > 0:
                at += 1
            wide, tall = min(999, max(1, c.number("colspan"))), min(65534, max(0, c.number("rowspan"))) or len(found)
            row.append((at, wide, render(c).split("\n")))
            for i in range(at, at + wide):
                if tall > 1:
                    down[i] = tall
            at += wide
        taken = {i: n - 1 for i, n in {**taken, **down}.items() if n > 1}
        out.append(row)
    return out


def _table(node: Node, page: Page) -> None:
    """Caption, what lies outside of cells, then the rows: columns aligned, a cell of several lines on as many lines."""
    for k in node.kids:
        if not isinstance(k, str) and k.tag == "caption" and not k.hidden:
            _walk(k, page)
            page.flush()
    found, stray = _cells(node)
    _walk(Node("div"), page, stray)  # what lies outside of cells is shown before the table
    page.flush()
    rows = [r for r in _placed(found) if any(any(lines) for _, _, lines in r)]
    room: dict[int, int] = {}
    for r in rows:
        for at, wide, lines in r:
            if wide == 1:
                room[at] = max(room.get(at, 0), *map(width, lines))
    left, total = {}, 0
    for i in range(max((at + wide for r in rows for at, wide, _ in r), default=0)):
        left[i] = total
        total += room[i] + 2 if i in room else 0
    for r in rows:
        for n in range(max(len(lines) for _, _, lines in r)):
            out, used = "", 0
            for at, _, lines in r:
                if n < len(lines) and lines[n]:
                    gap = max(left[at] - used, 2 if used else 0)
                    out += " " * gap + lines[n]
                    used += gap + width(lines[n])
            page.put(out)


def _walk(node: Node, page: Page, kids: list | None = None, pre: bool = False) -> None:
    number = node.number("start") if node.tag == "ol" else 1
    shut = node.tag == "details" and "open" not in node.attrs
    for k in node.kids if kids is None else kids:
        if isinstance(k, str):
            if shut or node.blank:
                continue
            if pre:
                parts = html.unescape(k).split("\n")
                for i, s in enumerate(parts):
                    if i:
                        page.put(page.line)
                        page.line = ""
                    page.line += s
            else:
                page.text(k)
            continue
        tag = k.tag
        if k.hidden or shut and tag != "summary":
            continue
        if tag == "br":
            page.put(page.line)
            page.line, page.space = "", False
        elif tag == "table":
            page.flush(True)
            _table(k, page)
            page.flush(True)
        elif tag == "li":
            page.flush()
            mark = f"{number}. " if node.tag == "ol" else "- "
            number += 1
            before = page.indent
            page.indent, page.mark = before + " " * len(mark), mark
            _walk(k, page, pre=pre)
            page.flush()
            page.indent, page.mark = before, ""
        elif tag in ("blockquote", "dd"):
            page.flush(tag == "blockquote")
            before, page.indent = page.indent, page.indent + "  "
            _walk(k, page, pre=pre)
            page.flush(tag == "blockquote")
            page.indent = before
        elif tag in BLOCK:
            nested = tag in ("ul", "ol") and node.tag == "li"
            page.flush(tag in SPACED and not nested)
            _walk(k, page, pre=pre or tag == "pre")
            page.flush(tag in SPACED and not nested)
        elif tag in ("td", "th", "text", "mtd"):  # svg's text and math's mtd stand apart as cells do
            _walk(k, page, pre=pre)
            page.space = True
        else:
            _walk(k, page, pre=pre)


def render(node: Node) -> str:
    page = Page()
    _walk(node, page)
    return page.done()


def visible_text(source: str | None) -> str:
    """The text a reader of the page sees; empty for null or empty pages."""
    return render(parse(source)) if source else ""


def extract_text(pages: DataFrame) -> DataFrame:
    """page_id, text, n_chars of every whole page.

    Null or empty html gives empty text; one row for each input row, repeated ones included; null page_ids pass; an empty
    table gives an empty result; other columns are ignored.
    """
    ship(pages.sparkSession)

    def run(batches):
        for b in batches:
            for at in range(0, len(b), 256):
                part = b.slice(at, 256)
                out = [visible_text(x) for x in part.column("html").to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column("page_id"), pa.array(out, pa.string()), pa.array([len(x) for x in out], pa.int64())], names=["page_id", "text", "n_chars"])

    return pages.select("page_id", "html").mapInArrow(run, "page_id long, text string, n_chars long")
