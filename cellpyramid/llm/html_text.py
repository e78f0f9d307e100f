"""Layout-aware HTML text: a forgiving tree builder, visibility rules, and a renderer that keeps the layout.

Blocks stand on their own lines, paragraphs and headings apart by a blank line, list items carry their mark and indent,
preformatted text keeps its spaces, and the cells of a table are padded into columns. Every step is linear in the page:
elements may nest without a limit (no recursion), the indent stops growing at ``INDENT`` characters, a cell wider than
``WIDEST`` sets no column width, and a table whose padding would exceed ``AMPLE`` times its text is written unpadded. These
limits bound white space only; no visible text depends on them.
"""

from __future__ import annotations

import html
import re
from collections import defaultdict
from collections.abc import Generator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_rows, table

# Element names of the HTML standard, by how they are parsed or shown.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes plaintext".split())
SHOWN_RAW = frozenset("xmp plaintext".split())  #: raw text that is displayed, as preformatted
HIDDEN = frozenset("head script style template title noscript iframe object audio video canvas datalist noembed noframes input rp defs desc metadata annotation annotation-xml".split())
IN_HEAD = frozenset("base basefont bgsound link meta title style script noscript template noframes".split())
SPACED = frozenset("p h1 h2 h3 h4 h5 h6 ul ol dl blockquote pre table figure hr fieldset details".split())
BLOCK = SPACED | frozenset("html body div section article aside header footer nav main address form li dt dd figcaption legend summary tr td th thead tbody tfoot caption center dir menu hgroup search option dialog xmp plaintext optgroup".split())
CLOSES_P = (BLOCK - frozenset("td th tr thead tbody tfoot caption html body option optgroup".split())) | {"hr"}
# A start tag of the key ends open elements of the first set, as far up as an element of the second.
IMPLIED = {
    "li": ({"li"}, {"ul", "ol", "menu", "dir"}),
    "dt": ({"dt", "dd"}, {"dl"}),
    "dd": ({"dt", "dd"}, {"dl"}),
    "tr": ({"tr", "td", "th"}, {"table", "tbody", "thead", "tfoot"}),
    "td": ({"td", "th"}, {"tr", "table"}),
    "th": ({"td", "th"}, {"tr", "table"}),
    "tbody": ({"tr", "td", "th", "tbody", "thead", "tfoot", "caption"}, {"table"}),
    "thead": ({"tr", "td", "th", "tbody", "thead", "tfoot", "caption"}, {"table"}),
    "tfoot": ({"tr", "td", "th", "tbody", "thead", "tfoot", "caption"}, {"table"}),
    "option": ({"option"}, {"select", "datalist", "optgroup"}),
    "body": ({"head"}, {"html"}),
}
ONE_LEVEL = frozenset("li dt dd option body".split())
SCOPE = frozenset("table td th caption body html".split())  #: an implied or stray end reaches no further
FAR_ENDS = frozenset("table tr tbody thead tfoot ul ol body html".split())  #: their end tags reach up to a table
INDENT, WIDEST, AMPLE = 80, 60, 8

_NAME = re.compile(r"/?([A-Za-z][^\s/>]*)")
# One step inside a tag: its end, or an attribute. Quotes delimit only straight after =; an unclosed one is part of a word.
_STEP = re.compile(r"""[\s/]*(?:(>)|([^\s/>][^\s/>=]*)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]*)))?)""")
_GONE = re.compile(r"display\s*:\s*none|visibility\s*:\s*(?:hidden|collapse)", re.I)


class Element:
    __slots__ = ("tag", "attrs", "children")

    def __init__(self, tag: str, attrs: dict[str, str]):
        self.tag, self.attrs, self.children = tag, attrs, []


class _Open:
    """The open elements, with the places of each tag, so that no search walks up the stack."""

    def __init__(self, root: Element):
        self.stack, self.places = [root], defaultdict(list)

    def push(self, e: Element) -> None:
        self.places[e.tag].append(len(self.stack))
        self.stack.append(e)

    def cut(self, at: int) -> None:
        while len(self.stack) > at:
            self.places[self.stack.pop().tag].pop()

    def last(self, tags) -> int:
        return max((self.places[t][-1] for t in tags if self.places.get(t)), default=0)

    def end(self, tag: str, wall) -> None:
        """End the innermost element of a tag, unless one of ``wall`` is open inside it."""
        at = self.last((tag,))
        if at and self.last(wall) <= at:
            self.cut(at)

    def imply(self, tag: str) -> None:
        ended, wall = IMPLIED[tag]
        at = self.last(ended)
        if at > self.last(wall):
            self.cut(at)
            while tag not in ONE_LEVEL and len(self.stack) > 1 and self.stack[-1].tag in ended:
                self.cut(len(self.stack) - 1)


def parse(page: str) -> Element:
    """Tree of a page. Broken markup is closed, ignored or cut as browsers do; nothing raises."""
    root = Element("html", {})
    open_ = _Open(root)
    stack = open_.stack
    at, n = 0, len(page)

    def text(s: str) -> None:
        if s:
            if stack[-1].tag == "head" and s.strip():
                open_.cut(len(stack) - 1)
            stack[-1].children.append(html.unescape(s))

    while at < n:
        lt = page.find("<", at)
        if lt < 0:
            text(page[at:])
            break
        text(page[at:lt])
        if page.startswith("<!--", lt):
            close = page.find("-->", lt + 2)
            at = n if close < 0 else close + 3
            continue
        if page.startswith(("<!", "<?"), lt):
            close = page.find(">", lt)
            at = n if close < 0 else close + 1
            continue
        name = _NAME.match(page, lt + 1)
        if not name:
            text("<")
            at = lt + 1
            continue
        at, attrs = name.end(), {}
        while (step := _STEP.match(page, at)) and not step[1]:
            attrs.setdefault(step[2].lower(), html.unescape(step[3] or step[4] or step[5] or ""))
            at = step.end()
        if not step:
            break  # the page ends inside a tag
        tag, at = name[1].lower(), step.end()
        if page[lt + 1] == "/":
            if tag == "br":
                stack[-1].children.append(Element("br", {}))
            else:
                open_.end(tag, ({"table"} if tag in FAR_ENDS else SCOPE) - {tag})
            continue
        if tag == "html":
            continue
        if stack[-1].tag == "head" and tag not in IN_HEAD:
            open_.cut(len(stack) - 1)
        if tag in CLOSES_P:
            open_.end("p", SCOPE)
        if tag in IMPLIED:
            open_.imply(tag)
        own = Element(tag, attrs)
        stack[-1].children.append(own)
        if tag in RAW:
            found = None if tag == "plaintext" else re.compile(rf"</{re.escape(tag)}(?=[\s/>])", re.I).search(page, at)
            inside = page[at : found.start() if found else n]
            own.children.append(html.unescape(inside) if tag == "textarea" else inside)
            end = page.find(">", found.end()) if found else -1
            at = n if end < 0 else end + 1
        elif tag not in VOID:
            open_.push(own)
    return root


def visible(e: Element) -> bool:
    return not (e.tag in HIDDEN or "hidden" in e.attrs or e.tag == "dialog" and "open" not in e.attrs or "style" in e.attrs and _GONE.search(e.attrs["style"]))


class _Flow:
    """Lines being written: collapses white space inside a line and blank lines between blocks, and lays lines under the
    indent and mark of the lists and quotations that they stand in."""

    def __init__(self):
        self.lines: list[str] = []
        self.parts: list[str] = []
        self.gap: str | None = None  #: indent of the blank line wanted before the next line
        self.indent = ""
        self.mark: str | None = None  #: what the next line starts with in place of the indent
        self.tight = 0  #: open lists: no blank lines inside

    def words(self, s: str) -> None:
        self.parts.append(s)

    def end_line(self, keep: bool = False) -> None:
        line = " ".join("".join(self.parts).split())
        self.parts.clear()
        if line or keep and self.lines and not self.tight:
            self.put(line)

    def put(self, line: str) -> None:
        if self.gap is not None and self.lines:
            self.lines.append(self.gap.rstrip())
        self.lines.append(((self.indent if self.mark is None else self.mark) + line).rstrip())
        self.gap = self.mark = None

    def space(self) -> None:
        self.end_line()
        if not self.tight:
            self.gap = self.indent if self.gap is None else min(self.gap, self.indent, key=len)

    def enter(self, mark: str) -> tuple[str, str | None]:
        """Start an item: its first line carries the mark, the others stand under it."""
        self.end_line()
        before = self.indent, self.mark
        start = self.indent if self.mark is None else self.mark
        if len(start) < INDENT:
            self.mark = start + mark
        if len(self.indent) < INDENT:
            self.indent += mark if mark.strip() == ">" else " " * len(mark)
        return before

    def leave(self, before: tuple[str, str | None]) -> None:
        self.end_line()
        self.indent = before[0]
        self.mark = before[1] if self.mark is not None else None  # an item without text leaves no mark


Step = Generator["Step", None, None]


def _walk(step: Step) -> None:
    """Run a step with all steps that it yields, without recursion."""
    stack = [step]
    while stack:
        try:
            stack.append(next(stack[-1]))
        except StopIteration:
            stack.pop()


def _render(e: Element, flow: _Flow) -> Step:
    for child in e.children:
        if isinstance(child, str):
            flow.words(child)
        elif visible(child):
            yield _element(child, flow)


def _element(e: Element, flow: _Flow) -> Step:
    tag = e.tag
    if tag == "br":
        flow.end_line(keep=True)
    elif tag == "pre" or tag in SHOWN_RAW:
        flow.space()
        parts: list[str] = []
        yield _plain(e, parts)
        if (whole := "".join(parts)).strip():
            for line in whole.strip("\n").split("\n"):
                flow.put(line)
        flow.space()
    elif tag in ("ul", "ol", "menu", "dir"):
        flow.space()
        flow.tight += 1
        yield _list(e, flow)
        flow.end_line()
        flow.tight -= 1
        flow.space()
    elif tag == "table":
        flow.space()
        yield _table(e, flow)
        flow.space()
    elif tag == "details" and "open" not in e.attrs:
        flow.space()
        for part in e.children:
            if isinstance(part, Element) and part.tag == "summary" and visible(part):
                yield _render(part, flow)
                break
        flow.space()
    elif tag in ("dd", "li"):
        before = flow.enter("    " if tag == "dd" else "- ")
        yield _render(e, flow)
        flow.leave(before)
    elif tag == "blockquote":
        flow.space()
        before = flow.enter("> ")
        yield _render(e, flow)
        flow.leave(before)
        flow.space()
    elif tag in BLOCK:
        flow.space() if tag in SPACED else flow.end_line()
        yield _render(e, flow)
        flow.space() if tag in SPACED else flow.end_line()
    else:
        yield _render(e, flow)


def _plain(e: Element, parts: list[str]) -> Step:
    for c in e.children:
        if isinstance(c, str):
            parts.append(c)
        elif c.tag == "br":
            parts.append("\n")
        elif visible(c):
            yield _plain(c, parts)


def _whole(value: str | None, least: int, most: int, other: int) -> int:
    """A whole number of an attribute, kept between two bounds; ``other`` if it is none."""
    return max(least, min(int(value), most)) if value and re.fullmatch(r"-?\d{1,9}", value.strip()) else other


def _list(e: Element, flow: _Flow) -> Step:
    number = _whole(e.attrs.get("start"), -(10**9), 10**9, 1)
    for child in e.children:
        if isinstance(child, str):
            flow.words(child)
        elif visible(child) and child.tag == "li":
            number = _whole(child.attrs.get("value"), -(10**9), 10**9, number)
            before = flow.enter(f"{number}. " if e.tag == "ol" else "- ")
            number += 1
            yield _render(child, flow)
            flow.leave(before)
        elif visible(child):
            before = flow.enter("  ")
            yield _element(child, flow)
            flow.leave(before)


def _one_line(flow: _Flow) -> str:
    flow.end_line()
    return " ".join(x for x in flow.lines if x)


def _table(e: Element, flow: _Flow) -> Step:
    """Text that stands beside the cells (captions) first, then the rows."""
    rows: list[list[tuple[str, int, int]]] = []
    todo: list[Element | str] = list(reversed(e.children))
    while todo:
        child = todo.pop()
        if isinstance(child, str):
            flow.words(child)
        elif not visible(child):
            continue
        elif child.tag in ("thead", "tbody", "tfoot", "tr"):
            if child.tag == "tr":
                rows.append([])
            todo.extend(reversed(child.children))
        elif child.tag in ("td", "th"):
            own = _Flow()
            yield _render(child, own)
            if not rows:
                rows.append([])
            # The standard's bounds of spans; a rowspan of 0 reaches to the end.
            across, down = _whole(child.attrs.get("colspan"), 1, 1000, 1), _whole(child.attrs.get("rowspan"), 0, 65534, 1)
            rows[-1].append((_one_line(own), across, down or 65534))
        else:
            yield _element(child, flow)
    flow.end_line()
    for line in _aligned(rows):
        flow.put(line)


def _aligned(rows: list[list[tuple[str, int, int]]]) -> list[str]:
    """A line for each row with any text, its cells in columns; cells that span rows leave blanks in the rows below."""
    cells = sum(map(len, rows))
    plain = [" | ".join(c for c, *_ in row) for row in rows if any(c for c, *_ in row)]
    if sum(across * min(down, len(rows) - k) for k, row in enumerate(rows) for _, across, down in row) > AMPLE * cells + 4096:
        return plain
    placed: list[dict[int, tuple[str, int]]] = []
    taken: dict[int, int] = {}  # column -> rows that a cell above still covers
    for row in rows:
        own: dict[int, tuple[str, int]] = {}
        now, at = {k: v for k, v in taken.items() if v}, 0
        taken = {k: v - 1 for k, v in now.items()}
        for cell, across, down in row:
            while at in now:
                at += 1
            own[at] = (cell, across)
            for k in range(at, at + across):
                if down > 1:
                    taken[k] = down - 1
            at += across
        placed.append(own)
    widths: dict[int, int] = {}
    for own in placed:
        for k, (cell, across) in own.items():
            for j in range(k, k + across):
                widths.setdefault(j, 0)
            if across == 1 and len(cell) <= WIDEST:
                widths[k] = max(widths[k], len(cell))
    ends = [max(own, default=-1) for own in placed]
    reach, total = [0], 0  # characters of all columns before each
    for k in range(max(widths, default=-1) + 1):
        reach.append(reach[-1] + widths.get(k, 0) + 3)
    total = sum(reach[k + 1] for k in ends)
    if total > AMPLE * (sum(map(len, plain)) + 3 * cells) + 4096:
        return plain
    out = []
    for own, end in zip(placed, ends):
        if any(c for c, _ in own.values()):
            line, k = [], 0
            while k <= end:
                cell, across = own.get(k, ("", 1))
                line.append(cell.ljust(sum(widths.get(j, 0) for j in range(k, k + across)) + 3 * (across - 1)))
                k += across
            out.append(" | ".join(line).rstrip())
    return out


def extract(page: str | None) -> str | None:
    """Visible text of a page; null of null, empty of a page without visible text."""
    if page is None:
        return None
    flow = _Flow()
    _walk(_render(parse(page), flow))
    flow.end_line()
    while flow.lines and not flow.lines[-1]:
        flow.lines.pop()
    return "\n".join(flow.lines)


def extract_pages(pages: DataFrame) -> DataFrame:
    """``(page_id, text, n_chars)`` for each row of ``pages(page_id, html)``; null html gives nulls, repeats stay repeated."""

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            texts = [extract(x) for x in batch.column("html").to_pylist()]
            return {"page_id": batch.column("page_id"), "text": texts, "n_chars": [None if t is None else len(t) for t in texts]}

        return work

    return map_rows(pages.select(F.col("page_id").cast("long").alias("page_id"), "html"), "page_id long, text string, n_chars long", make)


def query(spark, sf_dir: str) -> DataFrame:
    """Visible text of every page."""
    return extract_pages(table(spark, sf_dir, "pages", "page_id", "html"))
