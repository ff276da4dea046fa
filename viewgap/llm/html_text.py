"""Visible text of HTML pages, laid out as a reader would see it.

A tree builder handles implied tags, void elements, raw text and broken
nesting; a renderer walks the tree by visibility rules and keeps block
spacing, list markers with indents, preformatted text and tables with aligned
cells. One page is one unit of work, so extraction is a narrow map.
"""

from __future__ import annotations

import re
import unicodedata
from collections import Counter
from collections.abc import Iterator
from html import unescape

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from viewgap.llm.common import arrow_map

# Element names by how HTML treats them.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
UNSEEN = frozenset("head script style template noscript title meta link base datalist iframe noembed noframes object audio video canvas param source track rp defs symbol desc metadata annotation annotation-xml".split())
SPACED = frozenset("p h1 h2 h3 h4 h5 h6 ul ol dl blockquote pre figure table menu dir fieldset hr xmp".split())
BLOCKS = SPACED | frozenset("html body address article aside center dd details dialog div dt figcaption footer form header hgroup legend li main nav section search summary optgroup option caption".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre search section summary table ul xmp".split())
#: A start tag closes these open elements, up to the nearest scope element.
IMPLIED_END = {
    "li": (("li",), ("ul", "ol", "menu", "dir")),
    "dt": (("dt", "dd"), ("dl",)),
    "dd": (("dt", "dd"), ("dl",)),
    "option": (("option",), ("select", "datalist")),
    "optgroup": (("option", "optgroup"), ("select",)),
    "tr": (("td", "th", "tr", "caption", "colgroup"), ("table",)),
    "td": (("td", "th"), ("tr", "table")),
    "th": (("td", "th"), ("tr", "table")),
    "thead": (("td", "th", "tr", "thead", "tbody", "tfoot", "caption", "colgroup"), ("table",)),
    "tbody": (("td", "th", "tr", "thead", "tbody", "tfoot", "caption", "colgroup"), ("table",)),
    "tfoot": (("td", "th", "tr", "thead", "tbody", "tfoot", "caption", "colgroup"), ("table",)),
    "rt": (("rt", "rp"), ("ruby",)),
    "rp": (("rt", "rp"), ("ruby",)),
}
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
HEAD_ONLY = frozenset("title meta link base style script template noscript".split())
BARRIERS = frozenset("td th caption table html body template".split())
#: Elements below this depth are laid out as lines of the one that holds them; their visibility counts all the same.
DEPTH = 180
SPACES = re.compile(r"[ \t\n\r\f]+")
TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|</([A-Za-z][^\s/>]*)[^>]*(?:>|\Z)|<([A-Za-z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)", re.S)
ATTRIBUTE = re.compile(r"([^\s=/\"'>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
INVISIBLE = re.compile(r"(?:^|;)\s*visibility\s*:\s*(?:hidden|collapse)", re.I)
HIDING = re.compile(r"(?:^|;)\s*(?:display\s*:\s*none|visibility\s*:\s*(?:hidden|collapse))", re.I)


class Node:
    __slots__ = ("tag", "attrs", "children")

    def __init__(self, tag: str, attrs: dict[str, str] | None = None):
        self.tag, self.attrs, self.children = tag, attrs or {}, []


def _attributes(text: str) -> dict[str, str]:
    found: dict[str, str] = {}
    for m in ATTRIBUTE.finditer(text):
        found.setdefault(m[1].lower(), unescape(m[2] or m[3] or m[4] or ""))
    return found


class Builder:
    """Builds the tree from tags as they come; ``stack`` holds the open elements."""

    def __init__(self):
        self.root = Node("html")
        self.stack = [self.root]
        self.open: Counter[str] = Counter()
        self.title = ""

    def _cut(self, n: int) -> None:
        """Close all open elements but the first ``n``."""
        while len(self.stack) > n:
            self.open[self.stack.pop().tag] -= 1

    def _has(self, tag: str, barriers: frozenset) -> bool:
        if not self.open[tag]:
            return False
        for node in reversed(self.stack):
            if node.tag == tag:
                return True
            if node.tag in barriers:
                return False
        return False

    def _close(self, tag: str) -> None:
        while len(self.stack) > 1:
            found = self.stack[-1].tag == tag
            self._cut(len(self.stack) - 1)
            if found:
                return

    def _imply(self, tag: str) -> None:
        """Close what a start tag ends, and open what it needs."""
        if "head" in (n.tag for n in self.stack[1:2]) and tag not in HEAD_ONLY:
            self._cut(1)
        if tag in CLOSES_P and self._has("p", BARRIERS):
            self._close("p")
        if tag in HEADINGS and self.stack[-1].tag in HEADINGS:
            self._cut(len(self.stack) - 1)
        ends, scopes = IMPLIED_END.get(tag, ((), ()))
        if any(self.open[x] for x in ends):
            limit = next((k for k in range(len(self.stack) - 1, 0, -1) if self.stack[k].tag in scopes), 0)
            first = next((k for k in range(limit + 1, len(self.stack)) if self.stack[k].tag in ends), None)
            if first is not None and (limit or tag in ("li", "dt", "dd", "option", "rt", "rp")):
                self._cut(first)
        if tag in ("td", "th") and self.stack[-1].tag in ("table", "thead", "tbody", "tfoot"):
            self.push(Node("tr"))

    def push(self, node: Node) -> None:
        top = self.stack[-1]
        if len(self.stack) < DEPTH:
            top.children.append(node)
        else:
            # laid flat: what it shows goes to the element that holds it, what it hides goes nowhere
            node.children = top.children if seen(node) else []
            self._line(node)
        self.stack.append(node)
        self.open[node.tag] += 1

    def _line(self, node: Node) -> None:
        if node.tag in BLOCKS or node.tag in ("td", "th", "tr"):
            node.children.append(Node("div"))

    def start(self, tag: str, attrs: dict[str, str], closed: bool) -> None:
        if tag in ("html", "body"):
            if "head" in (n.tag for n in self.stack[1:2]):
                self._cut(1)
            self.root.attrs = {**attrs, **self.root.attrs}
            return
        self._imply(tag)
        node = Node(tag, attrs)
        if tag in VOID or closed and tag not in BLOCKS:
            self.stack[-1].children.append(node)
        else:
            self.push(node)

    def end(self, tag: str) -> None:
        if tag in ("html", "body"):
            return
        if tag == "p" and not self._has("p", BARRIERS):
            self.stack[-1].children.append(Node("p"))
            return
        if tag == "br":
            self.stack[-1].children.append(Node("br"))
            return
        barriers = frozenset(("html",)) if tag in ("table", "head") or tag in BARRIERS or tag in ("tr", "thead", "tbody", "tfoot") else BARRIERS
        if tag in ("td", "th", "tr", "thead", "tbody", "tfoot", "caption"):
            barriers = frozenset(("table", "html"))
        if self._has(tag, barriers):
            deep = self.stack[-1] if len(self.stack) > DEPTH else None
            self._close(tag)
            if deep is not None:
                self._line(deep)

    def text(self, data: str) -> None:
        top = self.stack[-1]
        if top.tag == "head" and data.strip():
            self._cut(1)
            top = self.stack[-1]
        top.children.append(unescape(data))


def parse(html: str) -> Builder:
    """The tree of a page; anything after a broken tag is still read."""
    b, at, n = Builder(), 0, len(html)
    while at < n:
        m = TOKEN.search(html, at)
        if m is None:
            b.text(html[at:])
            break
        if m.start() > at:
            b.text(html[at : m.start()])
        at = m.end()
        if m[2]:
            tag = m[2].lower()
            b.start(tag, _attributes(m[3]) if m[3].strip() else {}, m[3].rstrip().endswith("/"))
            if tag in RAW:
                close = re.compile(rf"</{re.escape(tag)}(?=[\s/>])[^>]*>?", re.I).search(html, at)
                body = html[at : close.start() if close else n]
                at = close.end() if close else n
                if tag == "title" and not b.title:
                    b.title = SPACES.sub(" ", unescape(body)).strip()
                elif tag in ("xmp", "textarea"):
                    b.stack[-1].children.append(body if tag == "xmp" else unescape(body))
                if b.stack[-1].tag == tag:
                    b.end(tag)
        elif m[1]:
            b.end(m[1].lower())
    return b


def seen(node: Node) -> bool:
    a = node.attrs
    if node.tag in UNSEEN or "hidden" in a:
        return False
    if node.tag == "input" and a.get("type", "").lower() == "hidden" or node.tag == "dialog" and "open" not in a:
        return False
    return not ("style" in a and HIDING.search(a["style"]))


def width(line: str) -> int:
    """Columns of a line: wide characters take two, combining marks none."""
    if line.isascii():
        return len(line)
    return sum(0 if unicodedata.combining(c) else 2 if unicodedata.east_asian_width(c) in "WF" else 1 for c in line)


class Flow:
    """Lines of a block; ``gap`` is the space that the next line must keep."""

    def __init__(self):
        self.lines: list[str] = []
        self.line: list[str] = []
        self.space = False
        self.gap = 0

    def feed(self, text: str) -> None:
        """Inline text, with runs of white space as one space."""
        parts = SPACES.split(text)
        for k, part in enumerate(parts):
            if k:
                self.space = True
            if part:
                if self.space and self.line:
                    self.line.append(" ")
                self.space = False
                self.line.append(part)

    def end_line(self, force: bool = False) -> None:
        if self.line or force:
            self._put("".join(self.line).replace("\xa0", " ").rstrip())
        self.line, self.space = [], False

    def _put(self, line: str) -> None:
        if self.gap and self.lines:
            self.lines.extend([""] * self.gap)
        self.gap = 0
        self.lines.append(line)

    def block(self, margin: int) -> None:
        self.end_line()
        self.gap = max(self.gap, margin)

    def extend(self, lines: list[str], head: str = "", indent: str = "") -> None:
        for k, line in enumerate(lines):
            self._put(((head if k == 0 else indent) + line).rstrip())


def _rows(table: Node) -> Iterator[Node]:
    for child in table.children:
        if isinstance(child, Node) and seen(child):
            if child.tag == "tr":
                yield child
            elif child.tag in ("thead", "tbody", "tfoot"):
                yield from _rows(child)


def _span(node: Node, name: str) -> int:
    value = node.attrs.get(name, "1").strip()
    return min(max(int(value), 1), 1000) if value.isascii() and value.isdigit() else 1


def _table(table: Node) -> list[str]:
    """Rows with the cells of a column under each other, two spaces apart."""
    out: list[str] = []
    for child in table.children:
        if isinstance(child, Node) and child.tag == "caption" and seen(child):
            out += render(child)
    grid: list[list[tuple[int, int, list[str]]]] = []
    busy: dict[int, int] = {}
    for row in _rows(table):
        cells, at, below = [], 0, {}
        for cell in row.children:
            if not isinstance(cell, Node):
                if not cell.strip():
                    continue
                cell_node = Node("td")
                cell_node.children.append(cell)
                cell = cell_node
            if not seen(cell):
                continue
            while busy.get(at, 0):
                at += 1
            across, down = _span(cell, "colspan"), _span(cell, "rowspan")
            cells.append((at, across, render(cell)))
            for k in range(at, at + across):
                below[k] = down
            at += across
        busy = {k: n for k, n in {**{k: v - 1 for k, v in busy.items()}, **{k: v - 1 for k, v in below.items()}}.items() if n > 0}
        grid.append(cells)
    widths: dict[int, int] = {}
    for cells in grid:
        for at, across, lines in cells:
            if across == 1:
                widths[at] = max(widths.get(at, 0), max(map(width, lines), default=0))
    for cells in grid:
        for at, across, lines in cells:
            if across > 1:
                need = max(map(width, lines), default=0) - sum(widths.get(k, 0) for k in range(at, at + across)) - 2 * (across - 1)
                if need > 0:
                    widths[at + across - 1] = widths.get(at + across - 1, 0) + need
    left, total = {}, 0
    for k in range(max((a + n for cells in grid for a, n, _ in cells), default=0)):
        left[k] = total
        total += widths.get(k, 0) + 2 if widths.get(k) else 0
    for cells in grid:
        for k in range(max((len(lines) for _, _, lines in cells), default=0)):
            line, at_width = "", 0
            for at, _, lines in cells:
                if k < len(lines) and lines[k]:
                    pad = left[at] - at_width
                    line += " " * pad + lines[k]
                    at_width = left[at] + width(lines[k])
            out.append(line.rstrip())
    # what stands in a table outside of rows comes after it
    for child in table.children:
        if isinstance(child, str) and child.strip():
            out += [SPACES.sub(" ", child).strip()]
        elif isinstance(child, Node) and seen(child) and child.tag not in ("tr", "thead", "tbody", "tfoot", "caption", "colgroup", "col"):
            out += render(child)
    return out


def render(node: Node) -> list[str]:
    flow = Flow()
    _walk(node, flow, False)
    flow.end_line()
    return flow.lines


def _list(node: Node, flow: Flow) -> None:
    ordered = node.tag == "ol"
    start = node.attrs.get("start", "1").strip()
    number = int(start) if re.fullmatch(r"-?[0-9]{1,9}", start) else 1
    for child in node.children:
        if isinstance(child, str):
            if child.strip():
                flow.feed(child)
            continue
        if not seen(child):
            continue
        if child.tag != "li":
            lines = render(child)
            flow.end_line()
            flow.extend(lines, "  ", "  ")
            continue
        flow.end_line()
        value = child.attrs.get("value", "").strip()
        number = int(value) if ordered and re.fullmatch(r"-?[0-9]{1,9}", value) else number
        mark = f"{number}. " if ordered else "- "
        number += 1
        lines = render(child)
        flow.extend(lines or [""], mark, " " * len(mark))
    flow.end_line()


def _options(node: Node) -> Iterator[Node]:
    for child in node.children:
        if isinstance(child, Node) and seen(child):
            if child.tag == "option":
                yield child
            else:
                yield from _options(child)


def _select(node: Node, flow: Flow) -> None:
    """A list shows all its options and group names; a closed menu the one that is chosen."""
    size = node.attrs.get("size", "").strip()
    listed = "multiple" in node.attrs or size.isascii() and size.isdigit() and int(size) > 1
    if listed:
        flow.block(0)
        _walk(node, flow, False)
        flow.block(0)
        return
    options = list(_options(node))
    chosen = [x for x in options if "selected" in x.attrs][-1:] or [x for x in options if "disabled" not in x.attrs][:1]
    flow.space = True
    for option in chosen:
        flow.feed(option.attrs.get("label") or " ".join(render(option)))
    flow.space = True


def _drawn(node: Node, flow: Flow) -> None:
    """Text of a drawing or formula: labels and tokens, in the order of the source."""
    first = next((x for x in node.children if isinstance(x, Node)), None)
    for child in node.children:
        if isinstance(child, str):
            if node.tag not in ("svg", "g", "math"):
                flow.feed(child)
        elif seen(child):
            if child.tag == "foreignobject":
                _walk(child, flow, False)
                continue
            flow.space = flow.space or child.tag in ("text", "mtr", "mtd")
            if node.tag == "mfrac" and child is not first:
                flow.feed("/")
            _drawn(child, flow)


def _walk(node: Node, flow: Flow, pre: bool) -> None:
    for child in node.children:
        if isinstance(child, str):
            if not pre:
                flow.feed(child)
                continue
            head, *rest = child.replace("\r\n", "\n").replace("\r", "\n").split("\n")
            flow.line.append(head)
            for line in rest:
                flow.end_line(force=True)
                flow.line.append(line)
            continue
        tag = child.tag
        if not seen(child):
            if tag in BLOCKS and INVISIBLE.search(child.attrs.get("style", "")):
                flow.block(1 if tag in SPACED else 0)  # it shows nothing but keeps its place
            continue
        if tag == "br":
            flow.end_line(force=True)
        elif tag == "hr":
            flow.block(1)
            flow.extend(["---"])
            flow.block(1)
        elif tag in ("ul", "ol", "menu", "dir"):
            flow.block(0 if node.tag == "li" else 1)
            _list(child, flow)
            flow.block(0 if node.tag == "li" else 1)
        elif tag == "table":
            flow.block(1)
            flow.extend(_table(child))
            flow.block(1)
        elif tag == "dd":
            flow.block(0)
            flow.extend(render(child), "  ", "  ")
        elif tag == "blockquote":
            flow.block(1)
            flow.extend(render(child), "> ", "> ")
            flow.block(1)
        elif tag == "li":
            flow.block(0)
            flow.extend(render(child) or [""], "- ", "  ")
        elif tag in ("pre", "xmp", "textarea"):
            margin = 0 if tag == "textarea" else 1
            flow.block(margin)
            inner = Flow()
            _walk(child, inner, True)
            inner.end_line()
            lines = inner.lines
            flow.extend(lines[1:] if lines and not lines[0] else lines)
            flow.block(margin)
        elif tag in ("option", "optgroup") and child.attrs.get("label"):
            flow.block(0)
            flow.feed(child.attrs["label"])
            flow.block(0)
            if tag == "optgroup":
                _walk(child, flow, pre)
                flow.block(0)
        elif tag in BLOCKS:
            margin = 1 if tag in SPACED else 0
            flow.block(margin)
            _walk(child, flow, pre)
            flow.block(margin)
        elif tag in ("td", "th", "tr"):
            flow.block(0)
            _walk(child, flow, pre)
            flow.block(0)
        elif tag == "input":
            if child.attrs.get("type", "").lower() in ("submit", "button", "reset") and child.attrs.get("value"):
                flow.feed(child.attrs["value"])
        elif tag == "select":
            _select(child, flow)
        elif tag in ("svg", "math"):
            flow.space = True
            _drawn(child, flow)
            flow.space = True
        elif tag == "q":
            flow.feed('"')
            _walk(child, flow, pre)
            flow.feed('"')
        else:
            _walk(child, flow, pre)


def visible_text(html: str | None) -> tuple[str, str]:
    """(text, title) of a page; both empty for null or empty HTML."""
    if not html:
        return "", ""
    b = parse(html)
    lines = render(b.root) if seen(b.root) or b.root.tag == "html" and not b.root.attrs else []
    return "\n".join(lines).strip("\n"), b.title


def extract(pages: DataFrame, column: str = "html") -> DataFrame:
    """``pages`` with text, title and n_lines from their HTML; columns of these names are replaced.

    Null and empty HTML give an empty text of no lines. Text without tags is a
    page of its own. All rows stay, repeated ones too. The fallback of object,
    audio, video and canvas is left out. However deep a page nests, hidden
    elements stay hidden; below ``DEPTH`` elements, lists and tables lose their
    indents and columns and become plain lines. No rows give no rows.
    """
    base = pages.select(*[F.col(f"`{c}`") for c in pages.columns if c not in ("text", "title", "n_lines") or c == column])
    at = base.columns.index(column)

    def work(batch: pa.RecordBatch):
        made = [visible_text(x.as_py()) for x in batch.column(at)]
        texts = [x[0] for x in made]
        counts = [x.count("\n") + 1 if x else 0 for x in texts]
        arrays = [pa.array(texts, pa.string()), pa.array([x[1] for x in made], pa.string()), pa.array(counts, pa.int64())]
        yield pa.RecordBatch.from_arrays([*batch.columns, *arrays], [*batch.schema.names, "text", "title", "n_lines"])

    schema = type(base.schema)([*base.schema.fields]).add("text", "string").add("title", "string").add("n_lines", "long")
    return arrow_map(base, work, schema)
