"""Visible text of web pages, laid out as a browser would stack it.

A scanner reads tags in one pass, a tree builder adds implied ends (a paragraph
ends where a block begins, items, rows and cells where the next one does) and
knows void elements; where an open element is, is kept by name, so no tag looks
through all that are open. A renderer walks the tree without recursion: blocks
are separated by the larger of their margins, inline text is collapsed,
preformatted text kept, list items get bullets or numbers and are indented, and
the cells of a table are laid out in aligned columns, over rows and columns that
they span. Elements that are never shown, or hidden by attribute or inline
style, are left out with all they hold (but for what is made visible again
inside of an invisible one); of closed details the summary is shown. Of a
drawing its texts are shown; form fields show their text and all their options.

Layout is bounded, text is not: a page's tables are padded by at most ``PADDING``
characters for each of the page and ``SMALL``, in page order; a table beyond that
has its cells side by side, two blanks apart, or one below the other if one of
them has several lines, and so has one inside of ``NESTED`` others. Lines are indented by at most ``INDENT`` columns. As in
HTML's own rules columns spanned are at most 1000, rows 65534, and a list's first
number that is no 32-bit integer counts as none.

Defined results: a null or empty page has an empty text; broken markup never
fails: unknown tags are inline, open elements end with the page, stray end tags
are ignored, a quote that never closes is part of its value; repeated rows give
repeated rows; nesting of any depth is handled; further columns are not carried;
an empty table gives an empty one.
"""

from __future__ import annotations

import bisect
import html as entities
import re
from collections.abc import Iterator
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import arrow_udf

_names = lambda text: frozenset(text.split())
#: Element kinds of HTML.
VOID = _names("area base br col embed hr img input link meta param source track wbr")
UNSEEN = _names("head script style template noscript title meta link iframe object canvas audio video datalist")
#: Parts of a drawing that are not drawn where they stand.
UNDRAWN = _names("desc metadata defs symbol clippath mask pattern marker")
#: Inline elements with a box of their own, so their text doesn't join its neighbours.
BOXES = _names("option textarea")
BLOCK = _names(
    "address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend "
    "li main menu nav ol p pre search section summary table ul caption tr td th thead tbody tfoot"
)
SPACED = _names("p h1 h2 h3 h4 h5 h6 ul ol dl blockquote pre table figure menu hr")
CLOSES_P = BLOCK - _names("td th tr thead tbody tfoot caption html body")
RAW = _names("script style textarea title xmp iframe noembed noframes")
LISTS = _names("ul ol menu dl")
#: An opening tag of the key ends the open elements of the value, up to a border.
IMPLIED = {
    "li": (_names("li"), _names("ul ol menu")),
    "dt": (_names("dt dd"), _names("dl")),
    "dd": (_names("dt dd"), _names("dl")),
    "tr": (_names("tr td th caption"), _names("table")),
    "td": (_names("td th"), _names("tr table")),
    "th": (_names("td th"), _names("tr table")),
    "thead": (_names("thead tbody tfoot tr td th caption"), _names("table")),
    "tbody": (_names("thead tbody tfoot tr td th caption"), _names("table")),
    "tfoot": (_names("thead tbody tfoot tr td th caption"), _names("table")),
    "body": (_names("head"), frozenset()),
    "option": (_names("option"), _names("select datalist")),
    "optgroup": (_names("option optgroup"), _names("select datalist")),
}
P_BORDER = _names("table td th caption button object")
PARAGRAPH = _names("p")
RAW_END = {name: re.compile(rf"</{name}(?=[\s/>])[^>]*>", re.I) for name in RAW}
#: Padding of tables: for each character of the page, and in all cases.
PADDING, SMALL = 8, 4096
INDENT = 64
#: Tables inside each other that are laid out as such.
NESTED = 8
START = re.compile(r"<(?:!--|[!?]|(/?)([A-Za-z][^\s/>]*))")
TAG_END = re.compile(r">|=\s*([\"'])")
ATTRIBUTE = re.compile(r"""(=?[^\s=/>]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>"'][^\s>]*)))?""")
NUMBER = re.compile(r"[ \t\n\r\f]*([-+]?)([0-9]+)")
MAY_HIDE = re.compile("hidden|style", re.I)
STYLE = re.compile(r"(?:^|;)\s*+(display|visibility)\s*+:\s*+([a-z-]++)\s*+(!\s*+important)?\s*+(?=;|$)", re.I)
CSS_COMMENT = re.compile(r"/\*.*?(?:\*/|\Z)", re.S)
SPACE = re.compile(r"[ \t\n\r\f]+")


def _attributes(text: str) -> dict[str, str]:
    """Values by name; the first of a name counts, one without a value has an empty one."""
    out: dict[str, str] = {}
    for name, *values in ATTRIBUTE.findall(text):
        out.setdefault(name.lower(), entities.unescape("".join(values)))
    return out


def _attribute(text: str, name: str) -> str | None:
    return _attributes(text).get(name)


def _style(text: str) -> dict[str, str]:
    """Display and visibility as an inline style sets them: the last one counts, important ones first."""
    out: dict[str, tuple[bool, str]] = {}
    for name, value, important in STYLE.findall(CSS_COMMENT.sub("", text)):
        name = name.lower()
        if important or not out.get(name, (False, ""))[0]:
            out[name] = bool(important), value.lower()
    return {k: v for k, (_, v) in out.items()}


class Node:
    __slots__ = ("name", "attributes", "children")

    def __init__(self, name: str, attributes: str) -> None:
        self.name, self.attributes = name, attributes
        self.children: list[Node | str] = []


class Open:
    """The open elements, and where those of each name are."""

    def __init__(self, root: Node) -> None:
        self.stack = [root]
        self.at: dict[str, list[int]] = {}
        self.blocks: list[int] = []

    def push(self, node: Node) -> None:
        self.at.setdefault(node.name, []).append(len(self.stack))
        if node.name in BLOCK:
            self.blocks.append(len(self.stack))
        self.stack.append(node)

    def cut(self, k: int) -> None:
        """Close the element at ``k`` and all that it holds."""
        while len(self.stack) > k:
            name = self.stack.pop().name
            self.at[name].pop()
            if name in BLOCK:
                self.blocks.pop()

    def last(self, names) -> int:
        return max((self.at[n][-1] for n in names if self.at.get(n)), default=0)

    def close(self, names: frozenset, border: frozenset) -> None:
        """End all of ``names`` that are open above the last border."""
        edge = self.last(border)
        found = [places[k] for n in names if (places := self.at.get(n)) and (k := bisect.bisect_right(places, edge)) < len(places)]
        if found:
            self.cut(min(found))

    def end(self, name: str) -> None:
        """What an end tag closes: an inline one nothing beyond a block, and few anything beyond a cell or button."""
        k = self.last([name])
        if not k or name not in BLOCK and self.blocks and self.blocks[-1] > k:
            return
        if name in TABLE_ENDS or self.last(P_BORDER) <= k:
            self.cut(k)


TABLE_ENDS = _names("table tr tbody thead tfoot html body")


def _tag_end(page: str, at: int, quotes: dict[str, int]) -> tuple[int, int]:
    """Where a tag's attributes end, and the tag. ``quotes``: the last place of each, so that none is looked for in vain."""
    while m := TAG_END.search(page, at):
        if not m[1]:
            return m.start(), m.end()
        at = page.find(m[1], m.end()) + 1 if m.end() <= quotes[m[1]] else m.end()
    return len(page), len(page)


def tree(page: str) -> Node:
    """The page as a tree of elements and texts."""
    root = Node("#root", "")
    open_ = Open(root)
    quotes = {q: page.rfind(q) for q in "\"'"}
    text: list[str] = []

    def flush() -> None:
        if text:
            open_.stack[-1].children.append(entities.unescape("".join(text)))
            text.clear()

    at = 0
    while at < len(page):
        tag = START.search(page, at)
        start = tag.start() if tag else len(page)
        if start > at:
            text.append(page[at:start])
        if not tag:
            break
        flush()
        name = tag[2]
        if name is None:
            close = "-->" if tag[0] == "<!--" else ">"
            stop = page.find(close, tag.end())
            at = stop + len(close) if stop >= 0 else len(page)
            continue
        stop, at = _tag_end(page, tag.end(), quotes)
        name, rest = name.lower(), page[tag.end() : stop]
        if tag[1]:
            if name == "p" and not open_.at.get("p"):
                open_.stack[-1].children.append(Node("p", ""))
            open_.end(name)
            continue
        if name in CLOSES_P:
            open_.close(PARAGRAPH, P_BORDER)
        if name in IMPLIED:
            open_.close(*IMPLIED[name])
        node = Node(name, rest)
        open_.stack[-1].children.append(node)
        empty = rest[-1:] == "/"
        if name in RAW and not (empty and open_.at.get("svg")):
            stop = RAW_END[name].search(page, at)
            inside = page[at : stop.start() if stop else len(page)]
            node.children.append(entities.unescape(inside.removeprefix("\r").removeprefix("\n")) if name == "textarea" else inside)
            at = stop.end() if stop else len(page)
        elif name not in VOID and (not empty or name in BLOCK):  # a slash doesn't close blocks
            open_.push(node)
    flush()
    return root


def seen(node: Node) -> bool:
    """Whether an element has a box at all."""
    if node.name in UNSEEN:
        return False
    if node.name != "dialog" and not (node.attributes and MAY_HIDE.search(node.attributes)):
        return True
    attributes = _attributes(node.attributes)
    style = _style(attributes.get("style", ""))
    if attributes.get("hidden", "").lower() == "until-found":
        return False
    if "display" in style:  # goes before what the browser's own sheet says
        return style["display"] != "none"
    return "hidden" not in attributes and (node.name != "dialog" or "open" in attributes)


def visible(node: Node, inherited: bool) -> bool:
    """Whether an element's own text is drawn; what it holds can be again."""
    if "visibility" not in node.attributes.lower():
        return inherited
    value = _style(_attributes(node.attributes).get("style", "")).get("visibility", "inherit")
    return value not in ("hidden", "collapse") if value in ("visible", "hidden", "collapse", "initial") else inherited


def _children(node: Node) -> Iterator[Node | str]:
    """What a closed ``details`` shows is its first summary; any other element, all it holds."""
    if node.name != "details" or "open" in _attributes(node.attributes):
        return iter(node.children)
    return iter([x for x in node.children if isinstance(x, Node) and x.name == "summary"][:1])


def events(root: Node) -> Iterator[tuple[str, Node | str]]:
    """Visible texts, and starts and ends of visible elements, in page order."""
    # the third field: "svg" in a drawing, "text" in a text of one; the last: whether text is drawn
    stack: list[tuple[Node, Iterator, str, bool]] = [(root, iter(root.children), "", True)]
    while stack:
        node, rest, where, drawn = stack[-1]
        for child in rest:
            if isinstance(child, str):
                if where != "svg" and drawn:
                    yield "text", child
            elif seen(child) and not (where and child.name in UNDRAWN):
                inner = "svg" if child.name == "svg" else where
                if where == "svg" and child.name in ("text", "foreignobject"):
                    yield "text", " "
                    inner = "text" if child.name == "text" else ""
                shown = visible(child, drawn)
                if shown or child.name in BLOCK:
                    yield "start", child
                stack.append((child, _children(child), inner, shown))
                break
        else:
            stack.pop()
            if stack:
                if drawn or node.name in BLOCK:
                    yield "end", node
                if where != "svg" and stack[-1][2] == "svg":
                    yield "text", " "


class Flow:
    """Lines of one column of blocks: collects inline text and keeps margins apart."""

    def __init__(self) -> None:
        self.lines: list[str] = []
        self.inline: list[str] = []
        self.last = ""
        self.margin = 0
        self.indent = ""
        self.bullet = ""

    def write(self, text: str, exact: bool) -> None:
        if not exact:
            text = SPACE.sub(" ", text)
            if text[:1] == " " and self.last in ("", " ", "\n"):
                text = text[1:]
        if text:
            self.inline.append(text)
            self.last = text[-1]

    def feed(self) -> None:
        """A line feed, and no blanks before it."""
        while self.inline:
            text = self.inline.pop().rstrip(" ")
            if text:
                self.inline.append(text)
                break
        self.inline.append("\n")
        self.last = "\n"

    def end_block(self) -> None:
        text = "".join(self.inline)
        self.inline, self.last = [], ""
        text = text.strip("\n").rstrip() if "\n" in text else text.strip(" ")
        if text:
            self.put([x.rstrip() for x in text.split("\n")])

    def put(self, lines: list[str]) -> None:
        if self.lines and self.margin:
            self.lines.append("")
        self.margin = 0
        for line in lines:
            self.lines.append((self.indent + self.bullet + line).rstrip())
            self.indent, self.bullet = (self.indent + " " * len(self.bullet))[:INDENT], ""

    def space(self) -> None:
        self.end_block()
        self.margin = 1


Cell = tuple[list[str], int, int]


class Table:
    """Rows of cells: lines, columns spanned, rows spanned (0: all that follow)."""

    def __init__(self) -> None:
        self.rows: list[list[Cell]] = []
        self.before: list[str] = []

    def lines(self, budget: list[int]) -> list[str]:
        """The caption, and the rows in aligned columns as far as the page's budget of padding goes."""
        rows = [[(c if any(c) else [], w, h) for c, w, h in r] for r in self.rows]
        slots = sum(w * min(h or len(rows), len(rows) - i) for i, r in enumerate(rows) for _, w, h in r)
        if slots <= budget[0]:
            canvas, widths = _grid(rows)
            found, padding = _aligned(canvas, widths, budget[0])
            if found is not None:
                budget[0] -= padding
                return self.before + found
        return self.before + [line for r in rows for line in _side_by_side([c for c, _, _ in r if c])]


def _side_by_side(cells: list[list[str]]) -> list[str]:
    if all(len(c) == 1 for c in cells):
        return ["  ".join(c[0] for c in cells)] if cells else []
    return [line for c in cells for line in c]


def _grid(rows: list[list[Cell]]) -> tuple[list[list[tuple[int, str]]], list[int]]:
    """Lines of (column, text), and the columns' widths. A cell begins where no cell from above reaches."""
    taken: dict[int, set[int]] = {}
    placed: list[tuple[int, int, list[str], int, int]] = []
    for i, row in enumerate(rows):
        column = 0
        held = taken.pop(i, set())
        for lines, wide, high in row:
            while column in held:
                column += 1
            last = len(rows) if high == 0 else min(i + high, len(rows))
            for below in range(i + 1, last):
                taken.setdefault(below, set()).update(range(column, column + wide))
            placed.append((i, column, lines, wide, last))
            column += wide
    widths = [0] * max((c + w for _, c, _, w, _ in placed), default=0)
    heights = [0] * len(rows)
    for i, c, lines, wide, last in placed:
        if wide == 1:
            widths[c] = max(widths[c], max(map(len, lines), default=0))
        if last == i + 1:
            heights[i] = max(heights[i], len(lines))
    for i, c, lines, wide, last in placed:
        if wide > 1 and lines:
            used = [w for w in widths[c : c + wide] if w]
            short = max(map(len, lines)) - sum(used) - 2 * (len(used) - 1) if used else max(map(len, lines))
            widths[c + wide - 1 if used else c] += max(0, short)
        if last > i + 1:  # what is too high for the rows it spans makes the last of them higher
            heights[last - 1] += max(0, len(lines) - sum(heights[i:last]))
    tops = [0, *accumulate(heights)]
    canvas: list[list[tuple[int, str]]] = [[] for _ in range(tops[-1])]
    for i, c, lines, _, _ in placed:
        for k, line in enumerate(lines):
            if line:
                canvas[tops[i] + k].append((c, line))
    return canvas, widths


def _aligned(canvas: list[list[tuple[int, str]]], widths: list[int], most: int) -> tuple[list[str] | None, int]:
    """Each text at its column's place, two blanks behind the widest of the one before; nothing beyond ``most`` blanks."""
    starts = [0, *accumulate(w + 2 if w else 0 for w in widths)]
    padding = sum(max((starts[c] for c, _ in line), default=0) for line in canvas)
    if padding > most:
        return None, 0
    out = []
    for line in canvas:
        text = ""
        for c, piece in sorted(line):
            text = text.ljust(starts[c]) + piece
        out.append(text.rstrip())
    return out, padding


def render(page: str) -> str:
    """The page's visible text with its block structure."""
    flows, tables = [Flow()], []
    budget = [PADDING * len(page) + SMALL]
    lists: list[list] = []  # per open list: kind, number, the indent to go back to
    quotes: list[str] = []  # indents to go back to
    kept = flat = 0  # open elements that keep blanks; open tables that are no longer laid out
    for what, node in events(tree(page)):
        flow = flows[-1]
        if what == "text":
            flow.write(node, kept > 0)
            continue
        name = node.name
        start = what == "start"
        if name == "table" and start and (flat or len(tables) == NESTED):
            flat += 1
        if flat and name in ("table", "tr", "td", "th"):
            flow.space() if name == "table" else flow.end_block()
            flat -= name == "table" and not start
            continue
        if name == "br":
            if start:
                flow.feed()
            continue
        if name == "img" and start and (alt := _attribute(node.attributes, "alt")):
            flow.write(alt, False)
        if name in BOXES:
            flow.write(" ", False)
            kept += (1 if start else -1) * (name == "textarea")
        if name == "option" and start and not any(node.children) and (label := _attribute(node.attributes, "label")):
            flow.write(label, False)
        if name == "optgroup" and start and (label := _attribute(node.attributes, "label")):
            flow.write(f" {label} ", False)
        if name not in BLOCK:
            continue
        if name in ("td", "th") and tables:
            if start:
                flow.end_block()
                flows.append(Flow())
            else:
                flow.end_block()
                flows.pop()
                if not tables[-1].rows:
                    tables[-1].rows.append([])
                tables[-1].rows[-1].append((flow.lines, _span(node, "colspan", 1, 1000), _span(node, "rowspan", 0, 65534)))
            continue
        if name == "tr" and tables:
            flow.end_block()
            if start:
                tables[-1].rows.append([])
            continue
        nested = name in LISTS and len(lists) > (not start)
        flow.space() if name in SPACED and not nested else flow.end_block()
        if name == "pre":
            kept += 1 if start else -1
        elif name == "table":
            if start:
                tables.append(Table())
                flows.append(Flow())
            else:
                flows.pop()
                table = tables.pop()
                table.before = flow.lines
                if lines := table.lines(budget):
                    flows[-1].put(lines)
                flows[-1].margin = 1
        elif name in LISTS:
            if start:
                first = _attribute(node.attributes, "start") if name == "ol" else None
                lists.append([name, _number(first), flow.indent])
            elif lists:
                flow.indent, flow.bullet = lists.pop()[2], ""
        elif name in ("li", "dd"):
            own = lists[-1] if lists else ["ul", 1, flow.indent]
            if start:
                flow.indent = own[2]
                flow.bullet = "  " if name == "dd" else f"{own[1]}. " if own[0] == "ol" else "- "
                own[1] += 1
            else:
                flow.indent, flow.bullet = own[2], ""
        elif name == "blockquote":
            if start:
                quotes.append(flow.indent)
                flow.indent = (flow.indent + "  ")[:INDENT]
            elif quotes:
                flow.indent = quotes.pop()
        elif name == "hr" and start:
            flow.margin = 1
    for flow in flows[::-1]:
        flow.end_block()
    out = [x for flow in flows for x in flow.lines]
    return "\n".join(out)


def _span(node: Node, name: str, least: int, most: int) -> int:
    """How many columns or rows a cell spans; none or a bad number is one, one out of bounds the next within."""
    value = _attribute(node.attributes, name) if name in node.attributes.lower() else None
    found = NUMBER.match(value or "")
    if not found or found[1] == "-":
        return 1
    digits = found[2].lstrip("0") or "0"
    return min(most, max(least, int(digits))) if len(digits) < 6 else most


def _number(value: str | None) -> int:
    """A list's first number."""
    found = NUMBER.match(value or "")
    digits = found[2].lstrip("0") if found else ""
    n = int(found[1] + (digits or "0")) if found and len(digits) <= 10 else None
    return n if n is not None and -(2**31) <= n < 2**31 else 1


def extract(pages: DataFrame) -> DataFrame:
    """page_id, text and n_lines of each page."""

    def texts(column: pa.Array) -> pa.Array:
        return pa.array([render(x.as_py() or "") for x in column], pa.string())

    out = pages.select("page_id", arrow_udf(texts, T.StringType())("html").alias("text"))
    return out.withColumn("n_lines", F.when(F.col("text") == "", 0).otherwise(F.size(F.split("text", "\n"))))
