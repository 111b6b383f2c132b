"""HTML extraction by layout-aware rendering.

A tolerant tokenizer feeds a tree builder that closes elements as HTML's implied end tags do (a block ends an open paragraph, an item ends
the item before it, a cell the cell before it, ...) and ignores end tags that match nothing. The tree is then rendered as a
reader would see it: what is not shown (scripts, styles, heads, templates, `hidden`, `display:none`, `visibility:hidden` up to a visible descendant, ...) is left
out, white space collapses except in `pre`, blocks stand on lines of their own with a blank line around those that have margins, list items
get bullets or numbers and are indented by depth, and the cells of a table are padded so that columns are aligned, spans of columns and rows included. Of a closed
`select` the chosen option is shown. All visible text is emitted, navigation and boilerplate included; nothing is scored or dropped.

Every step goes over the page once, with explicit stacks and lists of the open elements by name, so time and memory grow with the page's length whatever stands
in it. Three rules of layout alone keep the output in proportion too: items are indented INDENTED levels at most, tables more than NESTED deep are set as blocks, and
a cell whose column is more than GAP characters away stands GAP characters after the text before it. None of them looks at how large a page or table is.

Scale: one pass over the pages in Arrow batches without a shuffle. Defined cases: null html counts as empty and gives empty text; unclosed
tags, comments and entities are taken as a browser would (a tag that the page ends in is no text); repeated rows and null ids pass; other columns are not looked at.
"""

from __future__ import annotations

import html as entities
import re
from bisect import bisect_right
from collections import defaultdict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from patternlens.llm.common import lean, small_batches

# Element names of HTML by their role.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
UNSEEN = frozenset("script style head title template noscript iframe noembed noframes datalist audio video canvas annotation annotation-xml".split())
BLOCKS = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre search section summary table tbody td tfoot th thead tr ul caption".split())
SPACED = frozenset("p h1 h2 h3 h4 h5 h6 ul ol dl pre blockquote table figure hr menu dir fieldset".split())
ENDS_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre search section summary table ul".split())
#: An opening tag closes open elements of these names, up to (not beyond) the nearest element of the second set.
IMPLIED = {
    "li": (frozenset(["li"]), frozenset("ul ol menu dir".split())),
    "dt": (frozenset("dt dd".split()), frozenset(["dl"])),
    "dd": (frozenset("dt dd".split()), frozenset(["dl"])),
    "option": (frozenset(["option"]), frozenset(["select"])),
    "td": (frozenset("td th".split()), frozenset("tr table".split())),
    "th": (frozenset("td th".split()), frozenset("tr table".split())),
    "tr": (frozenset("tr td th".split()), frozenset(["table"])),
    "tbody": (frozenset("thead tbody tfoot tr td th caption".split()), frozenset(["table"])),
    "thead": (frozenset("thead tbody tfoot tr td th caption".split()), frozenset(["table"])),
    "tfoot": (frozenset("thead tbody tfoot tr td th caption".split()), frozenset(["table"])),
    "body": (frozenset(["head"]), frozenset(["html"])),
}
#: End tags don't reach beyond these.
WALLS = frozenset("table td th caption html template".split())
#: End tags that do reach beyond them.
FAR = frozenset("table tr tbody thead tfoot html body template".split())
P, P_WALLS = frozenset(["p"]), WALLS | frozenset(["button"])

WHITE = " \t\n\r\f"
NAME = re.compile(r"[A-Za-z][^ \t\n\r\f/>]*")
ATTR_NAME = re.compile(r"[ \t\n\r\f/]*(?:([^ \t\n\r\f/>][^ \t\n\r\f/>=]*)[ \t\n\r\f]*(=[ \t\n\r\f]*)?)?")
BARE = re.compile(r"[^ \t\n\r\f>]*")
SPACES = re.compile(r"[ \t\n\r\f]+")
#: Limits of layout, none of text: levels of items that are indented, levels of tables that are aligned, and how many times its text an aligned table may take.
INDENTED, NESTED, GAP = 32, 8, 120
#: HTML's own limits of spans.
MOST_COLUMNS, MOST_ROWS = 1000, 65534


class Node:
    __slots__ = ("name", "attrs", "children")

    def __init__(self, name: str, attrs: dict[str, str] | None = None):
        self.name, self.attrs, self.children = name, attrs or {}, []


class _Source:
    """A page with a reading position. What is looked for ahead is remembered until it is passed, so all searches together go over the page a few times at most."""

    def __init__(self, page: str):
        self.page, self.n = page, len(page)
        self._next: dict[str, int] = {}

    def ahead(self, what: str, at: int) -> int:
        """Where `what` stands next, or the page's end."""
        found = self._next.get(what, -1)
        if found < at:
            found = self.page.find(what, at)
            found = self._next[what] = self.n if found < 0 else found
        return found

    def attributes(self, at: int) -> tuple[dict[str, str], int]:
        """The attributes from `at` on, and where the tag's `>` stands, or the page's end if there is none."""
        page, out = self.page, {}
        while True:
            m = ATTR_NAME.match(page, at)
            at = m.end()
            name = m[1]
            if name is None:
                return out, at
            value = ""
            if m[2]:
                quote = page[at : at + 1]
                if quote and quote in "\"'":
                    end = self.ahead(quote, at + 1)
                    if end == self.n:
                        return out, self.n
                    value, at = page[at + 1 : end], end + 1
                else:
                    m = BARE.match(page, at)
                    value, at = m[0], m.end()
            if name.lower() not in out:
                out[name.lower()] = entities.unescape(value) if "&" in value else value


class _Open:
    """The open elements: a stack, and for each name where its elements stand in it."""

    def __init__(self, root: Node):
        self.stack, self.by_name = [root], defaultdict(list)

    def push(self, node: Node) -> None:
        self.stack[-1].children.append(node)
        self.by_name[node.name].append(len(self.stack))
        self.stack.append(node)

    def cut(self, k: int) -> None:
        while len(self.stack) > k:
            self.by_name[self.stack.pop().name].pop()

    def last(self, names: frozenset) -> int:
        return max((places[-1] for n in names if (places := self.by_name.get(n))), default=0)

    def end(self, name: str) -> None:
        places = self.by_name.get(name)
        if places and (name in FAR or self.last(WALLS) <= places[-1]):
            self.cut(places[-1])

    def end_all(self, names: frozenset, walls: frozenset) -> None:
        """Close all open elements from the outermost of `names` within the nearest wall on."""
        wall, first = self.last(walls), len(self.stack)
        for n in names:
            places = self.by_name.get(n)
            if places and places[-1] > wall:
                first = min(first, places[bisect_right(places, wall)])
        self.cut(first)


def tree(page: str) -> Node:
    root = Node("#root")
    source, opened, at, n = _Source(page), _Open(root), 0, len(page)
    raw_ends: dict[str, re.Pattern] = {}

    def text(s: str) -> None:
        if s:
            opened.stack[-1].children.append(entities.unescape(s) if "&" in s else s)

    begun = 0  # where text that is not yet in the tree begins
    while (at := source.ahead("<", at)) < n:
        after = page[at + 1 : at + 2]
        if after == "!" or after == "?":
            text(page[begun:at])
            if page.startswith("--", at + 2):
                if page.startswith((">", "->"), at + 4):
                    at = source.ahead(">", at + 4) + 1
                else:
                    ends = source.ahead("-->", at + 4) + 3, source.ahead("--!>", at + 4) + 4
                    at = min(n, *ends)
            else:
                at = min(n, source.ahead(">", at) + 1)
            begun = at
            continue
        m = NAME.match(page, at + (2 if after == "/" else 1))
        if m is None:
            if after == "/" and at + 2 < n:  # no name: a browser takes it for a comment
                text(page[begun:at])
                begun = at = min(n, source.ahead(">", at) + 1)
            else:
                at += 1
            continue
        text(page[begun:at])
        name = m[0].lower()
        attrs, end = source.attributes(m.end()) if page[m.end() : m.end() + 1] != ">" else ({}, m.end())
        begun = at = min(n, end + 1)
        if end >= n:
            break
        if after == "/":
            opened.end(name)
            continue
        if name in ENDS_P:
            opened.end_all(P, P_WALLS)
        if name in IMPLIED:
            opened.end_all(*IMPLIED[name])
        if name in ("td", "th") and opened.stack[-1].name in ("table", "tbody", "thead", "tfoot"):
            opened.push(Node("tr"))
        node = Node(name, attrs)
        if name in VOID:
            opened.stack[-1].children.append(node)
        elif name in RAW:
            if name not in raw_ends:
                raw_ends[name] = re.compile(f"</{re.escape(name)}(?=[ \\t\\n\\r\\f/>]|$)", re.I)
            close = raw_ends[name].search(page, at)
            body = page[at : close.start()] if close else page[at:]
            begun = at = min(n, source.ahead(">", close.end()) + 1) if close else n
            node.children.append(entities.unescape(body) if name in ("textarea", "title") else body)
            opened.stack[-1].children.append(node)
        else:
            opened.push(node)
    text(page[begun:])
    return root


def _style(node: Node) -> dict[str, str]:
    out = {}
    for one in node.attrs.get("style", "").lower().split(";"):
        name, colon, value = one.partition(":")
        if colon:
            out[name.strip()] = value.replace("!important", "").strip()
    return out


def shown(node: Node, visible: bool = True) -> tuple[bool, bool]:
    """Is the element there at all, and is its own text visible? visible: that of the element around it."""
    a = node.attrs
    if node.name in UNSEEN or "hidden" in a:
        return False, False
    if "style" not in a:
        return True, visible
    style = _style(node)
    if style.get("display") == "none":
        return False, False
    own = style.get("visibility", "inherit")
    return True, visible if own == "inherit" else own not in ("hidden", "collapse")


def _texts(node: Node) -> str:
    out, todo = [], [node]
    while todo:
        x = todo.pop()
        if isinstance(x, str):
            out.append(x)
        else:
            todo += reversed(x.children)
    return "".join(out)


def chosen(select: Node) -> list[str]:
    """The options of a select that are seen: all of an open list, else the selected one or the first."""
    options, todo = [], [select]
    while todo:
        x = todo.pop()
        if not isinstance(x, str) and (x is select or shown(x)[0]):
            if x.name == "option":
                options.append(x)
            else:
                todo += reversed(x.children)
    size = select.attrs.get("size", "1")
    if "multiple" not in select.attrs and not (size.isdecimal() and int(size) > 1):
        options = [o for o in options if "selected" in o.attrs][-1:] or options[:1]
    return [_texts(o) for o in options]


class _Lines:
    """Lines of text under construction; `gap`: a blank line is due before the next text. Items that are open indent the lines; their marks wait for a first line."""

    def __init__(self) -> None:
        self.lines: list[str] = []
        self.parts: list[str] = []
        self.gap = False
        self.space = False
        self.indent = 0
        self.marks: list[str] = []
        self.items: list[tuple[int, int, int]] = []  # for each open item its first line, its mark's width, and how many marks waited before
        self.top = 0  # the first line of the innermost item

    def add(self, s: str, pre: bool = False) -> None:
        if pre:
            first, *rest = s.split("\n")
            self._put(first)
            for line in rest:
                self.newline()
                self._put(line)
            return
        words = SPACES.sub(" ", s)
        if words == " " or not words:
            self.space |= bool(words) and bool(self.parts)
            return
        if words[0] == " " and self.parts:
            self.space = True
        body = words.strip(" ")
        if self.space and self.parts:
            body = " " + body
        self._put(body)
        self.space = words[-1] == " "

    def _put(self, s: str) -> None:
        if s:
            self.parts.append(s)

    def _line(self, s: str) -> None:
        if not s:
            if len(self.lines) > self.top:  # none before the first text
                self.lines.append("")
            return
        if self.gap and self.lines and self.lines[-1]:
            self.lines.append("")
        self.gap = False
        if self.marks:
            lead = " " * (self.indent - self._waiting()) + "".join(self.marks)
            self.marks.clear()
        else:
            lead = " " * self.indent
        self.lines.append(lead + s)

    def _waiting(self) -> int:
        return sum(self.items[k][1] for k in range(len(self.items) - len(self.marks), len(self.items)))

    def newline(self) -> None:
        self._line("".join(self.parts).rstrip())
        self.parts.clear()
        self.space = False

    def fresh(self, gap: bool = False) -> None:
        """Be at the start of a line, after a blank one if gap."""
        if self.parts:
            self.newline()
        self.space = False
        self.gap |= gap and len(self.lines) > self.top

    def block(self, lines: list[str]) -> None:
        self.fresh()
        for line in lines:
            self._line(line)

    def open_item(self, mark: str) -> None:
        self.fresh()
        width = len(mark) if len(self.items) < INDENTED else 0
        self.items.append((len(self.lines), width, len(self.marks)))
        self.marks.append(mark)
        self.indent += width
        self.top = len(self.lines)

    def close_item(self) -> None:
        self.fresh()
        first, width, waited = self.items.pop()
        if len(self.lines) > first:
            while not self.lines[-1]:
                self.lines.pop()
            self.gap = False
        del self.marks[waited:]
        self.indent -= width
        self.top = self.items[-1][0] if self.items else 0

    def done(self) -> list[str]:
        self.fresh()
        while self.lines and not self.lines[-1]:
            self.lines.pop()
        return self.lines


Cell = tuple[list[str], int, int]  # lines, columns and rows spanned (0: all rows that are left)


class _Spanned:
    """For each column the row after the last that a cell above spans there, as a tree of ranges: spans and searches take a logarithm of the width."""

    def __init__(self, width: int):
        self.size = 1 << width.bit_length()
        self.own: dict[int, int] = {}  # of the whole range of a node
        self.low: dict[int, int] = {}  # the least in a node's range, by itself and the nodes below

    def add(self, first: int, end: int, row: int) -> None:
        own, low, left, right = self.own, self.low, first + self.size, end + self.size
        edges = (left, right - 1)
        while left < right:
            for n, there in ((left, left & 1), (right - 1, right & 1)):
                if there:
                    own[n], low[n] = max(own.get(n, 0), row), max(low.get(n, 0), row)
            left, right = (left + 1) >> 1, right >> 1
        for n in edges:
            while n := n >> 1:
                low[n] = max(own.get(n, 0), min(low.get(2 * n, 0), low.get(2 * n + 1, 0)))

    def free(self, column: int, row: int) -> int:
        """The first column from this one on that no cell above spans in this row."""
        stack = [(1, 0, self.size)]
        while stack:
            n, begin, end = stack.pop()
            if end > column and self.low.get(n, 0) <= row:
                if end - begin == 1:
                    return begin
                middle = (begin + end) // 2
                stack += [(2 * n + 1, middle, end), (2 * n, begin, middle)]
        return max(column, self.size)


def _placed(rows: list[list[Cell]]) -> list[list[tuple[int, int, list[str]]]]:
    """For each row the first column, the one after the last, and the lines of its cells; places that a cell above spans are passed over."""
    out, above = [], _Spanned(sum(span for row in rows for _, span, _ in row)) if any(tall != 1 for row in rows for _, _, tall in row) else None
    for y, row in enumerate(rows):
        c, placed, down = 0, [], []
        for lines, span, tall in row:
            c = above.free(c, y) if above else c
            placed.append((c, c + span, lines))
            if tall != 1:
                down.append((c, c + span, len(rows) if tall == 0 else y + tall))
            c += span
        for d in down:
            above.add(*d)
        out.append(placed)
    return out


def _table(rows: list[list[Cell]]) -> list[str]:
    """Lines with aligned columns. Columns in which no cell begins are one with the column before."""
    placed = _placed(rows)
    begins = sorted({c for row in placed for c, _, _ in row})
    rank = {c: i for i, c in enumerate(begins)}
    widths = [0] * len(begins)
    grid = []
    for row in placed:
        cells = [(rank[c], bisect_right(begins, end - 1), lines) for c, end, lines in row]
        for i, j, lines in cells:
            if j == i + 1:
                widths[i] = max(widths[i], max(map(len, lines), default=0))
        grid.append(cells)
    at = [0]
    for w in widths:
        at.append(at[-1] + w + 2)
    out: list[str] = []
    for row in grid:
        tall = [(i, lines) for i, _, lines in row if lines]
        y = 0
        while tall:
            line = ""
            for i, lines in tall:
                gap = at[i] - len(line)
                line += " " * (min(gap, GAP) if gap >= 0 else 2) + lines[y]
            out.append(line.rstrip())
            y += 1
            tall = [(i, lines) for i, lines in tall if len(lines) > y]
    return out


def _span(node: Node, name: str, most: int, least: int = 1) -> int:
    n = node.attrs.get(name, "1").strip()
    return max(least, min(most, int(n[:7]))) if n.isdecimal() and (int(n[:7]) or not least) else 1


class _Frame:
    """An element being rendered: what it is, its next child, what its text goes into, and what holds inside it."""

    __slots__ = ("kind", "node", "k", "lines", "pre", "depth", "visible", "grid", "tables", "number")

    def __init__(self, kind: str, node: Node, lines: _Lines, pre: bool, depth: int, visible: bool, grid: list | None, tables: int, number: int = 0):
        self.kind, self.node, self.k, self.lines, self.pre, self.depth, self.visible, self.grid, self.tables, self.number = kind, node, 0, lines, pre, depth, visible, grid, tables, number


def render(root: Node) -> str:
    """The visible text."""
    out = _Lines()
    stack = [_Frame("flow", root, out, False, 0, True, None, 0)]
    while stack:
        f = stack[-1]
        lines = f.lines
        if f.k == len(f.node.children):
            stack.pop()
            _leave(f, stack)
            continue
        child = f.node.children[f.k]
        f.k += 1
        if isinstance(child, str):
            if f.visible and not (f.kind == "table" and not child.strip()):
                lines.add(child, f.pre)
            continue
        name = child.name
        if name == "br":
            lines.newline()
            continue
        if name == "hr":
            lines.fresh(True)
            continue
        there, visible = shown(child, f.visible)
        if name in VOID or not there:
            continue
        pre, depth, tables = f.pre, f.depth, f.tables
        if name == "select":
            options = chosen(child) if visible else []
            for o in options:
                lines.add(f" {o} ")
        elif name in ("td", "th") and tables <= NESTED:
            stack.append(_Frame("cell", child, _Lines(), False, 0, visible, None, tables))
        elif name == "table":
            lines.fresh(True)
            stack.append(_Frame("table" if tables < NESTED else "block", child, lines, False, depth, visible, [] if tables < NESTED else None, tables + 1))
        elif name == "li":
            mark = "- "
            if f.kind == "list":
                f.number += 1
                mark = f"{f.number}. " if f.node.name == "ol" else mark
            lines.open_item(mark)
            stack.append(_Frame("item", child, lines, pre, depth, visible, f.grid, tables))
        elif name in ("ul", "ol", "menu", "dir"):
            lines.fresh(name in SPACED and depth == 0)
            start = child.attrs.get("start", "1").strip()
            digits = start.lstrip("+-")
            stack.append(_Frame("list", child, lines, pre, depth + 1, visible, f.grid, tables, (int(start) if digits.isdecimal() and len(digits) < 10 and len(start) - len(digits) < 2 else 1) - 1))
        elif name in BLOCKS:
            lines.fresh(name in SPACED)
            if name == "tr" and f.grid is not None:
                f.grid.append([])
            stack.append(_Frame("block", child, lines, pre or name == "pre", depth, visible, f.grid, tables))
        else:
            stack.append(_Frame("flow", child, lines, pre or name == "textarea", depth, visible, f.grid, tables))
    return "\n".join(out.done())


def _leave(f: _Frame, stack: list[_Frame]) -> None:
    node, lines = f.node, f.lines
    if f.kind in ("block", "list"):
        lines.fresh(node.name in SPACED and not (f.kind == "list" and f.depth > 1))
    elif f.kind == "item":
        lines.close_item()
    elif f.kind == "cell":
        around, body = stack[-1], lines.done()
        if around.grid is None:
            around.lines.block(body)
        else:
            if not around.grid:
                around.grid.append([])
            around.grid[-1].append((body, _span(node, "colspan", MOST_COLUMNS), _span(node, "rowspan", MOST_ROWS, 0)))
    elif f.kind == "table":
        lines.block(_table([r for r in f.grid if any(c for c, _, _ in r) or any(t != 1 for _, _, t in r)]))
        lines.fresh(True)


def to_text(source: str) -> str:
    return render(tree(source))


def extracted(pages: DataFrame) -> DataFrame:
    """page_id, text, n_chars."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, b.num_rows, 256):
                part = b.slice(i, 256)
                texts = [to_text(h or "") for h in part.column("html").to_pylist()]
                yield pa.record_batch({"page_id": part.column("page_id"), "text": pa.array(texts, pa.string()), "n_chars": pa.array([len(t) for t in texts], pa.int64())})

    return pages.select("page_id", "html").mapInArrow(lean(run), f"page_id {pages.schema['page_id'].dataType.simpleString()}, text string, n_chars bigint")


def op6_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return extracted(spark.read.parquet(f"{sf_dir}/pages.parquet"))
