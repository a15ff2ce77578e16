"""Layout-aware HTML extraction: a linear tokenizer, a tree builder, visibility rules and a text renderer.

The builder supplies implied end tags (paragraphs, list items, table parts, options, terms), ignores stray ones and
treats script and style as raw text. What is visible is decided node by node: elements hidden by kind, the hidden
attribute, inline style, or a rule of a style sheet in the page with simple selectors (tag, .class, #id and
their combinations; later and more specific rules win) are left out; visibility is inherited, and a node may make
itself visible again. Blocks begin new lines, paragraphs and the like are set off by an empty line, preformatted text
keeps its spacing, lists get markers and indentation, and table cells are padded to their column's width, with
column and row spans in their places.

Every step is a loop over explicit stacks, linear in the page, so neither depth nor length has a limit. Layout alone
has bounds, and no text depends on them: lists, terms and tables nested over LEVELS deep flow as plain blocks, a cell
longer than WIDE does not widen its column, and a table of mostly empty places is not padded.

Defined results: null and empty pages give the empty string; repeated rows are rendered each by itself; an empty
table gives no rows; malformed markup never fails: a tag without an end is dropped with the rest of the page, a
quote that never closes ends with its tag, numeric character references beyond Unicode give U+FFFD, spans beyond the
HTML standard's bounds take those; text outside any element counts as visible.
"""

from __future__ import annotations

import html
import re
from collections import defaultdict

import pyarrow as pa
from pyspark.sql import DataFrame

from ngraph.llm.common import fresh, with_column

#: Nesting of lists, terms and tables up to which they are indented and aligned.
LEVELS = 32
#: Longest cell line that widens its column.
WIDE = 80

_SPACE = re.compile(r"[ \t\n\r\f]+")
_BARE = re.compile(r"<(/?)([A-Za-z][^\s/>]*)\s*>")
_NAME = re.compile(r"[^\s/>]+")
_ATTRIBUTE = re.compile(r"[\s/]*([^\s/>=]?[^\s/>=]*)(?:\s*(=)\s*)?")
_UNQUOTED = re.compile(r"[^\s>]*")
_NUMERIC = re.compile(r"&#(?:[xX]0*([0-9a-fA-F]*)|0*([0-9]*));?")
_COMMENT = re.compile(r"/\*.*?(?:\*/|\Z)", re.S)
_SELECTOR = re.compile(r"([a-z][\w-]*|\*)?((?:[.#][\w-]+)*)\Z")
_SELECTED = re.compile(r"[.#][\w-]+")
_DISPLAY = re.compile(r"(?:^|;)\s*(display|visibility)\s*:\s*([a-z-]+)\s*(!\s*important)?", re.I)

# Element classes and bounds of the HTML standard.
_VOID = frozenset("area base br col embed hr img input link meta source track wbr param".split())
_HIDDEN = frozenset("head script style template noscript iframe object canvas audio video datalist map title meta link base defs desc metadata annotation annotation-xml clippath mask marker symbol".split())
_RAW = frozenset("script style textarea title iframe noembed noframes xmp".split())
_SPACED = frozenset("p h1 h2 h3 h4 h5 h6 blockquote ul ol dl table pre figure hr menu dir fieldset".split())
_BLOCK = _SPACED | frozenset("html body div section article aside header footer nav main address li dt dd tr td th thead tbody tfoot caption form figcaption details summary legend option optgroup center hgroup search".split())
_CLOSES_P = _BLOCK - frozenset("td th tr thead tbody tfoot caption option optgroup html body summary legend li dt dd".split()) | frozenset(("li", "dt", "dd"))
_PRE = frozenset("pre textarea xmp listing".split())
_LISTS = frozenset("ul ol menu dir".split())
# what an opening tag ends, and the elements that shield what lies outside them
_ENDS = {"li": ({"li"}, {"ul", "ol", "menu", "table"}), "dt": ({"dt", "dd"}, {"dl", "table"}), "dd": ({"dt", "dd"}, {"dl", "table"}), "tr": ({"tr", "td", "th", "caption"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}), "thead": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption"}, {"table"}), "tbody": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption"}, {"table"}), "tfoot": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption"}, {"table"}), "option": ({"option"}, {"select"}), "optgroup": ({"option", "optgroup"}, {"select"}), "body": ({"head"}, set())}
_SHIELD = frozenset(("table", "td", "th", "caption"))
_WHOLE = frozenset(("table", "tr", "thead", "tbody", "tfoot"))
MOST_COLUMNS, MOST_ROWS = 1000, 65534


def _number(m: re.Match) -> str:
    digits = m[1] if m[1] is not None else m[2]
    if not digits:
        return m[0] if "0" not in m[0] else "�"
    return html.unescape(f"&#{'x' if m[1] is not None else ''}{digits};") if len(digits) <= 7 else "�"


def unescape(text: str) -> str:
    """Character references replaced, numeric ones of any length."""
    if "&" not in text:
        return text
    return html.unescape(_NUMERIC.sub(_number, text) if "&#" in text else text)


class Node:
    __slots__ = ("attributes", "children", "tag")

    def __init__(self, tag: str, attributes: dict[str, str] | None = None):
        self.tag, self.attributes, self.children = tag, attributes or {}, []


class _Open:
    """The stack of open elements, and where each kind stands in it."""

    def __init__(self, root: Node):
        self.nodes = [root]
        self.at: dict[str, list[int]] = defaultdict(list)

    def push(self, node: Node) -> None:
        self.at[node.tag].append(len(self.nodes))
        self.nodes.append(node)

    def close(self, down_to: int) -> None:
        while len(self.nodes) > max(1, down_to):
            self.at[self.nodes.pop().tag].pop()

    def last(self, tags) -> int:
        return max((self.at[t][-1] for t in tags if self.at.get(t)), default=0)

    def find(self, tags, shields) -> int:
        """Place of the innermost open element of `tags`, 0 if none or if it is shielded."""
        i = self.last(tags)
        return i if i >= self.last(shields) else 0


class _Reader:
    """Reads tags of a page; every character is looked at a bounded number of times."""

    def __init__(self, source: str):
        self.source = source
        self.last_quote = {q: source.rfind(q) for q in "\"'"}

    def attributes(self, at: int) -> tuple[dict[str, str], int, bool]:
        """Attributes from `at`, the place after the tag's end (-1: it has none), and whether it closes itself."""
        source, out = self.source, {}
        while True:
            m = _ATTRIBUTE.match(source, at)
            slash = source.endswith("/", at, m.start(1)) if m.end(1) == m.start(1) else False
            at = m.end()
            name = m[1].lower()
            if m[2]:
                quote = source[at : at + 1]
                if quote in ("'", '"') and quote:
                    if at + 1 <= self.last_quote[quote]:
                        to = source.find(quote, at + 1)
                        value, at = source[at + 1 : to], to + 1
                    else:  # never closed
                        to = source.find(">", at)
                        to = len(source) if to < 0 else to
                        value, at = source[at + 1 : to], to
                else:
                    v = _UNQUOTED.match(source, at)
                    value, at = v[0], v.end()
                if name:
                    out.setdefault(name, value)
            elif name:
                out.setdefault(name, "")
            if at >= len(source):
                return out, -1, False
            if source[at] == ">":
                return out, at + 1, slash
            if not m[1] and not m[2] and m.end() == m.start():
                at += 1  # a character that begins no attribute


_RAW_END = {tag: re.compile(rf"</{tag}(?=[\s/>]|\Z)[^>]*>?", re.I) for tag in _RAW}


def parse(source: str) -> Node:
    """The tree of a page; text is kept as strings among the children."""
    root = Node("#root")
    stack, reader = _Open(root), _Reader(source)
    nodes = stack.nodes
    at, end = 0, len(source)
    held: list[str] = []  # text that runs on over characters that begin no tag

    def flush() -> None:
        if held:
            text = "".join(held)
            held.clear()
            if nodes[-1].tag == "head" and text.strip():
                stack.close(len(nodes) - 1)
            nodes[-1].children.append(unescape(text))

    while at < end:
        to = source.find("<", at)
        if to < 0:
            held.append(source[at:])
            break
        if to > at:
            held.append(source[at:to])
        after = source[to + 1 : to + 2]
        if after == "!":
            if source.startswith("<!--", to):
                stop = to + 4 if source.startswith("<!-->", to) else source.find("-->", to + 4)
                skip = 1 if source.startswith("<!-->", to) else 3
            elif source.startswith("<![CDATA[", to) and (stop := source.find("]]>", to)) >= 0:
                flush()
                nodes[-1].children.append(source[to + 9 : stop])
                skip = 3
            else:
                stop, skip = source.find(">", to), 1
            at = end if stop < 0 else stop + skip
            continue
        if after == "?" or (after == "/" and not source[to + 2 : to + 3].isalpha()):
            stop = source.find(">", to)
            at = end if stop < 0 else stop + 1
            continue
        first = source[to + 2 : to + 3] if after == "/" else after
        if not (first.isascii() and first.isalpha()):
            held.append("<")
            at = to + 1
            continue
        flush()
        if m := _BARE.match(source, to):
            closing, tag, attributes, at, slash = bool(m[1]), m[2].lower(), None, m.end(), False
        else:
            closing = after == "/"
            name = _NAME.match(source, to + 1 + closing)
            tag = name[0].lower()
            attributes, at, slash = reader.attributes(name.end())
            if at < 0:
                break
        if closing:
            if tag == "p" and not stack.find({"p"}, _SHIELD):
                nodes[-1].children.append(Node("p"))
            elif tag == "br":
                nodes[-1].children.append(Node("br"))
            elif i := stack.find({tag}, {"table"} - {tag} if tag in _WHOLE else _SHIELD - {tag}):
                stack.close(i)
            continue
        if tag in ("html", "#root"):
            continue
        if tag == "select" and (i := stack.last({"select"})):  # a list in a list ends the outer one
            stack.close(i)
            continue
        if tag in _CLOSES_P and (i := stack.find({"p"}, _SHIELD)):
            stack.close(i)
        if tag in _ENDS:
            ended, shields = _ENDS[tag]
            while i := stack.find(ended, shields):
                stack.close(i)
        elif nodes[-1].tag == "head" and tag in _BLOCK:
            stack.close(len(nodes) - 1)
        node = Node(tag, attributes)
        nodes[-1].children.append(node)
        if tag in _RAW:
            stop = _RAW_END[tag].search(source, at)
            inner = source[at : stop.start() if stop else end]
            node.children.append(unescape(inner) if tag in ("textarea", "title") else inner)
            at = stop.end() if stop else end
        elif tag not in _VOID and not (slash and (stack.at.get("svg") or stack.at.get("math"))):
            stack.push(node)
    flush()
    return root


class Styles:
    """Rules of the page's style sheets that set display or visibility, by what their selectors name first."""

    def __init__(self, root: Node):
        self.rules: dict[str, dict[tuple, tuple]] = defaultdict(dict)  # by first name: (tag, names, property, important) -> (weight, n, value)
        self.n = 0
        self.known: dict[tuple, dict[str, tuple]] = {}
        work = [root]
        while work:
            for c in work.pop().children:
                if not isinstance(c, str):
                    work.append(c)
                    if c.tag == "style" and c.children and c.attributes.get("media", "all").strip().lower() in ("", "all", "screen"):
                        self.add(c.children[0])

    def add(self, sheet: str) -> None:
        low = sheet.lower()
        if "display" not in low and "visibility" not in low:
            return
        depth, head, at = 0, "", 0
        for m in re.finditer(r"[{};]", text := _COMMENT.sub(" ", sheet)):
            if m[0] == "{":
                if depth == 0:
                    head = text[at : m.start()]
                depth += 1
                if depth == 1:
                    at = m.end()
            elif m[0] == "}":
                depth = max(0, depth - 1)
                if depth == 0:
                    if not head.strip().startswith("@"):
                        self._rule(head, text[at : m.start()])
                    at, head = m.end(), ""
            elif depth == 0:
                at = m.end()

    def _rule(self, selectors: str, body: str) -> None:
        found = _DISPLAY.findall(body)
        if not found:
            return
        for selector in selectors.split(","):
            m = _SELECTOR.match(selector.strip())
            if not m or not m[0]:
                continue
            names = _SELECTED.findall(m[2])
            tag = (m[1] or "*").lower()
            weight = (sum(x[0] == "#" for x in names), sum(x[0] == "." for x in names), int(tag != "*"))
            self.n += 1
            for name, value, important in found:
                self.rules[names[0] if names else tag][tag, tuple(names), name.lower(), bool(important)] = (weight, self.n, value)

    def of(self, node: Node) -> dict[str, str]:
        """display and visibility that rules and inline style give a node."""
        key = (node.tag, node.attributes.get("class"), node.attributes.get("id"))
        if key not in self.known:
            self.known[key] = self._ruled(*key)
        out = dict(self.known[key])
        if "style" in node.attributes:
            for name, value, important in _DISPLAY.findall(unescape(node.attributes["style"])):
                _put(out, name.lower(), value, (bool(important), True, (), 0))
        return {k: v for k, (_, v) in out.items()}

    def _ruled(self, tag: str, classes: str | None, ident: str | None) -> dict[str, tuple]:
        out: dict[str, tuple] = {}
        marks = {f".{c}" for c in (classes or "").split()}
        if ident:
            marks.add(f"#{ident.strip()}")
        for first in (tag, "*", *marks):
            for (wanted, names, name, important), (weight, n, value) in self.rules.get(first, {}).items():
                if wanted in ("*", tag) and marks.issuperset(names):
                    _put(out, name, value, (important, False, weight, n))
        return out


def _put(out: dict[str, tuple], name: str, value: str, rank: tuple) -> None:
    if name not in out or rank >= out[name][0]:
        out[name] = (rank, value.lower())


def visibility(node: Node, seen: bool, styles: Styles) -> bool | None:
    """Whether a node's own text shows, given that its parent's does; None where the whole subtree is left out."""
    if node.tag in _HIDDEN or (node.tag == "input" and node.attributes.get("type", "").lower() == "hidden"):
        return None
    if not node.attributes and not styles.rules:
        return seen
    style = styles.of(node)
    if style.get("display", "none" if "hidden" in node.attributes else "") == "none":
        return None
    value = style.get("visibility")
    return seen if value is None or value == "inherit" else value not in ("hidden", "collapse")


class Flow:
    """Lines of text under way: words join with single spaces, blocks begin lines, margins merge."""

    def __init__(self):
        self.lines: list[str] = []
        self.parts: list[str] = []
        self.space = False
        self.margin = 0

    def text(self, s: str) -> None:
        if s[:1] in " \t\n\r\f":
            self.space = True
        body = _SPACE.sub(" ", s).strip(" ")
        if not body:
            self.space = self.space or bool(s)
            return
        if not self.parts:
            self._open()
        elif self.space:
            self.parts.append(" ")
        self.parts.append(body)
        self.space = s[-1] in " \t\n\r\f"

    def _open(self) -> None:
        if self.margin and self.lines:
            self.lines.append("")
        self.margin = 0

    def end_line(self) -> None:
        if self.parts:
            self.lines.append("".join(self.parts))
            self.parts = []
        self.space = False

    def line_break(self) -> None:
        if self.parts:
            self.end_line()
        elif self.lines:
            self.lines.append("")

    def block(self, spaced: bool) -> None:
        self.end_line()
        self.margin = self.margin or int(spaced)

    def add_lines(self, lines: list[str]) -> None:
        self.end_line()
        if lines:
            self._open()
            self.lines += lines

    def done(self) -> list[str]:
        self.end_line()
        lines = [x.rstrip() for x in self.lines]
        first, last = 0, len(lines)
        while last > first and not lines[last - 1]:
            last -= 1
        while first < last and not lines[first]:
            first += 1
        return lines[first:last]


def _span(value: str | None, most: int) -> int:
    value = (value or "").strip()
    digits = value.lstrip("0") if value.isascii() and value.isdigit() else ""
    return 1 if not digits else most if len(digits) > 6 else min(int(digits), most)


class Grid:
    """Rows of a table: cells are (lines, column span, row span)."""

    def __init__(self):
        self.rows: list[list[tuple[list[str], int, int]]] = []

    def lines(self) -> list[str]:
        """The rows as text, cells in columns."""
        if not self.rows:
            return []
        placed, begins, taken = [], set(), []  # taken: (first column, end, rows left) of row spans from above, in order
        for row in self.rows:
            at, cells, rest, more = 0, [], list(reversed(taken)), []
            for lines, across, down in row:
                while rest and rest[-1][0] <= at:
                    at = max(at, rest.pop()[1])
                cells.append((at, lines, across))
                begins.add(at)
                if down > 1:
                    more.append((at, at + across, down))
                at += across
            placed.append(cells)
            taken = sorted((a, b, n - 1) for a, b, n in [*taken, *more] if n > 1)
        columns = {c: i for i, c in enumerate(sorted(begins))}
        n_cells = sum(map(len, placed))
        wide = [0] * len(columns)
        for cells in placed:
            for c, lines, _ in cells:
                wide[columns[c]] = max([wide[columns[c]], *(len(x) for x in lines if len(x) <= WIDE)])
        aligned = len(placed) * len(columns) <= 50 * n_cells + 10_000
        several, ordered = len(columns) > 1, sorted(begins)
        out = []
        for cells in placed:
            height = max((len(x) for _, x, _ in cells), default=1) or 1
            if not aligned:
                for k in range(height):
                    out.append(" | ".join(lines[k] if k < len(lines) else "" for _, lines, _ in cells).rstrip(" "))
                continue
            own = {columns[c]: lines for c, lines, _ in cells}
            width = columns[cells[-1][0]] + 1 if cells else 0
            if cells and width < len(ordered) and ordered[width] < cells[-1][0] + cells[-1][2]:
                width += 1  # the last cell reaches over the next column
            for k in range(height):
                row = [(own[i][k] if i in own and k < len(own[i]) else "").ljust(wide[i]) for i in range(width)]
                out.append(" | ".join(row).rstrip(" ") if several else "".join(row).rstrip())
        return out


class _Place:
    """Where an element's children go: a flow, and what the element makes of it."""

    __slots__ = ("flow", "grid", "kind", "level", "lists", "number", "raw", "row", "seen")

    def __init__(self, kind: str, flow: Flow, seen: bool, level: int, lists: int, grid=None, row=None, raw=None, number=None):
        self.kind, self.flow, self.seen, self.level, self.lists = kind, flow, seen, level, lists
        self.grid, self.row, self.raw, self.number = grid, row, raw, number


def _text(place: _Place, s: str) -> None:
    if not place.seen:
        return
    if place.kind == "raw":
        place.raw.append(s)
    elif place.kind == "row":
        if s.strip():
            place.row.append(([_SPACE.sub(" ", s).strip()], 1, 1))
    elif place.kind == "table":
        if s.strip():
            _flush(place)
            place.flow.text(s)
    else:
        place.flow.text(s)


def _flush(place: _Place) -> None:
    place.flow.add_lines(place.grid.lines())
    place.grid.rows.clear()


def _chosen(node: Node, styles: Styles) -> Node | None:
    """The option that a closed select shows."""
    first, work = None, [iter(node.children)]
    while work:
        c = next(work[-1], None)
        if c is None:
            work.pop()
        elif not isinstance(c, str) and visibility(c, True, styles) is not None:
            if c.tag == "option":
                if "selected" in c.attributes:
                    return c
                first = first or c
            work.append(iter(c.children))
    return first


def _enter(node: Node, place: _Place, styles: Styles):
    """(children, their place, what to do after them) of a node met in a place; None where nothing of it shows."""
    seen = visibility(node, place.seen, styles)
    if seen is None:
        return None
    tag, flow, level, lists = node.tag, place.flow, place.level, place.lists
    if place.kind == "raw":
        if tag == "br":
            if seen:
                place.raw.append("\n")
            return None
        return node.children, _Place("raw", flow, seen, level, lists, raw=place.raw), None
    if place.kind == "row":
        inner = Flow()
        spans = (_span(node.attributes.get("colspan"), MOST_COLUMNS), _span(node.attributes.get("rowspan"), MOST_ROWS)) if tag in ("td", "th") else (1, 1)
        if tag in ("td", "th"):
            return node.children, _Place("flow", inner, seen, level, 0), lambda: place.row.append((inner.done(), *spans))
        got = _plain(node, _Place("flow", inner, seen, level, 0), seen, styles)
        if got is None:
            return None
        children, into, after = got

        def cell() -> None:
            if after:
                after()
            place.row.append((inner.done(), 1, 1))

        return children, into, cell
    if place.kind == "table":
        if tag in ("thead", "tbody", "tfoot"):
            return node.children, _Place("table", flow, seen, level, lists, grid=place.grid), None
        if tag in ("col", "colgroup"):
            return None
        if tag in ("tr", "td", "th"):
            row: list = []
            if tag == "tr":
                into = _Place("row", flow, seen, level, 0, row=row)
                return node.children, into, lambda: place.grid.rows.append(row) if row else None
            inner = Flow()
            return node.children, _Place("flow", inner, seen, level, 0), lambda: place.grid.rows.append([(inner.done(), 1, 1)])
        _flush(place)
        got = _plain(node, _Place("flow", flow, place.seen, level, 0), seen, styles)
        if got is None:
            return None
        children, into, after = got

        def stray() -> None:
            if after:
                after()
            flow.block(False)

        return children, into, stray
    if place.kind == "list" and tag == "li":
        mark = "- " if place.number is None else f"{place.number[0]}. "
        if place.number is not None:
            place.number[0] += 1
        flow.block(False)
        if level > LEVELS:
            if seen:
                flow.text(mark)
            return node.children, _Place("flow", flow, seen, level, lists), lambda: flow.block(False)
        inner = Flow()

        def item() -> None:
            lines = inner.done()
            flow.block(False)
            if lines or seen:
                flow.add_lines([(mark if i == 0 else " " * len(mark) if x else "") + x for i, x in enumerate(lines)] or [mark.rstrip()])

        return node.children, _Place("flow", inner, seen, level, lists), item
    return _plain(node, place, seen, styles)


def _plain(node: Node, place: _Place, seen: bool, styles: Styles):
    """_enter for a node in running text."""
    tag, flow, level, lists = node.tag, place.flow, place.level, place.lists
    into = _Place("flow", flow, seen, level, lists)
    if tag == "br":
        if seen:
            flow.line_break()
        return None
    if tag in _PRE:
        raw: list[str] = []
        flow.block(True)

        def preformatted() -> None:
            body = "".join(raw).replace("\r\n", "\n")
            flow.add_lines([x.rstrip() for x in (body[1:] if body.startswith("\n") else body).rstrip("\n").split("\n")] if body.strip() else [])
            flow.block(True)

        return node.children, _Place("raw", flow, seen, level, lists, raw=raw), preformatted
    if tag in _LISTS:
        flow.block(lists == 0)
        number = None
        if tag == "ol":
            start = (node.attributes.get("start") or "").strip()
            number = [int(start) if re.fullmatch(r"-?\d{1,9}", start, re.A) else 1]
        return node.children, _Place("list", flow, seen, level + 1, lists + 1, number=number), lambda: flow.block(lists == 0)
    if tag == "table":
        flow.block(True)
        if level >= LEVELS:
            return node.children, _Place("flow", flow, seen, level + 1, 0), lambda: flow.block(True)
        table = _Place("table", flow, seen, level + 1, 0, grid=Grid())

        def aligned() -> None:
            _flush(table)
            flow.block(True)

        return node.children, table, aligned
    if tag == "select":
        option = _chosen(node, styles)
        inner = Flow()
        return None if option is None else (option.children, _Place("flow", inner, seen, level, 0), lambda: flow.text(f" {' '.join(inner.done())} "))
    if tag == "input":
        if seen and node.attributes.get("type", "text").lower() in ("submit", "button", "reset") and node.attributes.get("value"):
            flow.text(f" {unescape(node.attributes['value'])} ")
        return None
    if tag == "dd" and level <= LEVELS:
        flow.block(False)
        inner = Flow()
        return node.children, _Place("flow", inner, seen, level + 1, lists), lambda: flow.add_lines([f"  {x}" if x else x for x in inner.done()])
    if tag in _BLOCK:
        spaced = tag in _SPACED
        flow.block(spaced)
        return node.children, into, lambda: flow.block(spaced)
    if place.kind == "list":
        into = _Place("flow", flow, seen, level, lists)
    return node.children, into, (lambda: flow.text(" ")) if tag == "text" else None


def laid_out(root: Node) -> list[str]:
    """The lines of a page's visible text."""
    styles, flow = Styles(root), Flow()
    work = [(iter(root.children), _Place("flow", flow, True, 0, 0), None)]
    while work:
        children, place, after = work[-1]
        child = next(children, None)
        if child is None:
            work.pop()
            if after:
                after()
        elif isinstance(child, str):
            _text(place, child)
        elif got := _enter(child, place, styles):
            work.append((iter(got[0]), got[1], got[2]))
    return flow.done()


def render(source: str | None) -> str:
    """All visible text of a page, laid out."""
    return "\n".join(laid_out(parse(source))) if source else ""


def extracted(pages: DataFrame, name: str = "text", source: str = "html") -> DataFrame:
    """pages with their visible text in a new column, named `name` unless the table has one of that name (then _name)."""

    def run(piece: pa.RecordBatch) -> pa.Array:
        return pa.array([render(x) for x in piece.column(source).to_pylist()], pa.string())

    return with_column(pages, *fresh(pages, name), "string", run, source)
