"""Visible text of HTML pages: a tree builder with implied tags, visibility rules, and a rendering that keeps the layout.

The builder closes what authors leave open (the head before content, paragraphs before blocks, list items, table parts), drops elements that never show and
those hidden by attribute or inline style (what is visible again inside an invisible element shows). Rendering collapses white space,
separates blocks, marks and numbers list items, puts captions above their tables and pads cells so that columns stand under each other,
with cells that span rows or columns in their places. Neither step recurses. Pages are read where they lie; nothing is shuffled and a page is all that a step holds.

Defined results: a null or empty page gives empty text; repeated rows are rendered each on its own; broken markup never fails, what is
not a tag is text, however deep elements are nested; columns with an output's name are replaced, others are kept.
"""

from __future__ import annotations

import html
import re
import unicodedata
from collections.abc import Generator, Iterator
from typing import Any

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import keep_columns, texts, tidy, with_fields

#: Fixed values of the HTML vocabulary.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
UNSEEN = frozenset("head title script style template noscript iframe object audio video canvas svg math datalist noframes".split())
HEADED = frozenset("title script style meta link base basefont bgsound noscript noframes template".split())  # what an open head may hold
RAW = frozenset("script style title textarea noscript iframe noframes".split())
SPACED = frozenset("p h1 h2 h3 h4 h5 h6 ul ol dl table pre blockquote figure hr fieldset form".split())
BLOCKS = SPACED | frozenset("html body div section article header footer nav main aside address li dt dd tr caption thead tbody tfoot figcaption details summary legend".split())
CLOSES = {  # an opening tag ends these open elements, up to a barrier
    "li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "option": ({"option"}, {"select"}),
    "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}),
    "thead": ({"tr", "td", "th", "tbody", "thead", "tfoot"}, {"table"}), "tbody": ({"tr", "td", "th", "tbody", "thead", "tfoot"}, {"table"}),
    "tfoot": ({"tr", "td", "th", "tbody", "thead", "tfoot"}, {"table"}),
}
_NAME = re.compile(r"[a-zA-Z][^\s/>]*")
_ATTR = re.compile(r"""[\s/]*([^\s=>/"'][^\s=>/]*)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]*)))?""")
_GONE = re.compile(r"(?:^|;)\s*display\s*:\s*none", re.I)
_VISIBILITY = re.compile(r"(?:^|;)\s*visibility\s*:\s*(visible|hidden|collapse)", re.I)
_SPACE = re.compile(r"[ \t\n\r\f]+")


class Node:
    __slots__ = ("tag", "attrs", "children")

    def __init__(self, tag: str, attrs: dict[str, str]) -> None:
        self.tag, self.attrs, self.children = tag, attrs, []

    def shows(self) -> bool:
        a = self.attrs
        return self.tag not in UNSEEN and "hidden" not in a and not (self.tag == "input" or "style" in a and _GONE.search(a["style"]))

    def visible(self, inherited: bool) -> bool:
        own = _VISIBILITY.search(self.attrs["style"]) if "style" in self.attrs else None
        return own[1].lower() == "visible" if own else inherited

    def number(self, name: str, default: int, least: int, most: int) -> int:
        """An attribute that is a whole number, within bounds."""
        x = re.match(r"\s*(-?\d{1,9})", self.attrs.get(name, ""))
        return min(most, max(least, int(x[1]))) if x else default


def build(page: str) -> Node:
    """The tree of a page; strings among the children are text."""
    root = Node("#page", {})
    stack, at, n = [root], 0, len(page)

    def text(s: str) -> None:
        if s:
            if stack[-1].tag == "head" and s.strip(" \t\n\r\f"):  # text that shows ends the head
                stack.pop()
            stack[-1].children.append(html.unescape(s))

    while at < n:
        lt = page.find("<", at)
        if lt < 0:
            text(page[at:])
            break
        text(page[at:lt])
        if page.startswith("<!--", lt):
            end = page.find("-->", lt + 4)
            at = n if end < 0 else end + 3
            continue
        closing = page.startswith("</", lt)
        name = _NAME.match(page, lt + 1 + closing)
        if not name:
            if page[lt + 1 : lt + 2] in ("!", "?") or closing:  # a declaration or a bogus comment
                end = page.find(">", lt)
                at = n if end < 0 else end + 1
            else:
                text("<")
                at = lt + 1
            continue
        tag, at, attrs = name[0].lower(), name.end(), {}
        while m := _ATTR.match(page, at):
            attrs.setdefault(m[1].lower(), html.unescape(m[2] or m[3] or m[4] or ""))
            at = m.end()
        end = page.find(">", at)
        at = n if end < 0 else end + 1
        if closing:
            depth = next((k for k in range(len(stack) - 1, 0, -1) if stack[k].tag == tag), 0)
            if depth and not (tag not in BLOCKS and any(x.tag in ("td", "th", "table") for x in stack[depth + 1 :])):
                del stack[depth:]
            continue
        _imply(stack, tag)
        node = Node(tag, attrs)
        stack[-1].children.append(node)
        if tag in RAW:
            end = _raw_end(page, tag, at)
            if tag == "textarea":
                node.children.append(html.unescape(page[at:end]))
            close = page.find(">", end)
            at = n if end >= n or close < 0 else close + 1
        elif tag not in VOID:
            stack.append(node)
    return root


def _raw_end(page: str, tag: str, at: int) -> int:
    m = re.compile(rf"</{tag}(?=[\s/>])", re.I).search(page, at)
    return m.start() if m else len(page)


def _imply(stack: list[Node], tag: str) -> None:
    """Close what the opening tag ends; open a row that cells lack."""
    if stack[-1].tag == "head" and tag not in HEADED:
        stack.pop()
    if tag in CLOSES:
        ends, barrier = CLOSES[tag]
        depth = 0
        for k in range(len(stack) - 1, 0, -1):
            if stack[k].tag in barrier:
                break
            if stack[k].tag in ends:
                depth = k
        if depth:
            del stack[depth:]
    if tag in BLOCKS:
        for k in range(len(stack) - 1, 0, -1):
            if stack[k].tag == "p":
                del stack[k:]
                break
            if stack[k].tag in BLOCKS or stack[k].tag in ("td", "th"):
                break
    if tag in ("td", "th") and stack[-1].tag in ("table", "tbody", "thead", "tfoot"):
        row = Node("tr", {})
        stack[-1].children.append(row)
        stack.append(row)


class _Page:
    """Lines under construction: text of the current line, blank lines owed before the next."""

    def __init__(self) -> None:
        self.lines: list[str] = []
        self.line, self.owed, self.indent, self.mark = "", 0, "", ""

    def add(self, s: str) -> None:
        s = _SPACE.sub(" ", s)
        if not self.line or self.line.endswith(" "):
            s = s.lstrip(" ")
        self.line += s

    def end(self, blank: int = 0) -> None:
        if self.line.strip(" "):
            self.put(self.line.strip(" "))
        self.line = ""
        self.owed = max(self.owed, blank)

    def put(self, line: str) -> None:
        if self.lines:
            self.lines += [""] * self.owed
        self.owed = 0
        self.lines.append(f"{self.indent[: len(self.indent) - len(self.mark)]}{self.mark}{line}".rstrip())
        self.mark = ""


Step = Generator["Step", Any, Any]


def _run(first: Step) -> Any:
    """Run a step and the steps it yields, each of which gets its result back: depth costs memory, not the interpreter's stack."""
    stack, value = [first], None
    while stack:
        try:
            stack.append(stack[-1].send(value))
            value = None
        except StopIteration as end:
            stack.pop()
            value = end.value
    return value


def _cell(node: Node, seen: bool) -> Step:
    inner = _Page()
    yield _render(node, inner, seen)
    inner.end()
    return " ".join(x for x in inner.lines if x)


def _wrap(children: list) -> Node:
    node = Node("span", {})
    node.children = children
    return node


Cell = tuple[str, int, int]  # text, columns, rows


def _rows(node: Node, seen: bool, captions: list[str]) -> Step:
    """The rows of a table or a part of one; what stands between rows is a row of its own."""
    rows: list[list[Cell]] = []
    for child in node.children:
        if isinstance(child, str):
            if seen and child.strip():
                rows.append([(_SPACE.sub(" ", child).strip(), 1, 1)])
        elif not child.shows():
            continue
        elif child.tag == "caption":
            captions.append((yield _cell(child, child.visible(seen))))
        elif child.tag == "tr":
            row, stray, own = [], [], child.visible(seen)
            for c in child.children:
                if isinstance(c, Node) and c.tag in ("td", "th"):
                    if c.shows():
                        text = yield _cell(c, c.visible(own))
                        row.append((text, c.number("colspan", 1, 1, 1000), c.number("rowspan", 1, 1, 65534)))
                else:
                    stray.append(c)
            rows.append(row)
            left = (yield _cell(_wrap(stray), own)) if stray else ""
            if left:
                rows.append([(left, 1, 1)])
        elif child.tag in ("thead", "tbody", "tfoot"):
            rows += yield _rows(child, child.visible(seen), captions)
        else:
            rows.append([((yield _cell(_wrap([child]), seen)), 1, 1)])
    return rows


def _width(s: str) -> int:
    """Columns that a text takes on a screen: wide characters two, combining ones none."""
    if s.isascii():
        return len(s)
    return sum(0 if unicodedata.combining(c) else 2 if unicodedata.east_asian_width(c) in "WF" else 1 for c in s)


def _table(node: Node, out: _Page, seen: bool) -> Step:
    captions: list[str] = []
    rows = yield _rows(node, seen, captions)
    grid: list[list[tuple[int, str, int]]] = []
    busy: dict[int, int] = {}  # column: rows that a cell from above still takes
    for row in rows:
        placed, column = [], 0
        taken, busy = busy, {c: n - 1 for c, n in busy.items() if n > 1}
        for text, columns, down in row:
            while column in taken:
                column += 1
            placed.append((column, text, columns))
            if down > 1:
                busy.update(dict.fromkeys(range(column, column + columns), down - 1))
            column += columns
        grid.append(placed)
    widths: dict[int, int] = {}
    for c, text, columns in (x for row in grid for x in row):
        if columns == 1:
            widths[c] = max(widths.get(c, 0), _width(text))
    starts, at = {}, 0
    for c in range(max((c for row in grid for c, _, _ in row), default=-1) + 1):
        starts[c] = at
        at += widths.get(c, 0) + 2
    for text in captions:
        if text:
            out.put(text)
    for row in grid:
        line, wide = "", 0
        for c, text, _ in row:
            pad = max(starts[c] - wide, 2 if line else 0)
            line, wide = line + " " * pad + text, wide + pad + _width(text)
        if line.strip(" "):
            out.put(line.rstrip())


def _render(node: Node, out: _Page, seen: bool = True) -> Step:
    number = node.number("start", 1, -(10**9), 10**9) if node.tag == "ol" else 1
    for child in node.children:
        if isinstance(child, str):
            if seen:
                out.add(child)
            continue
        if not child.shows():
            continue
        tag, own = child.tag, child.visible(seen)
        if tag == "br":
            out.end() if out.line.strip(" ") else out.end(1)
        elif tag == "pre":
            out.end(1)
            parts: list[str] = []
            yield _plain(child, own, parts)
            for line in "".join(parts).strip("\n").split("\n"):
                out.put(line.rstrip())
            out.end(1)
        elif tag == "table":
            out.end(1)
            yield _table(child, out, own)
            out.end(1)
        elif tag == "li":
            number = child.number("value", number, -(10**9), 10**9)
            out.end()
            held, mark = out.indent, f"{number}. " if node.tag == "ol" else "- "
            out.indent, out.mark = held + " " * len(mark), mark
            yield _render(child, out, own)
            out.end()
            out.indent, out.mark = held, ""
            number += 1
        elif tag in BLOCKS:
            blank = int(tag in SPACED and not (tag in ("ul", "ol") and node.tag == "li"))
            out.end(blank)
            yield _render(child, out, own)
            out.end(blank)
        else:
            yield _render(child, out, own)


def _plain(node: Node, seen: bool, parts: list[str]) -> Step:
    for c in node.children:
        if isinstance(c, str):
            if seen:
                parts.append(c)
        elif c.tag == "br":
            parts.append("\n")
        elif c.shows():
            yield _plain(c, c.visible(seen), parts)


def page_text(page: str) -> str:
    out = _Page()
    _run(_render(build(page), out))
    out.end()
    return "\n".join(out.lines)


def extract(pages: DataFrame) -> DataFrame:
    """The pages with ``text``, the visible text of ``html``."""
    schema = with_fields(pages.schema, [T.StructField("text", T.StringType())])
    names = [f.name for f in schema.fields][:-1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = pa.array([page_text(x.decode()) for x in texts(batch, "html")], pa.string())
            yield pa.RecordBatch.from_arrays([*keep_columns(batch, names), out], names=[*names, "text"])

    return pages.mapInArrow(tidy(run), schema)
