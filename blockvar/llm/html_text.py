"""Visible text of HTML pages, laid out.

A page is cut into tags, comments and text from left to right, each character once. The tree builder supplies tags that
may be left out (list items, table parts, paragraphs, options), clears the stack back to the table for table parts, and
ignores stray ends. Rendering walks the tree: hidden elements and their contents are left out, blocks start new lines
with a blank line around paragraphs and headings, list items get their bullet or number and indent, preformatted text
keeps its spaces, and the cells of a table are padded to columns, below spanning cells too. What stands in a table
outside its cells is shown before the table, as browsers do. Of a list of options the chosen one is shown, or all of
them where several can be chosen.

Defined cases: a null page is empty text; broken markup, unclosed tags and bare ``<`` are read as browsers do or kept as
text (a tag that the page ends in is dropped); below ``DEEPEST`` open elements further ones are flattened into the last,
block after block, and hidden ones stay hidden; rows are independent, so repeated rows and ids give equal results; an
empty table gives an empty result; columns other than those named are ignored.
"""

from __future__ import annotations

import html
import re
import unicodedata
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockvar.llm.common import freeing, id_in, id_out, utf8

# Fixed values of HTML: element kinds.
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
UNSEEN = frozenset("head script style template noscript title meta link base iframe object embed audio video canvas datalist noembed noframes defs desc metadata symbol annotation annotation-xml".split())
BLOCK = frozenset("html body address article aside blockquote center dd details dialog dir div dl dt fieldset figcaption figure footer form header hgroup hr legend li main menu nav ol p pre section summary table ul h1 h2 h3 h4 h5 h6 tr caption thead tbody tfoot td th optgroup option xmp".split())
SPACED = frozenset("p h1 h2 h3 h4 h5 h6 ul ol dl table pre blockquote figure article section hr xmp".split())
ENDS_P = BLOCK - frozenset("html body td th tr thead tbody tfoot option optgroup legend caption".split())
#: A start tag closes the open elements on the left of the list until one on the right stands in the way.
CLOSES = {
    "li": (("li",), ("ul", "ol", "menu", "dir")),
    "dt": (("dt", "dd"), ("dl",)),
    "dd": (("dt", "dd"), ("dl",)),
    "option": (("option",), ("select", "optgroup", "datalist")),
    "optgroup": (("option", "optgroup"), ("select",)),
}
#: Table parts, and the open elements of a table that they are put in.
PARTS = ("table", "thead", "tbody", "tfoot")
TABLED = {"caption": ("table",), "colgroup": ("table",), "thead": ("table",), "tbody": ("table",), "tfoot": ("table",), "tr": PARTS, "td": (*PARTS, "tr"), "th": (*PARTS, "tr")}
#: The standard's largest spans.
MOST_COLUMNS, MOST_ROWS = 1000, 65534
SCOPE = frozenset("html table td th caption template button".split())
DEEPEST = 200
NAME = re.compile(r"[a-zA-Z][^\s/>]*")
BEFORE = re.compile(r"[\s/]*")
ATTRIBUTE = re.compile(r"=?[^\s/>=]*")
EQUALS = re.compile(r"\s*=\s*")
BARE = re.compile(r"[^\s>]*")
HIDING = re.compile(r"(?:display\s*:\s*none|visibility\s*:\s*(?:hidden|collapse))", re.I)
GAP = re.compile(r"[ \t\n\r\f]+")


class Node:
    __slots__ = ("tag", "attrs", "kids")

    def __init__(self, tag: str, attrs: dict[str, str]):
        self.tag, self.attrs, self.kids = tag, attrs, []


def read_tag(page: str, at: int) -> tuple[str, dict[str, str], bool, int] | None:
    """The tag whose name starts at ``at``: name, attributes, whether it closes itself, and where it ends. None if the page ends in it."""
    name = NAME.match(page, at)
    at, size, found = name.end(), len(page), {}
    while True:
        gap = BEFORE.match(page, at)
        at = gap.end()
        if at >= size:
            return None
        if page[at] == ">":
            return name[0].lower(), found, gap[0].endswith("/"), at + 1
        key = ATTRIBUTE.match(page, at)
        at, value = key.end(), ""
        if equals := EQUALS.match(page, at):
            at = equals.end()
            if page[at : at + 1] in ('"', "'"):
                end = page.find(page[at], at + 1)
                if end < 0:
                    return None
                value, at = page[at + 1 : end], end + 1
            else:
                bare = BARE.match(page, at)
                value, at = bare[0], bare.end()
        found.setdefault(key[0].lower(), html.unescape(value) if "&" in value else value)


def tokens(page: str) -> Iterator[tuple[str, str, dict[str, str], bool]]:
    """(kind, name or text, attributes, closes itself); kinds are text, open, close. Raw elements come with their content."""
    at, size = 0, len(page)
    while at < size:
        sign = page.find("<", at)
        if sign != at:
            sign = size if sign < 0 else sign
            yield "text", html.unescape(page[at:sign]) if "&" in page[at:sign] else page[at:sign], {}, False
            at = sign
            continue
        after = page[at + 1 : at + 2]
        if page.startswith("<!--", at):
            end = page.find("-->", at + 4)
            at = size if end < 0 else end + 3
        elif page.startswith("<![CDATA[", at):
            end = page.find("]]>", at)
            yield "text", page[at + 9 : size if end < 0 else end], {}, False
            at = size if end < 0 else end + 3
        elif after in ("!", "?"):
            end = page.find(">", at)
            at = size if end < 0 else end + 1
        elif NAME.match(page, at + 1) or (after == "/" and NAME.match(page, at + 2)):
            closing = after == "/"
            tag = read_tag(page, at + 1 + closing)
            if tag is None:
                return
            name, attrs, alone, at = tag
            yield "close" if closing else "open", name, attrs, alone
            if name in RAW and not closing and not alone:
                end = re.compile(rf"</{re.escape(name)}(?=[\s/>])", re.I).search(page, at)
                stop = end.start() if end else size
                body = page[at:stop]
                yield "text", html.unescape(body) if name in ("textarea", "title") else body, {}, False
                yield "close", name, {}, False
                at = page.find(">", stop) + 1 if end else size
                if at == 0:
                    return
        else:
            yield "text", "<", {}, False
            at += 1


def unseen(tag: str, attrs: dict[str, str]) -> bool:
    """Whether an element is not shown, nor anything in it."""
    if tag in UNSEEN:
        return True
    if not attrs:
        return False
    return "hidden" in attrs or (tag == "input" and attrs.get("type", "").lower() == "hidden") or (tag == "dialog" and "open" not in attrs) or ("style" in attrs and bool(HIDING.search(attrs["style"])))


class Builder:
    """The open elements, and the tree under construction."""

    def __init__(self):
        self.root = Node("html", {})
        self.stack = [self.root]
        self.open = Counter()  # tags in the stack
        self.flat = Counter()  # tags that were opened too deep to be in it
        self.veil: list | None = None  # the hidden element too deep for the stack, and how often its tag is open in it

    def cut(self, k: int) -> None:
        for node in self.stack[k:]:
            self.open[node.tag] -= 1
        del self.stack[k:]

    def close(self, tags: tuple[str, ...] | frozenset, stop: tuple[str, ...] | frozenset, every: bool = False) -> None:
        """Close the innermost element of ``tags``, unless one of ``stop`` is further in; ``every`` such one, with several tags."""
        while any(self.open[t] for t in tags):
            for k in range(len(self.stack) - 1, 0, -1):
                if self.stack[k].tag in tags:
                    self.cut(k)
                    break
                if self.stack[k].tag in stop:
                    return
            else:
                return
            if not every:
                return

    def add(self, tag: str, attrs: dict[str, str], opens: bool) -> None:
        if opens and len(self.stack) >= DEEPEST:
            if unseen(tag, attrs):
                self.veil = [tag, 1]
                return
            self.flat[tag] += 1
            if tag in BLOCK:
                self.stack[-1].kids.append(Node("div", {}))
            return
        node = Node(tag, attrs)
        self.stack[-1].kids.append(node)
        if opens:
            self.stack.append(node)
            self.open[tag] += 1

    def text(self, text: str) -> None:
        if self.veil is None:
            self.stack[-1].kids.append(text)

    def end(self, tag: str) -> None:
        if self.veil is not None:
            if tag == self.veil[0]:
                self.veil[1] -= 1
                self.veil = self.veil if self.veil[1] else None
            return
        if self.flat[tag]:
            self.flat[tag] -= 1
            if tag in BLOCK:
                self.stack[-1].kids.append(Node("div", {}))
        elif tag == "br":
            self.add("br", {}, False)
        elif self.open[tag]:
            for k in range(len(self.stack) - 1, 0, -1):
                if self.stack[k].tag == tag:
                    return self.cut(k)
                if self.stack[k].tag in ("table", "td", "th") and tag not in ("table", "tr", "tbody", "thead", "tfoot"):
                    return None
        elif tag == "p":
            self.add("p", {}, False)
        return None

    def start(self, tag: str, attrs: dict[str, str], alone: bool) -> None:
        if self.veil is not None:
            if self.veil[0] == "p" and tag in ENDS_P:
                self.veil = None
            else:
                self.veil[1] += tag == self.veil[0] and tag not in VOID
                return
        if tag in ("html", "body"):
            self.close(("head",), ())
            self.root.attrs |= attrs
            return
        if tag in ENDS_P:
            self.close(("p",), SCOPE)
        if tag in CLOSES:
            tags, stop = CLOSES[tag]
            self.close(tags, stop, len(tags) > 1)
        inner = self.stack[-1].tag
        if tag in TABLED and self.open["table"]:
            table = max(k for k, n in enumerate(self.stack) if n.tag == "table")
            self.cut(1 + max(k for k, n in enumerate(self.stack) if k >= table and n.tag in TABLED[tag]))
            inner = self.stack[-1].tag
            if tag in ("td", "th") and inner != "tr":
                if inner == "table":
                    self.add("tbody", {}, True)
                self.add("tr", {}, True)
            elif tag == "tr" and inner == "table":
                self.add("tbody", {}, True)
        elif inner == "head" and tag in BLOCK:
            self.cut(len(self.stack) - 1)
        # a form that starts between the parts of a table holds nothing
        self.add(tag, attrs, tag not in VOID and not alone and not (tag == "form" and inner in (*PARTS, "tr")))


def build_tree(page: str) -> Node:
    """The tree of a page; text nodes are strings with entities resolved."""
    builder = Builder()
    for kind, name, attrs, alone in tokens(page):
        if kind == "text":
            builder.text(name)
        elif kind == "open":
            builder.start(name, attrs, alone)
        else:
            builder.end(name)
    return builder.root


def hidden(node: Node) -> bool:
    return unseen(node.tag, node.attrs)


def display_width(text: str) -> int:
    return len(text) if text.isascii() else sum(0 if unicodedata.combining(c) else 2 if unicodedata.east_asian_width(c) in "WF" else 1 for c in text)


class Page:
    """Lines under construction."""

    def __init__(self):
        self.lines: list[str] = []
        self.now = ""
        self.blank = False

    def text(self, words: str) -> None:
        words = GAP.sub(" ", words)
        if not self.now or self.now[-1] == " ":
            words = words.lstrip(" ")
        self.now += words

    def end_line(self, blank: bool = False) -> None:
        line = self.now.rstrip(" ")
        if line:
            self.lines.append(line)
            self.blank = False
        self.now = ""
        if blank and self.lines and not self.blank:
            self.lines.append("")
            self.blank = True

    def put(self, lines: list[str]) -> None:
        for line in lines:
            self.lines.append(line)
        if lines:
            self.blank = lines[-1] == ""

    def done(self) -> list[str]:
        self.end_line()
        while self.lines and not self.lines[-1]:
            self.lines.pop()
        return self.lines


def render_block(node: Node) -> list[str]:
    page = Page()
    for kid in node.kids:
        render(kid, page)
    return page.done()


def listed(page: Page, node: Node) -> None:
    number = int(node.attrs["start"]) if re.fullmatch(r"-?\d{1,9}", node.attrs.get("start", "")) else 1
    for kid in node.kids:
        if isinstance(kid, Node) and kid.tag == "li" and not hidden(kid):
            mark = "- " if node.tag != "ol" else f"{number}. "
            number += 1
            lines = render_block(kid)
            page.put([(mark if i == 0 else " " * len(mark)) + line if line or i == 0 else "" for i, line in enumerate(lines or [""])])
        else:
            render(kid, page)
            page.end_line()


def span_of(cell: Node, name: str, most: int) -> int:
    text = cell.attrs.get(name, "1").strip()
    return min(most, max(1, int(text))) if re.fullmatch(r"\d{1,9}", text) else 1


def table_grid(rows: list[list[Node]]) -> list[list[tuple[int, int, Node]]]:
    """First column, number of columns and cell of every row, where cells that span rows leave room below them."""
    grid, held = [], []  # held: first column, the column after, the row after
    for r, cells in enumerate(rows):
        held = sorted(h for h in held if h[2] > r) if cells else held
        placed, column, k, later = [], 0, 0, []
        for cell in cells:
            while k < len(held) and held[k][0] <= column:
                column, k = max(column, held[k][1]), k + 1
            wide, tall = span_of(cell, "colspan", MOST_COLUMNS), span_of(cell, "rowspan", MOST_ROWS)
            placed.append((column, wide, cell))
            if tall > 1:
                later.append((column, column + wide, r + tall))
            column += wide
        held += later
        grid.append(placed)
    return grid


def table_parts(table: Node) -> tuple[list[Node | str], list[Node], list[list[Node]]]:
    """What stands outside the cells, the captions, and the rows of cells: heads first and feet last."""
    strays, captions, groups = [], [], {0: [], 1: [], 2: []}

    def row(node: Node) -> list[Node]:
        cells = []
        for kid in node.kids:
            if isinstance(kid, Node) and kid.tag in ("td", "th"):
                cells += [] if hidden(kid) else [kid]
            else:
                strays.append(kid)
        return cells

    for part in table.kids:
        if isinstance(part, str):
            strays.append(part)
        elif part.tag in ("col", "colgroup") or hidden(part):
            continue
        elif part.tag == "caption":
            captions.append(part)
        elif part.tag in ("thead", "tbody", "tfoot"):
            to = groups[{"thead": 0, "tfoot": 2}.get(part.tag, 1)]
            for kid in part.kids:
                if isinstance(kid, Node) and kid.tag == "tr":
                    if not hidden(kid):
                        to.append(row(kid))
                else:
                    strays.append(kid)
        elif part.tag == "tr":
            groups[1].append(row(part))
        else:
            strays.append(part)
    return strays, captions, [r for k in range(3) for r in groups[k]]


def tabled(page: Page, table: Node) -> None:
    strays, captions, rows = table_parts(table)
    for kid in strays:
        if not isinstance(kid, str) or kid.strip():
            render(kid, page)
    page.end_line()
    for caption in captions:
        page.put(render_block(caption))
    grid = [[(c, n, render_block(cell)) for c, n, cell in row] for row in table_grid(rows)]
    widths: dict[int, int] = {}
    for row in grid:
        for c, n, lines in row:
            if n == 1:
                widths[c] = max([widths.get(c, 0), *map(display_width, lines)])
    singles = sorted(widths)
    for row in grid:
        for c, n, lines in row:
            if n > 1 and bisect_left(singles, c) == bisect_left(singles, c + n):  # nothing else says how wide these columns are
                widths[c] = max([widths.get(c, 0), *map(display_width, lines)])
    columns = sorted(widths)
    offsets = [0]
    for c in columns:
        offsets.append(offsets[-1] + widths[c] + 2)
    for row in grid:
        if not row:
            continue
        height = max(1, *(len(lines) for _, _, lines in row))
        for k in range(height):
            out, width, gap = [], 0, 0
            for c, _, lines in row:
                text = lines[k] if k < len(lines) else ""
                start = max(offsets[bisect_left(columns, c)], width + gap)
                out.append(" " * (start - width) + text)
                width, gap = start + display_width(text), 2
            page.put(["".join(out).rstrip(" ")])


def chosen_options(select: Node) -> list[Node]:
    """The options that a list shows: all where several can be chosen, else the chosen one or the first."""
    options, todo = [], list(select.kids)[::-1]
    while todo:
        kid = todo.pop()
        if isinstance(kid, Node) and not hidden(kid):
            if kid.tag == "option":
                options.append(kid)
            todo += [] if kid.tag == "option" else kid.kids[::-1]
    if "multiple" in select.attrs:
        return options
    return ([o for o in options if "selected" in o.attrs] or options[:1])[-1:]


def render(node: Node | str, page: Page) -> None:
    if isinstance(node, str):
        page.text(node)
        return
    if hidden(node):
        return
    tag = node.tag
    if tag == "br":
        line = page.now.rstrip(" ")
        page.now = ""
        page.put([line])
        return
    if tag == "textarea":
        page.end_line()
        for line in "".join(k for k in node.kids if isinstance(k, str)).split("\n"):
            page.put([line.rstrip()])
        return
    if tag == "select":
        options = chosen_options(node)
        for k, option in enumerate(options):
            page.text((" " if k else "") + inner_text(option))
        return
    if tag == "input":
        if node.attrs.get("type", "text").lower() in ("text", "submit", "button", "reset", "search", "email", "url", "number"):
            page.text(node.attrs.get("value", ""))
        return
    if tag not in BLOCK:
        for kid in node.kids:
            render(kid, page)
        return
    spaced = tag in SPACED
    page.end_line(spaced)
    if tag in ("ul", "ol", "menu", "dir"):
        listed(page, node)
    elif tag == "table":
        tabled(page, node)
    elif tag in ("pre", "xmp"):
        page.put([x.rstrip() for x in inner_text(node).removeprefix("\n").split("\n")])
    elif tag in ("dd", "blockquote"):
        page.put(["  " + x if x else "" for x in render_block(node)])
    elif tag == "li":
        page.put([("- " if i == 0 else "  ") + x for i, x in enumerate(render_block(node))])
    else:
        for kid in node.kids:
            render(kid, page)
    page.end_line(spaced)


def inner_text(node: Node) -> str:
    """Text with its spaces as they are."""
    return "".join(k if isinstance(k, str) else "\n" if k.tag == "br" else "" if hidden(k) else inner_text(k) for k in node.kids)


def visible_text(page: str) -> str:
    return "\n".join(render_block(build_tree(page)))


def extract_text(pages: DataFrame, page_id: str = "page_id", source: str = "html") -> DataFrame:
    """page_id, text."""

    def run(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            yield pd.DataFrame({"page_id": frame["i"], "text": [visible_text(utf8(t).decode("utf-8", "replace")) for t in frame["t"]]})

    return id_out(pages.select(id_in(page_id).alias("i"), F.col(f"`{source}`").alias("t")).mapInPandas(freeing(run), "page_id long, text string"), "page_id")


def text_table(pages: DataFrame) -> DataFrame:
    """page_id, text, n_chars, n_lines, text_sha256."""
    found = extract_text(pages)
    return found.select("page_id", "text", F.length("text").cast("long").alias("n_chars"), F.when(F.col("text") == "", 0).otherwise(F.size(F.split("text", "\n"))).cast("long").alias("n_lines"), F.sha2(F.col("text").cast("binary"), 256).alias("text_sha256"))


