"""HTML to text by layout.

A tree is built from the tags, with the start and end tags that HTML lets
authors leave out.  The tree is then laid out as a browser would show it, in
characters: hidden parts are left out (a part may show again inside one whose visibility is hidden), blocks start new lines and paragraphs
are set apart, list items get bullets or numbers, and the cells of a table
stand in aligned columns, whatever they span.  All visible text comes out, in document order.

The tree and the layout use explicit stacks, so depth is bounded by memory and
not by recursion; both are linear in the length of the page.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from corpusloom.llm.common import for_python

TAG = re.compile(
    r"""<!--.*?(?:-->|\Z)|<[!?][^>]*+>?|</([a-zA-Z][^\s/>]*+)[^>]*+>?|<([a-zA-Z][^\s/>]*+)((?:[^>"']++|"[^"]*+"|'[^']*+')*+>|[^>]*+>?)""",
    re.S,
)
ATTRIBUTE = re.compile(r"""([^\s"'<>/=]++)(?:\s*+=\s*+("[^"]*+"|'[^']*+'|[^\s"'>]++))?+""")
BLANKS = re.compile(r"[ \t\n\r\f]+")

# Fixed sets of element names.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
UNSEEN = frozenset("head script style template noscript iframe noembed noframes object audio video canvas datalist title desc metadata defs symbol clippath annotation annotation-xml".split())
PARAGRAPHS = frozenset("p h1 h2 h3 h4 h5 h6 blockquote pre ul ol dl table figure fieldset hr".split())
BLOCKS = PARAGRAPHS | frozenset("html body div article section nav aside header footer main address center form li dt dd tr td th thead tbody tfoot caption figcaption legend details summary dialog menu search hgroup option optgroup".split())
#: Elements of other vocabularies, in which a tag that ends with a slash closes itself.
FOREIGN = ("svg", "math")
CLOSES_P = BLOCKS - frozenset("html body td th tr thead tbody tfoot caption legend summary option optgroup figcaption dt dd li".split()) | frozenset(["li", "dt", "dd"])
#: Start tag -> open elements it closes, and where the search for them ends.
IMPLIED_END = {
    "li": (frozenset(["li"]), frozenset(["ul", "ol", "menu"])),
    "dt": (frozenset(["dt", "dd"]), frozenset(["dl"])),
    "dd": (frozenset(["dt", "dd"]), frozenset(["dl"])),
    "tr": (frozenset(["tr", "td", "th", "caption"]), frozenset(["table"])),
    "td": (frozenset(["td", "th"]), frozenset(["tr", "table"])),
    "th": (frozenset(["td", "th"]), frozenset(["tr", "table"])),
    "thead": (frozenset(["thead", "tbody", "tfoot", "tr", "td", "th", "caption"]), frozenset(["table"])),
    "tbody": (frozenset(["thead", "tbody", "tfoot", "tr", "td", "th", "caption"]), frozenset(["table"])),
    "tfoot": (frozenset(["thead", "tbody", "tfoot", "tr", "td", "th", "caption"]), frozenset(["table"])),
    "option": (frozenset(["option"]), frozenset(["select", "datalist"])),
    "body": (frozenset(["head"]), frozenset()),
}
#: Elements that stay in the head; any other start tag or text ends it.
IN_HEAD = frozenset("base link meta script style title template noscript".split())
END_STOPS = {"li": frozenset(["ul", "ol", "menu"]), "td": frozenset(["table"]), "th": frozenset(["table"]), "tr": frozenset(["table"]), "p": frozenset(["table", "td", "th"])}


class Node:
    __slots__ = ("attrs", "children", "tag")

    def __init__(self, tag: str, attrs: dict[str, str] | None = None) -> None:
        self.tag, self.attrs, self.children = tag, attrs or {}, []


def attributes(text: str) -> dict[str, str]:
    out: dict[str, str] = {}
    for name, value in ATTRIBUTE.findall(text):
        if value[:1] in ("'", '"'):
            value = value[1:-1]
        out.setdefault(name.lower(), html.unescape(value) if "&" in value else value)
    return out


def parse(page: str) -> Node:
    """Tree of a page; its root has no tag."""
    root = Node("")
    open_: list[Node] = [root]
    names: dict[str, int] = {}

    def pop_to(depth: int) -> None:
        while len(open_) > depth:
            names[open_.pop().tag] -= 1

    def nearest(wanted: frozenset[str], stops: frozenset[str]) -> int:
        if not any(names.get(w) for w in wanted):
            return 0
        found = 0
        for i in range(len(open_) - 1, 0, -1):
            tag = open_[i].tag
            if tag in stops:
                break
            if tag in wanted:
                found = i
        return found

    def add_text(text: str) -> None:
        if text:
            if open_[-1].tag == "head" and not text.isspace():
                pop_to(len(open_) - 1)
            open_[-1].children.append(html.unescape(text) if "&" in text else text)

    at, end = 0, len(page)
    while at < end:
        found = TAG.search(page, at)
        if not found:
            add_text(page[at:])
            break
        add_text(page[at : found.start()])
        at = found.end()
        if found[1]:
            tag = found[1].lower()
            if names.get(tag) and (i := _last(open_, tag, END_STOPS.get(tag, frozenset()))):
                pop_to(i)
            elif tag == "br":
                open_[-1].children.append(Node("br"))
            continue
        if not found[2]:
            continue
        tag = found[2].lower()
        if open_[-1].tag == "head" and tag not in IN_HEAD:
            pop_to(len(open_) - 1)
        if tag in CLOSES_P and names.get("p") and (i := nearest(frozenset(["p"]), frozenset(["table", "td", "th"]))):
            pop_to(i)
        if tag in IMPLIED_END and (i := nearest(*IMPLIED_END[tag])):
            pop_to(i)
        if tag in ("td", "th") and open_[-1].tag in ("table", "thead", "tbody", "tfoot"):
            open_[-1].children.append(row := Node("tr"))
            open_.append(row)
            names["tr"] = names.get("tr", 0) + 1
        node = Node(tag, attributes(found[3]) if len(found[3]) > 1 else None)
        open_[-1].children.append(node)
        if tag in RAW:
            close = re.compile(rf"</{re.escape(tag)}[\s/>]", re.I).search(page, at)
            stop = close.start() if close else end
            inner = page[at:stop]
            node.children.append(html.unescape(inner) if tag in ("title", "textarea") and "&" in inner else inner)
            at = page.find(">", stop) + 1 if close else end
            at = at or end
        elif tag not in VOID and not (found[3].endswith("/>") and (tag in FOREIGN or any(names.get(f) for f in FOREIGN))):
            open_.append(node)
            names[tag] = names.get(tag, 0) + 1
    return root


def _last(open_: list[Node], tag: str, stops: frozenset[str]) -> int:
    for i in range(len(open_) - 1, 0, -1):
        if open_[i].tag == tag:
            return i
        if open_[i].tag in stops:
            return 0
    return 0


def visible(node: Node) -> bool:
    if node.tag in UNSEEN:
        return False
    if node.attrs:
        if "hidden" in node.attrs or (node.tag == "input" and node.attrs.get("type", "").lower() == "hidden"):
            return False
        if style := node.attrs.get("style"):
            flat = re.sub(r"\s+", "", style).lower()
            if "display:none" in flat:
                return False
        if node.tag == "dialog" and "open" not in node.attrs:
            return False
    elif node.tag == "dialog":
        return False
    return True


VISIBILITY = re.compile(r"visibility\s*:\s*(\w+)", re.I)


def shows_text(node: Node, inherited: bool) -> bool:
    """Whether text inside shows; an element may show again inside a part that does not."""
    found = VISIBILITY.findall(node.attrs.get("style", "")) if node.attrs else None
    return found[-1].lower() == "visible" if found and found[-1].lower() in ("visible", "hidden", "collapse") else inherited


def chosen(select: Node) -> list[Node]:
    """Options that a list box shows: all of them if it has several lines, else the one selected last or the first."""
    options, todo = [], [select]
    while todo:
        node = todo.pop()
        if node.tag == "option":
            options.append(node)
        todo += [c for c in reversed(node.children) if isinstance(c, Node)]
    if "multiple" in select.attrs or select.attrs.get("size", "1").strip() not in ("", "0", "1"):
        return options
    return ([o for o in options if "selected" in o.attrs] or options[:1])[-1:]


class Cell:
    """Lines of a table cell, and how many columns and rows it spans."""

    __slots__ = ("down", "lines", "wide")

    def __init__(self, lines: list[str], attrs: dict[str, str] | None = None) -> None:
        number = lambda name, most: min(int(v), most) if (v := (attrs or {}).get(name, "").strip()) and re.fullmatch(r"\d{1,6}", v) else 1
        self.lines, self.wide, self.down = lines, max(1, number("colspan", 1000)), number("rowspan", 65534)


class Box:
    """Lines of one block; ``gap`` asks for an empty line before what comes next, ``table`` holds the rows of the nearest table."""

    __slots__ = ("gap", "lines", "number", "rows", "table", "tag", "text")

    def __init__(self, tag: str, table: list | None = None) -> None:
        self.tag, self.lines, self.text, self.gap, self.number, self.rows, self.table = tag, [], [], False, 0, None, table

    def add_cell(self, cell: Cell) -> None:
        """A cell of this row, after the text that stands before it outside any cell."""
        self.rows = self.rows or []
        if before := [x for x in self.lines if x]:
            self.rows.append(Cell(before))
        self.rows.append(cell)
        self.lines = []

    def flush(self, preserve: bool = False) -> None:
        """What stands in the current line ends here."""
        if not self.text:
            return
        whole = "".join(self.text)
        self.text = []
        lines = [x.rstrip() for x in whole.strip("\n").split("\n")] if preserve else [BLANKS.sub(" ", x).strip(" ") for x in whole.split("\v")]
        if not preserve and not any(lines):
            return
        self._space()
        self.lines += lines

    def _space(self) -> None:
        if self.gap and self.lines and self.lines[-1] != "":
            self.lines.append("")
        self.gap = False

    def take(self, lines: list[str], apart: bool) -> None:
        """Lines of a block inside this one."""
        while lines and lines[-1] == "":
            lines.pop()
        if lines:
            self.gap |= apart
            self._space()
            self.lines += lines
            self.gap = apart


#: Columns are padded up to this width; longer cells stick out.
WIDEST = 80


def _grid(rows: list[list[Cell]]) -> list[str]:
    """Rows of cells as lines with aligned columns.

    A cell stands in the first free column, spans its columns, and keeps its
    column free in the rows below that it spans.  A cell of several lines makes
    its row so many lines high.  A table of one column is its cells' lines.
    """
    rows = [r for r in rows if any(c.lines for c in r)]
    most = max((len(r) for r in rows), default=0)
    taken: dict[int, int] = {}  # column -> last row in which a cell from above stands
    placed: list[list[tuple[int, Cell]]] = []
    for y, r in enumerate(rows):
        x, own = 0, []
        for cell in r:
            while taken.get(x, -1) >= y:
                x += 1
            own.append((x, cell))
            wide = min(cell.wide, most)  # more columns than any row has cells do not show
            if cell.down != 1:
                for column in range(x, x + wide):
                    taken[column] = y + cell.down - 1 if cell.down else len(rows)
            x += wide
        placed.append(own)
    if max((x for own in placed for x, _ in own), default=0) == 0:
        return [line for own in placed for _, cell in own for line in cell.lines]
    width: dict[int, int] = {}
    for own in placed:
        for x, cell in own:
            if min(cell.wide, most) == 1:
                width[x] = max(width.get(x, 0), *(min(len(line), WIDEST) for line in cell.lines or [""]))
    starts: dict[int, int] = {}
    at = 0
    for x in range(max(x for own in placed for x, _ in own) + 1):
        starts[x] = at
        at += width[x] + 2 if x in width else 0
    out = []
    for own in placed:
        for k in range(max(len(cell.lines) for _, cell in own)):
            line = ""
            for x, cell in own:
                if k < len(cell.lines) and cell.lines[k]:
                    line = (line.ljust(starts[x]) if len(line) + 2 <= starts[x] or not line else line + "  ") + cell.lines[k]
            out.append(line.rstrip())
    return out


def layout(root: Node) -> str:
    """Visible text of a tree."""
    top = Box("")
    boxes = [top]
    todo: list[tuple[object, bool | None]] = [(c, True) for c in reversed(root.children)]  # nodes to open, and whether their text shows; None: to close
    pre = 0
    while todo:
        node, shows = todo.pop()
        box = boxes[-1]
        if shows is None:
            tag = node.tag
            box.flush(preserve=pre > 0)
            boxes.pop()
            outer = boxes[-1]
            if tag == "pre":
                pre -= 1
            if tag == "table":
                outer.take(box.lines + _grid(box.rows or []), True)
            elif tag == "tr":
                row = [*(box.rows or []), *([Cell(left)] if (left := [x for x in box.lines if x]) else [])]
                if box.table is None:
                    outer.take(_grid([row]), False)
                else:
                    box.table.append(row)
            elif tag in ("td", "th") and outer.tag == "tr":
                outer.add_cell(Cell([x for x in box.lines if x], node.attrs))
            elif tag == "li":
                mark = f"{outer.number}. " if outer.tag == "ol" else "- "
                lines = [x for x in box.lines if x] or [""]
                outer.take([mark + lines[0], *(" " * len(mark) + x for x in lines[1:])], False)
            elif tag in ("ul", "ol", "menu"):
                nested = any(b.tag == "li" for b in boxes)
                outer.take(["  " + x if nested else x for x in box.lines], not nested)
            elif tag == "dd":
                outer.take(["  " + x if x else x for x in box.lines], False)
            elif tag == "blockquote":
                outer.take(["> " + x if x else ">" for x in box.lines], True)
            else:
                outer.take(box.lines, tag in PARAGRAPHS)
                outer.gap |= box.gap and bool(outer.lines)
            continue
        if isinstance(node, str):
            if shows:
                box.text.append(node if pre else node.replace("\v", " "))
            continue
        if not visible(node):
            continue
        tag, shows = node.tag, shows_text(node, shows)
        if tag == "br":
            box.text.append("\n" if pre else "\v")
        elif tag == "hr":
            box.flush(preserve=pre > 0)
            box.gap = True
        elif tag == "img":
            if shows and (alt := node.attrs.get("alt")):
                box.text.append(alt)
        elif tag == "input":
            if shows and (value := node.attrs.get("value")):
                box.text.append(f" {value} ")
        else:
            children = node.children
            if tag == "details" and "open" not in node.attrs:
                children = [c for c in children if isinstance(c, Node) and c.tag == "summary"]
            if tag == "select":
                children = [x for o in chosen(node) for x in (" ", *o.children, " ")]
            if tag in BLOCKS:
                box.flush(preserve=pre > 0)
                if tag == "li" and box.tag == "ol":
                    value = node.attrs.get("value", "")
                    box.number = int(value) if re.fullmatch(r"-?\d{1,9}", value) else box.number + 1
                inner = Box(tag, box.table)
                if tag == "ol" and re.fullmatch(r"-?\d{1,9}", node.attrs.get("start", "")):
                    inner.number = int(node.attrs["start"]) - 1
                if tag == "table":
                    inner.rows = inner.table = []
                boxes.append(inner)
                todo.append((node, None))
                pre += tag == "pre"
            todo += [(c, shows) for c in reversed(children)]
    top.flush()
    lines = top.lines
    while lines and lines[-1] == "":
        lines.pop()
    return "\n".join(lines)


def title_of(root: Node) -> str | None:
    todo = [root]
    while todo:
        node = todo.pop()
        if node.tag == "title":
            return BLANKS.sub(" ", "".join(c for c in node.children if isinstance(c, str))).strip() or None
        todo += [c for c in reversed(node.children) if isinstance(c, Node)]
    return None


def render(page: str | None) -> tuple[str | None, str]:
    """Title and visible text of a page; a null or empty page has neither."""
    if not page:
        return None, ""
    root = parse(page)
    return title_of(root), layout(root)


def extract(pages: DataFrame, html_col: str = "html", keep: list[str] | None = None) -> DataFrame:
    """Add title and text to the columns ``keep`` (all but the html by default); columns of those names are replaced.

    Every row stays, repeated or not; a null or empty page has a null title and an empty text.
    """
    for_python(pages.sparkSession)
    keep = [c for c in (pages.columns if keep is None else keep) if c not in ("title", "text", html_col)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            done = [render(p) for p in batch.column(len(keep)).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array([t for t, _ in done], pa.string()), pa.array([x for _, x in done], pa.string())], [*keep, "title", "text"])

    schema = "".join(f"`{f.name}` {f.dataType.simpleString()}, " for f in pages.select(*keep).schema)
    return pages.select(*keep, html_col).mapInArrow(run, schema + "title string, text string")
