"""HTML to text by layout: a tree with implied tags, visibility rules, then a renderer for blocks, lists and tables.

The tree builder closes what HTML closes by implication (a new block ends a paragraph, ``li`` ends ``li``, ``td``
ends ``td`` and so on) and tolerates stray end tags. The renderer emits all text that a browser would show: nothing
from ``head``, scripts, styles, templates, embedded content, elements with ``hidden`` or an inline ``display: none``,
closed ``details`` but for their summary; nothing under ``visibility: hidden`` but what is ``visible`` again inside; of a
drawing (svg) its text elements. Form fields, formulas and all options of a choice are text. Blanks collapse except in
``pre``, ``xmp`` and ``textarea``; blocks stand on lines of their own, paragraphs, headings, lists and tables apart by an
empty line; list items get a bullet or their number and are indented by depth; table cells are padded to their column's
width and keep their column under cells that span rows.

Cases: null gives null; empty or tag-only input gives ''; unclosed tags, comments and quotes end with the input; any
depth of nesting is followed, on a stack of our own; pages are rendered whole; a result column that is also carried
raises an error.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from jobdag.llm.common import raw, slices

# Element names of the HTML standard.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style xmp iframe noembed noframes textarea title noscript".split())
SHOWN_RAW = frozenset("xmp textarea".split())
UNSEEN = frozenset(
    "head script style title meta link base template noscript noembed noframes iframe datalist object audio video canvas area param source track annotation annotation-xml defs symbol metadata desc".split()
)
APART = frozenset("p h1 h2 h3 h4 h5 h6 ul ol dl menu pre xmp textarea blockquote table figure hr".split())
BLOCK = APART | frozenset(
    "address article aside body center dd details dialog dir div dt fieldset figcaption footer form header hgroup html legend li main nav optgroup option search section summary caption tr td th thead tbody tfoot".split()
)
ENDS_P = BLOCK - frozenset("textarea body html optgroup option legend caption tr td th thead tbody tfoot".split())
#: A start tag closes these open elements, up to the named boundary.
CLOSES = {
    "li": ({"li"}, {"ul", "ol", "menu", "dir"}),
    "dt": ({"dt", "dd"}, {"dl"}),
    "dd": ({"dt", "dd"}, {"dl"}),
    "option": ({"option"}, {"select", "datalist", "optgroup"}),
    "optgroup": ({"option", "optgroup"}, {"select"}),
    "tr": ({"tr", "td", "th", "caption", "colgroup"}, {"table"}),
    "td": ({"td", "th", "caption", "colgroup"}, {"tr", "table"}),
    "th": ({"td", "th", "caption", "colgroup"}, {"tr", "table"}),
    "thead": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"}, {"table"}),
    "tbody": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"}, {"table"}),
    "tfoot": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"}, {"table"}),
    "body": ({"head"}, {"html"}),
}
CELL_WALL = frozenset(("td", "th", "caption", "table", "button"))

_TAG = re.compile(r"<(?:!--(.*?)(?:-->|$)|([!?][^>]*)(?:>|$)|(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*(?:\"|$)|'[^']*(?:'|$))*)(?:>|$))", re.S)
_ATTR = re.compile(r"([^\s=/\"'>]+)(?:\s*=\s*(?:\"([^\"]*)\"?|'([^']*)'?|([^\s>]+)))?")
_BLANK = re.compile(r"[ \t\n\r\f]+")
_HIDE = re.compile(r"(?:^|;)\s*(?:display\s*:\s*none|visibility\s*:\s*collapse)", re.I)
_VISIBILITY = re.compile(r"(?:^|;)\s*visibility\s*:\s*(hidden|visible)", re.I)
#: Most columns and rows that a cell can span, by the standard.
MOST_COLUMNS, MOST_ROWS = 1000, 65534


class Node:
    """``mute``: its own text isn't shown, that of elements in it may be."""

    __slots__ = ("attrs", "kids", "mute", "tag")

    def __init__(self, tag: str, attrs: str = "", mute: bool = False):
        self.tag, self.attrs, self.kids, self.mute = tag, attrs, [], mute

    def attr(self, name: str) -> str | None:
        """The attribute's value, '' for one without, None where it is absent."""
        for m in _ATTR.finditer(self.attrs):
            if m[1].lower() == name:
                return html.unescape(m[2] or m[3] or m[4] or "")
        return None


def _muted(tag: str, attrs: str, parent: Node) -> bool:
    if tag == "svg":
        return True
    mute = parent.mute and tag not in ("text", "foreignobject")
    if "visibility" in attrs.lower() and (found := _VISIBILITY.search(Node(tag, attrs).attr("style") or "")):
        return found[1].lower() == "hidden"
    return mute


class _Open(list):
    """The open elements, with how many there are of each tag, so that looking for an absent one costs nothing."""

    def __init__(self, root: Node):
        super().__init__([root])
        self.n: dict[str, int] = {}

    def push(self, node: Node) -> None:
        self.append(node)
        self.n[node.tag] = self.n.get(node.tag, 0) + 1

    def cut(self, at: int) -> None:
        for node in self[at:]:
            self.n[node.tag] -= 1
        del self[at:]

    def find(self, tags, walls) -> int:
        """The place of the innermost of ``tags`` within the walls, or 0."""
        if any(self.n.get(t) for t in tags):
            for k in range(len(self) - 1, 0, -1):
                if self[k].tag in tags:
                    return k
                if self[k].tag in walls:
                    break
        return 0


def parse(page: str) -> Node:
    root = Node("#root")
    open_ = _Open(root)

    def text(s: str) -> None:
        if not open_[-1].mute:
            open_[-1].kids.append(s)

    at, end = 0, len(page)
    while at < end:
        m = _TAG.search(page, at)
        if not m:
            text(page[at:])
            break
        if m.start() > at:
            text(page[at : m.start()])
        at = m.end()
        tag = m[4]
        if tag is None:
            continue
        tag = tag.lower()
        if m[3]:  # an end tag
            if tag == "br":
                open_[-1].kids.append(Node("br"))
            elif k := open_.find((tag,), ("table",) if tag != "table" else ()):
                open_.cut(k)
            elif tag == "p":
                open_[-1].kids.append(Node("p"))
            continue
        if tag in ENDS_P and (k := open_.find(("p",), CELL_WALL)):
            open_.cut(k)
        if tag in CLOSES:
            ends, wall = CLOSES[tag]
            if k := open_.find(ends, wall):
                while k > 1 and open_[k - 1].tag in ends:
                    k -= 1
                open_.cut(k)
        if tag in BLOCK and open_.n.get("head") and (k := next((i for i, n in enumerate(open_[1:3], 1) if n.tag == "head"), 0)):
            open_.cut(k)  # the body begins though no tag says so
        attrs = m[5] or ""
        node = Node(tag, attrs, _muted(tag, attrs, open_[-1]))
        open_[-1].kids.append(node)
        if tag in VOID or attrs.endswith("/") and (open_.n.get("svg") or open_.n.get("math") or tag in ("svg", "math")):
            continue
        if tag in RAW:
            over = re.compile(rf"</{re.escape(tag)}(?=[\s/>])[^>]*>", re.I).search(page, at)
            if tag in SHOWN_RAW and not node.mute:
                inner = page[at : over.start() if over else end]
                node.kids.append(inner if tag == "textarea" else inner.replace("&", "&amp;"))  # unescaped later
            at = over.end() if over else end
            continue
        open_.push(node)
    return root


class Page:
    """Lines so far, the line being filled, and the blank space that is due before the next text."""

    def __init__(self):
        self.lines: list[str] = []
        self.line: list[str] = []
        self.gap = self.due = 0

    def text(self, s: str) -> None:
        s = _BLANK.sub(" ", s)
        if not self.line or self.line[-1].endswith(" "):
            s = s.lstrip(" ")
        if s:
            self._settle()
            self.line.append(s)

    def _settle(self) -> None:
        if not self.line and self.gap and self.lines:
            self.lines.append("")
        self.gap = 0

    def line_break(self) -> None:
        if self.line:
            self.end()
        elif self.lines and not self.gap:
            self.lines.append("")

    def end(self) -> None:
        if self.line:
            self.lines.append("".join(self.line).rstrip(" "))
            self.line = []

    def block(self, apart: bool) -> None:
        self.end()
        self.gap = max(self.gap, int(apart))

    def put(self, lines: list[str]) -> None:
        if lines:
            self.end()
            self._settle()
            self.lines += lines

    def done(self) -> list[str]:
        self.end()
        while self.lines and not self.lines[-1]:
            self.lines.pop()
        return self.lines


def visible(node: Node) -> bool:
    if node.tag in UNSEEN or node.tag == "dialog" and node.attr("open") is None:
        return False
    if not node.attrs:
        return True
    if node.attr("hidden") is not None:
        return False
    style = node.attr("style")
    return not (style and _HIDE.search(style))


def _run(work):
    """A generator's result; what it yields are generators whose results it is sent. No call is deeper than this one."""
    stack, value = [work], None
    while stack:
        try:
            stack.append(stack[-1].send(value))
            value = None
        except StopIteration as e:
            stack.pop()
            value = e.value
    return value


def _walk(node: Node, page: Page):
    todo: list[tuple] = [(iter(node.kids), None)]  # kids, and what blank space their block has
    while todo:
        kid = next(todo[-1][0], None)
        if kid is None:
            apart = todo.pop()[1]
            if apart is not None:
                page.block(apart)
            continue
        if isinstance(kid, str):
            page.text(html.unescape(kid) if "&" in kid else kid)
            continue
        if not visible(kid):
            continue
        tag = kid.tag
        if tag == "br":
            page.line_break()
            continue
        if tag not in BLOCK:
            todo.append((iter(kid.kids), None))
            continue
        if tag == "hr":
            page.block(True)
            continue
        apart = tag in APART
        page.block(apart)
        if tag in ("pre", "xmp", "textarea"):
            page.put(_verbatim(kid))
        elif tag in ("ul", "ol", "menu", "dir"):
            yield _list(kid, page)
        elif tag == "table":
            page.put((yield _table(kid)))
        elif tag == "dd":
            page.put(["  " + x if x else x for x in (yield _inside(kid))])
        else:
            kids = kid.kids
            if tag == "details" and kid.attr("open") is None:
                kids = [k for k in kids if isinstance(k, Node) and k.tag == "summary"][:1]
            todo.append((iter(kids), apart))
            continue
        page.block(apart)


def _inside(node: Node):
    page = Page()
    yield _walk(node, page)
    return page.done()


def _verbatim(node: Node) -> list[str]:
    out: list[str] = []
    todo = [iter(node.kids)]
    while todo:
        kid = next(todo[-1], None)
        if kid is None:
            todo.pop()
        elif isinstance(kid, str):
            out.append(html.unescape(kid))
        elif kid.tag == "br":
            out.append("\n")
        elif visible(kid):
            todo.append(iter(kid.kids))
    lines = [x.rstrip() for x in "".join(out).removeprefix("\n").split("\n")]
    while lines and not lines[-1]:
        lines.pop()
    return lines


def _list(node: Node, page: Page):
    start = node.attr("start") if node.tag == "ol" else None
    number = int(start) if start and re.fullmatch(r"-?\d{1,9}", start) else 1
    for kid in node.kids:
        if isinstance(kid, Node) and kid.tag == "li":
            if not visible(kid):
                continue
            mark = f"{number}. " if node.tag == "ol" else "- "
            number += 1
            lines = [x for x in (yield _inside(kid)) if x]
            if lines or not kid.mute:
                page.put([(mark if i == 0 else " " * len(mark)) + x for i, x in enumerate(lines)] or [mark.rstrip()])
        else:
            holder = Node("div")
            holder.kids = [kid]
            page.put(["  " + x if x else x for x in (yield _inside(holder))])


def _span(cell: Node, name: str, most: int) -> int:
    n = cell.attr(name) or "1"
    return min(most, max(1, int(n))) if re.fullmatch(r"\d{1,9}", n) else 1


def _table(node: Node):
    rows: list[list[tuple[list[str], int, int]]] = []
    loose: list[str] = []
    cell = lambda c, lines: (lines, _span(c, "colspan", MOST_COLUMNS), _span(c, "rowspan", MOST_ROWS))
    todo = [(iter(node.kids), False)]  # kids of the table or of a group, or of a row, whose cells are taken already
    while todo:
        kid = next(todo[-1][0], None)
        if kid is None:
            todo.pop()
        elif isinstance(kid, str):
            if kid.strip():
                loose.append(_BLANK.sub(" ", html.unescape(kid)).strip())
        elif not visible(kid) or kid.tag in ("col", "colgroup") or todo[-1][1] and kid.tag in ("td", "th"):
            pass
        elif kid.tag == "tr":
            row = []
            for c in kid.kids:
                if isinstance(c, Node) and c.tag in ("td", "th") and visible(c):
                    row.append(cell(c, (yield _inside(c))))
            rows.append(row)
            todo.append((iter(kid.kids), True))
        elif kid.tag in ("thead", "tbody", "tfoot"):
            todo.append((iter(kid.kids), False))
        elif kid.tag in ("td", "th"):
            rows.append([cell(kid, (yield _inside(kid)))])
        else:
            lines = yield _inside(kid)
            loose.extend(lines if kid.tag in BLOCK else [" ".join(lines)])
    return [x for x in loose if x] + _aligned(rows)


def _aligned(rows: list[list[tuple[list[str], int, int]]]) -> list[str]:
    """Cells (lines, columns, rows) in columns of their greatest width; a column that an earlier row's cell takes is blank."""
    placed: list[list[tuple[int, list[str], int]]] = []
    taken: dict[int, int] = {}  # column -> rows that it is still taken for
    for row in rows:
        at, out, fresh = 0, [], {}
        for lines, wide, high in row:
            while taken.get(at):
                out.append((at, [], 1))
                at += 1
            out.append((at, lines, wide))
            if high > 1:
                fresh |= {c: high for c in range(at, at + wide)}
            at += wide
        taken = {c: n - 1 for c, n in (taken | fresh).items() if n > 1}
        placed.append(out)
    width: dict[int, int] = {}
    for spans in (False, True):  # single columns first; then a wider cell widens its last column
        for row in placed:
            for at, lines, wide in row:
                if (wide > 1) == spans:
                    short = max(map(len, lines), default=0) - sum(width.get(c, 0) for c in range(at, at + wide)) - 3 * (wide - 1)
                    if short > 0:
                        width[at + wide - 1] = width.get(at + wide - 1, 0) + short
    out = []
    for row in placed:
        for k in range(max((len(lines) for _, lines, _ in row), default=0)):
            cells = [(lines[k] if k < len(lines) else "").ljust(sum(width.get(c, 0) for c in range(at, at + wide)) + 3 * (wide - 1)) for at, lines, wide in row]
            out.append(" | ".join(cells).rstrip())
    return out


def render(page: str | None) -> str | None:
    """The visible text of a page."""
    if page is None:
        return None
    return "\n".join(_run(_inside(parse(page))))


def extract_text(pages: DataFrame, *, column: str = "html", carry: tuple[str, ...] = ("page_id", "url"), into: str = "text") -> DataFrame:
    """The carried columns and each page's visible text, in one Arrow pass."""
    if into.lower() in {c.lower() for c in carry}:
        raise ValueError(f"{into} is carried and can't be the result too")
    kinds = {f.name: f.dataType.simpleString() for f in pages.schema}
    names = [*carry, into]

    def rendered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, max_rows=64):
            texts = [None if x is None else render(x.decode("utf-8", "replace")) for x in raw(part, column)]
            yield pa.RecordBatch.from_arrays([part.column(c) for c in carry] + [pa.array(texts, pa.string())], names=names)

    return pages.select(*dict.fromkeys([*carry, column])).mapInArrow(rendered, ", ".join([f"`{c}` {kinds[c]}" for c in carry] + [f"`{into}` string"]))
