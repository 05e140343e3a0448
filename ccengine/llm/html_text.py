"""HTML to text by layout: a tree with implied tags, visibility rules, and a renderer that keeps blocks, lists and tables."""

from __future__ import annotations

import bisect
import html
import itertools
import re
import unicodedata

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from ccengine.llm.common import read, with_columns_of

#: Fixed values of HTML: elements without content, whose text isn't shown, whose content is raw, and those that are blocks.
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
HIDDEN = set("head script style template noscript iframe object title meta link datalist audio video canvas annotation annotation-xml mphantom".split())
RAW = set("script style textarea title iframe noscript template xmp".split()) - {"noscript", "template"}
BLOCK = set("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre section summary table tbody td tfoot th thead tr ul caption colgroup".split())
SPACED = set("p blockquote pre h1 h2 h3 h4 h5 h6 ul ol dl table figure hr fieldset".split())
#: A start tag closes these open elements, if none of the stops lies between.
CLOSES = {
    "li": ({"li"}, {"ul", "ol", "menu", "dir"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "option": ({"option"}, {"select", "datalist"}), "optgroup": ({"option", "optgroup"}, {"select"}),
    "tr": ({"tr", "td", "th", "caption", "colgroup"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}),
    "thead": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"}, {"table"}), "tbody": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"}, {"table"}), "tfoot": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"}, {"table"}),
}
ENDS_P = BLOCK - {"body", "html", "td", "th", "tr", "tbody", "thead", "tfoot", "caption", "colgroup", "option", "optgroup", "li", "dt", "dd"} | {"li", "dt", "dd"}
SCOPE = {"table", "td", "th", "caption", "button", "template", "html", "body"}
#: Parts of tables, and the open elements that hold them: whatever else is open in the table ends before them.
SECTIONS = {"thead", "tbody", "tfoot"}
HELD_BY = {"tr": {"table", *SECTIONS}, "td": {"table", "tr", *SECTIONS}, "th": {"table", "tr", *SECTIONS}} | dict.fromkeys((*SECTIONS, "caption", "colgroup"), {"table"})
#: What a head may hold; the elements of svg and math that hold HTML, those of HTML that end svg and math, and what svg only defines.
IN_HEAD = set("base basefont bgsound link meta noframes noscript script style template title".split())
HTML_AGAIN = set("foreignobject desc title mi mo mn ms mtext annotation-xml".split())
ENDS_FOREIGN = set("b big blockquote br center code dd div dl dt em embed h1 h2 h3 h4 h5 h6 hr i img li listing menu meta nobr ol p pre ruby s small span strong strike sub sup table tt u ul var".split())
UNDRAWN = set("defs symbol clippath mask pattern marker desc metadata filter lineargradient radialgradient".split())
#: Inputs whose value isn't shown as text.
MUTE_INPUTS = set("hidden checkbox radio password file color range image".split())

_SKIP, _WS = re.compile(r"[ \t\n\r\f/]*"), re.compile(r"[ \t\n\r\f]*")
_TAG_NAME, _ATTR_NAME, _BARE_VALUE = re.compile(r"[^ \t\n\r\f/>]+"), re.compile(r"[^ \t\n\r\f/>][^ \t\n\r\f/>=]*"), re.compile(r"[^ \t\n\r\f>]+")
_COMMENT_END = re.compile(r"--!?>")
_LONG_NUMBER = re.compile(r"&#([0-9]{8,})")
_UNSEEN = re.compile(r"(?:^|[;\s])(?:display\s*:\s*none|visibility\s*:\s*(?:hidden|collapse))", re.I)
_SPACES = re.compile(r"[ \t\n\r\f]+")
_COUNT = re.compile(r"[ \t\n\r\f]*\+?([0-9]+)")
_NUMBER = re.compile(r"[ \t\n\r\f]*([+-]?[0-9]{1,9})(?![0-9])")
#: Levels of quotes, lists and tables that are indented or aligned; deeper ones keep their lines, but add no more room.
MAX_LAYERS = 24
#: Fixed values of HTML: the most columns and rows that a cell may span.
MOST_COLUMNS, MOST_ROWS = 1000, 65534


class Node:
    __slots__ = ("tag", "attrs", "kids")

    def __init__(self, tag: str, attrs: dict):
        self.tag, self.attrs, self.kids = tag, attrs, []


def unescape(s: str) -> str:
    """Character references; numbers too long to be one are U+FFFD, however long."""
    if "&" not in s:
        return s
    return html.unescape(_LONG_NUMBER.sub(lambda m: "&#" + (m[1].lstrip("0") or "0")[:8], s))


def count_of(attrs: dict, name: str, most: int) -> int:
    """A span attribute as a number from 0 to most; 1 if it isn't one."""
    m = _COUNT.match(attrs.get(name, ""))
    return 1 if m is None else most if len(m[1].lstrip("0")) > 8 else min(int(m[1][-9:]), most)


def number_of(attrs: dict, name: str) -> int | None:
    m = _NUMBER.match(attrs.get(name, ""))
    return int(m[1]) if m else None


def tag_rest(page: str, at: int) -> tuple[dict, int, bool] | None:
    """Attributes after a tag's name, where the tag ends, and whether by "/>"; nothing if the page ends before.

    Each character is looked at once. A quote opens a value only right after the
    equals sign; elsewhere it is a character like others.
    """
    attrs, n = {}, len(page)
    while True:
        gap = _SKIP.match(page, at)
        at = gap.end()
        if at >= n:
            return None
        if page[at] == ">":
            return attrs, at + 1, gap[0].endswith("/")
        name = _ATTR_NAME.match(page, at)
        at, value = name.end(), ""
        equals = _WS.match(page, at).end()
        if equals < n and page[equals] == "=":
            at = _WS.match(page, equals + 1).end()
            if at >= n:
                return None
            if page[at] in "\"'":
                end = page.find(page[at], at + 1)
                if end < 0:
                    return None
                value, at = page[at + 1 : end], end + 1
            elif page[at] != ">":
                bare = _BARE_VALUE.match(page, at)
                value, at = bare[0], bare.end()
        attrs.setdefault(name[0].lower(), unescape(value))


class Open:
    """The open elements, and where each tag is open, so that no question needs a walk over them."""

    def __init__(self, root: Node):
        self.nodes, self.at = [root], {}

    def push(self, node: Node) -> None:
        self.at.setdefault(node.tag, []).append(len(self.nodes))
        self.nodes.append(node)

    def cut(self, size: int) -> None:
        for node in reversed(self.nodes[max(size, 1) :]):
            self.at[node.tag].pop()
        del self.nodes[max(size, 1) :]

    def last(self, tags) -> int:
        """The place of the innermost open element with one of the tags, or 0."""
        return max((places[-1] for tag in tags if (places := self.at.get(tag))), default=0)


def parse(page: str) -> Node:
    """The tree of a page. Missing end tags and missing tr are implied, stray end tags ignored, a tag that the page's end cuts off is dropped.

    A form that starts between the parts of a table holds nothing, and parts of
    a table end whatever else is open between them, as in browsers. The time
    grows with the length of the page, whatever is in it.
    """
    root = Node("html", {})
    open_ = Open(root)
    at, n = 0, len(page)
    # Whether svg or math has been met.
    met = False

    def text(s: str) -> None:
        if s:
            if open_.nodes[-1].tag == "head" and s.strip():
                open_.cut(len(open_.nodes) - 1)
            open_.nodes[-1].kids.append(unescape(s))

    def foreign() -> int:
        """Where the svg or math is open whose own elements stand here, or 0."""
        i = open_.last(("svg", "math"))
        return i if i > open_.last(HTML_AGAIN) else 0

    def close(tags: set, stops: set) -> None:
        i = open_.last(tags)
        if i and i > open_.last(stops) and i > open_.last(("template",)):
            while i > 1 and open_.nodes[i - 1].tag in tags:
                i -= 1
            open_.cut(i)

    def clear(holders: set) -> None:
        """Close what stands between a part of a table and its holder."""
        i = open_.last(holders)
        if i and i >= open_.last(("table", "template")):
            open_.cut(i + 1)

    def end_tag(tag: str) -> None:
        i = open_.last((tag,))
        if i and (tag in SCOPE or tag in ("tr", *SECTIONS) or i >= open_.last(("td", "th", "table", "caption"))):
            open_.cut(i)

    def start_tag(tag: str, attrs: dict, end: int, slash: bool) -> int:
        """Open the element, and return where the page goes on."""
        nonlocal met
        if open_.nodes[-1].tag == "head" and tag not in IN_HEAD:
            open_.cut(len(open_.nodes) - 1)
        if tag in ("html", "body"):
            root.attrs = attrs | root.attrs
            return end
        inside = foreign() if met else 0
        if inside and tag in ENDS_FOREIGN:
            while inside := foreign():
                open_.cut(inside)
        if not inside:
            if tag in ENDS_P:
                close({"p"}, SCOPE)
            if tag in CLOSES:
                close(*CLOSES[tag])
            if tag in HELD_BY:
                clear(HELD_BY[tag])
            if tag in ("td", "th") and open_.nodes[-1].tag in HELD_BY["tr"]:
                row = Node("tr", {})
                open_.nodes[-1].kids.append(row)
                open_.push(row)
            if tag == "form" and open_.nodes[-1].tag in HELD_BY["td"]:
                return end
        node = Node(tag, attrs)
        open_.nodes[-1].kids.append(node)
        met = met or tag in ("svg", "math")
        if (inside or tag in ("svg", "math")) and slash or (tag in VOID and not inside):
            return end
        if tag in RAW:
            stop = re.compile(rf"</{tag}(?=[ \t\n\r\f/>])", re.I).search(page, end)
            if tag in ("xmp", "textarea"):
                held = page[end : stop.start() if stop else n]
                node.kids.append(held if tag == "xmp" else unescape(held))
            return page.find(">", stop.end()) + 1 or n if stop else n
        open_.push(node)
        return end

    begun = 0  # where the text that isn't told yet begins
    while (at := page.find("<", at)) >= 0:
        c = page[at + 1] if at + 1 < n else ""
        if c not in ("!", "?", "/") and not (c.isascii() and c.isalpha()):
            at += 1
            continue
        if c == "/" and not (at + 2 < n):
            break
        text(page[begun:at])
        begun = n
        if c == "!" and page.startswith("<!--", at):
            end = at + 5 if page.startswith("<!-->", at) else at + 6 if page.startswith("<!--->", at) else (m.end() if (m := _COMMENT_END.search(page, at + 4)) else n)
        elif met and page.startswith("<![CDATA[", at) and foreign():
            end = page.find("]]>", at)
            open_.nodes[-1].kids.append(page[at + 9 : end if end >= 0 else n])
            end = end + 3 if end >= 0 else n
        elif c in "!?" or (c == "/" and not (page[at + 2].isascii() and page[at + 2].isalpha())):
            end = page.find(">", at) + 1 or n
        else:
            name = _TAG_NAME.match(page, at + (2 if c == "/" else 1))
            rest = tag_rest(page, name.end())
            if rest is None:
                break
            attrs, end, slash = rest
            tag = name[0].lower()
            if c != "/":
                end = start_tag(tag, attrs, end, slash)
            elif tag == "br":
                open_.nodes[-1].kids.append(Node("br", {}))
            else:
                end_tag(tag)
        at = begun = end
    text(page[begun:])
    return root


def visible(node: Node) -> bool:
    """Whether a screen shows the element: by its kind, hidden, and its own style. Closed details and aria-hidden elements count as shown."""
    a = node.attrs
    return node.tag not in HIDDEN and "hidden" not in a and not (a.get("style") and _UNSEEN.search(a["style"])) and not (node.tag == "dialog" and "open" not in a)


def width(s: str) -> int:
    """Columns that a string takes: wide characters two, combining ones none."""
    return len(s) if s.isascii() else sum(0 if unicodedata.combining(c) else 2 if unicodedata.east_asian_width(c) in "WF" else 1 for c in s)


class Flow:
    """Lines under construction: inline text is collapsed, blocks ask for line breaks or blank lines."""

    def __init__(self):
        self.lines: list[str] = []
        self.now: list[str] = []
        self.gap = 0
        self.space = False

    def inline(self, s: str) -> None:
        s = _SPACES.sub(" ", s)
        if not s:
            return
        if s[0] == " ":
            self.space = True
        body = s.strip(" ")
        if not body:
            return
        if self.now and self.space:
            self.now.append(" ")
        self.now.append(body)
        self.space = s[-1] == " "

    def end_line(self) -> None:
        if self.now:
            self._flush_gap()
            self.lines.append("".join(self.now))
            self.now = []
        self.space = False

    def _flush_gap(self) -> None:
        if self.lines and self.gap:
            self.lines += [""] * self.gap
        self.gap = 0

    def want(self, blank: int) -> None:
        self.end_line()
        self.gap = max(self.gap, blank)

    def forced(self) -> None:
        if self.now:
            self.end_line()
        elif self.lines and self.lines[-1] != "":
            self.gap = max(self.gap, 1)

    def whole(self, lines: list[str]) -> None:
        self.end_line()
        if lines:
            self._flush_gap()
            self.lines += lines


def walked(step):
    """Run a generator that yields the generators it waits for: calls without Python's stack, so that depth costs nothing."""
    stack, value = [step], None
    while stack:
        try:
            stack.append(stack[-1].send(value))
            value = None
        except StopIteration as done:
            stack.pop()
            value = done.value
    return value


def render(node: Node) -> list[str]:
    """Lines of the visible text of a node's content."""
    return walked(_lines(node, 0, 0))


def _lines(node: Node, depth: int, layers: int):
    """depth: lists around; layers: quotes, lists and tables around."""
    flow = Flow()
    yield _content(node, flow, depth, layers)
    flow.end_line()
    return flow.lines


def _content(node: Node, flow: Flow, depth: int, layers: int):
    for kid in node.kids:
        if isinstance(kid, str):
            flow.inline(kid)
        elif visible(kid):
            yield _element(kid, flow, depth, layers)


def _list(node: Node, flow: Flow, depth: int, layers: int):
    number = number_of(node.attrs, "start") if node.tag == "ol" else None
    number = 1 if number is None else number
    for kid in node.kids:
        if isinstance(kid, str):
            flow.inline(kid)
            continue
        if not visible(kid):
            continue
        if kid.tag != "li":
            yield _element(kid, flow, depth, layers)
            continue
        mark = "- "
        if node.tag == "ol":
            own = number_of(kid.attrs, "value")
            number = number if own is None else own
            mark, number = f"{number}. ", number + 1
        if layers >= MAX_LAYERS:
            flow.want(0)
            yield _content(kid, flow, depth, layers)
            flow.want(0)
            continue
        lines = yield _lines(kid, depth, layers + 1)
        flow.end_line()
        if lines:
            flow.whole([mark + lines[0], *((" " * len(mark) + x) if x else x for x in lines[1:])])


def _rows(part: Node, flow: Flow, depth: int, layers: int, groups: list):
    """The tr of a table or section, one list a section; what stands beside them goes to the flow."""
    groups.append([])
    for kid in part.kids:
        if isinstance(kid, str):
            flow.inline(kid)
        elif not visible(kid):
            continue
        elif kid.tag == "tr":
            flow.end_line()
            groups[-1].append(kid)
        elif kid.tag in SECTIONS or kid.tag == "colgroup":
            flow.end_line()
            yield _rows(kid, flow, depth, layers, groups)
            groups.append([])
            flow.end_line()
        else:
            yield _element(kid, flow, depth, layers)


def _table(node: Node, flow: Flow, depth: int, layers: int):
    """Cells of a column start at the same place; a cell of several lines takes several lines of the row. What stands outside the rows comes before them."""
    groups: list[list[Node]] = []
    yield _rows(node, flow, depth, layers, groups)
    placed = []
    for rows in groups:
        laid = []
        for row in rows:
            cells = []
            for cell in row.kids:
                if isinstance(cell, str):
                    if cell.strip():
                        cells.append(([_SPACES.sub(" ", cell).strip()], 1, 1))
                elif visible(cell):
                    own = cell.tag in ("td", "th")
                    if layers >= MAX_LAYERS:
                        flow.inline("  ")
                        yield _content(cell if own else _wrap(cell), flow, depth, layers)
                        continue
                    lines = yield _lines(cell if own else _wrap(cell), 0, layers + 1)
                    if lines or own:
                        cells.append((lines, max(1, count_of(cell.attrs, "colspan", MOST_COLUMNS)), count_of(cell.attrs, "rowspan", MOST_ROWS)))
            laid.append(cells)
            if layers >= MAX_LAYERS:
                flow.want(0)
        placed += on_grid(laid)
    if layers < MAX_LAYERS:
        flow.whole(aligned(placed))


def on_grid(rows: list) -> list:
    """rows of (lines, columns, rows spanned) -> rows of (lines, first column, column after the last). A cell that spans 0 rows goes to the last."""
    out, busy = [], []
    for r, cells in enumerate(rows):
        busy = [b for b in busy if b[2] > r]
        row, at, k, more = [], 0, 0, []
        for lines, span, down in cells:
            while k < len(busy) and busy[k][0] <= at:
                at = max(at, busy[k][1])
                k += 1
            row.append((lines, at, at + span))
            until = len(rows) if down == 0 else min(r + down, len(rows))
            if until > r + 1:
                if more and more[-1][1] == at and more[-1][2] == until:
                    more[-1] = (more[-1][0], at + span, until)
                else:
                    more.append((at, at + span, until))
            at += span
        if more:
            busy = sorted(busy + more)
        out.append(row)
    return out


def aligned(rows: list) -> list[str]:
    """Lines of rows of (lines, first column, column after the last).

    Columns in which no cell starts take no room. Where aligning would make the
    table many times longer than its text, cells are two spaces apart instead.
    """
    starts = sorted({at for row in rows for _, at, _ in row})
    spot = {at: i for i, at in enumerate(starts)}
    sized = [[(lines, spot[at], bisect.bisect_left(starts, end), [width(x) for x in lines]) for lines, at, end in row] for row in rows]
    wide = [0] * len(starts)
    for row in sized:
        for _, a, b, w in row:
            if b - a == 1:
                wide[a] = max([wide[a], *w])
    before = [0, *itertools.accumulate(w + 2 if w else 0 for w in wide)]
    more = [0] * len(starts)
    for row in sized:
        for _, a, b, w in row:
            if b - a > 1 and w:
                more[b - 1] = max(more[b - 1], max(w) + 2 - (before[b] - before[a]))
    left = [0, *itertools.accumulate(w + m if m > 0 else w for w, m in zip((w + 2 if w else 0 for w in wide), more))]
    said = sum(sum(w) for row in sized for _, _, _, w in row)
    padded = sum(max((left[a] for _, a, _, w in row if w), default=0) * max((len(w) for *_, w in row), default=0) for row in sized)
    pad = padded <= 16 * said + 20_000
    out = []
    for row in sized:
        for i in range(max((len(w) for *_, w in row), default=0)):
            line, end = [], 0
            for lines, a, _, w in row:
                if i < len(w) and w[i]:
                    gap = left[a] - end if pad else 2 if line else 0
                    line += [" " * gap, lines[i]]
                    end += gap + w[i]
            if line:
                out.append("".join(line).rstrip(" "))
    return out


def _wrap(node: Node) -> Node:
    holder = Node("div", {})
    holder.kids = [node]
    return holder


def _element(node: Node, flow: Flow, depth: int, layers: int):
    tag = node.tag
    if tag == "br":
        flow.forced()
    elif tag == "img":
        flow.inline(f" {node.attrs['alt']} " if node.attrs.get("alt", "").strip() else "")
    elif tag == "wbr":
        pass
    elif tag == "input":
        kind = node.attrs.get("type", "").strip().lower()
        said = node.attrs.get("alt", "") if kind == "image" else "" if kind in MUTE_INPUTS else node.attrs.get("value", "") or node.attrs.get("placeholder", "")
        flow.inline(f" {said} " if said.strip() else "")
    elif tag == "textarea":
        said = "".join(k for k in node.kids if isinstance(k, str)) or node.attrs.get("placeholder", "")
        flow.want(0)
        flow.whole([x.rstrip() for x in said.strip("\n").splitlines()] if said.strip() else [])
    elif tag == "svg":
        flow.inline(" ")
        yield _svg(_wrap(node), flow, depth, layers, False)
        flow.inline(" ")
    elif tag == "math":
        flow.inline(" ")
        yield _math(node, flow, depth, layers)
        flow.inline(" ")
    elif tag in ("option", "optgroup") and node.attrs.get("label", "").strip():
        flow.want(0)
        flow.inline(node.attrs["label"])
        flow.want(0)
        if tag == "optgroup":
            yield _content(node, flow, depth, layers)
            flow.want(0)
    elif tag not in BLOCK:
        yield _content(node, flow, depth, layers)
    else:
        blank = 1 if tag in SPACED and not (tag in ("ul", "ol", "dl") and depth) else 0
        flow.want(blank)
        if tag in ("pre", "xmp"):
            parts: list[str] = []
            yield _plain(node, parts, layers)
            said = "".join(parts)
            flow.whole([x.rstrip() for x in said.strip("\n").split("\n")] if said.strip() else [])
        elif tag in ("ul", "ol", "menu", "dir"):
            yield _list(node, flow, depth + 1, layers)
        elif tag == "table":
            yield _table(node, flow, depth, layers)
        elif tag in ("dd", "blockquote") and layers < MAX_LAYERS:
            mark, bare = ("  ", "") if tag == "dd" else ("> ", ">")
            lines = yield _lines(node, 0, layers + 1)
            flow.whole([mark + x if x else bare for x in lines])
        else:
            yield _content(node, flow, depth, layers)
        flow.want(blank)


def _svg(node: Node, flow: Flow, depth: int, layers: int, shown: bool):
    """What svg draws: the content of its text elements, and HTML inside it. Definitions aren't followed to where they are used."""
    for kid in node.kids:
        if isinstance(kid, str):
            flow.inline(kid if shown else "")
        elif not visible(kid) or kid.tag in UNDRAWN or kid.attrs.get("display", "").strip().lower() == "none" or kid.attrs.get("visibility", "").strip().lower() in ("hidden", "collapse"):
            continue
        elif kid.tag == "foreignobject":
            flow.inline(" ")
            yield _content(kid, flow, depth, layers)
            flow.inline(" ")
        else:
            apart = " " if kid.tag == "text" else ""
            flow.inline(apart)
            yield _svg(kid, flow, depth, layers, shown or kid.tag == "text")
            flow.inline(apart)


def _math(node: Node, flow: Flow, depth: int, layers: int):
    """The tokens of a formula, apart from one another."""
    for kid in node.kids:
        if isinstance(kid, str):
            flow.inline(kid)
        elif visible(kid):
            flow.inline(" ")
            yield (_content if kid.tag in HTML_AGAIN else _math)(kid, flow, depth, layers)
            flow.inline(" ")


def _plain(node: Node, parts: list, layers: int):
    """Text as it stands, blocks on lines of their own, with what has a layout of its own laid out."""

    def line() -> None:
        if parts and not parts[-1].endswith("\n"):
            parts.append("\n")

    for k in node.kids:
        if isinstance(k, str):
            parts.append(k)
        elif k.tag == "br":
            parts.append("\n")
        elif visible(k):
            apart = k.tag in BLOCK or k.tag in ("textarea", "select")
            if apart:
                line()
            if k.tag in ("img", "input", "textarea", "select", "svg", "math", "table"):
                lines = yield _lines(_wrap(k), 0, layers + 1)
                parts += ["\n".join(lines)] if lines else []
            else:
                yield _plain(k, parts, layers)
            if apart:
                line()


def page_text(page: str | None) -> str:
    """All visible text of a page; empty for null.

    Form controls count with all options, and with the values or placeholders
    that they show. Not rendered: what browsers show only if something else
    fails or is switched off (noscript, object, iframe, video, audio, canvas).
    """
    return "\n".join(render(parse(page.replace("\x00", "")))) if page else ""


def extract_text(pages: DataFrame, html_col: str = "html") -> DataFrame:
    """pages with text (replaced if there is one) for html_col, which is left out.

    Null and empty pages have an empty text. Pages of any length are rendered
    whole. All other columns pass through; an empty table gives an empty one.
    """
    def fill(column: pa.Array) -> list[pa.Array]:
        return [pa.array([page_text(column[i].as_py()) for i in range(len(column))], pa.string())]

    return with_columns_of(pages, html_col, [("text", StringType())], fill, keep_used=False)


def op10_html_text(spark, sf_dir: str) -> DataFrame:
    out = extract_text(read(spark, sf_dir, "pages").select("page_id", "html"))
    return out.withColumns({"n_chars": F.char_length("text").cast("long")}).select("page_id", "n_chars", "text")
