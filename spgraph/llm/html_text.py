"""Layout-aware text of HTML: a tree builder with implied tags, visibility rules, and a renderer for blocks, lists and tables.

:func:`parse` builds a tree as browsers do where it matters for layout: implied
ends of paragraphs, list items, cells and the like, implied table parts, stray
table content moved before the table, void and raw-text elements, mis-nested end
tags ignored.  Nesting beyond ``DEPTH`` goes on flat.  :class:`Renderer` emits
every visible text: hidden elements, ``display:none`` and ``visibility:hidden``
(inline or by simple rules of a page's own style sheet), closed details and
dialogs and everything in head leave none.

Null and empty pages give an empty text; repeated rows are rendered each; an
empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import re
from html import unescape

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spgraph.llm.common import trimmed

DEPTH = 256
#: Longer lines of a cell do not widen its column; they are emitted whole all the same.
ALIGN = 80

# Element names by their rule.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style xmp iframe noembed noframes noscript".split())
TEXT_ONLY = frozenset("textarea title".split())
NEVER_SHOWN = frozenset("head script style template noscript noembed noframes iframe title meta link base datalist param source track area col colgroup rp audio video canvas object map".split())
HEAD_ONLY = frozenset("title meta link base style script noscript template".split())
BLOCK = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li listing main menu nav ol optgroup option p plaintext pre search section summary table ul xmp caption".split())
SPACED = frozenset("blockquote dl figure h1 h2 h3 h4 h5 h6 ol p pre table ul listing xmp fieldset".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre search section summary table ul listing xmp plaintext li dd dt".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
INLINE_ENDS = frozenset("a abbr b bdi bdo big cite code data del dfn em font i ins kbd label mark nobr q s samp small span strike strong sub sup time tt u var".split())
SCOPE = frozenset("html body table td th caption template button object".split())
SECTIONS = frozenset("thead tbody tfoot".split())
CELLS = frozenset("td th".split())
IN_TABLE = frozenset("table thead tbody tfoot tr".split())
TABLE_PARTS = frozenset("caption colgroup col thead tbody tfoot tr td th".split())
#: An open element of the key is ended by a start tag of the value, within the stops.
IMPLIED_ENDS = {
    "li": (frozenset(["li"]), frozenset("ul ol menu dir".split())),
    "dt": (frozenset("dt dd".split()), frozenset(["dl"])),
    "dd": (frozenset("dt dd".split()), frozenset(["dl"])),
    "option": (frozenset(["option"]), frozenset("select datalist".split())),
    "optgroup": (frozenset("option optgroup".split()), frozenset(["select"])),
    "rt": (frozenset("rt rp".split()), frozenset(["ruby"])),
    "rp": (frozenset("rt rp".split()), frozenset(["ruby"])),
}

TAG = re.compile(r"<([a-zA-Z][^\s/>]*)((?:[^>\"']++|\"[^\"]*\"|'[^']*')*+)>")
LOOSE_TAG = re.compile(r"<([a-zA-Z][^\s/>]*)([^>]*)>")
END_TAG = re.compile(r"</([a-zA-Z][^\s/>]*)[^>]*>")
ATTRIBUTE = re.compile(r"([^\s\"'<>/=]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'=<>`]+)))?")
SPACE = re.compile(r"[ \t\n\r\f]+")
BRACE = re.compile(r"([{}])")
TITLE = re.compile(r"<title\b", re.I)
TITLE_END = re.compile(r"</title\s*>", re.I)
SIMPLE_SELECTOR = re.compile(r"([a-zA-Z][\w-]*)?((?:[.#][\w-]+)?)\Z")
DISPLAY_NONE = re.compile(r"(?:^|;)\s*display\s*:\s*none\b", re.I)
VISIBILITY = re.compile(r"(?:^|;)\s*visibility\s*:\s*(hidden|collapse|visible)\b", re.I)
PRE_SPACE = re.compile(r"(?:^|;)\s*white-space\s*:\s*pre(?:-wrap|-line)?\b", re.I)


class Node:
    __slots__ = ("tag", "attrs", "children", "parent")

    def __init__(self, tag: str, attrs: dict[str, str], parent: Node | None):
        self.tag, self.attrs, self.children, self.parent = tag, attrs, [], parent


def attributes(text: str) -> dict[str, str]:
    found: dict[str, str] = {}
    for name, a, b, c in ATTRIBUTE.findall(text):
        found.setdefault(name.lower(), unescape(a or b or c))
    return found


class Builder:
    """Builds the tree; ``open`` is the stack of open elements, from the root down."""

    def __init__(self):
        self.root = Node("html", {}, None)
        self.body: Node | None = None
        self.open = [self.root]
        self.styles: list[str] = []

    def top(self) -> Node:
        return self.open[-1]

    def pop_to(self, depth: int) -> None:
        del self.open[max(depth, 1) :]

    def find(self, tags: frozenset[str] | set[str], stops: frozenset[str]) -> int:
        """Depth of the innermost open element among ``tags``, -1 if a stop or nothing comes first."""
        for k in range(len(self.open) - 1, 0, -1):
            tag = self.open[k].tag
            if tag in tags:
                return k
            if tag in stops:
                return -1
        return -1

    def into_body(self) -> None:
        if self.body is None:
            self.pop_to(1)
            self.body = Node("body", {}, self.root)
            self.root.children.append(self.body)
            self.open.append(self.body)

    def append(self, node: Node | str) -> None:
        """Adds to the current element; what a table can't hold goes before the table."""
        top = self.top()
        if top.tag in IN_TABLE and (isinstance(node, str) or node.tag not in TABLE_PARTS and node.tag not in HEAD_ONLY):
            table = next((x for x in reversed(self.open) if x.tag == "table"), None)
            if table is not None and table.parent is not None:
                siblings = table.parent.children
                # The table is nearly always the last child.
                at = len(siblings) - 1 if siblings[-1] is table else siblings.index(table)
                siblings.insert(at, node)
                if isinstance(node, Node):
                    node.parent = table.parent
                return
        top.children.append(node)

    def text(self, text: str) -> None:
        if not text:
            return
        blank = not text.strip(" \t\n\r\f")
        if self.body is None and (self.top().tag == "head" or self.top() is self.root):
            if blank:
                return
            self.into_body()
        if blank and self.top().tag in IN_TABLE:
            return
        self.append(text)

    def push(self, tag: str, attrs: dict[str, str]) -> Node:
        node = Node(tag, attrs, self.top())
        self.append(node)
        # Raw text opens at any depth: it is closed at once, and must not be read as markup.
        if tag not in VOID and (len(self.open) < DEPTH or tag in RAW or tag in TEXT_ONLY):
            self.open.append(node)
        return node

    def start(self, tag: str, attrs: dict[str, str], closed: bool) -> None:
        if tag in ("html", "body"):
            if tag == "body":
                self.into_body()
            target = self.root if tag == "html" else self.body
            for k, v in attrs.items():
                target.attrs.setdefault(k, v)
            return
        if tag == "head":
            if self.body is None and len(self.open) == 1:
                self.push("head", attrs)
            return
        if self.body is None:
            if tag in HEAD_ONLY:
                self.push(tag, attrs)
                return
            self.into_body()
        if tag in CLOSES_P and (k := self.find({"p"}, SCOPE)) > 0:
            self.pop_to(k)
        if tag in HEADINGS and self.top().tag in HEADINGS:
            self.open.pop()
        if tag in IMPLIED_ENDS:
            ends, stops = IMPLIED_ENDS[tag]
            if (k := self.find(ends, stops | SCOPE)) > 0:
                self.pop_to(k)
        elif tag == "a" and (k := self.find({"a"}, SCOPE)) > 0 and k == len(self.open) - 1:
            self.open.pop()
        elif tag in TABLE_PARTS:
            if not self.table_part(tag):
                return
        elif tag == "table" and self.top().tag in IN_TABLE:
            # A table straight inside a table ends it.
            self.pop_to(self.find({"table"}, frozenset()))
        self.push(tag, attrs)

    def table_part(self, tag: str) -> bool:
        """Makes the stack fit for a part of a table; False where there is no table."""
        table = self.find({"table"}, frozenset(["html", "body"]))
        if table < 0:
            return False
        own = [x.tag for x in self.open[table:]]
        section = next((table + k for k, t in enumerate(own) if t in SECTIONS), -1)
        row = next((table + k for k, t in enumerate(own) if t == "tr"), -1)
        if tag in CELLS:
            if row > 0:
                self.pop_to(row + 1)
            else:
                self.pop_to((section if section > 0 else table) + 1)
                if section < 0:
                    self.push("tbody", {})
                self.push("tr", {})
        elif tag == "tr":
            self.pop_to((section if section > 0 else table) + 1)
            if section < 0:
                self.push("tbody", {})
        elif tag == "col" and self.top().tag == "colgroup":
            return True
        else:
            self.pop_to(table + 1)
        return True

    def end(self, tag: str) -> None:
        if tag == "br":
            self.start("br", {}, False)
        elif tag in ("html", "body") or tag in VOID:
            return
        elif tag == "head":
            if (k := self.find({"head"}, frozenset())) > 0:
                self.pop_to(k)
        elif tag == "p":
            k = self.find({"p"}, SCOPE)
            if k > 0:
                self.pop_to(k)
            else:
                self.start("p", {}, False)
                self.end("p")
        elif tag in HEADINGS:
            if (k := self.find(HEADINGS, SCOPE)) > 0:
                self.pop_to(k)
        elif tag in INLINE_ENDS:
            # Only without a block in between; otherwise the block goes on.
            if (k := self.find({tag}, BLOCK | CELLS)) > 0:
                self.pop_to(k)
        elif tag in TABLE_PARTS or tag == "table":
            if (k := self.find({tag}, frozenset(["table"]) if tag != "table" else frozenset())) > 0:
                self.pop_to(k)
        elif tag == "li":
            if (k := self.find({"li"}, SCOPE | {"ul", "ol"})) > 0:
                self.pop_to(k)
        elif (k := self.find({tag}, frozenset("td th caption html body".split()))) > 0:
            self.pop_to(k)


def parse(html: str) -> tuple[Node, list[str]]:
    """The root of a page's tree, and its style sheets."""
    build, at, size = Builder(), 0, len(html)
    closing = html.rfind(">")
    while at < size:
        less = html.find("<", at)
        if less < 0 or less > closing:
            build.text(unescape(html[at:]))
            break
        if less > at:
            build.text(unescape(html[at:less]))
        mark = html[less + 1 : less + 2]
        if mark == "!" or mark == "?":
            if html.startswith("<!--", less):
                end = html.find("-->", less + 2)
                at = size if end < 0 else end + 3
            else:
                at = html.find(">", less) + 1
            continue
        if mark == "/":
            if m := END_TAG.match(html, less):
                build.end(m[1].lower())
                at = m.end()
            elif html.startswith("</>", less):
                at = less + 3
            elif (end := html.find(">", less)) > 0 and not html[less + 2 : less + 3].isspace():
                at = end + 1
            else:
                build.text("<")
                at = less + 1
            continue
        m = TAG.match(html, less) or LOOSE_TAG.match(html, less)
        if m is None:
            build.text("<")
            at = less + 1
            continue
        tag, inside, at = m[1].lower(), m[2], m.end()
        build.start(tag, attributes(inside) if inside and not inside.isspace() else {}, inside.endswith("/"))
        if (tag in RAW or tag in TEXT_ONLY) and build.top().tag == tag:
            end = re.compile(rf"</{tag}(?=[\s/>])[^>]*>", re.I).search(html, at)
            content = html[at : end.start() if end else size]
            if tag == "style":
                build.styles.append(content)
            build.top().children.append(unescape(content) if tag in TEXT_ONLY else content)
            build.open.pop()
            at = end.end() if end else size
        elif tag == "plaintext":
            build.text(html[at:])
            break
    return build.root, build.styles


def rules(sheet: str) -> list[tuple[str, str]]:
    """``(selectors, body)`` of the innermost rules of a style sheet; linear in its length."""
    kept, at = [], 0
    while (start := sheet.find("/*", at)) >= 0 and (end := sheet.find("*/", start + 2)) >= 0:
        kept.append(sheet[at:start])
        at = end + 2
    sheet, found = "".join([*kept, sheet[at:]]), []
    # Between two braces: what stands before an opening one that is followed by a closing one.
    parts = BRACE.split(sheet)
    for k in range(1, len(parts) - 2, 2):
        if parts[k] == "{" and parts[k + 2] == "}" and parts[k - 1]:
            found.append((parts[k - 1], parts[k + 1]))
    return found


def hiding_rules(styles: list[str]) -> list[tuple[str, str, str]]:
    """``(tag, mark, name)`` of simple selectors whose rule hides: mark is ``.``, ``#`` or empty."""
    found = []
    for sheet in styles:
        for selectors, body in rules(sheet):
            if DISPLAY_NONE.search(body) or (m := VISIBILITY.search(body)) and m[1].lower() != "visible":
                for selector in selectors.split(","):
                    if (s := SIMPLE_SELECTOR.match(selector.strip())) and s[0]:
                        found.append(((s[1] or "").lower(), s[2][:1], s[2][1:]))
    return found


class Flow:
    """Lines of a block: collapsed inline text, line ends, and one blank line between spaced blocks."""

    def __init__(self):
        self.lines: list[str] = []
        self.now: list[str] = []
        self.gap, self.ends_in_space = False, True

    def add(self, text: str) -> None:
        text = SPACE.sub(" ", text)
        if self.ends_in_space:
            text = text.lstrip(" ")
        if text:
            self.now.append(text)
            self.ends_in_space = text[-1] == " "

    def add_lines(self, text: str) -> None:
        """Text whose white space counts."""
        first, *rest = text.replace("\r\n", "\n").split("\n")
        self.now.append(first)
        for line in rest:
            self.line_end()
            self.now.append(line)
        self.ends_in_space = True

    def line_end(self) -> None:
        self.put("".join(self.now).rstrip(" "))
        self.now, self.ends_in_space = [], True

    def put(self, line: str) -> None:
        if self.gap and self.lines:
            self.lines.append("")
        self.gap = False
        self.lines.append(line)

    def block(self, spaced: bool) -> None:
        """A block begins or ends here."""
        if self.now:
            text = "".join(self.now).rstrip(" ")
            self.now, self.ends_in_space = [], True
            if text:
                self.put(text)
        self.gap = self.gap or spaced

    def insert(self, lines: list[str], first: str = "", rest: str = "") -> None:
        for k, line in enumerate(lines):
            self.put(((first if k == 0 else rest) + line).rstrip(" ") if line or k == 0 else "")

    def done(self) -> list[str]:
        self.block(False)
        while self.lines and not self.lines[-1]:
            self.lines.pop()
        return self.lines


class Renderer:
    def __init__(self, styles: list[str]):
        self.rules = hiding_rules(styles)

    def hidden(self, node: Node) -> bool:
        tag, attrs = node.tag, node.attrs
        if tag in NEVER_SHOWN or tag == "dialog" and "open" not in attrs:
            return True
        if not attrs and not self.rules:
            return False
        if "hidden" in attrs and attrs["hidden"].lower() != "until-found" or tag == "input" and attrs.get("type", "").lower() == "hidden":
            return True
        if DISPLAY_NONE.search(attrs.get("style", "")):
            return True
        for own, mark, name in self.rules:
            if own and own != tag:
                continue
            if not mark or mark == "#" and attrs.get("id") == name or mark == "." and name in attrs.get("class", "").split():
                return True
        return False

    def children(self, node: Node, flow: Flow, seen: bool, pre: bool) -> None:
        shown = node.children
        if node.tag == "details" and "open" not in node.attrs:
            shown = [x for x in shown if isinstance(x, Node) and x.tag == "summary"][:1]
        for child in shown:
            if isinstance(child, Node):
                self.node(child, flow, seen, pre)
            elif seen:
                (flow.add_lines if pre else flow.add)(child)

    def lines(self, node: Node, seen: bool, pre: bool) -> list[str]:
        flow = Flow()
        self.children(node, flow, seen, pre)
        return flow.done()

    def node(self, node: Node, flow: Flow, seen: bool, pre: bool) -> None:
        if self.hidden(node):
            return
        tag, style = node.tag, node.attrs.get("style", "")
        if style:
            if m := VISIBILITY.search(style):
                seen = m[1].lower() == "visible"
            pre = pre or bool(PRE_SPACE.search(style))
        if tag == "br":
            flow.line_end()
        elif tag == "wbr" or tag == "img" or tag == "embed":
            return
        elif tag == "input":
            if seen and node.attrs.get("value") and node.attrs.get("type", "text").lower() not in ("checkbox", "radio", "password", "file", "image", "range", "color"):
                flow.add(f" {node.attrs['value']} ")
        elif tag == "select":
            options = [x for x in self.descendants(node, "option")]
            chosen = [x for x in options if "selected" in x.attrs] or options[:1]
            for option in chosen if seen else []:
                flow.add(" " + " ".join(self.lines(option, seen, False)) + " ")
        elif tag == "textarea":
            if seen:
                flow.block(False)
                flow.insert([x for x in self.lines(node, seen, True)])
                flow.block(False)
        elif tag == "q":
            if seen:
                flow.add("“")
            self.children(node, flow, seen, pre)
            if seen:
                flow.add("”")
        elif tag == "table":
            flow.block(True)
            self.table(node, flow, seen, pre)
            flow.block(True)
        elif tag in ("ul", "ol", "menu", "dir"):
            nested = node.parent is not None and node.parent.tag == "li"
            flow.block(not nested)
            self.list(node, flow, seen, pre)
            flow.block(not nested)
        elif tag in ("blockquote", "dd"):
            flow.block(tag in SPACED)
            flow.insert(self.lines(node, seen, pre), "    ", "    ")
            flow.block(tag in SPACED)
        elif tag == "hr":
            flow.block(True)
        elif tag in BLOCK or tag in TABLE_PARTS:
            flow.block(tag in SPACED)
            self.children(node, flow, seen, pre or tag in ("pre", "listing", "xmp", "plaintext"))
            flow.block(tag in SPACED)
        else:
            self.children(node, flow, seen, pre)

    def descendants(self, node: Node, tag: str):
        for child in node.children:
            if isinstance(child, Node):
                if child.tag == tag:
                    yield child
                yield from self.descendants(child, tag)

    def list(self, node: Node, flow: Flow, seen: bool, pre: bool) -> None:
        start = node.attrs.get("start", "").strip()
        number = int(start) if re.fullmatch(r"-?[0-9]{1,9}", start) else 1
        for child in node.children:
            if isinstance(child, str):
                if seen and child.strip():
                    flow.add(child)
                continue
            if child.tag != "li":
                self.node(child, flow, seen, pre)
                continue
            if self.hidden(child):
                continue
            value = child.attrs.get("value", "").strip()
            if node.tag == "ol" and re.fullmatch(r"-?[0-9]{1,9}", value):
                number = int(value)
            mark = f"{number}. " if node.tag == "ol" else "• "
            number += 1
            own = Flow()
            self.node_children(child, own, seen, pre)
            flow.block(False)
            lines = own.done()
            if lines:
                flow.insert(lines, mark, " " * len(mark))

    def node_children(self, node: Node, flow: Flow, seen: bool, pre: bool) -> None:
        if m := VISIBILITY.search(node.attrs.get("style", "")):
            seen = m[1].lower() == "visible"
        self.children(node, flow, seen, pre)

    def table(self, node: Node, flow: Flow, seen: bool, pre: bool) -> None:
        rows, late = [], []

        def take(part: Node) -> None:
            for x in part.children:
                if isinstance(x, str) or self.hidden(x):
                    continue
                if x.tag == "tr":
                    (late if part.tag == "tfoot" else rows).append(x)
                elif x.tag in SECTIONS:
                    take(x)
                else:
                    self.node(x, flow, seen, pre)

        take(node)
        flow.block(False)
        grid: list[dict[int, list[str]]] = []
        taken: dict[int, int] = {}  # column to the number of further rows that a cell above takes
        spans: dict[tuple[int, int], int] = {}
        rights: set[tuple[int, int]] = set()
        for row in rows + late:
            line: dict[int, list[str]] = {}
            at, below = 0, {c: n - 1 for c, n in taken.items() if n > 1}
            for cell in row.children:
                if isinstance(cell, str) or self.hidden(cell):
                    continue
                while taken.get(at, 0) > 0:
                    at += 1
                wide, high = (min(max(int(v), 1), 1000) if (v := cell.attrs.get(k, "").strip()).isdecimal() else 1 for k in ("colspan", "rowspan"))
                own = Flow()
                self.node_children(cell, own, seen, pre)
                line[at] = own.done()
                if wide > 1:
                    spans[len(grid), at] = wide
                if cell.attrs.get("align", "").lower() == "right":
                    rights.add((len(grid), at))
                if high > 1:
                    for c in range(at, at + wide):
                        below[c] = high - 1
                at += wide
            taken = below
            grid.append(line)
        widths: dict[int, int] = {}
        for r, line in enumerate(grid):
            for c, lines in line.items():
                if (r, c) not in spans:
                    widths[c] = max(widths.get(c, 0), max((len(x) for x in lines if len(x) <= ALIGN), default=0))
        starts, at = {}, 0
        for c in range(max(widths, default=-1) + 1):
            starts[c] = at
            at += widths.get(c, 0) + 2 * (widths.get(c, 0) > 0)
        for r, line in enumerate(grid):
            for k in range(max((len(x) for x in line.values()), default=0)):
                text = ""
                for c in sorted(line):
                    if k < len(line[c]) and line[c][k]:
                        part = line[c][k].rjust(widths.get(c, 0)) if (r, c) in rights else line[c][k]
                        text = text.ljust(starts.get(c, at)) if len(text) < starts.get(c, at) else text + "  " * bool(text)
                        text += part
                flow.put(text.rstrip(" "))


def render(html: str | None) -> str:
    """All visible text of a page, laid out in lines."""
    if not html:
        return ""
    root, styles = parse(html)
    return "\n".join(Renderer(styles).lines(root, True, False)).replace("\xa0", " ").strip("\n")


def title(html: str | None) -> str:
    """The collapsed text of the first title element."""
    if not html:
        return ""
    first = TITLE.search(html)
    start = html.find(">", first.end()) + 1 if first else 0
    end = TITLE_END.search(html, start) if start else None
    return SPACE.sub(" ", unescape(html[start : end.start()])).strip() if end else ""


def extract(pages: DataFrame, id_col: str = "page_id", html_col: str = "html") -> DataFrame:
    """``(page_id, title, text)`` of every page."""

    def run(batches):
        for batch in batches:
            pages_ = batch.column(1).to_pylist()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([title(x) for x in pages_], pa.string()), pa.array([render(x) for x in pages_], pa.string())], names=["page_id", "title", "text"])

    rows = pages.select(F.col(id_col).alias("page_id"), F.col(html_col).alias("html"))
    return rows.mapInArrow(trimmed(run), f"page_id {rows.schema['page_id'].dataType.simpleString()}, title string, text string")
