"""Layout-aware text of HTML pages.

A tree builder supplies the tags that authors leave out, visibility rules take
away what a reader would not see, and the renderer keeps block spacing, lists
and tables whose cells stand in aligned columns. Seen are also what form fields
hold, the chosen options of a select, text within svg and math, and an image's
alternative text; of closed details only the summary. Not seen are elements that
browsers never show, the hidden attribute, closed dialogs, and what a style
attribute hides; style sheets and scripts are not run. No recursion and no scan
of the open elements: work is in proportion to the page however deep it nests,
and so is the text, since padding, indents and aligned nesting are bounded.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections import defaultdict
from collections.abc import Iterator
from html import unescape

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Element names by their role in HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
UNSEEN = frozenset("head script style template noscript title iframe noembed noframes object video audio canvas datalist map rp defs desc metadata symbol clippath annotation annotation-xml".split())
HEAD_ONLY = frozenset("base link meta title style script".split())
BLOCK = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre search section summary table tbody td tfoot th thead tr ul caption".split())
SPACED = frozenset("p h1 h2 h3 h4 h5 h6 blockquote pre ul ol dl table figure fieldset menu dir hr".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre search section table ul".split())
#: A start tag to what it ends if open, and where the search for it stops.
ENDS = {
    "li": ({"li"}, {"ul", "ol", "menu", "dir"}),
    "dt": ({"dt", "dd"}, {"dl"}),
    "dd": ({"dt", "dd"}, {"dl"}),
    "tr": ({"tr", "td", "th", "caption", "colgroup"}, {"table", "thead", "tbody", "tfoot"}),
    "td": ({"td", "th"}, {"tr", "table"}),
    "th": ({"td", "th"}, {"tr", "table"}),
    "thead": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"}, {"table"}),
    "tbody": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"}, {"table"}),
    "tfoot": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"}, {"table"}),
    "option": ({"option"}, {"select", "datalist"}),
    "optgroup": ({"option", "optgroup"}, {"select"}),
}
#: What a cell or row must stand in, and the tag that is supplied if it doesn't.
NEEDS = {"td": ("tr", {"tr"}), "th": ("tr", {"tr"}), "tr": ("tbody", {"thead", "tbody", "tfoot"})}
BARRIERS = ("td", "th", "caption", "table")
#: What keeps a start tag from ending an outer p.
P_SCOPE = (*BARRIERS, "button", "object")
#: The types of input whose value is on show.
SHOWN_INPUTS = frozenset(["", *"text search email url tel number date time month week datetime-local submit button reset".split()])
#: A cell that is wider than this does not widen its column, nothing is indented further, and tables nested deeper than the last are set as blocks.
WIDEST, MOST_INDENT, DEEPEST = 120, 160, 16

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([A-Za-z][^\s/>]*)((?:[^>\"']++|\"[^\"]*+(?:\"|\Z)|'[^']*+(?:'|\Z))*+)(?:>|\Z)", re.S)
_ATTRIBUTE = re.compile(r"([^\s=/>\"']+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?")
_SPACE = re.compile(r"[ \t\n\r\f\xa0]+")
_HIDES = re.compile(r"display\s*:\s*none|content-visibility\s*:\s*hidden", re.I)
_VISIBILITY = re.compile(r"visibility\s*:\s*(hidden|collapse|visible)", re.I)


class Node:
    __slots__ = ("tag", "attributes", "children")

    def __init__(self, tag: str, attributes: dict[str, str] | None = None):
        self.tag, self.attributes, self.children = tag, attributes or {}, []


def build_tree(html: str) -> Node:
    """The element tree, with html, head, body, tbody and tr supplied and end tags implied."""
    root = Node("html")
    body = Node("body")
    open_nodes = [root, body]
    #: The places of open elements by tag, innermost last.
    where: dict[str, list[int]] = defaultdict(list)
    root.children.append(body)
    at = 0

    def innermost(tags) -> int:
        return max((where[t][-1] for t in tags if where[t]), default=-1)

    def close(place: int) -> None:
        for node in open_nodes[place:]:
            where[node.tag].pop()
        del open_nodes[place:]

    def pop_to(tags: set[str], stops: set[str]) -> None:
        # an outer one may end too: a cell within a row, a row within a section
        while (place := innermost(tags)) > max(innermost(stops), innermost(("table",))):
            close(place)

    def push(tag: str, attributes: dict[str, str]) -> None:
        node = Node(tag, attributes)
        open_nodes[-1].children.append(node)
        if tag not in VOID:
            where[tag].append(len(open_nodes))
            open_nodes.append(node)

    while at < len(html):
        found = _TOKEN.search(html, at)
        if found is None:
            open_nodes[-1].children.append(unescape(html[at:]))
            break
        if found.start() > at:
            open_nodes[-1].children.append(unescape(html[at : found.start()]))
        at = found.end()
        if not found[2]:
            continue
        tag = found[2].lower()
        if found[1]:
            if tag in ("html", "body", "br"):
                if tag == "br":
                    push("br", {})
                continue
            if where[tag] and (where[tag][-1] >= innermost(BARRIERS) or tag in ("table", "tr", "tbody", "thead", "tfoot")):
                close(where[tag][-1])
            continue
        attributes = {k.lower(): unescape(a or b or c) for k, a, b, c in reversed(_ATTRIBUTE.findall(found[3]))} if found[3].strip() else {}
        if tag in ("html", "body"):
            (root if tag == "html" else body).attributes.update(attributes)
            continue
        if tag == "head":
            if len(open_nodes) == 2 and not body.children:
                push("head", attributes)
            continue
        if open_nodes[-1].tag == "head" and tag not in HEAD_ONLY and tag not in ("noscript", "template"):
            close(len(open_nodes) - 1)
        if tag in CLOSES_P:
            if where["p"] and where["p"][-1] > innermost(P_SCOPE):
                close(where["p"][-1])
        if tag in ENDS:
            pop_to(*ENDS[tag])
        if tag in NEEDS and where["table"]:
            wanted = [tag]
            while wanted[-1] in NEEDS and open_nodes[-1].tag not in NEEDS[wanted[-1]][1]:
                wanted.append(NEEDS[wanted[-1]][0])
            for supplied in reversed(wanted[1:]):
                push(supplied, {})
        push(tag, attributes)
        if tag in RAW:
            end = re.compile(rf"</{tag}(?=[\s/>]|\Z)", re.I).search(html, at)
            stop = end.start() if end else len(html)
            raw = html[at:stop]
            open_nodes[-1].children.append(unescape(raw).removeprefix("\n") if tag == "textarea" else raw)
            at = stop
    return root


class Frame:
    """An indented part: what its lines begin with, what the next line begins with instead, and the blank lines asked for before it."""

    __slots__ = ("indent", "first", "blank")

    def __init__(self, indent: str = "", first: str | None = None):
        self.indent, self.first, self.blank = indent, first, 0


class Lines:
    """Text lines under construction: spaces collapse, blocks start on new lines with at most the asked blank lines between.

    Indented parts are frames on a stack; a frame has begun when a line is in it.
    """

    def __init__(self) -> None:
        self.lines: list[str] = []
        self.now: list[str] = []
        self.space = False
        self.frames = [Frame()]
        self.begun = 0

    def _blanks(self) -> None:
        # asked for by the innermost part that has lines; what parts ask for before their first line is nothing
        if self.begun:
            part = self.frames[self.begun - 1]
            self.lines += [""] * part.blank
            part.blank = 0
        for part in self.frames[self.begun :]:
            part.blank = 0
        self.begun = len(self.frames)

    def end_line(self) -> None:
        if self.now:
            self._blanks()
            top = self.frames[-1]
            begin = top.indent if top.first is None else top.first
            for part in reversed(self.frames):
                if part.first is None:
                    break
                part.first = None
            self.lines.append((begin + "".join(self.now)).rstrip(" "))
            self.now = []
        self.space = False

    def block(self, blank: int) -> None:
        self.end_line()
        self.frames[-1].blank = max(self.frames[-1].blank, blank)

    def enter(self, mark: str) -> None:
        """Begin a part whose first line has a mark before it, and whose others are indented as far."""
        self.end_line()
        top = self.frames[-1]
        wide = len(top.indent) + len(mark) > MOST_INDENT
        begin = top.indent if top.first is None else top.first
        first = begin + mark if mark.strip() and len(begin) <= MOST_INDENT else (begin if wide else begin + " " * len(mark))
        self.frames.append(Frame(top.indent if wide else top.indent + " " * len(mark), first))

    def leave(self) -> None:
        self.end_line()
        self.frames.pop()
        self.begun = min(self.begun, len(self.frames))

    def text(self, s: str, keep: bool) -> None:
        if keep:
            first, *rest = s.split("\n")
            self.now.append(first)
            for line in rest:
                self.break_line()
                self.now.append(line)
            return
        words = _SPACE.split(s)
        if len(words) == 1 and not words[0]:
            return
        leading, trailing = words[0] == "", words[-1] == ""
        joined = " ".join(w for w in words if w)
        if (leading or self.space) and self.now and joined:
            self.now.append(" ")
        if joined:
            self.now.append(joined)
            self.space = trailing
        else:
            self.space = self.space or bool(self.now)

    def break_line(self) -> None:
        if self.now:
            self.end_line()
        elif self.begun == len(self.frames):
            self._blanks()
            self.lines.append("")

    def add(self, lines: list[str]) -> None:
        for line in lines:
            self.end_line()
            if line:
                self.now.append(line)
            else:
                self.break_line()
        self.end_line()

    def done(self) -> list[str]:
        self.end_line()
        return self.lines


def hidden(node: Node) -> bool:
    a = node.attributes
    return node.tag in UNSEEN or "hidden" in a or (node.tag == "dialog" and "open" not in a) or bool(_HIDES.search(a.get("style", "")))


def options(node: Node) -> list[Node]:
    """The options of a select that are on show: all of a list box, else the last selected one or the first."""
    found, stack = [], [node]
    while stack:
        for child in stack.pop().children:
            if isinstance(child, Node) and not hidden(child):
                (found if child.tag == "option" else stack).append(child)
    size = node.attributes.get("size", "")
    if "multiple" in node.attributes or re.fullmatch(r"\d{1,6}", size) and int(size) > 1:
        return found
    return [o for o in found if "selected" in o.attributes][-1:] or found[:1]


def field_text(node: Node) -> str:
    """What an input shows: its value, its placeholder where that is empty, or an image's alternative text."""
    a = node.attributes
    kind = a.get("type", "").lower()
    if kind == "image":
        return a.get("alt", "")
    return a.get("value", "") or (a.get("placeholder", "") if kind not in ("submit", "button", "reset") else "") if kind in SHOWN_INPUTS else ""


def aligned(rows: list[list[tuple[list[str], int]]]) -> list[str]:
    """Table rows as lines, two spaces between columns.

    A column is as wide as its widest cell that spans no other and is no wider
    than WIDEST; what follows a wider cell moves on. Columns in which no cell
    begins take no room.
    """
    widths: dict[int, int] = {}
    for row in rows:
        column = 0
        for lines, span in row:
            fits = [len(x) for x in lines if len(x) <= WIDEST] if span == 1 else []
            widths[column] = max(widths.get(column, 0), *fits, 0) if fits else widths.get(column, 0)
            column += span
    begins = sorted(widths)
    room = [0]
    for column in begins:
        room.append(room[-1] + widths[column] + 2)
    out = []
    for row in rows:
        places, column = [], 0
        for lines, span in row:
            width = room[bisect_left(begins, column + span)] - room[bisect_left(begins, column)] - 2
            places.append((lines, min(width, WIDEST)))
            column += span
        for k in range(max((len(lines) for lines, _ in row), default=0)):
            out.append("  ".join((lines[k] if k < len(lines) else "").ljust(width) for lines, width in places).rstrip())
    return out


def render(root: Node) -> str:
    """All visible text of the tree, laid out."""
    # a table that is set as blocks has None for its rows
    outs, tables, counters = [Lines()], [], []
    keep = 0
    stack: list[tuple] = [(root, False, True)]
    while stack:
        node, leaving, seen = stack.pop()
        if isinstance(node, str):
            if seen:
                outs[-1].text(node, keep > 0)
            continue
        tag = node.tag
        in_cells = bool(tables) and tables[-1] is not None
        part = tag in BLOCK and not (in_cells and tag in ("td", "th", "tr", "tbody", "thead", "tfoot"))
        listed = tag in ("ul", "ol", "menu", "dir")
        if not leaving:
            if hidden(node):
                continue
            if said := _VISIBILITY.search(node.attributes.get("style", "")):
                seen = said[1].lower() == "visible"
            if tag == "br":
                outs[-1].break_line()
                continue
            if tag == "hr":
                outs[-1].block(1)
                continue
            if tag in ("img", "input"):
                shown = node.attributes.get("alt", "") if tag == "img" else field_text(node)
                if seen and shown:
                    outs[-1].text(shown, False)
                continue
            if part:
                outs[-1].block(0 if listed and counters or tag not in SPACED else 1)
            if listed:
                start = node.attributes.get("start", "1")
                counters.append(int(start) if tag == "ol" and re.fullmatch(r"-?\d{1,9}", start) else (1 if tag == "ol" else None))
            elif tag == "li":
                mark = "- "
                if counters and counters[-1] is not None:
                    mark = f"{counters[-1]}. "
                    counters[-1] += 1
                outs[-1].enter(mark)
            elif tag in ("dd", "blockquote"):
                outs[-1].enter("    ")
            elif tag in ("td", "th") and in_cells:
                outs.append(Lines())
            elif tag == "table":
                tables.append([] if len(tables) < DEEPEST else None)
            elif tag == "tr" and in_cells:
                tables[-1].append([])
            keep += tag in ("pre", "textarea")
            stack.append((node, True, seen))
            children = node.children
            if tag == "select":
                children = options(node)
            elif tag == "details" and "open" not in node.attributes:
                children = [c for c in children if isinstance(c, Node) and c.tag == "summary"][:1]
            elif tag == "option" and node.attributes.get("label"):
                children = [node.attributes["label"]]
            stack.extend((child, False, seen) for child in reversed(children))
            continue
        keep -= tag in ("pre", "textarea")
        if listed:
            counters.pop()
        elif tag in ("li", "dd", "blockquote"):
            outs[-1].leave()
        elif tag in ("td", "th") and in_cells:
            lines = outs.pop().done()
            span = node.attributes.get("colspan", "1")
            span = max(1, min(1000, int(span))) if re.fullmatch(r"\d{1,6}", span) else 1
            if not tables[-1]:
                tables[-1].append([])
            tables[-1][-1].append((lines, span))
        elif tag == "table":
            outs[-1].add(aligned(tables.pop() or []))
        if part:
            outs[-1].block(0 if listed and counters or tag not in SPACED else 1)
    return "\n".join(outs[0].done())


def page_text(html: str | None) -> str:
    return render(build_tree(html)) if html else ""


def extract_text(pages: DataFrame) -> DataFrame:
    """page_id, text, n_chars for each page row.

    One narrow pass; a worker holds one batch and one tree. A null or empty page
    has empty text; a null page_id stays null; repeated rows are rendered each
    for itself; other columns are not read.
    """

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [page_text(x.as_py()) for x in batch.column(1)]
            yield pa.RecordBatch.from_pydict({"page_id": batch.column(0), "text": pa.array(texts, pa.string()), "n_chars": pa.array(map(len, texts), pa.int64())})

    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("html").cast("string").alias("html")).mapInArrow(extract, "page_id long, text string, n_chars long")
