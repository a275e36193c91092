"""All visible text of web pages, laid out as a reader sees it.

A tree builder with implied tags makes a well-formed tree of any markup; visibility rules drop
what is not shown; a renderer keeps blocks apart, numbers and indents lists, and pads table
cells so that columns line up. Trees of any depth are walked without recursion.

Visible is what a browser without scripts shows: also text of noscript, svg and math, of open
dialogs, of buttons and fields, the chosen options of a select, and what only aria-hidden marks.
Style sheets count as far as simple selectors (element, class, id, or these together) set display
or visibility. Folded details are text that a reader can open, and stay.
"""

from __future__ import annotations

import html
import re
import unicodedata
from collections.abc import Iterator

from pyspark.sql import DataFrame

#: Element names as the HTML standard groups them. Fixed values.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
UNSEEN = frozenset("head script style template title meta link base iframe object audio video canvas datalist noembed noframes area map param source track defs symbol metadata desc".split())
HEAD = frozenset("head base basefont bgsound link meta title noscript noframes style script template".split())
UNTYPED = frozenset("hidden checkbox radio password file image color range date time month week datetime-local".split())
BLOCK = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre search section summary table tbody td tfoot th thead tr ul caption".split())
SPACED = frozenset("p h1 h2 h3 h4 h5 h6 blockquote pre ul ol dl table figure hr fieldset menu dir".split())
#: An opening tag ends these open elements, up to the nearest of the scopes.
ENDS = {
    "li": ({"li"}, {"ul", "ol", "menu", "dir"}),
    "dt": ({"dt", "dd"}, {"dl"}),
    "dd": ({"dt", "dd"}, {"dl"}),
    "tr": ({"tr", "td", "th", "caption"}, {"table", "tbody", "thead", "tfoot"}),
    "td": ({"td", "th"}, {"tr", "table"}),
    "th": ({"td", "th"}, {"tr", "table"}),
    "tbody": ({"tbody", "thead", "tfoot", "tr", "td", "th", "caption"}, {"table"}),
    "thead": ({"tbody", "thead", "tfoot", "tr", "td", "th", "caption"}, {"table"}),
    "tfoot": ({"tbody", "thead", "tfoot", "tr", "td", "th", "caption"}, {"table"}),
    "option": ({"option"}, {"select", "datalist", "optgroup"}),
    "optgroup": ({"option", "optgroup"}, {"select"}),
    "body": ({"head"}, {"html"}),
}
TOKEN = re.compile(r"<!--(?:>|->|.*?(?:--!?>|\Z))|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"'=]+|=\s*(?:\"[^\"]*\"|'[^']*'|[^\s>\"'][^\s>]*)?|[\"'])*)(?:>|\Z)", re.S)
ATTRIBUTE = re.compile(r"([^\s=>\"'/]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?")
DECLARED = re.compile(r"(display|visibility)\s*:\s*([a-z-]+)", re.I)
RULE = re.compile(r"([^{}]+)\{([^{}]*)\}")
SIMPLE = re.compile(r"([a-z][a-z0-9-]*|\*)?((?:[.#][a-z_][\w-]*)*)", re.I)
BLANK = re.compile(r"[ \t\n\r\f]+")
#: A line of a cell over so many characters sticks out of its column, the other rows stay aligned: padding every row to it would be rows x characters.
CELLS = 4_000


class Node:
    __slots__ = ("children", "name", "attrs", "_own")

    def __init__(self, name: str, attrs: str = ""):
        self.name, self.attrs, self.children, self._own = name, attrs, [], None

    def own(self) -> dict[str, str]:
        """Attributes by name in lower case; of equal names the first holds."""
        if self._own is None:
            self._own = {}
            if self.attrs.strip(" /"):
                for m in ATTRIBUTE.finditer(self.attrs):
                    self._own.setdefault(m[1].lower(), html.unescape(m[2] or m[3] or m[4] or ""))
        return self._own


class Stack(list):
    """Open elements, with the number of each name."""

    def __init__(self, root: Node):
        super().__init__([root])
        self.open: dict[str, int] = {root.name: 1}

    def push(self, node: Node) -> None:
        self.append(node)
        self.open[node.name] = self.open.get(node.name, 0) + 1

    def cut(self, at: int) -> None:
        for n in self[at:]:
            self.open[n.name] -= 1
        del self[at:]

    def holds(self, names) -> bool:
        return any(self.open.get(n) for n in names)


def tree(source: str) -> Node:
    """A tree of nodes and texts; end tags without a start are dropped, open elements end with the input."""
    root = Node("html")
    stack, at = Stack(root), 0

    def leave_head() -> None:
        """What the head cannot hold ends it, unless it stands in a part that is never shown."""
        if stack.open.get("head") and not stack.holds(("template", "noscript")):
            stack.cut(next(i for i, n in enumerate(stack) if n.name == "head"))

    def text(s: str) -> None:
        if s:
            if not s.isspace():
                leave_head()
            stack[-1].children.append(html.unescape(s) if "&" in s else s)

    source = source.replace("\x00", "")
    while True:
        m = TOKEN.search(source, at)
        if not m:
            text(source[at:])
            return root
        text(source[at : m.start()])
        at = m.end()
        if not m[2]:
            continue
        name = m[2].lower()
        if m[1]:
            close(stack, name)
            continue
        if name in ("html", "body") and stack.open.get(name):
            continue
        if name not in HEAD:
            leave_head()
        if name in ENDS and stack.holds(ENDS[name][0]):
            names, scopes = ENDS[name]
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].name in scopes:
                    break
                if stack[i].name in names:
                    stack.cut(i)
        if name in BLOCK and stack.open.get("p"):
            for i in range(len(stack) - 1, 0, -1):  # a paragraph cannot hold a block
                if stack[i].name == "p":
                    stack.cut(i)
                    break
                if stack[i].name in BLOCK:
                    break
        if name in ("td", "th") and stack[-1].name in ("table", "tbody", "thead", "tfoot"):
            row = Node("tr")
            stack[-1].children.append(row)
            stack.push(row)
        node = Node(name, m[3])
        stack[-1].children.append(node)
        if name in VOID or (m[3].endswith("/") and (name in ("svg", "math") or stack.holds(("svg", "math")))):
            continue
        if name in RAW and not (name == "title" and stack.open.get("svg")):
            end = re.compile(f"</{name}(?=[\\s/>])[^>]*>", re.I).search(source, at)
            body = source[at : end.start() if end else len(source)]
            node.children.append(html.unescape(body) if name in ("textarea", "title") else body)
            at = end.end() if end else len(source)
            continue
        stack.push(node)


def close(stack: Stack, name: str) -> None:
    if stack.open.get(name):
        barrier = {"td", "th", "table", "caption"} if name not in ("tr", "tbody", "thead", "tfoot", "table", "body", "html", "td", "th", "caption") else {"table"} if name != "table" else set()
        for i in range(len(stack) - 1, 0, -1):
            if stack[i].name == name:
                stack.cut(i)
                return
            if stack[i].name in barrier:
                return
    if name == "p":
        stack[-1].children.append(Node("p"))
    elif name == "br":
        stack[-1].children.append(Node("br"))


class Sheet:
    """display and visibility that style sheets give to simple selectors: later rules win among equals, ids over classes over elements."""

    def __init__(self, root: Node):
        self.rules: dict[str, list[tuple[tuple[int, int, int, int], str, frozenset, dict[str, str]]]] = {}
        todo = [root]
        while todo:
            for c in todo.pop().children:
                if not isinstance(c, str):
                    if c.name == "style":
                        self._read("".join(x for x in c.children if isinstance(x, str)))
                    else:
                        todo.append(c)

    def _read(self, text: str) -> None:
        text = re.sub(r"/\*.*?\*/", " ", text, flags=re.S)
        text = re.sub(r"@(?:media|supports)[^{}]*\{(?:[^{}]*\{[^{}]*\})*[^{}]*\}", " ", text)  # held for other devices, or not told apart
        for m in RULE.finditer(text):
            found = {k.lower(): v.lower() for k, v in DECLARED.findall(m[2])}
            if not found:
                continue
            for part in m[1].split(","):
                s = SIMPLE.fullmatch(part.strip())
                if not s or not part.strip():
                    continue
                marks = frozenset(re.findall(r"[.#][^.#]+", s[2]))
                weight = (sum(x[0] == "#" for x in marks), sum(x[0] == "." for x in marks), bool(s[1] and s[1] != "*"), sum(map(len, self.rules.values())))
                key = next(iter(sorted(marks)), (s[1] or "*").lower())
                self.rules.setdefault(key, []).append((weight, (s[1] or "*").lower(), marks, found))

    def style(self, node: Node) -> dict[str, str]:
        own, out = node.own(), {}
        if self.rules:
            marks = {f".{c}" for c in own.get("class", "").split()} | ({f"#{own['id']}"} if own.get("id") else set())
            hits = [r for k in [*marks, node.name, "*"] for r in self.rules.get(k, ()) if r[1] in ("*", node.name) and r[2] <= marks]
            for _, _, _, found in sorted(hits, key=lambda r: r[0]):
                out |= found
        if "style" in own:
            out |= {k.lower(): v.lower() for k, v in DECLARED.findall(own["style"])}
        if "hidden" in own and "display" not in out:
            out["display"] = "none"
        return out


class Look:
    """What is shown of one page."""

    def __init__(self, root: Node):
        self.sheet = Sheet(root)

    def of(self, node: Node, seen: bool) -> tuple[bool, bool]:
        """Whether the node takes part at all, and whether its own text is seen."""
        if node.name in UNSEEN:
            return False, False
        if not node.attrs and not self.sheet.rules:
            return node.name != "dialog", seen
        style = self.sheet.style(node)
        if style.get("display") == "none" or (node.name == "dialog" and "open" not in node.own() and "display" not in style):
            return False, False
        v = style.get("visibility")
        return True, seen if v is None or v == "inherit" else v == "visible"


def width(s: str) -> int:
    return len(s) if s.isascii() else sum(0 if unicodedata.combining(c) else 2 if unicodedata.east_asian_width(c) in "WF" else 1 for c in s)


class Page:
    """Lines in the making: gap counts the line ends owed before the next text."""

    def __init__(self) -> None:
        self.lines: list[str] = []
        self.line: list[str] = []
        self.gap, self.space = 0, False
        self.indent, self.mark = "", ""

    def put(self, s: str) -> None:
        if self.gap and self.lines:
            self.lines.extend([""] * (self.gap - 1))
        self.gap = 0
        if not self.line:
            self.line.append(self.indent[: len(self.indent) - len(self.mark)] + self.mark)
            self.mark, self.space = "", False
        if self.space:
            self.line.append(" ")
        self.space = False
        self.line.append(s)

    def text(self, s: str) -> None:
        words = BLANK.sub(" ", s)
        core = words.strip(" ")
        if words[:1] == " " and self.line:
            self.space = True
        if core:
            self.put(core)
            self.space = words[-1] == " "

    def end(self, lines: int = 1) -> None:
        if self.line:
            self.lines.append("".join(self.line).rstrip())
            self.line, self.gap = [], 0
        self.space = False
        if self.lines:
            self.gap = max(self.gap, lines)

    def whole(self) -> str:
        self.end()
        return "\n".join(self.lines)


def number(n: int, kind: str) -> str:
    """A list number in digits, letters or Roman numerals."""
    if kind in ("a", "A") and n > 0:
        out = ""
        while n:
            n, r = divmod(n - 1, 26)
            out = chr(97 + r) + out
        return out if kind == "a" else out.upper()
    if kind in ("i", "I") and 0 < n < 4000:
        out = ""
        for v, t in zip((1000, 900, 500, 400, 100, 90, 50, 40, 10, 9, 5, 4, 1), "m cm d cd c xc l xl x ix v iv i".split(), strict=True):
            out, n = out + t * (n // v), n % v
        return out if kind == "i" else out.upper()
    return str(n)


def whole_number(text: str | None, default: int, least: int | None = None, most: int | None = None) -> int:
    m = re.match(r"\s*([+-]?\d{1,9})", text or "")
    n = int(m[1]) if m else default
    return min(max(n, n if least is None else least), n if most is None else most)


def items_of(node: Node) -> int:
    return sum(not isinstance(c, str) and c.name == "li" for c in node.children)


def chosen(node: Node) -> list[Node]:
    """The options that a closed select shows, or all of an open list."""
    options, todo = [], list(reversed(node.children))
    while todo:
        c = todo.pop()
        if not isinstance(c, str):
            if c.name == "option":
                options.append(c)
            else:
                todo.extend(reversed(c.children))
    own = node.own()
    if "multiple" in own or whole_number(own.get("size"), 1) > 1:
        return options
    return [o for o in options if "selected" in o.own()][-1:] or options[:1]


def render(node: Node, page: Page, look: Look, seen: bool = True, keep: bool = False):
    """Puts a node's children on the page. A generator of the walks below it, which run() takes one after the other."""
    own = node.own() if node.name == "ol" else {}
    step = -1 if "reversed" in own else 1
    count = whole_number(own.get("start"), items_of(node) if step < 0 else 1)
    for child in node.children:
        if isinstance(child, str):
            if not seen:
                continue
            if keep:
                for i, row in enumerate(child.split("\n")):
                    if i:
                        page.line = page.line or [page.indent]
                        page.end()
                    if row.strip():
                        page.put(row)
            else:
                page.text(child)
            continue
        name = child.name
        there, shows = look.of(child, seen)
        if not there:
            continue
        if name == "br":
            page.line = page.line or [""]
            page.end()
        elif name == "img":
            if shows:
                page.text(child.own().get("alt", ""))
        elif name == "input":
            kind, held = child.own().get("type", "text").lower(), child.own().get("value") or child.own().get("placeholder", "")
            if shows and kind not in UNTYPED and held.strip():
                page.text(f" {held} ")
        elif name == "select":
            for option in chosen(child):
                page.text(" ")
                yield render(option, page, look, shows, keep)
                page.text(" ")
        elif name == "table":
            page.end(2)
            lines: list[str] = []
            yield table(child, look, shows, lines)
            for line in lines:
                page.put(line)
                page.end()
            page.end(2)
        elif name == "li":
            page.end()
            if node.name == "ol":
                count = whole_number(child.own().get("value"), count)
            was, page.mark = page.indent, (f"{number(count, own.get('type', '1'))}. " if node.name == "ol" else "- ") if shows else ""
            page.indent += " " * len(page.mark)
            count += step
            yield render(child, page, look, shows, keep)
            page.end()
            page.indent, page.mark = was, ""
        elif name in BLOCK:
            gap = 1 if name in ("ul", "ol") and page.indent else 2 if name in SPACED else 1
            page.end(gap)
            was = page.indent
            if name in ("blockquote", "dd"):
                page.indent += "    "
            yield render(child, page, look, shows, keep or name == "pre")
            page.indent = was
            page.end(gap)
        else:
            if name == "textarea":
                page.text(" ")
            yield render(child, page, look, shows, keep)


def table(node: Node, look: Look, seen: bool, out: list[str]):
    """Lines of a table, as render(): rows with their cells padded to the width of the column, a caption first. A cell over several
    columns starts in its first and leaves the others empty; one over several rows keeps its column free below."""
    rows: list[list[tuple[int, int, str]]] = []  # column, columns, text
    before: list[str] = []
    taken: dict[int, int] = {}  # column -> rows below that a cell still covers

    def loose(s: str, shows: bool) -> None:
        if s.strip() and shows:
            before.append(BLANK.sub(" ", s).strip())

    def walk(n: Node, shown: bool):
        for c in n.children:
            if isinstance(c, str):
                loose(c, shown)
                continue
            there, shows = look.of(c, shown)
            if not there:
                continue
            if c.name == "tr":
                cells, at, new = [], 0, {}
                for d in c.children:
                    if isinstance(d, str):
                        loose(d, shows)
                        continue
                    inside, mine = look.of(d, shows)
                    if inside:
                        inner = Page()
                        yield render(d if d.name in ("td", "th") else wrapped(d), inner, look, mine if d.name in ("td", "th") else shows)
                        while taken.get(at):
                            at += 1
                        wide, deep = whole_number(d.own().get("colspan"), 1, 1, 1000), whole_number(d.own().get("rowspan"), 1, 1, 65534)
                        cells.append((at, wide, inner.whole()))
                        if deep > 1:
                            new |= dict.fromkeys(range(at, at + wide), deep - 1)
                        at += wide
                for k in list(taken):
                    taken[k] -= 1
                    if not taken[k]:
                        del taken[k]
                taken.update(new)
                rows.append(cells)
            elif c.name in ("tbody", "thead", "tfoot", "colgroup"):
                yield walk(c, shows)
                taken.clear()
            else:
                inner = Page()
                yield render(wrapped(c), inner, look, shown)
                before.append(inner.whole())

    yield walk(node, seen)
    widths: dict[int, int] = {}
    fits = lambda text: max((width(line) for line in text.split("\n") if len(line) <= CELLS), default=0)
    for spans in (False, True):  # cells over several columns widen the last of them where they need to
        for r in rows:
            for at, wide, text in r:
                if (wide > 1) == spans and text:
                    rest = fits(text) - sum(widths.get(k, 0) + 2 for k in range(at, at + wide - 1) if k in widths)
                    last = at + wide - 1
                    widths[last if not spans or last in widths else at] = max(widths.get(last if not spans or last in widths else at, 0), rest)
    starts, x = {}, 0
    for k in sorted(widths):
        starts[k] = x
        x += widths[k] + 2
    columns = sorted(starts)
    out.extend(line for b in before if b for line in b.split("\n"))
    for r in rows:
        cells = [(starts[min((k for k in columns if k >= at), default=at)] if any(k >= at for k in columns) else x, t.split("\n")) for at, _, t in r if t]
        for k in range(max((len(t) for _, t in cells), default=0)):
            line, done = [], 0
            for start, t in cells:
                if k < len(t) and t[k]:
                    pad = max(start - done, 2 if line else 0)
                    line.append(" " * pad + t[k])
                    done += pad + width(t[k])
            if line:
                out.append("".join(line).rstrip())


def wrapped(node: Node) -> Node:
    out = Node("div")
    out.children.append(node)
    return out


def run(walk) -> None:
    """Takes a walk and all below it in order, whatever their depth."""
    stack = [walk]
    while stack:
        below = next(stack[-1], None)
        if below is None:
            stack.pop()
        else:
            stack.append(below)


def visible(source: str) -> str:
    page, root = Page(), tree(source)
    run(render(root, page, Look(root)))
    return page.whole()


def extract(pages: DataFrame, keep: tuple[str, ...] = ("page_id", "url")) -> DataFrame:
    """keep's columns with text, a row a row of pages; whole pages of any length.

    Null html gives null text; html without visible text gives an empty one. Broken markup is
    read as browsers do in outline: missing ends are implied, stray ends are dropped. Repeated
    rows and null ids stay; other columns are not read, whatever they are named.
    """
    from pyspark.sql import types as T

    def kernel(batches: Iterator):
        import pyarrow as pa

        for batch in batches:
            out = [None if h is None else visible(h) for h in batch.column(len(keep)).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], pa.array(out, pa.string())], [*keep, "text"])

    return pages.select(*[pages[c] for c in keep], pages["html"].alias("_html")).mapInArrow(kernel, T.StructType([*[pages.schema[c] for c in keep], T.StructField("text", T.StringType())]))
