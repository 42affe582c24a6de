"""Visible text of HTML pages, laid out as blocks, lists and aligned tables.

A scanner cuts the page into tags, text and comments; a tree builder supplies the end tags
that HTML lets authors leave out (paragraphs, list items, table parts, options) and closes
what a stray end tag leaves open; the renderer walks the tree. Nothing visible is dropped:
navigation and advertisements are text like any other, as is the text of formulas and drawings. Not visible are the head, scripts,
styles, templates, ``hidden`` elements, closed dialogs, what a closed ``details`` holds beside its summary, and what styles hide: inline ones
and those of ``style`` elements whose selectors name an element, classes or an id (selectors with combinators, and
rules inside at-rules, are not read). ``display: none`` hides all within; ``visibility`` is inherited, and a
visible child of a hidden element is seen.

Blocks begin on lines of their own, paragraphs, headings, lists, tables and quotes after an
empty line. List items carry "- " or their number, nested lists are indented, table columns
are padded to the same width, ``pre`` keeps its white space, ``br`` ends a line.

Defined results: null and empty pages give the empty text; broken or very deep markup is
rendered as far as it nests (elements deeper than ``DEEPEST`` join their parents); repeated
rows give repeated results; other columns are ignored.
"""

from __future__ import annotations

import html
import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_batch

#: Fixed values of the HTML language.
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
RAW = set("script style textarea title xmp iframe noembed noframes".split())
UNSEEN = set("head script style template noscript title meta link base iframe noembed noframes datalist object audio video canvas defs symbol metadata desc annotation annotation-xml".split())
SPACED = set("p h1 h2 h3 h4 h5 h6 ul ol dl table blockquote pre figure fieldset hr menu".split())
BLOCK = SPACED | set("address article aside body dd details dialog div dt figcaption footer form header hgroup html legend li main nav optgroup option section summary center caption tr thead tbody tfoot".split())
#: Elements that end an open paragraph.
ENDS_P = SPACED | set("address article aside details div dl figcaption footer form header hgroup main nav section center dialog".split())
#: An opening tag ends these open elements, up to the named borders.
ENDS = {
    "li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}),
    "option": ({"option"}, {"select", "datalist"}), "optgroup": ({"option", "optgroup"}, {"select"}),
    "tr": ({"tr", "td", "th", "caption", "colgroup"}, {"table"}), "td": ({"td", "th"}, {"table", "tr"}), "th": ({"td", "th"}, {"table", "tr"}),
    "thead": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"}, {"table"}),
    "tbody": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"}, {"table"}),
    "tfoot": ({"thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"}, {"table"}),
    "body": ({"head"}, {"html"}),
}
#: End tags do not reach past these.
SCOPE = {"table", "td", "th", "caption", "html"}
DEEPEST = 200

_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([A-Za-z][^\s/>]*)((?:[^>\"'=]|=\s*(?:\"[^\"]*(?:\"|\Z)|'[^']*(?:'|\Z))?|[\"'])*)(?:>|\Z)", re.S)
_ATTRIBUTE = re.compile(r"([^\s=/>\"']+)(?:\s*=\s*(?:\"([^\"]*)\"?|'([^']*)'?|([^\s>]+)))?")
_STYLED = re.compile(r"(?:^|[;{\s])(display|visibility)\s*:\s*([a-z-]+)\s*(!\s*important)?", re.I)
_RULE = re.compile(r"([^{}]*)\{([^{}]*)\}")
_SELECTOR = re.compile(r"(\*|[a-z][a-z0-9-]*)?((?:[.#][\w-]+)*)\Z", re.I)
_SPACES = re.compile(r"[ \t\r\n\f]+")


class Node:
    __slots__ = ("attributes", "children", "name")

    def __init__(self, name: str, attributes: dict):
        self.name, self.attributes, self.children = name, attributes, []


def parse(page: str) -> Node:
    """The tree of a page."""
    root = Node("html", {})
    opened = [root]
    styles: list[str] = []

    def close(names: set, borders: set) -> None:
        for at in range(len(opened) - 1, 0, -1):
            if opened[at].name in borders:
                return
            if opened[at].name in names:
                del opened[at:]
                return close(names, borders)

    def text(s: str) -> None:
        if s:
            opened[-1].children.append(html.unescape(s) if "&" in s else s)

    at, size, lower = 0, len(page), None
    while at < size:
        m = _TAG.search(page, at)
        if not m:
            text(page[at:])
            break
        text(page[at : m.start()])
        at = m.end()
        name = (m[2] or "").lower()
        if not name:
            continue
        if m[1]:
            if name == "p" and not any(n.name == "p" for n in opened):
                opened[-1].children.append(Node("p", {}))
            elif name == "br":
                opened[-1].children.append(Node("br", {}))
            else:
                close_one(opened, name)
            continue
        attributes = {a[0].lower(): html.unescape(a[1] or a[2] or a[3]) for a in _ATTRIBUTE.findall(m[3])} if m[3].strip("/ \t\r\n\f") else {}
        if name == "html":
            root.attributes |= attributes
            continue
        if name in ENDS_P:
            close({"p"}, SCOPE - {"html"})
        if name in ENDS:
            close(*ENDS[name])
        if name in ("td", "th") and opened[-1].name in ("table", "thead", "tbody", "tfoot"):
            opened.append(child(opened, Node("tr", {})))
        if opened[-1].name == "head" and name not in UNSEEN:
            opened.pop()
        node = child(opened, Node(name, attributes))
        if name in RAW:
            lower = lower or page.lower()
            end = lower.find(f"</{name}", at)
            end = size if end < 0 else end
            if name in ("textarea", "title"):
                node.children.append(html.unescape(page[at:end]))
            elif name == "style":
                styles.append(page[at:end])
            gone = page.find(">", end)
            at = size if gone < 0 else gone + 1
        elif name not in VOID and len(opened) < DEEPEST:
            opened.append(node)
    visible(root, Styles(styles))
    return root


def child(opened: list[Node], node: Node) -> Node:
    opened[-1].children.append(node)
    return node


def close_one(opened: list[Node], name: str) -> None:
    """Takes an end tag; without an open element of that name in scope it does nothing."""
    for at in range(len(opened) - 1, 0, -1):
        if opened[at].name == name:
            del opened[at:]
            return
        if opened[at].name in SCOPE and name not in SCOPE and name not in ("tr", "thead", "tbody", "tfoot", "body"):
            return


class Styles:
    """What ``style`` elements say of elements' display and visibility."""

    def __init__(self, sheets: list[str]):
        # (element, id, class) to rules: (weight, classes, ids, property, value).
        self.rules: dict[tuple, list] = {}
        order = 0
        for sheet in sheets:
            for selectors, body in _RULE.findall(_outside_at_rules(re.sub(r"/\*.*?(?:\*/|\Z)", " ", sheet, flags=re.S))):
                said = _STYLED.findall(body)
                if not said:
                    continue
                for selector in selectors.split(","):
                    m = _SELECTOR.match(selector.strip())
                    if not m or not m[0]:
                        continue
                    names = re.findall(r"([.#])([\w-]+)", m[2])
                    ids, classes = ({v for k, v in names if k == kind} for kind in "#.")
                    tag = (m[1] or "*").lower()
                    key = ("#", min(ids)) if ids else (".", min(classes)) if classes else ("", tag)
                    for prop, value, important in said:
                        order += 1
                        weight = (bool(important), len(ids), len(classes), tag != "*", order)
                        self.rules.setdefault(key, []).append((weight, tag, classes, ids, prop.lower(), value.lower()))

    def of(self, node: Node) -> dict[str, str]:
        a = node.attributes
        won: dict[str, tuple] = {}
        if self.rules:
            own, named = set(a.get("class", "").split()), a.get("id")
            for key in [("", "*"), ("", node.name), ("#", named), *((".", c) for c in own)]:
                for weight, tag, classes, ids, prop, value in self.rules.get(key, ()):
                    if tag in ("*", node.name) and classes <= own and ids <= {named}:
                        won[prop] = max(won.get(prop, ((False, -1),)), (weight, value))
        if "style" in a:
            for prop, value, important in _STYLED.findall(a["style"]):
                won[prop.lower()] = max(won.get(prop.lower(), ((False, -1),)), ((bool(important), 99), value.lower()))
        return {k: v[1] for k, v in won.items()}


def _outside_at_rules(sheet: str) -> str:
    """A sheet without @-rules and their blocks."""
    out, at = [], 0
    for m in re.finditer(r"@[^;{]*(;|\{|\Z)", sheet):
        if m.start() < at:
            continue
        out.append(sheet[at : m.start()])
        at = m.end()
        if m[1] == "{":
            depth = 1
            while depth and at < len(sheet):
                depth += {"{": 1, "}": -1}.get(sheet[at], 0)
                at += 1
    return "".join([*out, sheet[at:]])


def visible(node: Node, styles: Styles, shown: bool = True) -> bool:
    """Takes out of a tree what is not seen; whether anything of the node stays."""
    a = node.attributes
    if node.name in UNSEEN or (node.name == "input" and a.get("type", "").lower() == "hidden") or (node.name == "dialog" and "open" not in a):
        return False
    say = styles.of(node)
    if say.get("display", "none" if "hidden" in a else "") == "none":
        return False
    shown = {"hidden": False, "collapse": False, "visible": True}.get(say.get("visibility", ""), shown)
    if node.name == "details" and "open" not in a:
        node.children = [c for c in node.children if not isinstance(c, str) and c.name == "summary"][:1]
    node.children = [c for c in node.children if (shown if isinstance(c, str) else visible(c, styles, shown))]
    if not shown:
        # A void element's own text goes, and so does a box that holds nothing seen.
        return bool(node.children)
    return True


class Lines:
    """Collects text; white space is joined, and empty lines are asked for, not written."""

    def __init__(self):
        self.done: list[str] = []
        self.line = ""
        self.gap = 0  # empty lines wanted before the next text

    def words(self, s: str) -> None:
        s = _SPACES.sub(" ", s)
        if not self.line or self.line.endswith(" "):
            s = s.lstrip(" ")
        self.line += s

    def end(self, gap: int = 0) -> None:
        if self.line.strip():
            if self.done:
                self.done += [""] * self.gap
            self.done.append(self.line.rstrip())
            self.gap = 0
        self.line = ""
        self.gap = max(self.gap, gap)

    def put(self, lines: list[str], gap: int = 0) -> None:
        """Lines that are laid out already."""
        if not any(lines):
            return
        self.end()
        if self.done:
            self.done += [""] * self.gap
        self.gap = 0
        self.done += lines
        self.gap = max(self.gap, gap)


def flow(node: Node, out: Lines, pre: bool = False) -> None:
    for c in node.children:
        if isinstance(c, str):
            if pre:
                first, *rest = c.expandtabs(8).split("\n")
                out.line += first
                for x in rest:
                    out.done += [""] * out.gap if out.done else []
                    out.gap = 0
                    out.done.append(out.line.rstrip())
                    out.line = x
            else:
                out.words(c)
        else:
            element(c, out, pre)


def element(c: Node, out: Lines, pre: bool) -> None:
    name = c.name
    if name == "br":
        if out.line.strip():
            out.end()
        else:
            out.gap = max(out.gap, 1)
    elif name == "hr":
        out.end(1)
        out.put(["---"], 1)
    elif name == "img":
        if c.attributes.get("alt"):
            out.words(f"{c.attributes['alt']}")
    elif name == "input":
        if c.attributes.get("type", "text").lower() in ("text", "submit", "button", "reset", "search", "email", "url", "tel", "number"):
            out.words(" " + c.attributes.get("value", "") + " ")
    elif name == "table":
        out.end(1)
        out.put(grid(c), 1)
    elif name in ("ul", "ol", "menu"):
        out.end(1)
        out.put(listed(c), 1)
    elif name == "dd":
        out.end()
        out.put(["  " + x if x else x for x in laid(c)])
    elif name == "blockquote":
        out.end(1)
        out.put(["> " + x if x else ">" for x in laid(c)], 1)
    elif name == "pre":
        out.end(1)
        own = Lines()
        flow(c, own, True)
        if own.line:
            own.done.append(own.line.rstrip())
        lines = own.done[1:] if own.done and not own.done[0] else own.done
        out.put(lines, 1)
    elif name in BLOCK:
        gap = int(name in SPACED)
        out.end(gap)
        flow(c, out, pre)
        out.end(gap)
    elif name == "q":
        out.words('"')
        flow(c, out, pre)
        out.line += '"'
    else:
        flow(c, out, pre)


def laid(node: Node) -> list[str]:
    own = Lines()
    flow(node, own)
    own.end()
    return own.done


def listed(node: Node) -> list[str]:
    """A list's lines: marks, hanging indent, nested lists without empty lines before them."""
    number = node.attributes.get("start", "1")
    number = int(number) if re.fullmatch(r"-?\d{1,9}", number) else 1
    out: list[str] = []
    for c in node.children:
        if isinstance(c, str):
            if c.strip():
                out.append(_SPACES.sub(" ", c.strip()))
            continue
        if c.name != "li":
            box = Node("div", {})
            box.children.append(c)
            out += laid(box)
            continue
        value = c.attributes.get("value", "")
        number = int(value) if re.fullmatch(r"-?\d{1,9}", value) else number
        mark = f"{number}. " if node.name == "ol" else "- "
        number += 1
        lines = [x for i, x in enumerate(laid(c)) if x or i]
        if any(not isinstance(k, str) and k.name in ("ul", "ol", "menu") for k in c.children):
            lines = [x for x in lines if x]
        if lines:
            out += [mark + lines[0]] + [" " * len(mark) + x if x else x for x in lines[1:]]
    return out


def grid(node: Node) -> list[str]:
    """A table's lines: its caption, then rows with columns of equal width; cells may span columns and rows."""
    rows: list[list[Node]] = []
    caption: list[str] = []

    def find(n: Node) -> None:
        for c in n.children:
            if isinstance(c, str):
                if c.strip():
                    caption.append(_SPACES.sub(" ", c.strip()))
            elif c.name == "tr":
                rows.append([x for x in c.children if not isinstance(x, str)])
                caption.extend(_SPACES.sub(" ", x.strip()) for x in c.children if isinstance(x, str) and x.strip())
            elif c.name in ("thead", "tbody", "tfoot"):
                find(c)
            elif c.name not in ("colgroup", "col"):
                caption.extend(laid(c))

    find(node)
    cells: list[dict[int, list[str]]] = []
    held: dict[int, int] = {}  # columns taken by cells from above
    width: dict[int, int] = {}
    for row in rows:
        at, line, next_held = 0, {}, {k: v - 1 for k, v in held.items() if v > 1}
        for c in row:
            while held.get(at, 0):
                at += 1
            span = [max(1, min(1000, int(v))) if (v := c.attributes.get(k, "1")).isdigit() else 1 for k in ("colspan", "rowspan")]
            lines = laid(c) if c.name in ("td", "th") else laid(wrap(c))
            line[at] = lines or [""]
            if span[0] == 1:
                width[at] = max(width.get(at, 0), *map(len, line[at]))
            for k in range(at, at + span[0]):
                width.setdefault(k, 0)
                if span[1] > 1:
                    next_held[k] = span[1] - 1
            at += span[0]
        held = next_held
        cells.append(line)
    out = caption
    for line in cells:
        for k in range(max(map(len, line.values()), default=0)):
            text, start = "", 0
            for column in range(max(width, default=-1) + 1):
                if column in line:
                    text = text.ljust(start) + (line[column][k] if k < len(line[column]) else "")
                start = max(start + width[column] + 2, len(text) + 2 if column in line and width[column] else 0)
            out.append(text.rstrip())
    while out and not out[-1]:
        out.pop()
    return out


def wrap(node: Node) -> Node:
    box = Node("div", {})
    box.children.append(node)
    return box


def render(page: str) -> str:
    return "\n".join(laid(parse(page))).strip("\n") if page else ""


def extract(pages: DataFrame, id_col: str = "page_id", html_col: str = "html") -> DataFrame:
    """page_id, text, n_chars, n_lines of each whole page."""

    def run(batches):
        for batch in batches:
            found = [render(p) for p in batch.column(1).to_pylist()]
            yield {"page_id": batch.column(0), "text": found, "n_chars": [len(t) for t in found], "n_lines": [t.count("\n") + bool(t) for t in found]}

    pages = pages.select(F.col(id_col).cast("long").alias("page_id"), F.coalesce(F.col(html_col), F.lit("")).alias("html"))
    return by_batch(pages, run, "page_id long, text string, n_chars long, n_lines long")
