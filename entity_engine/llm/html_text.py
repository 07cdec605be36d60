"""Text of web pages as a reader sees it laid out.

A tokenizer and a tree builder with implied end tags make the tree; visibility rules drop what is not
rendered; the renderer keeps block spacing, list marks and table cells in aligned columns. All visible text
comes out: nothing is judged to be boilerplate.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from entity_engine.llm.common import load, map_texts, strings

# Fixed sets of element names by their HTML roles.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
#: The end tags of RAW elements.
_RAW_ENDS = {name: re.compile(f"</{name}", re.I | re.A) for name in RAW}
HIDDEN = frozenset("head script style template title meta link noscript iframe noembed noframes object audio video canvas datalist base param source track".split())
BLOCKS = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre search section summary table ul caption tr tbody thead tfoot option optgroup text".split())
#: Not rendered where they stand in drawings and formulas.
FOREIGN_HIDDEN = frozenset("defs symbol desc metadata annotation annotation-xml".split())
#: Blocks with an empty line around them.
SPACED = frozenset("blockquote dl fieldset figure h1 h2 h3 h4 h5 h6 ol p pre table ul menu dir".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre search section table ul".split())
#: start tag -> (elements it ends, elements that bound the search for them).
IMPLIED = {
    "li": (frozenset(["li"]), frozenset(["ul", "ol", "menu", "dir"])),
    "dt": (frozenset(["dt", "dd"]), frozenset(["dl"])),
    "dd": (frozenset(["dt", "dd"]), frozenset(["dl"])),
    "tr": (frozenset(["tr", "td", "th", "caption", "colgroup"]), frozenset(["table"])),
    "td": (frozenset(["td", "th"]), frozenset(["tr", "table"])),
    "th": (frozenset(["td", "th"]), frozenset(["tr", "table"])),
    "tbody": (frozenset(["thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"]), frozenset(["table"])),
    "thead": (frozenset(["thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"]), frozenset(["table"])),
    "tfoot": (frozenset(["thead", "tbody", "tfoot", "tr", "td", "th", "caption", "colgroup"]), frozenset(["table"])),
    "option": (frozenset(["option"]), frozenset(["select", "datalist", "optgroup"])),
    "optgroup": (frozenset(["option", "optgroup"]), frozenset(["select"])),
    "body": (frozenset(["head"]), frozenset(["body"])),
}
#: Elements that belong to a head; another one ends an open head.
HEAD_ONLY = frozenset("base link meta script style template title noscript".split())
#: An end tag does not look beyond these.
SCOPE = frozenset(["table", "td", "th", "caption", "template"])

_TAG = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"'=]++|=\s*+(?:\"[^\"]*+\"|'[^']*+')?+|[\"'])*+)>")
_ATTRIBUTE = re.compile(r"([^\s=/>\"']+)(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+))?")
_BLANKS = re.compile(r"[ \t\n\r\f]+")
_UNSEEN = re.compile(r"display\s*:\s*none|visibility\s*:\s*(?:hidden|collapse)", re.I)


class Node:
    __slots__ = ("attributes", "children", "tag")

    def __init__(self, tag: str, attributes: str = ""):
        self.tag, self.attributes, self.children = tag, attributes, []


def attributes(text: str) -> dict[str, str]:
    out: dict[str, str] = {}
    for name, value in _ATTRIBUTE.findall(text):
        out.setdefault(name.lower(), html.unescape(value.strip("\"'")) if value else "")
    return out


def tokens(text: str) -> Iterator[tuple[str, str, str]]:
    """("text", "", text), ("start", name, attributes) and ("end", name, "")."""
    at, n = 0, len(text)
    while at < n:
        start = text.find("<", at)
        if start < 0:
            yield "text", "", text[at:]
            return
        if start > at:
            yield "text", "", text[at:start]
        if text.startswith("<!--", start):
            end = text.find("-->", start + 4)
            at = n if end < 0 else end + 3
            continue
        m = _TAG.match(text, start)
        if m:
            name, at = m[2].lower(), m.end()
            if m[1]:
                yield "end", name, ""
                continue
            yield "start", name, m[3]
            if name in RAW and not m[3].endswith("/"):
                # on the text itself: another case may have another length
                close = _RAW_ENDS[name].search(text, at)
                end = close.start() if close else n
                if name == "textarea" and end > at:
                    yield "text", "", text[at:end]
                at = end
        elif text.startswith(("<!", "<?", "</"), start):
            end = text.find(">", start)
            at = n if end < 0 else end + 1
        else:
            yield "text", "", "<"
            at = start + 1


def tree(text: str) -> Node:
    """The tree of a page. Elements left open are closed where HTML implies it; stray end tags are ignored."""
    root = Node("#root")
    stack = [root]
    for kind, name, value in tokens(text):
        if kind == "text":
            if stack[-1].tag == "head" and value.strip():
                stack.pop()
            stack[-1].children.append(value)
        elif kind == "start":
            if name in ("html", "#root"):
                continue
            if stack[-1].tag == "head" and name not in HEAD_ONLY:
                stack.pop()
            if name in CLOSES_P:
                _close(stack, frozenset(["p"]), frozenset(["button", "td", "th", "table", "li", "dd"]))
            if name in IMPLIED:
                _close(stack, *IMPLIED[name])
            if name in ("td", "th") and stack[-1].tag in ("table", "tbody", "thead", "tfoot"):
                _open(stack, "tr", "")
            foreign = (name in FOREIGN_HIDDEN or value.endswith("/")) and (name in ("svg", "math") or any(x.tag in ("svg", "math") for x in stack))
            _open(stack, name, f"hidden {value}" if foreign and name in FOREIGN_HIDDEN else value)
            if name in VOID or foreign and value.endswith("/"):
                stack.pop()
        elif name == "p" and not any(x.tag == "p" for x in stack):
            stack[-1].children.append(Node("p"))
        else:
            _end(stack, name)
    return root


def _open(stack: list[Node], name: str, value: str) -> None:
    node = Node(name, value)
    stack[-1].children.append(node)
    stack.append(node)


def _close(stack: list[Node], names: frozenset, bound: frozenset) -> None:
    """Close the outermost of ``names`` above the nearest of ``bound``."""
    last = None
    for i in range(len(stack) - 1, 0, -1):
        if stack[i].tag in bound:
            break
        if stack[i].tag in names:
            last = i
    if last is not None:
        del stack[last:]


def _end(stack: list[Node], name: str) -> None:
    for i in range(len(stack) - 1, 0, -1):
        if stack[i].tag == name:
            del stack[i:]
            return
        if stack[i].tag in SCOPE and name not in ("table", "tr", "tbody", "thead", "tfoot", "body"):
            return


def visible(node: Node) -> bool:
    if node.tag in HIDDEN:
        return False
    if not node.attributes:
        return True
    found = attributes(node.attributes)
    if "hidden" in found or _UNSEEN.search(found.get("style", "")):
        return False
    return not (node.tag == "input" or node.tag == "dialog" and "open" not in found)


class Page:
    """Lines of a rendered tree."""

    def __init__(self):
        self.lines: list[str] = []
        self.current: list[str] = []
        self.gap = self.tables = self.items = 0
        self.indent: list[str] = []
        self.mark = ""

    def text(self, value: str) -> None:
        self.current.append(value)

    def flush(self) -> None:
        line = _BLANKS.sub(" ", "".join(self.current)).strip(" ")
        self.current = []
        if line:
            self.put(line)

    def put(self, line: str) -> None:
        if self.lines:
            self.lines += [""] * self.gap
        self.gap = 0
        self.lines.append("".join(self.indent) + self.mark + line)
        if self.mark:
            self.indent.append(" " * len(self.mark))
            self.mark = ""

    def block(self, gap: int) -> None:
        self.flush()
        self.gap = max(self.gap, gap)

    def render(self, root: Node) -> None:
        """Depth first with an own stack: pages may nest deeper than Python's calls."""
        todo: list[tuple] = [("in", root, None)]
        while todo:
            what, node, memo = todo.pop()
            if what == "out":
                self._leave(node, memo)
                continue
            if isinstance(node, str):
                self.text(html.unescape(node))
                continue
            if not visible(node):
                continue
            if node.tag == "br":
                self.flush_break()
            elif node.tag == "table":
                self._table(node)
            elif node.tag == "pre":
                self._pre(node)
            else:
                memo = self._enter(node, memo)
                todo.append(("out", node, memo))
                todo += [("in", c, memo) for c in reversed(node.children)]

    def flush_break(self) -> None:
        if "".join(self.current).strip():
            self.flush()
        else:
            self.current = []

    def _enter(self, node: Node, memo):
        tag = node.tag
        if tag in BLOCKS:
            self.block(1 if tag in SPACED and not self._in_item(tag) else 0)
        if tag in ("ul", "ol", "menu", "dir"):
            start = attributes(node.attributes).get("start", "1") if node.attributes else "1"
            return {"list": tag, "next": int(start) if re.fullmatch(r"-?\d{1,9}", start) else 1, "depth": len(self.indent)}
        if tag == "li":
            self.items += 1
            counter = memo if isinstance(memo, dict) and "list" in memo else {"list": "ul", "next": 1}
            depth = len(self.indent)
            self.mark = f"{counter['next']}. " if counter["list"] == "ol" else "- "
            counter["next"] += 1
            return {"item": depth}
        if tag == "dd":
            self.indent.append("  ")
            return {"item": len(self.indent) - 1}
        if tag == "blockquote":
            self.indent.append("> ")
            return {"item": len(self.indent) - 1}
        return memo if tag in ("div", "span") else None

    def _in_item(self, tag: str) -> bool:
        """A list inside a list item stands close to it."""
        return tag in ("ul", "ol", "menu", "dir") and bool(self.indent or self.mark)

    def _leave(self, node: Node, memo) -> None:
        if node.tag in BLOCKS:
            self.block(1 if node.tag in SPACED and not self._in_item(node.tag) else 0)
        if node.tag in ("li", "dd", "blockquote") and isinstance(memo, dict) and "item" in memo:
            self.mark = ""
            del self.indent[memo["item"] :]

    def _pre(self, node: Node) -> None:
        self.block(1)
        inner = "".join(_strings(node))
        for line in inner.strip("\n").split("\n"):
            self.put(line.rstrip())
        self.block(1)

    def _table(self, node: Node) -> None:
        """Rows with cells padded to their column's width; a cell's own lines stay below one another."""
        self.block(1)
        rows, captions = [], []
        todo = list(reversed(node.children))
        while todo:
            child = todo.pop()
            if isinstance(child, str):
                if child.strip():
                    captions.append(_BLANKS.sub(" ", html.unescape(child)).strip())
            elif not visible(child):
                continue
            elif child.tag in ("tbody", "thead", "tfoot"):
                todo += reversed(child.children)
            elif child.tag == "tr":
                rows.append(self._cells(child))
            else:
                captions += self._inner(child)
        for line in captions:
            self.put(line)
        widths: list[int] = []
        for cells in rows:
            for i, (lines, span) in enumerate(cells):
                if i == len(widths):
                    widths.append(0)
                if span == 1:
                    widths[i] = max(widths[i], max(map(len, lines), default=0))
        if any(lines for cells in rows for lines, _ in cells):
            self.tables += 1
        for cells in rows:
            for k in range(max((len(lines) for lines, _ in cells), default=0)):
                line = "  ".join((lines[k] if k < len(lines) else "").ljust(widths[i]) for i, (lines, _) in enumerate(cells)).rstrip()
                if line:
                    self.put(line)
        self.block(1)

    def _inner(self, node: Node) -> list[str]:
        inner = Page()
        wrapper = Node("div")
        wrapper.children = node.children
        inner.render(wrapper)
        inner.flush()
        self.tables += inner.tables
        self.items += inner.items
        return [x for x in inner.lines if x]

    def _cells(self, row: Node) -> list[tuple[list[str], int]]:
        out: list[tuple[list[str], int]] = []
        for child in row.children:
            if isinstance(child, str):
                if child.strip():
                    out.append(([_BLANKS.sub(" ", html.unescape(child)).strip()], 1))
            elif visible(child):
                span = attributes(child.attributes).get("colspan", "1") if child.attributes else "1"
                span = min(int(span), 100) if re.fullmatch(r"[1-9]\d{0,3}", span) else 1
                out.append((self._inner(child), span))
                out += [([], 1)] * (span - 1)
        return out


def _strings(node: Node) -> Iterator[str]:
    todo = [node]
    while todo:
        x = todo.pop()
        if isinstance(x, str):
            yield html.unescape(x)
        elif x is node or visible(x):
            if x.tag == "br":
                yield "\n"
            todo += reversed(x.children)


def text_of(page: str) -> tuple[str, int, int]:
    """(text, tables, list items) of a page's source."""
    out = Page()
    out.render(tree(page))
    out.flush()
    return "\n".join(out.lines), out.tables, out.items


def extract(pages: DataFrame) -> DataFrame:
    """page_id, text, n_lines, n_tables and n_items of every page.

    ``pages`` has page_id and html; other columns are ignored. A null or empty page has the empty text. Repeated rows are
    each rendered. An empty table gives an empty result. Broken markup never fails: what is no tag is text.
    """

    def run(batches) -> Iterator[dict]:
        for batch in batches:
            found = [text_of(t) for t in strings(batch.column(1))]
            yield {
                "page_id": batch.column(0), "text": [f[0] for f in found], "n_lines": [f[0].count("\n") + 1 if f[0] else 0 for f in found],
                "n_tables": [f[1] for f in found], "n_items": [f[2] for f in found],
            }

    return map_texts(pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("html").cast("string").alias("html")), run, "page_id bigint, text string, n_lines bigint, n_tables bigint, n_items bigint")


def op6_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(load(spark, sf_dir, "pages"))
