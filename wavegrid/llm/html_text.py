"""Visible text of HTML pages, laid out.

One pass over the markup builds the open part of the tree, with the tags that HTML implies (a block ends an open paragraph, an item
ends the item before it, a cell that stands in no row opens one, end tags close what they must), and writes text as it goes:

* hidden: head, script, style, template and other elements that are never shown; `hidden`; display:none or
  visibility:hidden in a style attribute; hidden inputs; closed details but for their summary; closed dialogs; comments;
* an open head ends at the first tag that may not stand in it, or at text;
* of svg the text and foreignObject elements are shown, unless they are only defined there (defs, symbol and the like); of math all but annotations and
  phantoms. In both a slash closes an element, and an HTML tag that can't stand there ends them;
* white space collapses, except in pre and textarea; br is a line end; blocks stand on lines of their own, paragraphs,
  headings, lists, tables and the like with an empty line around them;
* list items get a dash or their number (start, value and reversed are kept) and are indented by depth;
* cells of a table row stand in columns padded to the widest cell (80 characters at most); cells with several lines keep them side by side.

Nothing recurses, so depth of nesting has no limit. Markup is read by a scanner that never goes back: a comment without an end reaches to
the end of the page; a tag whose quotes do not close ends at its first ">", and from there on quotes are not heeded in tags; without any further ">"
the rest is text. Elements in scope are found by their positions in the stack, not by walking it.

Defined cases: null html gives null text; empty html an empty text; broken markup never fails, and what isn't a tag is text. Very long
pages take time in proportion to their length (but for tables within tables, whose text is laid out once a level).
Ids that repeat or are null are rendered row by row. An empty table gives an empty result. Other columns pass through; columns that bear the name
of an output column are replaced.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from html import unescape

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import types as T

# Element groups of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
NEVER = frozenset("head script style template noscript iframe object audio video canvas datalist noframes applet title".split())
IN_HEAD = frozenset("head base basefont bgsound link meta title noscript noframes style script template".split())
FOREIGN_NEVER = NEVER | frozenset("defs symbol clippath mask pattern marker lineargradient radialgradient filter metadata desc annotation annotation-xml mphantom".split())
MATH_TEXT = frozenset("mi mo mn ms mtext".split())
HTML_INSIDE = MATH_TEXT | frozenset("foreignobject desc title annotation-xml".split())  # elements of svg and math that hold HTML
LEAVES_FOREIGN = frozenset("b big blockquote body br center code dd div dl dt em embed h1 h2 h3 h4 h5 h6 head hr i img li listing menu meta nobr ol p pre ruby s small span strong strike sub sup table tt u ul var".split())
RAW = frozenset("script style textarea title xmp noframes iframe noembed".split())
SPACED = frozenset("p h1 h2 h3 h4 h5 h6 blockquote ul ol dl pre table figure fieldset hr menu dir article section form".split())
BLOCK = SPACED | frozenset("html body div header footer main nav aside address li dt dd tr caption figcaption legend details summary center hgroup search dialog optgroup option".split())
ENDS_P = (BLOCK | frozenset(["hr"])) - frozenset("html body tr caption option optgroup legend".split())
TABLE_PARTS = frozenset("table tr td th caption thead tbody tfoot".split())
SECTIONS = frozenset("thead tbody tfoot".split())

NAME = re.compile(r"[a-zA-Z][^\s/>]*")
ATTR = re.compile(r"""([^\s"'<>/=]+)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'=<>`]+))?""")
UNQUOTED_SLASH = re.compile(r"""=\s*[^\s"'<>=`]*/\Z""")  # the slash is the end of a value
HIDES = re.compile(r"display\s*:\s*none|visibility\s*:\s*(?:hidden|collapse)", re.I)
WIDEST = 80
DEEPEST = 40  # levels of lists and quotations that are indented; deeper ones stand at this depth


class Page:
    """Text written so far in one flow (the page, or one table cell)."""

    def __init__(self):
        self.out: list[str] = []
        self.gap = 0  # line ends owed before the next text
        self.space = False
        self.indent: list[str] = []
        self.marker = ""

    def _open(self) -> None:
        if self.gap and self.out:
            self.out.append("\n" * self.gap)
        if self.gap or not self.out:
            pad = "".join(self.indent[:DEEPEST])
            if self.marker:
                pad = pad[: max(0, len(pad) - len(self.marker))] + self.marker
                self.marker = ""
            if pad:
                self.out.append(pad)
            self.gap, self.space = 0, False
        elif self.space:
            self.out.append(" ")
            self.space = False

    def flow(self, text: str) -> None:
        body = " ".join(text.split(" ")) if "\n" not in text and "\t" not in text and "  " not in text and "\r" not in text and "\f" not in text else re.sub(r"[ \t\n\r\f]+", " ", text)
        inner = body.strip(" ")
        if not inner:
            self.space = self.space or bool(body)
            return
        self.space = self.space or body[0] == " "
        self._open()
        self.out.append(inner)
        self.space = body[-1] == " "

    def keep(self, text: str) -> None:
        for i, line in enumerate(text.replace("\r\n", "\n").split("\n")):
            if i:
                self.line_end()
            if line:
                self._open()
                self.out.append(line)

    def block(self, lines: int) -> None:
        self.gap = max(self.gap, lines)
        self.space = False

    def line_end(self) -> None:
        self.gap = min(self.gap + 1, 2) if self.out else 0
        self.space = False

    def text(self) -> str:
        return "".join(self.out)


class Grid:
    """A table being read: rows of (text, columns it spans)."""

    def __init__(self):
        self.rows: list[list[tuple[str, int]]] = []
        self.span = 1

    def text(self) -> str:
        cells = [[(t.split("\n"), s) for t, s in row] for row in self.rows if any(t for t, _ in row)]
        width: dict[int, int] = {}
        for row in cells:
            at = 0
            for lines, span in row:
                if span == 1:
                    width[at] = max(width.get(at, 0), min(WIDEST, max(map(len, lines))))
                at += span
        out = []
        for row in cells:
            for k in range(max(len(lines) for lines, _ in row)):
                parts, at = [], 0
                for lines, span in row:
                    room = sum(width.get(c, 0) for c in range(at, at + span)) + 2 * (span - 1)
                    parts.append((lines[k] if k < len(lines) else "").ljust(room))
                    at += span
                out.append("  ".join(parts).rstrip())
        return "\n".join(out)


def _attrs(text: str) -> dict[str, str]:
    return {k.lower(): unescape(v.strip("\"'")) if v else "" for k, v in ATTR.findall(text)} if text.strip(" /\n\t\r") else {}


class Scanner:
    """Cuts html into text and markup, each character once."""

    def __init__(self, html: str):
        self.html, self.at, self.quotes = html, 0, True
        self.last = {c: html.rfind(c) for c in "<>\"'"}

    def _tag_end(self, at: int) -> int:
        """Place of the ">" that ends the tag whose attributes begin at `at`; -1: none."""
        html, p = self.html, at
        while self.quotes:
            end = html.find(">", p)
            if end < 0:
                break
            q = min((x for x in (html.find(c, p, end) for c in "\"'") if x >= 0), default=-1)
            if q < 0:
                return end
            close = html.find(html[q], q + 1) if q < self.last[html[q]] else q  # a quote without its fellow is a character
            p = close + 1
        self.quotes = self.quotes and at > self.last[">"]
        return html.find(">", at) if at <= self.last[">"] else -1

    def next(self) -> tuple[str, str, str, str]:
        """(text before, kind, name, rest); kind is start, end, other or, at the end of the page, nothing."""
        html, begin, p = self.html, self.at, self.at
        while p <= self.last["<"]:
            p = html.find("<", p)
            c = html[p + 1 : p + 2]
            if c == "!" and html.startswith("--", p + 2):
                stop = html.find("-->", p + 4) if p + 4 <= self.last[">"] else -1
                bang = html.find("--!>", p + 4, stop + 3 if stop >= 0 else len(html))
                self.at = bang + 4 if bang >= 0 else stop + 3 if stop >= 0 else len(html)
                return html[begin:p], "other", "", ""
            if c and c in "!?" or c == "/" and not NAME.match(html, p + 2):
                end = html.find(">", p) if p <= self.last[">"] else -1
                self.at = end + 1 if end >= 0 else len(html)
                return html[begin:p], "other", "", html[p : p + 9]
            name = NAME.match(html, p + 1 + (c == "/"))
            if name:
                end = self._tag_end(name.end())
                if end < 0:
                    break
                self.at = end + 1
                return html[begin:p], "end" if c == "/" else "start", name[0].lower(), html[name.end() : end]
            p += 1
        self.at = len(html)
        return html[begin:], "", "", ""

    def raw(self, tag: str) -> str:
        """Text up to the end tag of `tag`, which is read too; without one the rest of the page."""
        begin = self.at
        close = re.compile(rf"</{re.escape(tag)}(?=[\s/>])", re.I).search(self.html, begin)
        end = self.html.find(">", close.end()) if close else -1
        stop = close.start() if end >= 0 else len(self.html)
        self.at = end + 1 if end >= 0 else len(self.html)
        return self.html[begin:stop]


class Renderer:
    def __init__(self):
        self.page = Page()
        self.open: list[list] = []  # [tag, hidden from here, what it restores, svg or math or nothing]
        self.where: dict[str, list[int]] = {}  # places in `open` of each tag
        self.html: list[int] = []  # places of elements of neither svg nor math
        self.gates: list[int] = []  # places of elements of svg and math that hold HTML
        self.hidden = 0
        self.pre = 0
        self.grids: list[tuple[Grid, Page]] = []
        self.items = self.tables = 0

    # -- tree
    def _last(self, tag: str) -> int:
        own = self.where.get(tag)
        return own[-1] if own else -1

    def _has(self, tag: str, stop: frozenset[str]) -> bool:
        at = self._last(tag)
        return at >= 0 and (not self.gates or self.gates[-1] <= at) and all(self._last(s) <= at for s in stop)

    def _enter(self, entry: list) -> None:
        at = len(self.open)
        self.open.append(entry)
        self.where.setdefault(entry[0], []).append(at)
        if not entry[3]:
            self.html.append(at)
        elif entry[0] in HTML_INSIDE:
            self.gates.append(at)

    def _leave(self) -> list:
        entry = self.open.pop()
        self.where[entry[0]].pop()
        if not entry[3]:
            self.html.pop()
        elif entry[0] in HTML_INSIDE:
            self.gates.pop()
        return entry

    def _foreign(self, also: frozenset[str] = frozenset()) -> str:
        """svg or math where what comes next belongs to it; `also` names elements that hold HTML but are asked for themselves."""
        if not self.open or not self.open[-1][3] or self.open[-1][0] in HTML_INSIDE - also:
            return ""
        return self.open[-1][3]

    def _leave_head(self) -> None:
        while self.open and self.open[-1][0] == "head":
            self._close()

    def _pop_to(self, tag: str) -> None:
        while self.open:
            if self._close() == tag:
                return

    def start(self, tag: str, raw_attrs: str) -> bool:
        """Whether it is an HTML element (with text to its end tag if it is one of RAW)."""
        attrs = _attrs(raw_attrs)
        if tag not in IN_HEAD:
            self._leave_head()
        elif tag == "head" and self.open and self.open[-1][0] == "head":
            return True
        kind = self._foreign(MATH_TEXT if tag in ("mglyph", "malignmark") else frozenset())
        if kind and (tag in LEAVES_FOREIGN or tag == "font" and not attrs.keys().isdisjoint(("color", "face", "size"))):
            while self._foreign():
                self._close()
        elif kind or tag in ("svg", "math"):
            self._push_foreign(tag, attrs, tag if tag in ("svg", "math") and not kind else kind)
            if raw_attrs.endswith("/") and not UNQUOTED_SLASH.search(raw_attrs):
                self._close()
            return False
        if tag in ENDS_P and self._has("p", TABLE_PARTS):
            self._pop_to("p")
        if tag == "li" and self._has("li", TABLE_PARTS | {"ul", "ol", "menu"}):
            self._pop_to("li")
        elif tag in ("dt", "dd"):
            for t in ("dt", "dd"):
                if self._has(t, TABLE_PARTS | {"dl"}):
                    self._pop_to(t)
        elif tag in ("option", "optgroup") and self._has("option", frozenset(["select", "datalist"])):
            self._pop_to("option")
        elif tag in ("td", "th", "tr") or tag in SECTIONS or tag == "caption":
            if not self.grids:
                tag = "span" if tag in ("td", "th") else "div"
            else:
                inside = frozenset(["table"])
                for t in ("td", "th", "caption"):
                    if self._has(t, inside):
                        self._pop_to(t)
                if tag not in ("td", "th") and self._has("tr", inside):
                    self._pop_to("tr")
                if tag in SECTIONS:
                    for t in SECTIONS:
                        if self._has(t, inside):
                            self._pop_to(t)
                if tag in ("td", "th") and not self._has("tr", inside):
                    self._push("tr", {})
        elif tag == "body" and self._has("head", frozenset()):
            self._pop_to("head")
        self._push(tag, attrs)
        return True

    def _push_foreign(self, tag: str, attrs: dict[str, str], kind: str) -> None:
        hide = tag in FOREIGN_NEVER or "style" in attrs and bool(HIDES.search(attrs["style"])) or attrs.get("display") == "none" or attrs.get("visibility") in ("hidden", "collapse")
        hide = int(hide or "hidden" in attrs or bool(self.open) and self.open[-1][2] == "shut")
        if kind == "svg" and tag == "svg":
            hide += 1  # but for its text
        elif kind == "svg" and tag in ("text", "foreignobject"):
            hide -= max(("svg", "text", "foreignobject"), key=self._last) == "svg"
        self._enter([tag, hide, None, kind])
        self.hidden += hide
        if not self.hidden:
            self._part(tag)

    def _part(self, tag: str) -> None:
        """Parts of a drawing or formula that stand apart."""
        if tag == "mtr":
            self.page.block(1)
        elif tag in ("text", "foreignobject", "mtd"):
            self.page.flow(" ")

    def _push(self, tag: str, attrs: dict[str, str]) -> None:
        hide = tag in NEVER or "hidden" in attrs or tag == "dialog" and "open" not in attrs or "style" in attrs and bool(HIDES.search(attrs["style"]))
        shut = bool(self.open) and self.open[-1][0] == "details" and self.open[-1][2] == "shut" and tag != "summary"
        page = self.page
        if tag in VOID:
            if not (self.hidden or hide or shut):
                if tag == "br":
                    page.line_end()
                elif tag == "hr":
                    page.block(2)
                elif tag == "input" and attrs.get("type", "text").lower() in ("submit", "button", "reset") and attrs.get("value"):
                    page.flow(f" {attrs['value']} ")
            return
        entry = [tag, hide or shut, None, ""]
        self._enter(entry)
        self.hidden += entry[1]
        if self.hidden:
            if tag == "table":  # cells of a hidden table still nest rightly
                self.grids.append((Grid(), page))
                self.page = Page()
            elif tag in ("td", "th", "caption") and self.grids:
                entry[2] = self.page
                self.page = Page()
                self.grids[-1][0].span = 1
            return
        if tag in ("td", "th", "caption") and self.grids:
            entry[2] = page
            self.page = Page()
            span = attrs.get("colspan", "1")
            self.grids[-1][0].span = min(max(int(span), 1), 1000) if span.isascii() and span.isdigit() and len(span) < 6 else 1
            return
        if tag in SPACED:
            page.block(2 if not (tag in ("ul", "ol", "menu", "dir") and self.where.get("li")) else 1)
        elif tag in BLOCK:
            page.block(1)
        if tag == "table":
            self.tables += 1
            self.grids.append((Grid(), page))
            self.page = Page()
        elif tag == "tr" and self.grids:
            self.grids[-1][0].rows.append([])
        elif tag in ("ol", "ul", "menu", "dir"):
            start = attrs.get("start", "")
            entry[2] = [int(start) if re.fullmatch(r"-?\d{1,9}", start) else 1, -1 if "reversed" in attrs else 1]
        elif tag == "li":
            self.items += 1
            list_at = max(map(self._last, ("ol", "ul", "menu", "dir")))
            holder = self.open[list_at] if list_at >= 0 else None
            mark = "- "
            if holder and holder[0] == "ol" and holder[2]:
                value = attrs.get("value", "")
                n = int(value) if re.fullmatch(r"-?\d{1,9}", value) else holder[2][0]
                holder[2][0], mark = n + holder[2][1], f"{n}. "
            page.indent.append(" " * len(mark))
            page.marker, entry[2] = mark, page
        elif tag in ("dd", "blockquote"):
            page.indent.append("  ")
            entry[2] = page
        elif tag in ("pre", "xmp", "textarea"):
            self.pre += 1
            entry[2] = "pre"
        elif tag == "details" and "open" not in attrs:
            entry[2] = "shut"

    def _close(self) -> str:
        tag, hid, kept, kind = self._leave()
        was_hidden, self.hidden = self.hidden, self.hidden - hid
        if kind:
            if not was_hidden:
                self._part(tag)
            return tag
        if tag in ("td", "th", "caption") and isinstance(kept, Page):
            cell, self.page = self.page, kept
            if not was_hidden and self.grids:
                grid = self.grids[-1][0]
                if tag == "caption":
                    kept.flow(cell.text())
                    kept.block(1)
                else:
                    if not grid.rows:
                        grid.rows.append([])
                    grid.rows[-1].append((cell.text(), grid.span))
            return tag
        if tag == "table" and self.grids:
            grid, outer = self.grids.pop()
            loose, self.page = self.page, outer
            if not was_hidden:
                for text in (loose.text(), grid.text()):
                    if text:
                        outer.keep(text)
                        outer.block(1)
                outer.block(2)
            return tag
        if was_hidden:
            return tag
        page = self.page
        if tag in SPACED:
            page.block(2 if not (tag in ("ul", "ol", "menu", "dir") and self.where.get("li")) else 1)
        elif tag in BLOCK:
            page.block(1)
        if isinstance(kept, Page):
            if kept.indent:
                kept.indent.pop()
            if tag == "li":
                kept.marker = ""
        elif kept == "pre":
            self.pre -= 1
        return tag

    def end(self, tag: str) -> None:
        if self.open and self.open[-1][3]:
            if tag in ("br", "p"):
                while self._foreign():
                    self._close()
            else:
                if self._last(tag) > (self.html[-1] if self.html else -1):
                    self._pop_to(tag)
                    return
        if tag == "br":
            self._leave_head()
        if tag in ("td", "th", "tr", "caption") or tag in SECTIONS:
            if self._has(tag, frozenset(["table"])):
                self._pop_to(tag)
        elif tag in ("html", "body"):
            pass
        elif tag == "br":
            if not self.hidden:
                self.page.line_end()
        elif self._has(tag, TABLE_PARTS if tag != "table" else frozenset()):
            self._pop_to(tag)

    def words(self, text: str) -> None:
        if self.open and self.open[-1][0] == "head" and unescape(text).strip(" \t\n\r\f"):
            self._leave_head()
        if self.hidden or self.open and self.open[-1][2] == "shut":
            return
        if "&" in text:
            text = unescape(text)
        if self.pre:
            self.page.keep(text)
        else:
            self.page.flow(text)

    def run(self, html: str) -> str:
        scan = Scanner(html)
        while True:
            began = scan.at
            text, kind, tag, rest = scan.next()
            if text:
                self.words(text)
            if not kind:
                break
            if kind == "other":
                if rest == "<![CDATA[" and self.open and self.open[-1][3]:
                    begin = began + len(text) + 9
                    stop = html.find("]]>", begin)
                    self.words(html[begin : stop if stop >= 0 else None].replace("&", "&amp;"))
                    scan.at = stop + 3 if stop >= 0 else len(html)
            elif kind == "end":
                self.end(tag)
            elif self.start(tag, rest) and tag in RAW:
                self.words(scan.raw(tag))
                self.end(tag)
        while self.open:
            self._close()
        return self.page.text()


def render(html: str) -> tuple[str, int, int]:
    r = Renderer()
    return r.run(html), r.items, r.tables


def extract_text(pages: DataFrame, html_col: str = "html") -> DataFrame:
    """pages without the html, with text, n_items and n_tables."""
    pages = pages.drop(*[c for c in pages.columns if c.lower() in ("text", "n_items", "n_tables") and c != html_col])
    rest = [c for c in pages.columns if c != html_col]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            done = [(None, 0, 0) if h is None else render(h) for h in frame[html_col]]
            out = frame[rest].copy()
            out["text"], out["n_items"], out["n_tables"] = ([d[i] for d in done] for i in range(3))
            yield out

    schema = T.StructType([pages.schema[c] for c in rest]).add("text", "string").add("n_items", "integer").add("n_tables", "integer")
    return pages.mapInPandas(run, schema)
