"""Partial layout: where text pieces and controls come to stand. One font, no images, no style sheets; bold is kept."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import accumulate

from .dom import Node

BLOCK = frozenset("html body div p form table ul ol li h1 h2 h3 h4 h5 h6 center fieldset blockquote pre hr article nav footer section main header tr td th dl dt dd frameset".split())
SKIP = frozenset("script style head title img select textarea button option #comment".split())
HEADING = {"h1": 32, "h2": 24, "h3": 19}
CONTROLS = frozenset(("select", "input", "textarea", "button"))


@dataclass
class Box:
    """A text piece or a control by its centre and extent."""

    node_id: int
    kind: str
    x: float
    y: float
    w: float
    h: float
    bold: bool
    font_px: int
    text: str
    node: Node | None = None

    @property
    def n_words(self) -> int:
        return len(self.text.split())


def control_size(n: Node, char: int) -> tuple[int, int]:
    if n.tag == "select":
        return max([len(o.all_text()) for o in n.walk() if o.tag == "option"], default=4) * char + 30, 22
    if n.tag == "textarea":
        return int(n.attrs.get("cols") or 20) * char, int(n.attrs.get("rows") or 2) * 20
    kind = n.attrs.get("type", "text").lower()
    if kind in ("checkbox", "radio"):
        return 20, 20
    if kind in ("submit", "reset", "button", "image"):
        return max(len(n.attrs.get("value", "")), 6) * char + 16, 24
    return int(n.attrs.get("size") or 20) * char, 22


class Layout:
    def __init__(self, font_px: int = 16, char_px: int = 8, width: int = 800) -> None:
        self.font, self.char, self.width = font_px, char_px, width
        self.line = font_px + 4

    def run(self, root: Node) -> list[Box]:
        boxes: list[Box] = []
        self._block(root, 0.0, 0.0, float(self.width), False, self.font, boxes)
        return boxes

    # ---- measuring

    def _preferred(self, n: Node, font: int) -> float:
        """Widest line that the node would make if nothing had to wrap."""
        best = line = 0.0
        stack = [(n, font)]
        while stack:
            x, f = stack.pop()
            if x.tag == "#text":
                line += len(_clean(x.text)) * self.char * f / self.font
            elif x.tag in CONTROLS:
                if not (x.tag == "input" and x.attrs.get("type", "").lower() == "hidden"):
                    line += control_size(x, self.char)[0] + self.char
            elif x.tag == "table" and x is not n:
                best, line = max(best, line + sum(self._columns(x, f)), line), 0.0
            elif x.tag == "br" or (x.tag in BLOCK and x is not n):
                best, line = max(best, line), 0.0
                stack += [(c, HEADING.get(x.tag, f)) for c in reversed(x.children)]
            elif x.tag not in SKIP:
                stack += [(c, f) for c in reversed(x.children)]
        return max(best, line)

    def _columns(self, table: Node, font: int) -> list[float]:
        """Widths of a table's columns; what a cell over several columns lacks is shared among them."""
        widths: list[float] = []
        wide = []
        for placed in _grid(table):
            for k, n, _, cell in placed:
                want = max(self._preferred(cell, font), float(_number(cell.attrs.get("width")))) + 8
                widths += [8.0] * (k + n - len(widths))
                if n == 1:
                    widths[k] = max(widths[k], want)
                else:
                    wide.append((n, k, want))
        for n, k, want in sorted(wide):
            lacks = want - sum(widths[k : k + n])
            if lacks > 0:
                widths[k : k + n] = [w + lacks / n for w in widths[k : k + n]]
        return widths

    # ---- placing

    def _block(self, n: Node, x: float, y: float, width: float, bold: bool, font: int, out: list[Box]) -> float:
        """Places a node's content; returns the height used. Children that break lines are placed below each other."""
        line: list[tuple[Node, str, bool, int]] = []
        top = y

        def flush() -> None:
            nonlocal y, line
            if line:
                y += self._inline(line, x, y, width, out)
                line = []

        def visit(c: Node, bold: bool, font: int) -> None:
            nonlocal y
            if c.tag == "#text":
                line.append((c, "text", bold, font))
            elif c.tag in CONTROLS:
                line.append((c, "control", bold, font))
            elif c.tag == "br":
                if line:
                    flush()
                else:
                    y += self.line
            elif c.tag == "table":
                flush()
                y += self._table(c, x, y, width, bold, font, out)
            elif c.tag in BLOCK:
                flush()
                f = HEADING.get(c.tag, font)
                y += self._block(c, x, y, width, bold or c.tag in HEADING, f, out)
            elif c.tag not in SKIP:
                for g in c.children:
                    visit(g, bold or c.tag in ("b", "strong", "th"), font)

        for c in n.children:
            visit(c, bold or n.tag in ("b", "strong", "th"), font)
        flush()
        return y - top

    def _inline(self, items, x: float, y: float, width: float, out: list[Box]) -> float:
        """One run of inline content; adjoining text of one look is one piece. Returns its height."""
        pieces: list[list] = []
        for node, kind, bold, font in items:
            if kind == "text":
                t = _clean(node.text)
                if not t.strip():
                    if pieces and t:
                        pieces.append([None, "gap", " " * len(t), bold, font])
                    continue
                if pieces and pieces[-1][1] == "text" and pieces[-1][3:] == [bold, font]:
                    pieces[-1][2] += t
                else:
                    pieces.append([node, "text", t, bold, font])
            else:
                pieces.append([node, kind, "", bold, font])
        at, row, height = x, 0.0, float(self.line)
        for node, kind, t, bold, font in pieces:
            if kind == "gap":
                at += len(t) * self.char
                continue
            if kind == "text":
                w, h = len(t) * self.char * font / self.font, float(font + 4)
            elif node.tag == "input" and node.attrs.get("type", "").lower() == "hidden":
                continue
            else:
                w, h = map(float, control_size(node, self.char))
            if at > x and at + w > x + width:
                at, row = x, row + height
                height = float(self.line)
            height = max(height, h)
            out.append(Box(node.id, kind, at + w / 2, y + row + h / 2, w, h, bold, font, " ".join(t.split()), node))
            at += w + (self.char if kind == "control" else 0)
        return row + height

    def _table(self, table: Node, x: float, y: float, width: float, bold: bool, font: int, out: list[Box]) -> float:
        cols, top = self._columns(table, font), y
        left = list(accumulate(cols, initial=x))
        below: list[tuple[int, float]] = []  # (rows still to come, bottom) of cells over several rows
        for placed in _grid(table):
            bottom = y + self.line
            for k, n, down, cell in placed:
                at, w = left[k], sum(cols[k : k + n])
                inner: list[Box] = []
                end = y + self._block(cell, at, y, w, bold or cell.tag == "th", font, inner)
                if cell.attrs.get("align") == "right" and inner:
                    shift = at + w - 8 - max(b.x + b.w / 2 for b in inner)
                    for b in inner:
                        b.x += shift
                out += inner
                below.append((down, end))
            below = [(down - 1, end) for down, end in below]
            y = max([bottom, *(end for down, end in below if not down)])
            below = [(down, end) for down, end in below if down]
        return max([y, *(end for _, end in below)]) - top


def _clean(text: str) -> str:
    """White space collapses; hard blanks stay, as blanks."""
    lead, tail = text[:1] in " \n\t\r", text[-1:] in " \n\t\r"
    core = " ".join(text.replace("\r", " ").replace("\n", " ").replace("\t", " ").split(" "))
    core = " ".join(filter(None, core.split(" "))).replace("\xa0", " ")
    return (" " if lead else "") + core + (" " if tail and core else "")


def _number(text: str | None) -> int:
    return int(text) if text and text.isdigit() else 0


def _span(cell: Node, name: str) -> int:
    return min(max(_number(cell.attrs.get(name)), 1), 1000)


def _grid(table: Node):
    """Rows of a table as lists of (column, columns, rows, cell); columns that a cell above reaches into are passed by."""
    taken: dict[int, int] = {}
    for row in _rows(table):
        placed, k = [], 0
        for cell in (c for c in row.children if c.tag in ("td", "th")):
            while k in taken:
                k += 1
            n = _span(cell, "colspan")
            placed.append((k, n, _span(cell, "rowspan"), cell))
            k += n
        taken = {c: left - 1 for c, left in taken.items() if left > 1}
        taken |= {c: down - 1 for k, n, down, _ in placed if down > 1 for c in range(k, k + n)}
        yield placed


def _rows(table: Node):
    for c in table.children:
        if c.tag == "tr":
            yield c
        elif c.tag in ("tbody", "thead", "tfoot"):
            yield from (r for r in c.children if r.tag == "tr")
