"""A tolerant tree builder: open tags imply the ends that HTML leaves out."""

from __future__ import annotations

from html.parser import HTMLParser

VOID = frozenset("area base br col embed hr img input link meta param source track wbr frame".split())
#: An opening tag ends these open ones, up to the nearest barrier.
ENDS = {
    "p": {"p"}, "li": {"li"}, "option": {"option"}, "optgroup": {"option", "optgroup"}, "tr": {"tr", "td", "th", "p"}, "td": {"td", "th", "p"}, "th": {"td", "th", "p"},
    "div": {"p"}, "table": {"p"}, "ul": {"p"}, "h1": {"p"}, "h2": {"p"}, "h3": {"p"}, "form": {"p"},
}
BARRIER = {"tr": {"table"}, "td": {"table", "tr"}, "th": {"table", "tr"}, "li": {"ul", "ol"}, "option": {"select"}, "optgroup": {"select"}}


class Node:
    """An element, or text where tag is '#text'. pre and post number the tree: ancestors enclose their descendants."""

    __slots__ = ("id", "parent", "tag", "attrs", "text", "children", "pre", "post")

    def __init__(self, nid: int, parent: Node | None, tag: str, attrs: dict, text: str = "") -> None:
        self.id, self.parent, self.tag, self.attrs, self.text = nid, parent, tag, attrs, text
        self.children: list[Node] = []
        self.pre = self.post = 0

    def walk(self):
        stack = [self]
        while stack:
            n = stack.pop()
            yield n
            stack.extend(reversed(n.children))

    def ancestors(self):
        n = self.parent
        while n is not None:
            yield n
            n = n.parent

    def all_text(self) -> str:
        return " ".join(" ".join(n.text.split()) for n in self.walk() if n.tag == "#text").strip()


class _Builder(HTMLParser):
    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.root = Node(0, None, "#root", {})
        self.at, self.n = self.root, 1

    def _add(self, tag: str, attrs: dict, text: str = "") -> Node:
        node = Node(self.n, self.at, tag, attrs, text)
        self.n += 1
        self.at.children.append(node)
        return node

    def handle_starttag(self, tag, attrs) -> None:
        ends, stop = ENDS.get(tag, ()), BARRIER.get(tag, set()) | {"form"}
        probe, close = self.at, None
        while probe is not self.root and ends and probe.tag not in stop:
            if probe.tag in ends:
                close = probe
            probe = probe.parent
        if close is not None:
            self.at = close.parent
        node = self._add(tag, {k: (v if v is not None else "") for k, v in attrs})
        if tag not in VOID:
            self.at = node

    def handle_startendtag(self, tag, attrs) -> None:
        self.handle_starttag(tag, attrs)
        if tag not in VOID and self.at.tag == tag:
            self.at = self.at.parent

    def handle_endtag(self, tag) -> None:
        probe = self.at
        while probe is not self.root and probe.tag != tag:
            if probe.tag in ("table", "form") and tag not in ("table", "form", "body", "html"):
                return
            probe = probe.parent
        if probe is not self.root:
            self.at = probe.parent

    def handle_data(self, data) -> None:
        if data and self.at.tag not in ("script", "style"):
            self._add("#text", {}, data)


def parse(html: str) -> Node:
    """The tree of a page, numbered."""
    b = _Builder()
    b.feed(html or "")
    b.close()
    clock = 0
    stack = [(b.root, False)]
    while stack:
        n, done = stack.pop()
        if done:
            n.post = clock
        else:
            n.pre = clock
            stack.append((n, True))
            stack.extend((c, False) for c in reversed(n.children))
        clock += 1
    return b.root


def rows(html: str):
    """Node rows for a table function: node_id, parent_id, pre, post, tag, text."""
    for n in parse(html).walk():
        if n.parent is not None:
            yield n.id, n.parent.id, n.pre, n.post, n.tag, n.text if n.tag == "#text" else None
