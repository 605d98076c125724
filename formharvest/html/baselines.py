"""Simpler label techniques: the order of the markup alone, and the nesting of tags alone."""

from __future__ import annotations

from .dom import Node


def _texts(form: Node):
    return [n for n in form.walk() if n.tag == "#text" and n.text.strip() and not any(a.tag in ("select", "option", "textarea", "button") for a in n.ancestors())]


def _show(n: Node) -> str:
    return " ".join(n.text.split())


def preceding_text(form: Node, control: Node) -> str | None:
    """The nearest text before a control in the markup."""
    return _show(max((t for t in _texts(form) if t.pre < control.pre), key=lambda t: t.pre, default=Node(0, None, "", {}))) or None


def following_text(form: Node, control: Node) -> str | None:
    """The nearest text after it."""
    return _show(min((t for t in _texts(form) if t.pre > control.pre), key=lambda t: t.pre, default=Node(0, None, "", {}))) or None


def dom_label(form: Node, control: Node) -> str | None:
    """The text of a label tag that names or encloses the control; layout tables say nothing to this technique."""
    for n in form.walk():
        if n.tag == "label" and ((n.attrs.get("for") and n.attrs["for"] == control.attrs.get("id")) or any(a is n for a in control.ancestors())):
            return n.all_text() or None
    return None


def legend(control: Node) -> str | None:
    for a in control.ancestors():
        if a.tag == "fieldset":
            return next((c.all_text() for c in a.children if c.tag == "legend"), None)
    return None
