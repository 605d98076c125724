"""What of a page the layout of one form needs: the form's subtree under its path to the root."""

from __future__ import annotations

from .dom import Node


def form_context(form: Node) -> Node:
    """A copy of the path from the root to the form, with the form's whole subtree and nothing beside it."""
    top = Node(form.id, None, form.tag, form.attrs)
    top.children, top.pre, top.post = form.children, form.pre, form.post
    for a in form.ancestors():
        up = Node(a.id, None, a.tag, a.attrs)
        up.pre, up.post = a.pre, a.post
        up.children = [top]
        top.parent = up
        top = up
    return top
