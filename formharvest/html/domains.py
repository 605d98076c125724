"""Values of finite elements: options of a list, captions of radio buttons and checkboxes."""

from __future__ import annotations

from .dom import Node
from .labels import candidates
from .layout import Box


def select_options(node: Node) -> list[tuple[str, str]]:
    """(shown, internal) of the options in order; the internal value is the shown one where none is given."""
    return [(o.all_text(), o.attrs.get("value", o.all_text())) for o in node.walk() if o.tag == "option"]


def caption(control: Box, pieces: list[Box], max_words: int = 6, domain_side: str = "right_first") -> Box | None:
    """The text that belongs to one radio button or checkbox."""
    found = candidates(control.x, control.y, control.w, control.h, pieces, max_words)
    order = ("right", "left", "below", "above") if domain_side == "right_first" else ("left", "above", "right", "below")
    return next((found[s][1] for s in order if s in found), None)
