"""Element trees of HTML pages, as (place, parent place, tag, depth) rows below a ``#doc`` root."""

from __future__ import annotations

import re

# How broken markup is read.
TOKEN = re.compile(r"<!--.*?-->|<!.*?>|<(/?)([a-zA-Z][a-zA-Z0-9]*)[^>]*>", re.DOTALL)
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
RAW = frozenset(("script", "style"))
ENDS = {tag: re.compile(f"</{tag}", re.IGNORECASE) for tag in RAW}
CLOSES_P = frozenset("address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())


def elements(page: str) -> list[tuple[int, int, str, int]]:
    """Elements in document order; an unclosed ``p`` ends where the next block starts."""
    out = [(0, -1, "#doc", 0)]
    open_: list[tuple[int, str]] = [(0, "#doc")]
    at = 0
    while m := TOKEN.search(page, at):
        at = m.end()
        if not m[2]:
            continue
        tag = m[2].lower()
        if m[1]:
            places = [i for i, (_, t) in enumerate(open_) if t == tag]
            if places:
                del open_[places[-1] :]
            continue
        if tag in CLOSES_P:
            places = [i for i, (_, t) in enumerate(open_) if t == "p"]
            if places:
                del open_[places[-1] :]
        out.append((len(out), open_[-1][0], tag, len(open_)))
        if tag in RAW:
            end = ENDS[tag].search(page, at)
            at = page.find(">", end.end()) + 1 or len(page) if end else len(page)
        elif tag not in VOID:
            open_.append((len(out) - 1, tag))
    return out
