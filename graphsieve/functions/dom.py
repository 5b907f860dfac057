"""Tag trees of web pages, for the graph family of pages."""

from __future__ import annotations

import re

_TAG = re.compile(r"<!--.*?-->|<!.*?>|<(/?)([a-zA-Z][a-zA-Z0-9]*)[^>]*?(/?)>", re.S)
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
RAW = ("script", "style")


def tag_edges(page: str | None) -> list[tuple[int, str, int]]:
    """``(node, tag, parent)`` of every opened element, parent -1 for roots; bodies of scripts and styles are skipped, an
    end tag closes the nearest open element of its name, a paragraph closes an open one."""
    out: list[tuple[int, str, int]] = []
    stack: list[tuple[int, str]] = []
    at, page = 0, page or ""
    while m := _TAG.search(page, at):
        at = m.end()
        if not m[2]:
            continue
        tag = m[2].lower()
        if m[1]:
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][1] == tag:
                    del stack[i:]
                    break
            continue
        if tag == "p":
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][1] == "p":
                    del stack[i:]
                    break
        out.append((len(out), tag, stack[-1][0] if stack else -1))
        if tag in RAW:
            end = page.lower().find(f"</{tag}", at)
            at = len(page) if end < 0 else page.find(">", end) + 1 or len(page)
        elif tag not in VOID and not m[3]:
            stack.append((out[-1][0], tag))
    return out
