"""The lexer of HTML-like markup as a finite machine: text, tags, quotes, comments, raw elements."""

from __future__ import annotations

import functools

from .core import Machine, from_rules

RAW = ("script", "style")


def _rules(state, b: int):
    """States are tuples; a tag's opening '<' is put out one byte later, when it is known to open a tag."""
    c = chr(b).lower()
    kind = state[0]
    if kind == "text":
        return (("lt",) if c == "<" else ("text",)), False
    if kind == "lt":
        if c == "!":
            return ("bang", ""), False
        if c == "/":
            return ("close",), True
        if c.isalpha() and b < 128:
            return ("name", c if any(r.startswith(c) for r in RAW) else "?"), True
        return (("lt",) if c == "<" else ("text",)), False
    if kind == "close":
        return (("text",) if c == ">" else ("close",)), False
    if kind == "name":
        if c == ">":
            return (("raw", state[1], "") if state[1] in RAW else ("text",)), False
        if c.isspace() or c == "/":
            return ("tag", state[1] if state[1] in RAW else ""), False
        seen = state[1] + c
        return ("name", seen if any(r.startswith(seen) for r in RAW) else "?"), False
    if kind == "tag":
        if c == ">":
            return (("raw", state[1], "") if state[1] else ("text",)), False
        return (("quote", state[1], c) if c in "\"'" else state), False
    if kind == "quote":
        return (("tag", state[1]) if c == state[2] else state), False
    if kind == "bang":
        if c == ">":
            return ("text",), False
        if state[1] == "" and c == "-":
            return ("bang", "-"), False
        if state[1] == "-" and c == "-":
            return ("comment", ""), False
        return ("bang", "?"), False
    if kind == "comment":
        if c == "-":
            return ("comment", (state[1] + "-")[-2:]), False
        return (("text",) if c == ">" and state[1] == "--" else ("comment", "")), False
    # raw text ends at its own closing tag, whose '<' is put out when the name is complete
    goal = f"</{state[1]}"
    seen = state[2] + c
    if seen == goal:
        return ("close",), True
    if goal.startswith(seen):
        return ("raw", state[1], seen), False
    return ("raw", state[1], "<" if c == "<" else ""), False


@functools.cache
def machine() -> Machine:
    return from_rules(("text",), _rules)


def _flagged(state, b: int):
    """As _rules, with whether the last byte of an open tag was '/': the '>' behind it is put out too."""
    inner, slash = state
    to, out = _rules(inner, b)
    open_ = inner[0] in ("name", "tag")
    return (to, open_ and b == 47), out or (open_ and slash and b == 62)


@functools.cache
def self_closing() -> Machine:
    """The machine that also puts out the '>' of every self-closing tag, however long the tag is."""
    return from_rules((("text",), False), _flagged)


@functools.cache
def raw_close_width() -> dict[str, int]:
    """Bytes between a raw element's closing '<' and the byte at which it is put out."""
    return {r: len(r) + 1 for r in RAW}
