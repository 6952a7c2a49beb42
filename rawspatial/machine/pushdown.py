"""Bracket structure of a block whose context is unknown.

A block's fragment is the closers that meet no opener of the block, then the openers left over. Two
fragments merge by cancelling the right one's closers against the left one's openers.
"""

from __future__ import annotations

import dataclasses
import json
import re

import numpy as np

from . import jsonlex
from .core import Machine, from_rules

PAIRS = {ord("}"): ord("{"), ord("]"): ord("["), ord(")"): ord("(")}
OPENERS = set(PAIRS.values())
_STEP, _OPENER = np.zeros(256, np.int8), np.zeros(256, np.uint8)
for _c, _o in PAIRS.items():
    _STEP[_o], _STEP[_c], _OPENER[_c] = 1, -1, _o


@dataclasses.dataclass(frozen=True)
class Brackets:
    """closes: openers that the unmatched closers need, in order; opens: openers left; dead: kinds that do not fit."""

    closes: bytes = b""
    opens: bytes = b""
    dead: bool = False

    @staticmethod
    def of(symbols: bytes) -> Brackets:
        """All brackets at once: those of one level stand in turn, so each closer's opener is the one before it there."""
        c = np.frombuffer(symbols, np.uint8)
        c = c[_STEP[c] != 0]
        up = _STEP[c] > 0
        level = np.cumsum(_STEP[c], dtype=np.int64) + ~up
        order = np.argsort(level, kind="stable")
        kind, same = c[order], np.diff(level[order]) == 0
        pair = np.zeros(len(c) + 1, bool)  # whether a bracket and the next one of its level are a pair
        pair[:-2] = same & up[order][:-1] if len(c) > 1 else pair[:-2]
        left, right = kind[:-1][pair[:-2]], kind[1:][pair[:-2]]
        if (left != _OPENER[right]).any():
            return Brackets(dead=True)
        alone = np.ones(len(c), bool)
        first = np.flatnonzero(pair[:-1])
        alone[first] = alone[first + 1] = False
        rest = np.sort(order[alone])
        return Brackets(_OPENER[c[rest[~up[rest]]]].tobytes(), c[rest[up[rest]]].tobytes())

    @staticmethod
    def serial(symbols: bytes) -> Brackets:
        """The same with a stack, bracket by bracket."""
        closes, opens = bytearray(), bytearray()
        for c in symbols:
            if c in OPENERS:
                opens.append(c)
            elif c in PAIRS:
                if not opens:
                    closes.append(PAIRS[c])
                elif opens.pop() != PAIRS[c]:
                    return Brackets(dead=True)
        return Brackets(bytes(closes), bytes(opens))

    def merge(self, other: Brackets) -> Brackets:
        if self.dead or other.dead:
            return Brackets(dead=True)
        k = min(len(self.opens), len(other.closes))
        if k and self.opens[len(self.opens) - k :][::-1] != other.closes[:k]:
            return Brackets(dead=True)
        return Brackets(self.closes + other.closes[k:], self.opens[: len(self.opens) - k] + other.opens)

    @property
    def net(self) -> int:
        return len(self.opens) - len(self.closes)


def geometry_rules(depth: int):
    """Step function of nested coordinate brackets, at most `depth` deep: the state is the depth, or dead."""

    def step(state, byte: int):
        if state == "dead":
            return state, False
        if byte == ord("["):
            return (state + 1 if state < depth else "dead"), False
        if byte == ord("]"):
            return (state - 1 if state else "dead"), state == 1
        return (state if byte in b"0123456789+-.eE, \t\r\n" else "dead"), False

    return step


def geometry_finite(depth: int) -> Machine:
    """The finite form: a state a level, and dead. It puts out where the outermost bracket closes."""
    return from_rules(0, geometry_rules(depth))


def geometry_nondeterministic(depth: int) -> Machine:
    """The same language from a machine that guesses at each bracket whether it closes the geometry, made deterministic."""
    moves: dict = {}
    for d in range(depth + 1):
        own = moves.setdefault(d, {})
        for b in b"0123456789+-.eE, \t\r\n":
            own.setdefault(b, set()).add(d)
        if d < depth:
            own.setdefault(ord("["), set()).add(d + 1)
        if d:
            own.setdefault(ord("]"), set()).add(d - 1)
            if d == 1:
                own[ord("]")].add("closed")
    start = frozenset({0})

    def step(states, byte: int):
        to = frozenset(t for s in states for t in moves.get(s, {}).get(byte, ()))
        return to, "closed" in to

    return from_rules(start, step)


def geometry_pushdown(data: bytes) -> tuple[bool, list[int]]:
    """The pushdown form, one state and a stack: whether brackets fit, and where the outermost one closes."""
    out, stack = [], 0
    for i, b in enumerate(data):
        stack += (b == ord("[")) - (b == ord("]"))
        if stack < 0:
            return False, out
        if b == ord("]") and not stack:
            out.append(i)
    return stack == 0, out


def members(data: bytes, name: str, depth: int, state: int = jsonlex.OUTSIDE, start: int = 0):
    """(place behind the colon) of every member of a name whose object lies `depth` brackets deep: a path filter on the lexer's output.

    state and start: lexer state and depth at the data's start.
    """
    at, after, lexed = jsonlex.structure(data, state)
    before = np.concatenate([[0], after]) + start
    for m in re.finditer(rb'"' + re.escape(name.encode()) + rb'"\s*:\s*', data[: len(lexed.outside)]):
        if (m.start() == 0 or lexed.outside[m.start() - 1]) and before[np.searchsorted(at, m.start())] == depth:
            yield m.end()


_SCALAR = re.compile(rb'-?\d+(?:\.\d+)?(?:[eE][+-]?\d+)?|true|false|null|"(?:[^"\\]|\\.)*"')


def extract(data: bytes, path: list[str]):
    """The scalar at a path of member names, or None: each name is looked for at its depth, inside the member before it."""
    lo, hi = 0, len(data)
    for k, name in enumerate(path):
        place = next((p for p in members(data, name, k + 1) if lo <= p < hi), None)
        if place is None:
            return None
        lo = place
        if k + 1 < len(path):
            if data[lo : lo + 1] != b"{":
                return None
            at, after, _ = jsonlex.structure(data, jsonlex.OUTSIDE)
            ends = at[(at > lo) & (after == k + 1)]
            hi = int(ends[0]) if len(ends) else len(data)
    m = _SCALAR.match(data, lo)
    return json.loads(m[0]) if m else None
