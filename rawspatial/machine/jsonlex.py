"""The JSON lexer over blocks cut anywhere, vectorised over bytes.

States: 0 outside strings, 1 in a string, 2 in a string behind a backslash, 3 dead. Outside strings
only a few bytes are legal, which kills nearly every wrong start state within some bytes.
"""

from __future__ import annotations

import dataclasses

import numpy as np

OUTSIDE, STRING, ESCAPE, DEAD = range(4)
_LEGAL = np.zeros(256, bool)
_LEGAL[[*b' \t\r\n{}[],:"+-.0123456789', *b"truefalsnE"]] = True
_UP = np.zeros(256, np.int8)
_UP[[*b"{["]] = 1
_UP[[*b"}]"]] = -1
_BRACKET = _UP != 0


#: Bytes worked on at a time: a first few, in which wrong start states die, then what a cache holds.
FIRST, CHUNK = 1 << 12, 1 << 18


@dataclasses.dataclass
class Lexed:
    """end state, bytes outside strings (mask), net depth, its least, and whether the start state is possible.

    Of an impossible start state the mask ends where it was found out.
    """

    end: int
    outside: np.ndarray
    net: int
    low: int
    alive: bool


def _chunk(buf: np.ndarray, state: int) -> tuple[int, np.ndarray]:
    """End state and mask of the bytes outside strings."""
    quotes, tail = buf == 34, False
    slash = np.flatnonzero(buf == 92)
    if state == ESCAPE:
        quotes[0] = False
    if len(slash):
        first = np.flatnonzero(np.diff(slash, prepend=-2) != 1)
        runs = np.diff(first, append=len(slash))
        if state == ESCAPE and slash[0] == 0:
            runs[0] -= 1  # the first one is itself escaped
        behind = slash[np.append(first[1:], len(slash)) - 1][runs % 2 == 1] + 1
        tail = len(behind) > 0 and behind[-1] == len(buf)
        quotes[behind[:-1] if tail else behind] = False
    inside = np.bitwise_xor.accumulate(quotes.view(np.uint8))
    if state != OUTSIDE:
        inside ^= 1
    return (ESCAPE if tail else STRING) if inside[-1] else OUTSIDE, (inside == 0) & ~quotes


def structure(data: bytes, start: int) -> tuple[np.ndarray, np.ndarray, Lexed]:
    """Positions of brackets outside strings, the depth after each (from 0 at the block's start), and the lexer's result."""
    buf, state, alive = np.frombuffer(data, np.uint8), start, start != DEAD
    outside, at, a = np.zeros(len(buf), bool), [], 0
    while a < len(buf) and alive:
        z = min(len(buf), a + (CHUNK if a else FIRST))
        part = buf[a:z]
        state, outside[a:z] = _chunk(part, state)
        alive = bool((_LEGAL[part] | ~outside[a:z]).all())
        at.append(np.flatnonzero(outside[a:z] & _BRACKET[part]) + a)
        a = z
    at = np.concatenate(at) if at else np.zeros(0, np.int64)
    depth = np.cumsum(_UP[buf[at]], dtype=np.int64)
    return at, depth, Lexed(state, outside[:a], int(depth[-1]) if len(at) else 0, min(0, int(depth.min())) if len(at) else 0, alive)


def lex(data: bytes, start: int) -> Lexed:
    return structure(data, start)[2]


def serial(data: bytes, state: int) -> int:
    """The lexer byte by byte, for tests."""
    for b in data:
        if state == OUTSIDE:
            state = STRING if b == 34 else OUTSIDE if _LEGAL[b] else DEAD
        elif state == STRING:
            state = OUTSIDE if b == 34 else ESCAPE if b == 92 else STRING
        elif state == ESCAPE:
            state = STRING
    return state
