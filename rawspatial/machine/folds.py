"""Map, fold and flush machines.

A map machine turns one symbol into any number of values and keeps no state. A fold machine adds
symbols to a state; if its addition is associative a fragment is one state, else it must keep the symbols until
they can run in order. A flush machine also has symbols that put the state out and start anew: its
fragment is the state before the first of these, what was put out between them, and the state after the last.
"""

from __future__ import annotations

import dataclasses
from collections.abc import Callable, Iterable
from typing import Any


@dataclasses.dataclass(frozen=True)
class MapMachine:
    f: Callable[[Any], Iterable]

    def run(self, symbols: Iterable) -> list:
        return [y for x in symbols for y in self.f(x)]


@dataclasses.dataclass(frozen=True)
class FoldMachine:
    """lift: symbol -> state; add: state, state -> state; zero: the neutral state."""

    lift: Callable
    add: Callable
    zero: Any
    associative: bool = True

    def fragment(self, symbols: Iterable):
        if not self.associative:
            return list(symbols)
        state = self.zero
        for x in symbols:
            state = self.add(state, self.lift(x))
        return state

    def merge(self, a, b):
        return self.add(a, b) if self.associative else a + b

    def result(self, fragment):
        if self.associative:
            return fragment
        state = self.zero
        for x in fragment:
            state = self.add(state, self.lift(x))
        return state


@dataclasses.dataclass(frozen=True)
class FlushFragment:
    head: Any
    outs: tuple
    tail: Any
    flushed: bool


@dataclasses.dataclass(frozen=True)
class FlushMachine:
    """A fold that `is_flush` symbols interrupt: they put out emit(state) and reset it."""

    lift: Callable
    add: Callable
    zero: Any
    is_flush: Callable
    emit: Callable

    def fragment(self, symbols: Iterable) -> FlushFragment:
        head, outs, state, flushed = self.zero, [], self.zero, False
        for x in symbols:
            if not self.is_flush(x):
                state = self.add(state, self.lift(x))
            elif not flushed:
                head, state, flushed = state, self.zero, True
            else:
                outs.append(self.emit(state))
                state = self.zero
        return FlushFragment(head if flushed else state, tuple(outs), state if flushed else self.zero, flushed)

    def merge(self, a: FlushFragment, b: FlushFragment) -> FlushFragment:
        if not a.flushed and not b.flushed:
            return FlushFragment(self.add(a.head, b.head), (), self.zero, False)
        if not a.flushed:
            return FlushFragment(self.add(a.head, b.head), b.outs, b.tail, True)
        if not b.flushed:
            return FlushFragment(a.head, a.outs, self.add(a.tail, b.head), True)
        return FlushFragment(a.head, (*a.outs, self.emit(self.add(a.tail, b.head)), *b.outs), b.tail, True)

    def result(self, f: FlushFragment) -> list:
        """What a run from the start puts out: the head belongs to the first flush."""
        return [self.emit(f.head), *f.outs] if f.flushed else []
