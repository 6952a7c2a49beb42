"""Machines, fragments and their merge.

A machine reads symbols from a known state. Its fragment over a block is what it would do from every
state: the end state, and what it puts out, each by start state. Fragments merge associatively, so blocks
can be worked on in any order and any place.
"""

from __future__ import annotations

import dataclasses
from collections.abc import Callable

import numpy as np


@dataclasses.dataclass(frozen=True)
class Machine:
    """states 0..n-1, start, table[state, byte] -> state, and emit[state, byte]: whether the move puts out its position."""

    n: int
    start: int
    table: np.ndarray
    emit: np.ndarray
    names: tuple[str, ...] = ()

    def serial(self, data: bytes, state: int | None = None) -> tuple[int, list[int]]:
        """End state and positions put out, byte by byte: the reference for every other way to run."""
        s, out = self.start if state is None else state, []
        table, emit = self.table, self.emit
        for i, b in enumerate(data):
            if emit[s, b]:
                out.append(i)
            s = int(table[s, b])
        return s, out

    def restrict(self, anchor: int) -> list[int]:
        """Start states that can follow the anchor byte: blocks cut behind it need only these."""
        return sorted(set(self.table[:, anchor].tolist()))


@dataclasses.dataclass
class Fragment:
    """ends[s]: end state from s; outs[s]: positions put out from s; length: symbols read. Equal outputs share one list."""

    ends: tuple[int, ...]
    outs: tuple[tuple[int, ...], ...]
    length: int = 0

    def apply(self, start: int) -> tuple[int, tuple[int, ...]]:
        return self.ends[start], self.outs[start]


def identity(n: int) -> Fragment:
    return Fragment(tuple(range(n)), ((),) * n, 0)


#: Bytes that lanes run between two looks for lanes that have met.
STRIDE = 32
#: A longer block is lifted as pieces of this size side by side, which are then merged.
PIECE = 1 << 12


@dataclasses.dataclass
class Lifted:
    """Fragments of many blocks in arrays: ends and which[block, start], and the distinct outputs of each block one after
    the other: those of block b are lists first[b] to first[b + 1], list i being values[edges[i] : edges[i + 1]]."""

    live: list[int]
    ends: np.ndarray
    which: np.ndarray
    first: np.ndarray
    edges: np.ndarray
    values: np.ndarray
    sizes: np.ndarray


def lift_arrays(machine: Machine, blocks: list[bytes], starts: list[int] | None = None) -> Lifted:
    """Fragments of many blocks at once. A lane is a block in a state; all lanes take a byte at each step, and lanes
    of a block that meet run on as one, so the work falls as they converge."""
    live = list(range(machine.n)) if starts is None else starts
    n, k = len(blocks), len(live)
    sizes = np.array([len(b) for b in blocks], np.int64)
    longest = int(sizes.max(initial=0))
    # the byte behind a block's end leaves every state as it is
    table = np.concatenate([machine.table, np.arange(machine.n)[:, None]], axis=1).astype(np.int32).ravel() * 257
    emit = np.concatenate([machine.emit, np.zeros((machine.n, 1), bool)], axis=1).ravel()
    text = np.full((longest, n), 256, np.int32)
    flat = np.frombuffer(b"".join(blocks), np.uint8)
    text[np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes), np.repeat(np.arange(n), sizes)] = flat
    block, row = np.repeat(np.arange(n), k), np.tile(np.array(live, np.int32) * 257, n)  # a state as its row of the table
    lane, found, a, stride = np.arange(n * k).reshape(n, k), [], 0, 4
    while a < longest:
        at, lanes, alone = [], [], len(block) == n and bool((block == np.arange(n)).all())
        for i in range(a, min(longest, a + stride)):
            cell = row + (text[i] if alone else text[i][block])
            hit = np.flatnonzero(emit[cell])
            if len(hit):
                lanes.append(hit)
                at.append(np.full(len(hit), i))
            row = table[cell]
        if at:
            found.append((lane, np.concatenate(lanes), np.concatenate(at), len(block)))
        a, stride = a + stride, min(2 * stride, STRIDE)
        if not alone:
            key, back = np.unique(block * machine.n + row // 257, return_inverse=True)
            if len(key) < len(block):
                block, row, lane = key // machine.n, (key % machine.n * 257).astype(np.int32), back[lane]
    return _gathered(live, lane, row // 257, found, sizes)


def _gathered(live, lane, state, found, sizes) -> Lifted:
    """Outputs by block and start: the stretches of the lanes that a start ran through, equal ways being one list."""
    n, k = lane.shape
    way, weights = np.zeros((n, k), np.uint64), np.random.default_rng(5).integers(1, 1 << 63, max(1, len(found)), np.uint64) * np.uint64(2) + np.uint64(1)
    for s, (lanes, hit, _, count) in enumerate(found):
        some = np.bincount(hit, minlength=count) > 0
        way += np.where(some[lanes], (lanes + 1).astype(np.uint64), 0) * weights[s]
    key = np.empty(n * k, [("block", np.int64), ("way", np.uint64)])
    key["block"], key["way"] = np.repeat(np.arange(n), k), way.ravel()
    distinct, seat, back = np.unique(key, return_index=True, return_inverse=True)
    first = np.searchsorted(distinct["block"], np.arange(n + 1))
    begins, lengths, values, base = [], [], [np.zeros(0, np.int64)], 0
    for lanes, hit, at, count in found:
        order = np.argsort(hit, kind="stable")
        edge = np.concatenate([[0], np.cumsum(np.bincount(hit, minlength=count))])
        mine = lanes.ravel()[seat]
        begins.append(base + edge[mine])
        lengths.append(edge[mine + 1] - edge[mine])
        values.append(at[order])
        base += len(at)
    begins, lengths = (np.stack(x, axis=1).ravel() if x else np.zeros(0, np.int64) for x in (begins, lengths))
    done = np.cumsum(lengths) - lengths
    place = np.repeat(begins - done, lengths) + np.arange(int(lengths.sum()))
    edges = np.concatenate([[0], np.cumsum(lengths.reshape(len(distinct), -1).sum(axis=1))]) if len(found) else np.zeros(len(distinct) + 1, np.int64)
    return Lifted(live, state[lane], back.reshape(n, k) - first[:-1, None], first, edges, np.concatenate(values)[place], sizes)


def lift_many(machine: Machine, blocks: list[bytes], starts: list[int] | None = None) -> list[Fragment]:
    """Fragments of many blocks, lifted side by side."""
    x = lift_arrays(machine, blocks, starts)
    out = []
    for b in range(len(blocks)):
        lists = [tuple(x.values[x.edges[i] : x.edges[i + 1]].tolist()) for i in range(x.first[b], x.first[b + 1])]
        ends, outs = [-1] * machine.n, [()] * machine.n
        for j, s in enumerate(x.live):
            ends[s], outs[s] = int(x.ends[b, j]), lists[x.which[b, j]]
        out.append(Fragment(tuple(ends), tuple(outs), int(x.sizes[b])))
    return out


def lift(machine: Machine, data: bytes, starts: list[int] | None = None) -> Fragment:
    """The fragment of a block: its pieces' fragments, merged as a tree."""
    if len(data) <= PIECE:
        return lift_many(machine, [data], starts)[0]
    first, *rest = [data[i : i + PIECE] for i in range(0, len(data), PIECE)]
    parts = lift_many(machine, [first], starts) + lift_many(machine, rest)
    while len(parts) > 1:
        parts = [merge(x, y) for x, y in zip(parts[::2], parts[1::2], strict=False)] + parts[len(parts) & ~1 :]
    return parts[0]


def lift_maps(machine: Machine, data: bytes) -> tuple[int, ...]:
    """The state map alone by doubling: byte maps compose pairwise, in log n vectorised rounds."""
    if not data:
        return tuple(range(machine.n))
    maps = machine.table[:, np.frombuffer(data, np.uint8)].T
    while len(maps) > 1:
        tail = maps[-1:] if len(maps) % 2 else maps[:0]
        left, right = maps[0 : len(maps) // 2 * 2 : 2], maps[1::2]
        maps = np.concatenate([np.take_along_axis(right, left, axis=1), tail])
    return tuple(int(x) for x in maps[0])


def merge(a: Fragment, b: Fragment) -> Fragment:
    ends = tuple(b.ends[e] if e >= 0 else -1 for e in a.ends)
    outs = tuple(a.outs[s] + (tuple(p + a.length for p in b.outs[e]) if e >= 0 else ()) for s, e in enumerate(a.ends))
    return Fragment(ends, outs, a.length + b.length)


def converged(f: Fragment) -> bool:
    return len(set(f.ends)) == 1


def convergence(machine: Machine, data: bytes) -> int | None:
    """Symbols after which one end state is left; None if the block ends before."""
    state = np.arange(machine.n)
    for i, b in enumerate(data):
        state = np.unique(machine.table[state, b])
        if len(state) == 1:
            return i + 1
    return None


def close_under_composition(machine: Machine, most: int = 4096) -> dict[tuple[int, ...], int] | None:
    """All maps that blocks can have, numbered; None beyond `most`, where maps are composed as they come."""
    letters = {tuple(int(x) for x in machine.table[:, b]) for b in range(256)}
    found, edge = {tuple(range(machine.n)): 0}, [tuple(range(machine.n))]
    while edge:
        f = edge.pop()
        for g in letters:
            h = tuple(g[x] for x in f)
            if h not in found:
                if len(found) >= most:
                    return None
                found[h] = len(found)
                edge.append(h)
    return found


def compose(first: Machine, second_symbols: Callable[[int, int], int], second: Machine) -> Machine:
    """Both machines in one pass: what the first puts out at (state, byte) is a symbol that the second reads at once.

    second_symbols gives the byte for the second, or -1 for none. Product states; the outputs are the second's.
    """
    n = first.n * second.n
    table, emit = np.zeros((n, 256), np.int64), np.zeros((n, 256), bool)
    for s in range(first.n):
        for b in range(256):
            symbol = second_symbols(s, b)
            for t in range(second.n):
                to = t if symbol < 0 else int(second.table[t, symbol])
                table[s * second.n + t, b] = int(first.table[s, b]) * second.n + to
                emit[s * second.n + t, b] = symbol >= 0 and bool(second.emit[t, symbol])
    return Machine(n, first.start * second.n + second.start, table, emit)


def pattern_machine(pattern: bytes) -> Machine:
    """Finds all places where the pattern ends, overlaps included: states are lengths of matched prefixes."""
    n = len(pattern)
    table, emit = np.zeros((n + 1, 256), np.int64), np.zeros((n + 1, 256), bool)
    for s in range(n + 1):
        for b in range(256):
            seen = pattern[:s] + bytes([b])
            k = min(n, len(seen))
            while k and seen[-k:] != pattern[:k]:
                k -= 1
            table[s, b], emit[s, b] = k, k == n
    return Machine(n + 1, 0, table, emit)


def from_rules(start, rules: Callable, most: int = 512) -> Machine:
    """A machine from a step function rules(state, byte) -> (state, emits), its states found by search from the start."""
    number, edge, rows, outs = {start: 0}, [start], [], []
    while edge:
        s = edge.pop(0)
        row, out = [], []
        for b in range(256):
            t, e = rules(s, b)
            if t not in number:
                if len(number) >= most:
                    raise ValueError("too many states")
                number[t] = len(number)
                edge.append(t)
            row.append(number[t])
            out.append(e)
        rows.append(row)
        outs.append(out)
    return Machine(len(rows), 0, np.array(rows), np.array(outs, bool), tuple(map(str, number)))


def determinise(moves: dict, start, final: set) -> Machine:
    """A deterministic machine from moves[state][byte] -> set of states; puts out where a final state is reached."""

    def rules(states, b):
        to = frozenset(t for s in states for t in moves.get(s, {}).get(b, ())) | {start}
        return to, bool(to & final)

    return from_rules(frozenset({start}), rules)


def cut_text(data: bytes, at: list[int]) -> list[bytes]:
    edges = [0, *at, len(data)]
    return [data[a:b] for a, b in zip(edges, edges[1:], strict=False)]
