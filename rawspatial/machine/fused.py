"""One pass from raw GeoJSON bytes to measures: lexer, brackets, points, edges and a flushing fold, fused in one fragment.

A block is cut behind a ']' byte, so no number, point or key outside strings straddles a cut. Nothing else is known
of its start. The lexer runs from every state that can follow; for the nesting depth, a record is kept for every
level r, relative to the block's start, at which features could end. A record is a flushing fold: `lead`, the
points before the first bracket at feature level, which count if the feature's geometry was already open; `head`,
what follows up to the first feature's end; whole features; and `tail`, what begins the last one. Records merge
from left to right; the levels at which nothing happens are one record, the whole block being lead. A feature's geometry and its id are its
own members of these names; an id that is no whole number is null.

Measures are those of all rings of a polygon: points, twice the signed area, perimeter, box, and whether it meets
a reference ring. Edges run from point to point of a ring, over cuts too; holes wound the other way subtract.
"""

from __future__ import annotations

import dataclasses
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from . import jsonlex

#: The byte behind which blocks are cut.
ANCHOR = "]"
_GEOMETRY = re.compile(rb'"geometry"\s*:\s*\{')
_ID = re.compile(rb'"id"\s*:\s*(?:"(-?\d+)"|(-?\d+)(?![\d.eE])|)')
_NONE = (float("inf"), float("inf"), float("-inf"), float("-inf"))


@dataclasses.dataclass(frozen=True)
class Fold:
    """Points of one feature in a stretch of text. left, right: the end points of a ring that the stretch's ends cut."""

    n: int = 0
    area2: float = 0.0
    perimeter: float = 0.0
    box: tuple = _NONE
    hit: bool = False
    odd: bool = False
    left: tuple | None = None
    right: tuple | None = None
    blank: bool = True

    def join(self, other: Fold, ref: Reference) -> Fold:
        """Both stretches, one behind the other; a ring that the cut parts gets the edge across it."""
        if self.blank or other.blank:
            return other if self.blank else self
        a, p, hit, odd = 0.0, 0.0, False, False
        if self.right and other.left:
            one = ref.edges(*(np.array([v]) for v in (*self.right, *other.left)))
            a, p, hit, odd = (float(one[0][0]), float(one[1][0]), bool(one[2][0]), bool(one[3][0]))
        box = (*map(min, self.box[:2], other.box[:2]), *map(max, self.box[2:], other.box[2:]))
        return Fold(self.n + other.n, self.area2 + other.area2 + a, self.perimeter + other.perimeter + p, box, self.hit or other.hit or hit, self.odd ^ other.odd ^ odd, self.left, other.right, False)


class Reference:
    """A ring that features are tested against; without one nothing is hit."""

    def __init__(self, ring=()):
        self.sides = [(*map(float, p), *map(float, q)) for p, q in zip(ring, [*ring[1:], *ring[:1]], strict=True)]

    @staticmethod
    def _turn(ax, ay, bx, by, cx, cy):
        return np.sign((bx - ax) * (cy - ay) - (by - ay) * (cx - ax))

    def edges(self, x1, y1, x2, y2):
        """Twice the area, length, whether it meets the ring, and whether it toggles the ring's first vertex, of every edge."""
        hit, odd = np.zeros(len(x1), bool), np.zeros(len(x1), bool)
        for ax, ay, bx, by in self.sides:
            boxed = (np.minimum(x1, x2) <= max(ax, bx)) & (min(ax, bx) <= np.maximum(x1, x2)) & (np.minimum(y1, y2) <= max(ay, by)) & (min(ay, by) <= np.maximum(y1, y2))
            if boxed.any():
                apart = self._turn(x1, y1, x2, y2, ax, ay) * self._turn(x1, y1, x2, y2, bx, by) <= 0
                hit |= boxed & apart & (self._turn(ax, ay, bx, by, x1, y1) * self._turn(ax, ay, bx, by, x2, y2) <= 0)
        if self.sides:
            odd = self._toggles(self.sides[0][0], self.sides[0][1], x1, y1, x2, y2)
        return x1 * y2 - x2 * y1, np.sqrt((x2 - x1) * (x2 - x1) + (y2 - y1) * (y2 - y1)), hit, odd

    def _toggles(self, px, py, x1, y1, x2, y2):
        side = self._turn(x1, y1, x2, y2, px, py)
        return ((y1 <= py) & (py < y2) & (side > 0)) | ((y2 <= py) & (py < y1) & (side < 0))

    def holds(self, x, y):
        """Whether points lie in the ring."""
        inside = np.zeros(len(x), bool)
        for s in self.sides:
            inside ^= self._toggles(x, y, *s)
        return inside


@dataclasses.dataclass
class Record:
    """The flushing fold of a block if features end at one level."""

    lead: Fold
    closed: bool = False  # whether a bracket at feature level or below came
    head: Fold = Fold()
    head_id: int | None = None
    flushed: bool = False
    tail: Fold = Fold()
    tail_id: int | None = None
    begun: bool = False  # whether a feature that began here is open at the end
    within: bool = False  # whether the geometry of the feature that is open at the end is open


@dataclasses.dataclass
class Fragment:
    """Of one start state: the end state, net depth, the record of each level, the one of all other levels, and by level
    the columns of the features that begin and end here."""

    end: int
    net: int
    records: dict[int, Record]
    other: Record
    outs: dict[int, dict[str, np.ndarray]]


_SUMS = ("n", "area2", "perimeter", "xmin", "ymin", "xmax", "ymax", "hit", "odd")


class _Points:
    """The points of a block and the edges into them, for sums over any stretches."""

    def __init__(self, data: bytes, at: np.ndarray, kinds: np.ndarray, ref: Reference):
        buf = np.frombuffer(data, np.uint8)
        flat = np.flatnonzero((kinds[:-1] == 91) & (kinds[1:] == 93)) if len(at) > 1 else np.zeros(0, np.int64)
        a, z = at[flat] + 1, at[flat + 1]
        comma = np.flatnonzero(buf == 44)
        commas = np.searchsorted(comma, z) - np.searchsorted(comma, a)
        other = np.flatnonzero(~_NUMBER[buf])
        good = (commas >= 1) & (np.searchsorted(other, z) == np.searchsorted(other, a))
        flat, a, z, count = flat[good], a[good], z[good], commas[good] + 1
        text = b",".join([data[i:j] for i, j in zip(a.tolist(), z.tolist(), strict=True)]).translate(None, b" \t\r\n")
        numbers = pc.cast(pa.array(text.split(b","), pa.binary()).cast(pa.string()), pa.float64()).to_numpy() if len(a) else np.zeros(0)
        first = np.cumsum(count) - count
        self.x, self.y, self.at = numbers[first], numbers[first + 1] if len(first) else np.zeros(0), at[flat]
        self.seat, self.brackets = flat, len(at)
        i = np.flatnonzero(np.diff(flat, prepend=-9) == 2)  # no bracket but its own between a point and the one before
        edges = ref.edges(self.x[i - 1], self.y[i - 1], self.x[i], self.y[i])
        self.area2, self.perimeter, self.meets, self.odd = (np.zeros(len(flat), e.dtype) for e in edges)
        for own, part in zip((self.area2, self.perimeter, self.meets, self.odd), edges, strict=True):
            own[i] = part
        self.holds = ref.holds(self.x, self.y)

    def sums(self, a: np.ndarray, z: np.ndarray) -> dict[str, np.ndarray]:
        """Measures of the points from a[k] to z[k], ascending stretches; the edge into a stretch's first point is not its own."""
        full = np.flatnonzero(z > a)
        bounds = np.stack([a[full], z[full]], axis=1).ravel()
        inner = np.ones(len(self.x) + 1, bool)
        inner[a[full]] = False
        grown = lambda v: np.append(v, v.dtype.type(0))
        fold = lambda op, v: op.reduceat(v, bounds)[::2] if len(full) else v[:0]
        found = {
            "area2": fold(np.add, np.where(inner, grown(self.area2), 0)), "perimeter": fold(np.add, np.where(inner, grown(self.perimeter), 0)),
            "xmin": fold(np.minimum, grown(self.x)), "ymin": fold(np.minimum, grown(self.y)), "xmax": fold(np.maximum, grown(self.x)), "ymax": fold(np.maximum, grown(self.y)),
            "hit": fold(np.logical_or, inner & grown(self.meets)) | fold(np.logical_or, grown(self.holds)), "odd": fold(np.logical_xor, inner & grown(self.odd)),
        }
        empty = dict(zip(("xmin", "ymin", "xmax", "ymax"), _NONE, strict=True))
        out = {"n": z - a}
        for name, values in found.items():
            out[name] = np.full(len(a), empty.get(name, 0), values.dtype)
            out[name][full] = values
        return out

    def fold(self, a: int, z: int, blank: bool = False) -> Fold:
        """The stretch from point a to point z. Only at the block's very start or end can it cut a ring."""
        if z <= a:
            return Fold(blank=blank)
        v = {k: x[0] for k, x in self.sums(np.array([a]), np.array([z])).items()}
        left = (float(self.x[a]), float(self.y[a])) if self.seat[a] == 0 else None
        right = (float(self.x[z - 1]), float(self.y[z - 1])) if self.seat[z - 1] + 2 == self.brackets else None
        return Fold(int(v["n"]), float(v["area2"]), float(v["perimeter"]), tuple(float(v[c]) for c in _SUMS[3:7]), bool(v["hit"]), bool(v["odd"]), left, right, False)


_NUMBER = np.zeros(256, bool)
_NUMBER[[*b"0123456789+-.eE, \t\r\n"]] = True
_LEVEL = 2  # brackets around a feature, at most


def lift(data: bytes, ref: Reference, starts=(jsonlex.OUTSIDE, jsonlex.STRING)) -> dict[int, Fragment]:
    """The fragment of a block for each start state that is possible."""
    out = {}
    for s in starts:
        at, depth, lexed = jsonlex.structure(data, s)
        if lexed.alive:
            out[s] = _lift(data, at, depth, lexed, ref)
    return out


def _lift(data, at, depth, lexed, ref) -> Fragment:
    kinds = np.frombuffer(data, np.uint8)[at]
    points = _Points(data, at, kinds, ref)
    whole = points.fold(0, len(points.x), not len(at))
    low = int(depth.min(initial=0))
    before = np.concatenate([[0], depth])
    braces = np.array([m.end() - 1 for m in _GEOMETRY.finditer(data) if lexed.outside[m.end() - 1]], np.int64)
    braces = (braces, before[np.searchsorted(at, braces)] if len(braces) else braces)
    idents = [(m.start(), m[1] or m[2]) for m in _ID.finditer(data) if m.start() == 0 or lexed.outside[m.start() - 1]]
    id_at = np.array([a for a, _ in idents], np.int64)
    known = np.array([v is not None for _, v in idents], bool)
    values = np.array([int(v or 0) for _, v in idents], np.int64)
    ids = (id_at, before[np.searchsorted(at, id_at)] if len(id_at) else id_at, values, known)
    records, outs = {}, {}
    for r in range(min(low - 1, _LEVEL), _LEVEL + 1):
        records[r], outs[r] = _record(r, at, depth, kinds, points, braces, ids, whole)
    return Fragment(lexed.end, lexed.net, records, Record(whole), {r: o for r, o in outs.items() if o and len(o["n"])})


def _record(r, at, depth, kinds, points, braces, ids, whole):
    """The flushing fold if features end at relative level r, and the whole features."""
    free = 0  # where a member of a feature that the block starts in ends
    if r + 1 < 0:
        below = np.flatnonzero(depth <= r + 1)
        if not len(below):
            return Record(whole), None
        free = int(at[below[0]]) + 1
    lead = points.fold(0, int(np.searchsorted(points.at, free))) if free else Fold()
    if free and lead.blank is False and not lead.n:
        lead = Fold(blank=False)
    geometry = braces[0][braces[1] == r + 1]
    mine = ids[1] == r + 1
    id_at, values, known = ids[0][mine], ids[2][mine], ids[3][mine]
    ends, begins = at[(kinds == 125) & (depth == r)], at[(kinds == 123) & (depth == r + 1)]
    closers = at[depth == r + 1]
    seat = np.searchsorted(closers, geometry, side="right")
    g_end = np.append(closers, _END)[seat]
    a, z = np.searchsorted(points.at, geometry), np.searchsorted(points.at, g_end)
    # which feature a geometry belongs to: the last one that begins before it, and the end behind it
    owner = np.searchsorted(begins, geometry) - 1
    f_begin, f_end = np.append(begins, -1)[owner], np.append(ends, _END)[np.searchsorted(ends, geometry)]
    inside = r <= -1  # the block starts in a feature
    first = int(ends[0]) if inside and len(ends) else None
    last = int(begins[-1]) if len(begins) and (not len(ends) or begins[-1] > ends[-1]) else None
    kept = np.flatnonzero((owner >= 0) & (f_end < _END))
    outs = points.sums(a[kept], z[kept]) if len(kept) else None
    if outs:
        k = np.searchsorted(id_at, f_begin[kept])
        has = np.append(id_at, _END)[k] < f_end[kept]
        outs["id"], outs["known"] = np.append(values, 0)[k], np.append(known, False)[k] & has
        if not outs["n"].all():
            outs = {c: v[outs["n"] > 0] for c, v in outs.items()}
    head_stop = (first if first is not None else int(begins[0]) if len(begins) else _END) if inside else 0

    def stretch(lo: int, hi: int):
        """Fold, id and whether its geometry is open, of the feature between two places."""
        k = np.flatnonzero((geometry >= lo) & (geometry < hi))
        j = np.flatnonzero((id_at >= lo) & (id_at < hi))
        fold = points.fold(int(a[k[0]]), int(z[k[0]])) if len(k) else Fold(blank=False)
        return (fold if fold.n else Fold(blank=False)), int(values[j[0]]) if len(j) and known[j[0]] else None, bool(len(k)) and g_end[k[0]] == _END

    head, head_id, head_open = stretch(free, head_stop) if inside else (Fold(), None, False)
    tail, tail_id, tail_open = stretch(last, _END) if last is not None else (Fold(blank=False), None, False)
    open_ = tail_open if last is not None else head_open and first is None
    return Record(lead, True, head, head_id, first is not None, tail, tail_id, last is not None, open_), outs


_END = 1 << 60


@dataclasses.dataclass
class State:
    """What is known where a block starts: lexer state, depth, and the feature that is open."""

    lexer: int = jsonlex.OUTSIDE
    depth: int = 0
    fold: Fold | None = None  # of the open feature, None where none is open or it has no geometry yet
    ident: int | None = None
    within: bool = False


def step(state: State, fragment: Fragment, level: int, ref: Reference) -> tuple[State, int, list]:
    """The state behind a block, the level that its record was kept for, and the feature that ended, if one did."""
    r = level - state.depth
    record = fragment.records.get(r, fragment.other)
    fold, ident, within, done = state.fold, state.ident, state.within, []
    if within:
        fold = (fold or Fold()).join(record.lead, ref)
    if record.closed:
        fold = (fold or Fold()).join(record.head, ref) if record.head.n else fold
        ident = record.head_id if record.head_id is not None else ident
        if record.flushed:
            if fold is not None and fold.n:
                done.append((ident, fold))
            fold, ident = None, None
        if record.begun:
            fold, ident = record.tail, record.tail_id
        within = record.within
    return State(fragment.end, state.depth + fragment.net, fold, ident, within), r, done
