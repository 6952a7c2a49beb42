"""License scans: fuzzy search for short notices.

A text is put in normal form: words of ASCII letters and digits (A-Z lower-cased) and non-ASCII
characters, joined by single spaces. Base phrases are counted at every place where their words stand
one after the other. Each notice with `k` allowed edits is split into k + 1 pieces; a match with at
most k edits leaves one piece whole, so exact searches for the pieces locate every candidate, and the
regex library's bounded-error matching around each seed verifies it and gives edits and span.

Null or empty texts have no words and no labels, score 0. Repeated rows give repeated results; extra
columns are ignored.
"""

from __future__ import annotations

import functools
import re

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from . import common

#: Base phrases and their labels (fixed values).
BASE = ((b"cc by", "cc-by"), (b"general public license", "gpl"), (b"all rights reserved", "reserved"))
#: Notices that the method looks for: phrase, label, allowed edits in characters.
NOTICES = (
    (b"general public license", "gpl", 2),
    (b"lesser general public license", "lgpl", 2),
    (b"all rights reserved", "reserved", 2),
    (b"under the apache license", "apache", 2),
    (b"under the mit license", "mit", 1),
    (b"permission is hereby granted free of charge", "mit", 4),
    (b"redistribution and use in source and binary forms", "bsd", 4),
    (b"mozilla public license", "mpl", 2),
    (b"creative commons attribution", "cc-by", 2),
    (b"licensed under cc by", "cc-by", 2),
    (b"creative commons zero", "cc0", 2),
    (b"dedicated to the public domain", "public-domain", 3),
    (b"do not distribute", "restricted", 1),
)


def pieces(phrase: bytes, edits: int) -> list[tuple[int, bytes]]:
    """The phrase in edits + 1 parts of near equal length, with their places."""
    cuts = [len(phrase) * i // (edits + 1) for i in range(edits + 2)]
    return [(a, phrase[a:b]) for a, b in zip(cuts, cuts[1:], strict=False)]


class Notice:
    def __init__(self, phrase: bytes, label: str, edits: int):
        self.phrase, self.label, self.edits = phrase, label, edits
        self.pieces = pieces(phrase, edits)
        escaped = regex.escape(phrase, literal_spaces=True)
        self.near = regex.compile(rb"(?e)(?:" + escaped + rb"){e<=%d}" % edits)

    def seeds(self, text: bytes) -> list[tuple[int, int]]:
        """Stretches of text around exact pieces, merged; every match lies within one."""
        room, found = len(self.phrase) + self.edits, []
        for place, piece in self.pieces:
            at = text.find(piece)
            while at >= 0:
                found.append((max(0, at - place - self.edits), at - place + room))
                at = text.find(piece, at + 1)
        found.sort()
        merged: list[tuple[int, int]] = []
        for a, b in found:
            if merged and a <= merged[-1][1]:
                merged[-1] = (merged[-1][0], max(b, merged[-1][1]))
            else:
                merged.append((a, b))
        return merged

    def find(self, text: bytes) -> list[tuple[int, int, int]]:
        """(start, end, edits) of matches that do not overlap."""
        out = []
        for a, b in self.seeds(text):
            for m in self.near.finditer(text[a:b]):
                out.append((a + m.start(), a + m.end(), sum(m.fuzzy_counts)))
        return out


@functools.cache
def notices() -> tuple[Notice, ...]:
    return tuple(Notice(*n) for n in NOTICES)


@functools.cache
def base_patterns():
    return [(phrase, re.compile(b" " + re.escape(phrase) + b"(?= )"), label) for phrase, label in BASE]


def normal(text: bytes | None) -> tuple[bytes, int]:
    """The normal form between two spaces, and the number of words."""
    words = text.translate(common.ALNUM_TABLE).split() if text else []
    return b" " + b" ".join(words) + b" ", len(words)


def word_starts(form: bytes) -> np.ndarray:
    """Places of the spaces of a normal form: word i begins behind the space i."""
    return np.flatnonzero(np.frombuffer(form, np.uint8) == 32)


def scan(text: bytes | None) -> dict:
    form, n_words = normal(text)
    starts, base, found, spaces = [], set(), [], None
    for phrase, pattern, label in base_patterns():
        if phrase in form:
            spaces = word_starts(form) if spaces is None else spaces
            at = [m.start() for m in pattern.finditer(form)]
            starts += np.searchsorted(spaces, at).tolist()
            if at:
                base.add(label)
    for notice in notices():
        found += [(notice.label, a, b, e, notice) for a, b, e in notice.find(form)]
    score = max([float(bool(base))] + [1 - e / (n.edits + 1) for *_, e, n in found])
    return {"n_words": n_words, "starts": starts, "base": base, "found": found, "score": score}


def measure(docs: DataFrame) -> DataFrame:
    """Base counts, labels and score of every whole text."""

    def work(batch):
        out = [scan(t) for t in common.binary_list(batch.column("text"))]
        return {
            "doc_id": batch.column("doc_id"),
            "n_words": [x["n_words"] for x in out],
            "n_base": [len(x["starts"]) for x in out],
            "first_word": [min(x["starts"], default=None) for x in out],
            "last_word": [max(x["starts"], default=None) for x in out],
            "base_labels": [",".join(sorted(x["base"])) for x in out],
            "labels": [",".join(sorted(x["base"] | {f[0] for f in x["found"]})) for x in out],
            "score": [x["score"] for x in out],
        }

    schema = "doc_id bigint, n_words bigint, n_base bigint, first_word bigint, last_word bigint, base_labels string, labels string, score double"
    return common.map_arrow(docs.select("doc_id", "text"), work, schema)


def matches(docs: DataFrame) -> DataFrame:
    """Every fuzzy match: doc_id, label, words it starts and ends in, edits, and the matched normal form."""

    def work(batch):
        rows = []
        for i, t in enumerate(common.binary_list(batch.column("text"))):
            form, _ = normal(t)
            spaces = word_starts(form)
            for n in notices():
                for a, b, e in n.find(form):
                    first = max(0, int(np.searchsorted(spaces, a + 1)) - 1)
                    rows.append((i, n.label, first, max(first, int(np.searchsorted(spaces, b)) - 1), e, form[a:b].decode("utf-8", "replace")))
        names = ("label", "first_word", "last_word", "edits", "matched")
        return {"doc_id": batch.column("doc_id").take(pa.array([r[0] for r in rows], pa.int64()))} | {n: [r[j] for r in rows] for j, n in enumerate(names, 1)}

    return common.map_arrow(docs.select("doc_id", "text"), work, "doc_id bigint, label string, first_word bigint, last_word bigint, edits bigint, matched string")
