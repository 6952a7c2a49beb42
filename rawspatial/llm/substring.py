"""Substring dedup with a count-min prefilter.

A window is `length` consecutive words of one text. Every window has an anchor, made of its short word
grams that are least under two hashes; equal windows have equal anchors, so an anchor is counted at least
as often as any of its windows, and a phrase common to many texts is no anchor of its own, since the second
gram differs. Each partition counts its anchors (once a document) in a count-min sketch; the merged
sketches, a bitmap sized from the input, overestimate how many documents hold a window. A second pass sends only
windows estimated repeated, with their anchor as key, to exact grouping by window; none is lost. As the
corpus outgrows the largest sketch, more windows pass to the exact grouping and the result stays.
Windows that a smaller document of the same batch holds are settled before the shuffle, so a passage
in very many documents sends few rows to its group. A group streams by in order of doc_id: only its distinct
windows are held, not its rows.

Null or empty texts have no words. Rows with a null id are compared with nothing and stay whole. Rows
of equal id never remove each other's words. Extra columns pass through `dedup`.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bitmap, common

LENGTH, GRAM, DEPTH = 50, 8, 2
#: Bytes of stored (compressed) text that hold one anchor, at least.
BYTES_PER_ANCHOR = 30
#: Windows of about so many bytes of text are settled together before the shuffle.
BATCH_BYTES = 1 << 23
_WORD = re.compile(rb"[^\x20\x09-\x0D]+")
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    if n:
        out[0] = 1
    return np.multiply.accumulate(out)


def long_rolling(hashes: np.ndarray, k: int) -> np.ndarray:
    """Hash of every k consecutive hashes from prefix sums, for long windows."""
    n = len(hashes)
    if n < k:
        return np.zeros(0, np.uint64)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum(hashes * _powers(_BASE, n), out=sums[1:])
    return common.mix((sums[k:] - sums[:-k]) * _powers(_INVERSE, n - k + 1))


def windows(texts: list[bytes | None], length: int, gram: int):
    """Offsets of words, first words of all windows, and their hashes and anchors."""
    split, offs = common.space_words(texts)
    hashes = common.word_hashes([w for words in split for w in words])
    total = len(hashes)
    if total < length:
        return offs, np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.uint64)
    at = np.flatnonzero(common.window_starts(offs, length)[: total - length + 1])
    grams = common.rolling(hashes, gram)
    second = common.mix(grams ^ np.uint64(_BASE))
    anchors = common.mix(common.sliding_min(grams, length - gram + 1)) + common.sliding_min(second, length - gram + 1)
    return offs, at, long_rolling(hashes, length)[at], anchors[at]


def repeated_anchors(docs: DataFrame, shape: bitmap.Shape, length: int, gram: int) -> np.ndarray:
    """The merged sketch: a bit for each counter that reached two documents."""

    def keys_of(batch):
        offs, at, _, anchors = windows(common.binary_list(batch.column("text")), length, gram)
        if not len(at):
            return anchors
        doc = common.owner(offs)[at]
        change = np.concatenate([[True], (anchors[1:] != anchors[:-1]) | (doc[1:] != doc[:-1])])
        key = anchors[change]
        order = np.lexsort((key, doc[change]))
        key, own = key[order], doc[change][order]
        return key[np.concatenate([[True], (key[1:] != key[:-1]) | (own[1:] != own[:-1])])]

    rows = docs.where("doc_id is not null").select("doc_id", "text")
    return bitmap.merged(bitmap.sketch(rows, keys_of, shape, "text"), shape)


_CANDIDATE = "anchor bigint, doc_id bigint, text_key bigint, first bigint, n bigint, hashes binary"


def _runs(breaks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    first = np.flatnonzero(breaks)
    return first, np.diff(np.concatenate([first, [len(breaks)]]))


def _settle(held: list[tuple]) -> pa.RecordBatch:
    """Rows for the exact grouping; windows that a smaller document here holds come out as settled (no hashes)."""
    ids, keys, start, hashes, anchors, row = (np.concatenate(x) for x in zip(*held, strict=True))
    order = np.lexsort((ids, hashes))
    h = hashes[order]
    head = np.concatenate([[True], h[1:] != h[:-1]])
    least = ids[order][np.flatnonzero(head)[np.cumsum(head) - 1]]
    settled = np.zeros(len(ids), bool)
    settled[order] = ids[order] > least
    breaks = np.concatenate([[True], (row[1:] != row[:-1]) | (start[1:] != start[:-1] + 1) | (settled[1:] != settled[:-1]) | (~settled[1:] & (anchors[1:] != anchors[:-1]))])
    first, n = _runs(breaks)
    done = settled[first]
    spread = common.mix(ids[first].astype(np.uint64) + start[first].astype(np.uint64))
    packed = [None if d else hashes[f : f + m].tobytes() for f, m, d in zip(first.tolist(), n.tolist(), done.tolist(), strict=True)]
    return common.as_batch(
        {
            "anchor": np.where(done, spread, anchors[first]).astype(np.int64), "doc_id": ids[first], "text_key": keys[first],
            "first": start[first], "n": n, "hashes": packed,
        },
        common.arrow_schema(_CANDIDATE),
    )


def candidates(docs: DataFrame, bits, shape: bitmap.Shape, length: int, gram: int) -> DataFrame:
    """Runs of windows estimated repeated, keyed by anchor."""

    def run(batches):
        held, size, row = [], 0, 0
        for part in common.slices(batches):
            texts = common.binary_list(part.column("text"))
            offs, at, hashes, anchors = windows(texts, length, gram)
            size += sum(len(t) for t in texts if t)
            if len(at):
                change = np.concatenate([[True], anchors[1:] != anchors[:-1]])
                seen = bitmap.test(anchors[change], bits.value, shape)[np.cumsum(change) - 1]
                at, hashes, anchors = at[seen], hashes[seen], anchors[seen]
                doc = common.owner(offs)[at]
                ids = part.column("doc_id").to_numpy()
                keys = part.column("text_key").to_numpy()
                if len(at):
                    held.append((ids[doc], keys[doc], at - offs[doc], hashes, anchors, doc + row))
            row += part.num_rows
            if size >= BATCH_BYTES and held:
                yield _settle(held)
                held, size = [], 0
        if held:
            yield _settle(held)
            held = []
        common.trim()

    rows = docs.where("doc_id is not null").select("doc_id", "text", F.xxhash64("text").alias("text_key"))
    return rows.mapInArrow(run, _CANDIDATE)


def _expanded(batch: pa.RecordBatch):
    """anchor, hash, doc_id, row and start of every open window of a batch, and the batch's columns."""
    ids, keys, first, n, anchors = (batch.column(c).to_numpy() for c in ("doc_id", "text_key", "first", "n", "anchor"))
    blobs = common.binary_list(batch.column("hashes"))
    open_ = np.array([b is not None for b in blobs], bool)
    row = np.repeat(np.flatnonzero(open_), n[open_])
    hashes = np.frombuffer(b"".join(b for b in blobs if b is not None), np.uint64)
    start = first[row] + np.arange(len(row)) - np.repeat(common.offsets(n[open_])[:-1], n[open_])
    return (ids, keys, first, n, open_), anchors[row], hashes, ids[row], row, start


def removed_runs(found: DataFrame) -> DataFrame:
    """doc_id, text_key, first, n: runs of window starts to remove.

    Rows come sorted by anchor and doc_id, so a window's first row has its least document. Of the anchor that a
    batch breaks off in, the windows seen and their documents are carried on.
    """
    ddl = "doc_id bigint, text_key bigint, first bigint, n bigint"
    schema = common.arrow_schema(ddl)

    def run(batches):
        last, seen, least = None, np.zeros(0, np.uint64), np.zeros(0, np.int64)
        for b in batches:
            if not b.num_rows:
                continue
            (ids, keys, first, n, open_), anchor, hashes, docs, row, start = _expanded(b)
            removed = [(ids[~open_], keys[~open_], first[~open_], n[~open_])]
            if len(row):
                carried = len(seen) if anchor[0] == last else 0
                h, d = np.concatenate([seen[:carried], hashes]), np.concatenate([least[:carried], docs])
                a = np.concatenate([np.full(carried, anchor[0]), anchor])
                order = np.lexsort((d, h, a))
                head = np.concatenate([[True], (h[order][1:] != h[order][:-1]) | (a[order][1:] != a[order][:-1])])
                gone = np.zeros(len(h), bool)
                gone[order] = d[order] > d[order][np.flatnonzero(head)[np.cumsum(head) - 1]]
                mine = gone[carried:]
                r, s = row[mine], start[mine]
                if len(r):
                    f, m = _runs(np.concatenate([[True], (r[1:] != r[:-1]) | (s[1:] != s[:-1] + 1)]))
                    removed.append((ids[r[f]], keys[r[f]], s[f], m))
                last = anchor[-1]
                held = order[head & (a[order] == last)]
                seen, least = h[held], d[held]
            yield common.as_batch(dict(zip(("doc_id", "text_key", "first", "n"), (np.concatenate(x) for x in zip(*removed, strict=True)), strict=True)), schema)

    return found.repartition("anchor").sortWithinPartitions("anchor", "doc_id").mapInArrow(run, ddl)


def ranges(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, bits: int | None = None, depth: int = DEPTH) -> DataFrame:
    """doc_id, text_key and the runs of windows to remove of every affected text. bits: of a sketch row, else from the input."""
    size = common.input_bytes(docs)
    shape = bitmap.Shape(bits, depth) if bits else bitmap.shape_for(size and size / BYTES_PER_ANCHOR, depth)
    seen = docs.sparkSession.sparkContext.broadcast(repeated_anchors(docs, shape, length, gram))
    runs = removed_runs(candidates(docs, seen, shape, length, gram))
    return runs.groupBy("doc_id", "text_key").agg(F.collect_list(F.struct("first", "n")).alias("runs"))


def _parted(docs: DataFrame, length: int, gram: int, bits: int | None, depth: int):
    """Rows that may lose words, with their runs as a further, last column; a test of the others; and that column's name.

    A bitmap sized by the affected texts tells them apart without a shuffle: only rows that pass it meet the runs.
    test(batch) takes batches of the second frame, docs with a last column of text keys.
    """
    ident, key, runs, own = common.fresh(docs, "_id", "_key", "_runs", "_own")
    found = common.cut(ranges(docs, length, gram, bits, depth))
    shape = bitmap.shape_for(found.count(), 1)
    scramble = lambda keys: common.mix(keys.to_numpy().view(np.uint64))
    held = docs.sparkSession.sparkContext.broadcast(bitmap.merged(bitmap.sketch(found.select("text_key"), lambda b: scramble(b.column(0)), shape), shape, least=1))
    test = lambda batch: bitmap.test(scramble(batch.column(own)), held.value, shape)
    keyed = docs.withColumn(own, F.xxhash64("text"))

    def run(batches):
        for b in batches:
            if b.num_rows:
                yield b.filter(pa.array(test(b)))

    right = found.toDF(ident, key, runs).hint("shuffle_hash")
    likely = keyed.mapInArrow(run, keyed.schema)
    joined = likely.join(right, (F.col("doc_id") == F.col(ident)) & (F.col(own) == F.col(key)), "left").drop(ident, key, own)
    return joined, keyed, test, runs, own


def _flags(n_words: int, runs, length: int) -> np.ndarray:
    delta = np.zeros(n_words + 1, np.int64)
    for r in runs:
        delta[r["first"]] += 1
        delta[r["first"] + r["n"] + length - 1] -= 1
    return np.cumsum(delta[:-1]) > 0


def digests(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, bits: int | None = None, depth: int = DEPTH) -> DataFrame:
    def judge(batch, all_runs):
        n_words, n_removed, kept = [], [], []
        for text, runs in zip(common.binary_list(batch.column("text")), all_runs, strict=True):
            words = text.split() if text else []
            n_words.append(len(words))
            if runs:
                gone = _flags(len(words), runs, length)
                n_removed.append(int(gone.sum()))
                words = [w for w, g in zip(words, gone.tolist(), strict=True) if not g]
            else:
                n_removed.append(0)
            kept.append(hashlib.sha256(b" ".join(words)).hexdigest())
        return {"doc_id": batch.column("doc_id"), "n_words": n_words, "n_removed": n_removed, "kept_sha256": kept}

    joined, keyed, test, runs_of, _ = _parted(docs.select("doc_id", "text"), length, gram, bits, depth)
    ddl = "doc_id bigint, n_words bigint, n_removed bigint, kept_sha256 string"

    def untouched(batch):
        part = batch.filter(pa.array(~test(batch)))
        return judge(part, [None] * part.num_rows)

    changed = common.map_arrow(joined, lambda b: judge(b, b.column(runs_of).to_pylist()), ddl)
    return changed.unionByName(common.map_arrow(keyed, untouched, ddl))


def dedup(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, bits: int | None = None, depth: int = DEPTH) -> DataFrame:
    """The rows of docs, all columns; repeated words, and the white space after each, are cut from the text.

    Texts that lose nothing stay byte for byte. A column n_chars, if there, is counted anew where words go.
    """
    count = "n_chars" in docs.columns

    def run(batches):
        for part in common.slices(batches):
            texts, runs = common.binary_list(part.column("text")), part.column(runs_of).to_pylist()
            changed = {}
            for i, own in enumerate(runs):
                if own:
                    spans = [m.span() for m in _WORD.finditer(texts[i])]
                    gone = _flags(len(spans), own, length)
                    edges = [0, *(s[0] for s in spans[1:]), len(texts[i])]
                    lead = texts[i][: spans[0][0]]
                    pieces = [texts[i][spans[j][0] : edges[j + 1]] for j in np.flatnonzero(~gone)]
                    changed[i] = (lead + b"".join(pieces)).decode()
            columns = []
            for field in part.schema:
                column = part.column(field.name)
                if changed and field.name == "text":
                    column = pa.array([changed.get(i, t) for i, t in enumerate(column.to_pylist())], field.type)
                elif changed and count and field.name == "n_chars":
                    column = pa.array([len(changed[i]) if i in changed else c for i, c in enumerate(column.to_pylist())], field.type)
                if field.name != runs_of:
                    columns.append(column)
            yield pa.RecordBatch.from_arrays(columns, names=[f.name for f in part.schema if f.name != runs_of])

    def untouched(batches):
        for b in batches:
            if b.num_rows:
                yield b.filter(pa.array(~test(b))).select([n for n in b.schema.names if n != own])

    joined, keyed, test, runs_of, own = _parted(docs, length, gram, bits, depth)
    return joined.mapInArrow(run, docs.schema).unionByName(keyed.mapInArrow(untouched, docs.schema))
