"""Benchmark decontamination by winnowing.

Words are runs of ASCII letters and digits (A-Z lower-cased) and of all other non-ASCII characters.
Of each run of `span` words the least hash of its k-word grams is kept, the last of equal ones, on both sides
alike. Equal kept hashes join, and every joined place is extended to both sides, word by word, as far as a run
through that gram can reach; runs of `span` words or more are hits. A shared run of `span` words keeps
the same gram on both sides, so none is missed. An item of fewer than `span` words is one gram, its whole text.

A benchmark of up to `BLOCK_BYTES` is broadcast as one index of fingerprints, and documents are read in one
narrow pass. A larger one is joined: a bitmap of its fingerprints spares nearly all those of the documents
the shuffle, the rest meet those of the benchmark by hash, each with the words around it, and the hits of a text
are joined back to it by two hashes of the text.

Null or empty texts have no words; benchmark rows with a null id or no words are ignored; repeated
benchmark rows count once; extra columns are ignored; an empty benchmark hits nothing.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bitmap, common

SPAN, GRAM = 10, 5
#: Bytes of benchmark text that are broadcast at most.
BLOCK_BYTES = 1 << 23
#: Joined places that are extended at a time.
AT_ONCE = 1 << 18


def fingerprints(hashes: np.ndarray, offs: np.ndarray, span: int, gram: int, known=None) -> np.ndarray:
    """Places of the kept grams of texts, in order. known: a test of hashes that spares the others the search for their place."""
    total, reach = len(hashes), span - gram + 1
    if total < span:
        return np.zeros(0, np.int64)
    grams = common.rolling(hashes, gram)
    at = np.flatnonzero(common.window_starts(offs, span)[: total - span + 1])
    if known is not None:
        at = at[known(common.sliding_min(grams, reach)[at])]
    around = grams[at[:, None] + np.arange(reach)[::-1]]
    return np.unique(at + reach - 1 - around.argmin(axis=1))


class Index:
    """Fingerprints of items: by gram length the sorted hashes, and for each the place among all words."""

    def __init__(self, items: list[tuple[int, bytes]], span: int = SPAN, gram: int = GRAM):
        self.span, self.gram = span, gram
        split, self.offs = common.alnum_words([t for _, t in items])
        self.items = np.array([i for i, _ in items], np.int64)
        flat = [w for words in split for w in words]
        self.hashes, self.text = common.word_hashes(flat), b" ".join(flat)
        self.bytes = common.offsets([len(w) + 1 for w in flat])
        self.owner = common.owner(self.offs)
        lengths, self.prints = np.diff(self.offs), {}
        for n in {min(int(x), span) for x in lengths if x}:
            if n == span:
                places, size = fingerprints(self.hashes, self.offs, span, gram), gram
            else:
                places, size = self.offs[:-1][lengths == n], n
            keys = common.rolling(self.hashes, size)[places]
            order = np.argsort(keys, kind="stable")
            self.prints[n] = (size, keys[order], places[order])

    def scan(self, split: list[list[bytes]], offs: np.ndarray) -> list[tuple[int, int, int]]:
        """(first word, words, item) of every hit, words counted over all texts."""
        flat = [w for words in split for w in words]
        hashes, found = common.word_hashes(flat), []
        owner = common.owner(offs)
        for n, (size, keys, entries) in self.prints.items():
            known = lambda h, keys=keys: keys[np.minimum(np.searchsorted(keys, h), len(keys) - 1)] == h
            if n == self.span:
                at = fingerprints(hashes, offs, self.span, self.gram, known)
            else:
                at = np.flatnonzero(common.window_starts(offs, n)[: max(0, len(flat) - n + 1)])
            own = common.rolling(hashes, size)[at]
            low = np.searchsorted(keys, own)
            many = np.searchsorted(keys, own, side="right") - low
            at, low, many = at[many > 0], low[many > 0], many[many > 0]
            for i, j in _cuts(many, AT_ONCE):
                p = np.repeat(at[i:j], many[i:j])
                q = entries[np.repeat(low[i:j], many[i:j]) + np.arange(len(p)) - np.repeat(common.offsets(many[i:j])[:-1], many[i:j])]
                found += self._extended(flat, hashes, offs, owner, p, q, n, size)
        return found

    def _extended(self, flat, hashes, offs, owner, p, q, n: int, size: int):
        """Hits among joined places p of the texts and q of the items: words that agree are counted to both sides."""
        reach, texts, items = n - size, owner[p], self.owner[q]
        steps = []
        for way in (-1, 1):
            count, alive = np.zeros(len(p), np.int64), np.ones(len(p), bool)
            for k in range(1, reach + 1):
                a, b = (p - k, q - k) if way < 0 else (p + size - 1 + k, q + size - 1 + k)
                alive &= (a >= offs[texts]) & (a < offs[texts + 1]) & (b >= self.offs[items]) & (b < self.offs[items + 1])
                alive &= hashes[np.where(alive, a, 0)] == self.hashes[np.where(alive, b, 0)]
                count += alive
            steps.append(count)
        left, right = steps
        for i in np.flatnonzero(left + right + size >= n).tolist():
            a, b, m = int(p[i] - left[i]), int(q[i] - left[i]), int(left[i] + right[i] + size)
            # equal hashes are not yet equal words
            if b" ".join(flat[a : a + m]) == self.text[self.bytes[b] : self.bytes[b + m] - 1]:
                yield a, m, int(self.items[items[i]])


def _cuts(sizes: np.ndarray, most: int):
    """Stretches (i, j) of about `most` in all."""
    marks = np.cumsum(sizes) // most
    edges = [0, *(np.flatnonzero(np.diff(marks)) + 1).tolist(), len(sizes)]
    return [(a, b) for a, b in zip(edges, edges[1:], strict=False) if b > a]


def _rows(benchmark: DataFrame) -> DataFrame:
    return benchmark.select(F.col("item_id").cast("bigint").alias("item_id"), "text").where("item_id is not null and text is not null")


_PRINT = "n bigint, key bigint, ahead binary, inner binary, behind binary, first bigint"


def _prints(df: DataFrame, name: str, span: int, gram: int, lengths: list[int], bits=None, shape=None) -> DataFrame:
    """Fingerprints as rows: the column `name` of the text, gram length, hash, the words around and in the gram, its place.

    Without bits, items: one row of a short item, its whole text. With bits, documents: only what passes the bitmap.
    """
    ddl = f"{name} {'bigint' if bits is None else 'struct<a:bigint,b:bigint>'}, {_PRINT}"
    schema = pa.schema([(name, pa.int64() if bits is None else pa.struct([("a", pa.int64()), ("b", pa.int64())])), *[(f.name, f.type) for f in common.arrow_schema(_PRINT)]])

    def run(batches):
        for part in common.slices(batches):
            split, offs = common.alnum_words(common.binary_list(part.column("text")))
            flat = [w for words in split for w in words]
            hashes, owner, out = common.word_hashes(flat), common.owner(offs), {f.name: [] for f in schema}
            sizes = np.diff(offs)
            for n in lengths:
                size = gram if n == span else n
                grams = common.rolling(hashes, size)
                passes = (lambda h: bitmap.test(h, bits.value, shape)) if bits is not None else None
                if n == span:
                    at = fingerprints(hashes, offs, span, gram, passes)
                elif bits is None:
                    at = offs[:-1][sizes == n]
                else:
                    at = np.flatnonzero(common.window_starts(offs, n)[: max(0, len(flat) - n + 1)])
                    at = at[passes(grams[at])]
                for p in at.tolist():
                    d = int(owner[p])
                    a, b = max(int(offs[d]), p - n + size), min(int(offs[d + 1]), p + n)
                    row = (part.column(name)[d].as_py(), n, int(grams[p].astype(np.int64)), b" ".join(flat[a:p]), b" ".join(flat[p : p + size]), b" ".join(flat[p + size : b]), p - int(offs[d]))
                    for column, value in zip(out.values(), row, strict=True):
                        column.append(value)
            yield pa.RecordBatch.from_arrays([pa.array(v, schema.field(k).type) for k, v in out.items()], schema=schema)
        common.trim()

    return df.mapInArrow(run, ddl)


def _agree(a: bytes, b: bytes, way: int) -> int:
    """Words that agree, counted from the front (1) or the back (-1)."""
    n = 0
    for x, y in zip(a.split()[::way], b.split()[::way], strict=False):
        if x != y:
            break
        n += 1
    return n


TEXT_KEY = ("xxhash64(text)", "xxhash64('2', text)")


def joined_hits(docs: DataFrame, benchmark: DataFrame, span: int, gram: int) -> DataFrame:
    """text_key and hits (first, n, item) of every text that holds any, by a join of fingerprints."""
    items = _rows(benchmark).distinct()
    words = F.size(F.expr(r"regexp_extract_all(text, '[0-9A-Za-z\\x{80}-\\x{10FFFF}]+', 0)"))
    lengths = sorted(r[0] for r in items.select(F.least(words, F.lit(span)).alias("n")).distinct().collect() if r[0])
    known = common.cut(_prints(items, "item_id", span, gram, lengths))
    shape = bitmap.shape_for(known.count(), 1)
    keys_of = lambda b: b.column("key").to_numpy().view(np.uint64)
    bits = docs.sparkSession.sparkContext.broadcast(bitmap.merged(bitmap.sketch(known.select("key"), keys_of, shape), shape, least=1))
    keyed = docs.where("text is not null").select(F.struct(*[F.expr(e).alias(n) for n, e in zip("ab", TEXT_KEY, strict=True)]).alias("text_key"), "text")
    own = _prints(keyed, "text_key", span, gram, lengths, bits, shape).dropDuplicates(["text_key", "n", "first"])
    theirs = known.select("n", "key", "item_id", F.col("ahead").alias("_a"), F.col("inner").alias("_i"), F.col("behind").alias("_b"))
    both = own.join(theirs, ["n", "key"]).where(F.col("inner") == F.col("_i")).drop("key", "inner", "_i")
    schema = pa.schema([("text_key", pa.struct([("a", pa.int64()), ("b", pa.int64())])), ("first", pa.int64()), ("n", pa.int64()), ("item_id", pa.int64())])

    def extend(batches):
        for b in batches:
            rows = []
            for i, (n, first, x, y, u, v) in enumerate(zip(b.column("n").to_pylist(), b.column("first").to_pylist(), *(common.binary_list(b.column(c)) for c in ("ahead", "behind", "_a", "_b")), strict=True)):
                size = gram if n == span else n
                left, right = _agree(x, u, -1), _agree(y, v, 1)
                if left + right + size >= n:
                    rows.append((i, first - left, left + right + size))
            at = pa.array([r[0] for r in rows], pa.int64())
            yield pa.RecordBatch.from_arrays([b.column("text_key").take(at), pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.int64()), b.column("item_id").take(at)], schema=schema)

    hits = both.mapInArrow(extend, "text_key struct<a:bigint,b:bigint>, first bigint, n bigint, item_id bigint")
    return hits.groupBy("text_key").agg(F.collect_set(F.struct("first", "n", "item_id")).alias("hits"))


def _found(docs: DataFrame, benchmark: DataFrame, span: int, gram: int, most: int | None):
    """docs, perhaps with a further, last column of hits, and scan(batch) -> (offsets of words, hits) for its batches."""
    rows = _rows(benchmark)
    size = int(rows.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0])
    if size <= (BLOCK_BYTES if most is None else most):
        items = sorted({(r[0], r[1].encode()) for r in rows.collect()})
        held = docs.sparkSession.sparkContext.broadcast(Index(items, span, gram))

        def scan(batch):
            split, offs = common.alnum_words(common.binary_list(batch.column("text")))
            return offs, held.value.scan(split, offs)

        return docs, None, scan
    key, column = common.fresh(docs, "_text_key", "_hits")
    found = common.cut(joined_hits(docs.select("text"), benchmark, span, gram)).toDF(key, column)
    on = [F.expr(e) == F.col(f"{key}.{n}") for n, e in zip("ab", TEXT_KEY, strict=True)]

    def joined(batch):
        _, offs = common.alnum_words(common.binary_list(batch.column("text")))
        hits = batch.column(column).to_pylist()
        return offs, [(int(offs[d]) + h["first"], h["n"], h["item_id"]) for d, own in enumerate(hits) for h in own or ()]

    return docs.join(found, on[0] & on[1], "left").drop(key), column, joined


def spans(docs: DataFrame, benchmark: DataFrame, span: int = SPAN, gram: int = GRAM, most: int | None = None) -> DataFrame:
    """doc_id, item_id, first_word, n_words of every maximal run of words covered by one item's windows."""
    docs, _, scan = _found(docs.select("doc_id", "text"), benchmark, span, gram, most)

    def work(batch):
        offs, found = scan(batch)
        doc = common.owner(offs)
        runs: dict[tuple[int, int], list[list[int]]] = defaultdict(list)
        for s, n, item in sorted(found, key=lambda x: x[0]):
            mine = runs[int(doc[s]), item]
            if mine and s <= mine[-1][1]:
                mine[-1][1] = max(mine[-1][1], s + n)
            else:
                mine.append([s, s + n])
        rows = [(d, i, a - int(offs[d]), b - a) for (d, i), spans in runs.items() for a, b in spans]
        take = batch.column("doc_id").take(pa.array([r[0] for r in rows], pa.int64()))
        return {"doc_id": take} | {k: [r[j] for r in rows] for j, k in enumerate(("", "item_id", "first_word", "n_words")) if j}

    return common.map_arrow(docs, work, "doc_id bigint, item_id bigint, first_word bigint, n_words bigint")


def judged(offs: np.ndarray, found: list[tuple[int, int, int]]) -> dict:
    """Word counts, covered words and occurring items of each text."""
    total, flags = int(offs[-1]), np.zeros(int(offs[-1]), bool)
    items: dict[int, set[int]] = defaultdict(set)
    doc = common.owner(offs)
    for n in {n for _, n, _ in found}:
        flags |= common.covered(total, np.array([s for s, m, _ in found if m == n]), n)
    for s, _, item in found:
        items[int(doc[s])].add(item)
    texts = range(len(offs) - 1)
    named = [",".join(sorted(map(str, items.get(d, ())))) for d in texts]
    hits = common.count_by(offs, flags)
    return {
        "n_words": np.diff(offs),
        "n_hit": hits,
        "n_items": [len(items.get(d, ())) for d in texts],
        "items_sha256": [hashlib.sha256(x.encode()).hexdigest() for x in named],
        "contaminated": hits > 0,
    }


def digests(docs: DataFrame, benchmark: DataFrame, span: int = SPAN, gram: int = GRAM, most: int | None = None) -> DataFrame:
    """most: bytes of benchmark text that are broadcast, else `BLOCK_BYTES`."""
    docs, _, scan = _found(docs.select("doc_id", "text"), benchmark, span, gram, most)

    def work(batch):
        return {"doc_id": batch.column("doc_id")} | judged(*scan(batch))

    schema = "doc_id bigint, n_words bigint, n_hit bigint, n_items bigint, items_sha256 string, contaminated boolean"
    return common.map_arrow(docs, work, schema)


def clean(docs: DataFrame, benchmark: DataFrame, span: int = SPAN, gram: int = GRAM, most: int | None = None) -> DataFrame:
    """The rows of docs, all columns, that hold no window of the benchmark."""
    schema = docs.schema
    wide, column, scan = _found(docs, benchmark, span, gram, most)

    def run(batches):
        for part in common.slices(batches):
            kept = part.filter(pa.array(~judged(*scan(part))["contaminated"]))
            yield kept if column is None else kept.select([n for n in kept.schema.names if n != column])

    return wide.mapInArrow(run, schema)
