"""Byte-level BPE with a two-tier lookup: a minimal perfect hash for whole pre-tokens, a heap for the rest.

Null text counts as empty: no ids, empty decoded bytes. Extra columns are dropped by `encode`,
which returns the key, ids and decoded text only; repeated rows give repeated results.
"""

from __future__ import annotations

import base64
import functools
import hashlib
import heapq

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame

from . import common

class PerfectHash:
    """Minimal perfect hash of byte strings by hash and displace: bucket seeds, no stored keys but for checks."""

    def __init__(self, keys: list[bytes], load: int = 4, built: tuple[list[int], list[int]] | None = None):
        self.n = len(keys)
        self.buckets = max(1, self.n // load)
        if built:
            self.seeds, self.slots = built
            return
        base = np.array([xxhash.xxh3_64_intdigest(k) for k in keys], np.uint64)
        if len(np.unique(base)) != self.n:
            raise ValueError("keys repeat")
        groups: list[list[int]] = [[] for _ in range(self.buckets)]
        for i, b in enumerate((base % np.uint64(self.buckets)).tolist()):
            groups[b].append(i)
        self.seeds = [0] * self.buckets
        self.slots = [-1] * self.n
        values = base.tolist()
        for b in sorted(range(self.buckets), key=lambda b: -len(groups[b])):
            if not groups[b]:
                continue
            seed = 0
            while True:
                seed += 1
                at = [self._slot(values[i], seed) for i in groups[b]]
                if len(set(at)) == len(at) and all(self.slots[s] < 0 for s in at):
                    break
            self.seeds[b] = seed
            for s, i in zip(at, groups[b], strict=True):
                self.slots[s] = i

    def _slot(self, value: int, seed: int) -> int:
        x = (value ^ (seed * 0x9E3779B97F4A7C15)) & 0xFFFFFFFFFFFFFFFF
        x = ((x ^ (x >> 32)) * 0xD6E8FEB86659FD93) & 0xFFFFFFFFFFFFFFFF
        return (x ^ (x >> 32)) % self.n

    def find(self, key: bytes) -> int:
        """The only key that can equal this one; the caller compares."""
        value = xxhash.xxh3_64_intdigest(key)
        return self.slots[self._slot(value, self.seeds[value % self.buckets])]


class Codec:
    """Encodes pre-tokens by ranks. Whole pre-tokens resolve through the perfect hash; others merge bytes by a heap.

    `memory` bounds the number of pre-tokens whose ids are remembered between calls.
    """

    def __init__(self, rank_file: str, built: tuple[list[int], list[int]] | None = None, memory: int = 1 << 18):
        pairs = [line.split() for line in open(rank_file, "rb") if line.strip()]
        self.tokens = [base64.b64decode(a) for a, _ in pairs]
        self.ids = [int(b) for _, b in pairs]
        self.ranks = dict(zip(self.tokens, self.ids, strict=True))
        self.hash = PerfectHash(self.tokens, built=built)
        self.bytes_of = dict(zip(self.ids, self.tokens, strict=True))
        self.memory = memory
        self.seen: dict[str, bytes] = {}
        self.find_all = splitter().findall

    def merge(self, piece: bytes) -> list[int]:
        """Merges adjacent parts, always the pair of least rank and of those the leftmost."""
        n = len(piece)
        before, after = list(range(-1, n - 1)), list(range(1, n + 1))
        end = list(range(1, n + 1))
        alive = [True] * n
        rank = self.ranks.get
        heap = [(r, i, i + 2) for i in range(n - 1) if (r := rank(piece[i : i + 2])) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, stop = heapq.heappop(heap)
            j = after[i]
            if not alive[i] or j >= n or end[j] != stop:
                continue
            alive[j] = False
            end[i], after[i] = stop, after[j]
            if after[j] < n:
                before[after[j]] = i
                if (r := rank(piece[i : end[after[j]]])) is not None:
                    heapq.heappush(heap, (r, i, end[after[j]]))
            if (p := before[i]) >= 0 and (r := rank(piece[p:stop])) is not None:
                heapq.heappush(heap, (r, p, stop))
        return [self.ranks[piece[i : end[i]]] for i in range(n) if alive[i]]

    def piece(self, text: str) -> bytes:
        """Ids of one pre-token as little-endian 32-bit integers."""
        raw = text.encode()
        at = self.hash.find(raw)
        ids = [self.ids[at]] if self.tokens[at] == raw else self.merge(raw)
        packed = np.array(ids, "<u4").tobytes()
        if len(self.seen) >= self.memory:
            self.seen.clear()
        self.seen[text] = packed
        return packed

    def encode(self, text: str) -> bytes:
        pieces = self.find_all(text)
        out = list(map(self.seen.get, pieces))
        if None in out:
            out = [self.piece(p) if o is None else o for p, o in zip(pieces, out, strict=True)]
        return b"".join(out)

    def decode(self, packed: bytes) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, np.frombuffer(packed, "<u4").tolist()))


@functools.cache
def splitter():
    """The public pre-token pattern, with white space as the Unicode property has it."""
    from rawspatial import _tokenizer_assets as P

    white = P.PATTERN.replace(r"\s\p{L}", r"\p{White_Space}\p{L}")
    return regex.compile(white.replace(r"\S", r"\P{White_Space}").replace(r"\s", r"\p{White_Space}"))


@functools.cache
def perfect(rank_file: str) -> tuple[list[int], list[int]]:
    """Seeds and slots of the rank file's perfect hash, built once on the driver."""
    built = PerfectHash([base64.b64decode(x.split()[0]) for x in open(rank_file, "rb") if x.strip()])
    return built.seeds, built.slots


_CODECS: dict[str, Codec] = {}


def codec(rank_file: str, built: tuple[list[int], list[int]] | None = None) -> Codec:
    if rank_file not in _CODECS:
        _CODECS[rank_file] = Codec(rank_file, built)
    return _CODECS[rank_file]


def _shared(df: DataFrame, path: str):
    """The perfect hash as a broadcast; its size is that of the vocabulary, which is fixed."""
    return df.sparkSession.sparkContext.broadcast(perfect(path))


def default_ranks() -> str:
    from rawspatial import _tokenizer_assets as P

    return P.path("byte_bpe_50k.tiktoken")


def _texts(batch: pa.RecordBatch, text: str) -> list[str]:
    return [t or "" for t in batch.column(text).to_pylist()]


def encode(docs: DataFrame, rank_file: str | None = None, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Key and ids (array of bigint) of every whole text; null text gives an empty array."""
    path = rank_file or default_ranks()
    built = _shared(docs, path)

    def work(batch):
        own = codec(path, built.value)
        ids = [np.frombuffer(own.encode(t), "<u4").astype(np.int64) for t in _texts(batch, text)]
        lists = pa.ListArray.from_arrays(
            pa.array(common.offsets([len(x) for x in ids]), pa.int32()),
            pa.array(np.concatenate(ids) if ids else np.zeros(0, np.int64)),
        )
        return {key: batch.column(key), "ids": lists}

    return common.map_arrow(docs.select(key, text), work, f"{key} bigint, ids array<bigint>", text)


def decode(encoded: DataFrame, rank_file: str | None = None, key: str = "doc_id") -> DataFrame:
    """Key and the bytes of ids; null ids give empty bytes."""
    path = rank_file or default_ranks()
    built = _shared(encoded, path)
    schema = common.arrow_schema(f"{key} bigint, data binary")

    def run(batches):
        own = codec(path, built.value)
        for b in batches:
            rows = b.column("ids").to_pylist()
            data = [own.decode(np.array(r or [], "<u4").tobytes()) for r in rows]
            yield common.as_batch({key: b.column(key), "data": data}, schema)

    return encoded.select(key, "ids").mapInArrow(run, f"{key} bigint, data binary")


def digests(docs: DataFrame, rank_file: str | None = None) -> DataFrame:
    """Round trip of every text in one pass: counts and digests of ids and of the bytes decoded from them."""
    path = rank_file or default_ranks()
    built = _shared(docs, path)

    def work(batch):
        own = codec(path, built.value)
        packed = [own.encode(t) for t in _texts(batch, "text")]
        return {
            "doc_id": batch.column("doc_id"),
            "n_tokens": [len(p) // 4 for p in packed],
            "ids_sha256": [hashlib.sha256(p).hexdigest() for p in packed],
            "decoded_sha256": [hashlib.sha256(own.decode(p)).hexdigest() for p in packed],
        }

    schema = "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string"
    return common.map_arrow(docs.select("doc_id", "text"), work, schema)
