"""Quality rules: a linear-chain conditional random field over lines, decoded by Viterbi, and exact base counts.

The field labels every line content or boilerplate from its make-up and its neighbours; the share of
a text's words in content lines decides retention, after the exact base rules. It is fitted on a
bounded sample of labelled documents (`SAMPLE`), in two steps: a line classifier from the documents'
quality labels finds which lines of poor documents look poor, then the field is fitted to those lines.

Null or empty texts have no words and fail the base rules. Without labels of both kinds every line
counts as content. Repeated rows give repeated results; extra columns pass through `keep`.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import chain, common

SAMPLE = 2000
MIN_WORDS, REPEAT_PERCENT, CONTENT_SHARE = 50, 50, 0.5
SYMBOLS = b"#*$%&|<>"
_WHITE, _SYMBOL, _DIGIT, _UPPER, _LOWER, _END, _COMMA, _MORE = (1 << i for i in range(8))
_CLASS = np.zeros(256, np.uint8)
for _b in range(256):
    _CLASS[_b] = (
        _WHITE if _b == 32 or 9 <= _b <= 13 else _SYMBOL if _b in SYMBOLS else _DIGIT if 48 <= _b <= 57
        else _UPPER if 65 <= _b <= 90 else _LOWER if 97 <= _b <= 122 or _b >= 192 else _END if _b in b".!?"
        else _COMMA if _b in b",;:" else _MORE if 128 <= _b < 192 else 0
    )


def line_counts(texts: list[bytes | None]):
    """Counts of character classes, words and repeats of every line, and the offsets of each text's lines."""
    whole = b"\n".join(t or b"" for t in texts) + b"\n"
    buf = np.frombuffer(whole, np.uint8)
    code = _CLASS[buf]
    breaks = np.flatnonzero(buf == 10)
    edges = np.concatenate([[0], breaks + 1])
    per_text = [(t or b"").count(b"\n") + 1 for t in texts]
    offs = common.offsets(per_text)

    def per_line(flags):
        sums = np.zeros(len(flags) + 1, np.int32)
        np.cumsum(flags, out=sums[1:], dtype=np.int32)
        return np.diff(sums[edges]).astype(np.int64)

    white = (code & _WHITE) > 0
    follows = np.concatenate([[True], white[:-1]])
    counts = {name: per_line((code & bit) > 0) for name, bit in (("symbol", _SYMBOL), ("digit", _DIGIT), ("upper", _UPPER), ("lower", _LOWER), ("end", _END), ("comma", _COMMA))}
    counts["words"] = per_line(~white & follows)
    counts["chars"] = per_line(~white & ((code & _MORE) == 0))
    repeats = np.zeros(len(edges) - 1, bool)
    for i, t in enumerate(texts):
        if per_text[i] > 1:
            seen: set[bytes] = set()
            for j, line in enumerate(t.split(b"\n")):
                if line in seen:
                    repeats[offs[i] + j] = True
                seen.add(line)
    counts["repeat"] = repeats & (counts["words"] > 0)
    return counts, offs


def repeated_words(texts: list[bytes | None], size: int = 3) -> tuple[np.ndarray, np.ndarray]:
    """Words of each text, and how many lie in windows of `size` words found twice or more in it."""
    split, offs = common.space_words(texts)
    total = int(offs[-1])
    out = np.zeros(len(texts), np.int64)
    if total >= size:
        hashes = common.word_hashes([w for words in split for w in words])
        at = np.flatnonzero(common.window_starts(offs, size)[: total - size + 1])
        keys = common.mix(common.rolling(hashes, size)[at] + common.owner(offs)[at].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
        order = np.argsort(keys)
        same = keys[order][1:] == keys[order][:-1]
        twice = np.zeros(len(keys), bool)
        twice[order[1:][same]] = True
        twice[order[:-1][same]] = True
        out = common.count_by(offs, common.covered(total, at[twice], size))
    return np.diff(offs), out


def features(counts: dict, offs: np.ndarray) -> np.ndarray:
    """A row of bounded features a line."""
    words, chars = counts["words"], np.maximum(counts["chars"], 1)
    letters = np.maximum(counts["upper"] + counts["lower"], 1)
    first = np.zeros(len(words), bool)
    first[offs[:-1]] = True
    per_word = np.maximum(words, 1)
    columns = [
        np.ones(len(words)), words == 0, np.minimum(words, 60) / 60, counts["symbol"] / chars, np.minimum(counts["symbol"] / per_word, 1) > 0.3,
        counts["digit"] / chars, counts["upper"] / letters, counts["upper"] > 0.5 * letters, np.minimum(counts["end"] / per_word, 2),
        counts["end"] == 0, counts["comma"] / per_word, counts["repeat"], np.minimum(chars / per_word, 20) / 20, first,
    ]
    return np.stack(columns, axis=1).astype(np.float32)


class Model:
    """Weights of the features for content and boilerplate, and transitions between them."""

    def __init__(self, weights=None, trans=None):
        self.weights, self.trans = weights, trans

    def label(self, x: np.ndarray, offs: np.ndarray) -> np.ndarray:
        """1 for boilerplate lines."""
        if self.weights is None:
            return np.zeros(len(x), np.int8)
        return chain.viterbi(x @ self.weights, offs, self.trans)


def fit(texts: list[bytes | None], good: list[int]) -> Model:
    good = np.array(good, bool)
    if not len(good) or good.all() or not good.any():
        return Model()
    counts, offs = line_counts(texts)
    x, doc = features(counts, offs), common.owner(offs)
    poor = ~good[doc]
    weight = np.maximum(counts["words"], 1).astype(np.float32)
    weight = np.where(poor, weight / weight[poor].sum(), weight / weight[~poor].sum()) / 2
    w = np.zeros(x.shape[1], np.float32)
    rule = chain.Adam(w.shape, rate=0.2)
    for _ in range(300):
        p = 1 / (1 + np.exp(-(x @ w)))
        rule.step([w], [x.T @ ((p - poor) * weight) + 1e-4 * w])
    labels = (poor & (x @ w > 0)).astype(np.int64)
    weights, trans = np.zeros((x.shape[1], 2), np.float32), np.zeros((2, 2), np.float32)
    rule = chain.Adam(weights.shape, trans.shape, rate=0.1)
    for _ in range(120):
        _, d_emit, d_trans = chain.loss(x @ weights, offs, trans, labels)
        n = len(labels)
        rule.step([weights, trans], [x.T @ d_emit / n + 1e-4 * weights, d_trans / n + 1e-3 * trans])
    return Model(weights, trans)


def sampled(labels: DataFrame, column: str, sample: int) -> DataFrame:
    """doc_id and label of at most `sample` labelled ids, those of least hash; ids whose labels differ are left out."""
    known = labels.where(f"doc_id is not null and {column} is not null").groupBy("doc_id").agg(F.min(column).alias("_label"), F.max(column).alias("_high")).where("_label = _high")
    return known.select(F.col("doc_id").cast("bigint").alias("doc_id"), "_label").orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)


def fit_on(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Model:
    """Fits on the documents of at most `sample` labelled ids; only those ids' texts leave the scan."""
    picked = docs.select("doc_id", "text").join(F.broadcast(sampled(labels, "quality", sample)), "doc_id")
    rows = sorted(picked.collect(), key=lambda r: (r[0], r[1] or ""))
    return fit([(r[1] or "").encode() for r in rows], [int(r[2] > 0) for r in rows])


def judged(texts: list[bytes | None], model: Model, share: float = CONTENT_SHARE) -> dict:
    counts, offs = line_counts(texts)
    n_words, repeated = repeated_words(texts)
    label = model.label(features(counts, offs), offs)
    content = common.count_by(offs, np.where(label == 0, counts["words"], 0))
    failed = (n_words < MIN_WORDS) | (100 * repeated > REPEAT_PERCENT * n_words)
    content_share = content / np.maximum(n_words, 1)
    return {
        "n_words": n_words,
        "word_chars": common.count_by(offs, counts["chars"]),
        "n_symbols": common.count_by(offs, counts["symbol"]),
        "n_dup_lines": common.count_by(offs, counts["repeat"]),
        "n_repeat_words": repeated,
        "base_failed": failed,
        "kept": ~failed & (content_share >= share),
        "content_share": content_share,
    }


def measure(docs: DataFrame, labels: DataFrame, share: float = CONTENT_SHARE) -> DataFrame:
    model = docs.sparkSession.sparkContext.broadcast(fit_on(docs, labels))

    def work(batch):
        return {"doc_id": batch.column("doc_id")} | judged(common.binary_list(batch.column("text")), model.value, share)

    schema = "doc_id bigint, n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint, base_failed boolean, kept boolean, content_share double"
    return common.map_arrow(docs.select("doc_id", "text"), work, schema)


def line_labels(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, line (from 0) and whether the field takes it for boilerplate."""
    model = docs.sparkSession.sparkContext.broadcast(fit_on(docs, labels))

    def work(batch):
        counts, offs = line_counts(common.binary_list(batch.column("text")))
        label = model.value.label(features(counts, offs), offs)
        doc = common.owner(offs)
        return {"doc_id": batch.column("doc_id").take(pa.array(doc)), "line": np.arange(len(doc)) - offs[doc], "boilerplate": label == 1}

    return common.map_arrow(docs.select("doc_id", "text"), work, "doc_id bigint, line bigint, boilerplate boolean")


def keep(docs: DataFrame, labels: DataFrame, share: float = CONTENT_SHARE) -> DataFrame:
    """The rows of docs, all columns, that pass."""
    model = docs.sparkSession.sparkContext.broadcast(fit_on(docs, labels))

    def run(batches):
        for part in common.slices(batches):
            yield part.filter(pa.array(judged(common.binary_list(part.column("text")), model.value, share)["kept"]))

    return docs.mapInArrow(run, docs.schema)
