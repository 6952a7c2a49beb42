"""Toxicity by a bidirectional gated recurrent network with attention pooling, in numpy.

A word's input is the sum of a hashed word vector and of its hashed character-gram vectors. Windows of
`SPAN` words start every `STRIDE` words, so they overlap and cover the whole text; a text's score is that
of its worst window, put on the scale of the labels by a logistic fit.

Documents carry the labels, windows do not: the network starts from the windows with the largest
log-odds of words and grams, then trains on the windows it scores worst itself, in rounds. It is
fitted on at most `PER_LABEL` documents of each label, those of least hash, with crc32(doc_id as text)
mod 3 other than 1; from a fixed seed.

Null and empty texts are one empty window. Without labels of both kinds every score is 0. Repeated rows
give repeated results; extra columns are ignored.
"""

from __future__ import annotations

import zlib
from collections import Counter

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import chain, common, lexical

PER_LABEL, SPAN, STRIDE, HIDDEN, DIM, ATTEND, BUCKETS = 700, 16, 8, 8, 8, 8, 1 << 15
HELD_OUT, FOLDS, THRESHOLD = 1, 3, 0.7
ROUNDS, EPOCHS, BATCH = 3, 4, 256


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


class Network:
    """Parameters by name, the forward pass and its gradients."""

    def __init__(self, seed: int = 3, hidden: int = HIDDEN, dim: int = DIM, attend: int = ATTEND, buckets: int = BUCKETS, kind=np.float32):
        rng = np.random.default_rng(seed)
        draw = lambda *s: (rng.normal(size=s) / np.sqrt(s[0])).astype(kind)
        self.hidden, self.buckets = hidden, buckets
        self.p = {
            "word": np.zeros((buckets, dim), kind), "gram": (0.05 * rng.normal(size=(buckets, dim))).astype(kind),
            "wf": draw(dim, 3 * hidden), "uf": draw(hidden, 3 * hidden), "bf": np.zeros(3 * hidden, kind),
            "wb": draw(dim, 3 * hidden), "ub": draw(hidden, 3 * hidden), "bb": np.zeros(3 * hidden, kind),
            "a": draw(2 * hidden, attend), "v": draw(attend, 1)[:, 0], "o": draw(2 * hidden, 1)[:, 0], "c": np.zeros(1, kind),
        }
        self.scale, self.shift = 1.0, 0.0

    def inputs(self, words: list[str]):
        raw = [w.encode() for w in words]
        flat, sizes = lexical.gram_rows(raw, 3, 4, self.buckets)
        return np.array([zlib.crc32(w) % self.buckets for w in raw], np.int64), flat, sizes

    def vectors(self, inputs) -> np.ndarray:
        word, flat, sizes = inputs
        return self.p["word"][word] + lexical.summed(self.p["gram"], flat, sizes)

    def gates(self, vectors: np.ndarray) -> np.ndarray:
        """Input side of both directions' gates, once a word."""
        return np.concatenate([vectors @ self.p["wf"] + self.p["bf"], vectors @ self.p["wb"] + self.p["bb"]], axis=1)

    def run(self, gates: np.ndarray, mask: np.ndarray, u: np.ndarray, back: bool, keep: list | None = None) -> np.ndarray:
        """States of one direction; gates: windows x words x 3 hidden."""
        n, t, _ = gates.shape
        k, h = self.hidden, np.zeros((n, self.hidden), gates.dtype)
        out = np.empty((n, t, k), gates.dtype)
        for i in range(t - 1, -1, -1) if back else range(t):
            x, m = h @ u, mask[:, i, None]
            zr = _sigmoid(gates[:, i, : 2 * k] + x[:, : 2 * k])
            z, r = zr[:, :k], zr[:, k:]
            c = np.tanh(gates[:, i, 2 * k :] + r * x[:, 2 * k :])
            new = (z * h + (1 - z) * c) * m
            if keep is not None:
                keep.append((i, h, x, z, r, c, m))
            h = new
            out[:, i] = h
        return out

    def pool(self, states: np.ndarray, mask: np.ndarray):
        s = np.tanh(states @ self.p["a"])
        e = s @ self.p["v"]
        w = np.exp(e - np.where(mask > 0, e, -np.inf).max(axis=1, keepdims=True, initial=-50)) * mask
        w = w / np.maximum(w.sum(axis=1, keepdims=True), 1e-9)
        pooled = np.einsum("nt,ntk->nk", w, states)
        return pooled @ self.p["o"] + self.p["c"][0], pooled, w, s

    def logits(self, table: np.ndarray, ids: np.ndarray, mask: np.ndarray) -> np.ndarray:
        g, k = table[ids], 3 * self.hidden
        states = np.concatenate([self.run(g[:, :, :k], mask, self.p["uf"], False), self.run(g[:, :, k:], mask, self.p["ub"], True)], axis=2)
        return self.pool(states, mask)[0]

    def gradients(self, inputs, ids: np.ndarray, mask: np.ndarray, y: np.ndarray, weight: np.ndarray, drop=None):
        """Mean weighted log loss and its gradient by every parameter. drop: 0 where a word's own vector is left out."""
        p, k, g = self.p, self.hidden, {}
        word, flat, sizes = inputs
        own = p["word"][word] if drop is None else p["word"][word] * drop[:, None]
        vectors = own + lexical.summed(p["gram"], flat, sizes)
        gates = self.gates(vectors)[ids]
        kept_f, kept_b = [], []
        states = np.concatenate([self.run(gates[:, :, : 3 * k], mask, p["uf"], False, kept_f), self.run(gates[:, :, 3 * k :], mask, p["ub"], True, kept_b)], axis=2)
        logit, pooled, w, s = self.pool(states, mask)
        q = _sigmoid(logit)
        value = float(-(weight * (y * np.log(q + 1e-9) + (1 - y) * np.log(1 - q + 1e-9))).mean())
        d = (weight * (q - y) / len(y)).astype(gates.dtype)
        g["c"], g["o"] = d.sum(keepdims=True), pooled.T @ d
        d_pool = d[:, None] * p["o"]
        d_w = np.einsum("nk,ntk->nt", d_pool, states)
        d_e = w * (d_w - (w * d_w).sum(axis=1, keepdims=True))
        d_s = d_e[:, :, None] * p["v"] * (1 - s * s)
        g["v"] = np.einsum("nt,nta->a", d_e, s)
        g["a"] = np.einsum("ntk,nta->ka", states, d_s)
        d_states = w[:, :, None] * d_pool[:, None] + d_s @ p["a"].T
        d_gates = np.zeros_like(gates)
        for kept, u, lo, at in ((kept_f, "uf", 0, 0), (kept_b, "ub", k, 3 * k)):
            g[u] = np.zeros_like(p[u])
            d_h = np.zeros((len(y), k), gates.dtype)
            for i, h, x, z, r, c, m in reversed(kept):
                d_new = (d_h + d_states[:, i, lo : lo + k]) * m
                d_z = d_new * (h - c) * z * (1 - z)
                d_c = d_new * (1 - z) * (1 - c * c)
                d_r = d_c * x[:, 2 * k :] * r * (1 - r)
                d_x = np.concatenate([d_z, d_r, d_c * r], axis=1)
                d_gates[:, i, at : at + 3 * k] = np.concatenate([d_z, d_r, d_c], axis=1)
                g[u] += h.T @ d_x
                d_h = d_new * z + d_x @ p[u].T
        by_word = np.zeros((len(word), 6 * k), gates.dtype)
        np.add.at(by_word, ids.ravel(), d_gates.reshape(-1, 6 * k))
        d_f, d_b = by_word[:, : 3 * k], by_word[:, 3 * k :]
        g["bf"], g["bb"] = d_f.sum(axis=0), d_b.sum(axis=0)
        g["wf"], g["wb"] = vectors.T @ d_f, vectors.T @ d_b
        d_vectors = d_f @ p["wf"].T + d_b @ p["wb"].T
        g["word"] = np.zeros_like(p["word"])
        np.add.at(g["word"], word, d_vectors if drop is None else d_vectors * drop[:, None])
        g["gram"] = lexical.spread(d_vectors, flat, sizes, self.buckets).astype(p["gram"].dtype)
        return value, g


def starts_of(n: int, span: int = SPAN, stride: int = STRIDE) -> range:
    """First words of the overlapping windows that cover n words; one empty window for none."""
    return range(0, max(1, n - span + stride), stride)


def cut_windows(ids: np.ndarray, offs: np.ndarray, span: int = SPAN, stride: int = STRIDE):
    """Word numbers, mask and text of all windows."""
    counts = [len(starts_of(int(n), span, stride)) for n in np.diff(offs)]
    doc = np.repeat(np.arange(len(counts)), counts)
    first = np.arange(len(doc)) - np.repeat(common.offsets(counts)[:-1], counts)
    at = offs[doc][:, None] + first[:, None] * stride + np.arange(span)
    mask = at < offs[doc + 1][:, None]
    safe = np.where(mask, at, 0)
    return (ids[safe] if len(ids) else safe), mask.astype(np.float32), doc


def fit(texts: list[list[str]], labels: list[int], seed: int = 3) -> Network | None:
    y = np.array(labels, np.float32)
    if not len(y) or y.all() or not y.any():
        return None
    rng, net = np.random.default_rng(seed), Network(seed)
    number: dict[str, int] = {}
    ids = np.array([number.setdefault(w, len(number)) for words in texts for w in words], np.int64)
    offs = common.offsets([len(w) for w in texts])
    words = list(number)
    inputs = net.inputs(words)
    windows, mask, doc = cut_windows(ids, offs)
    odds_of_words(net, inputs, ids, offs, y)
    score = np.where(mask > 0, net.vectors(inputs)[:, :2].sum(axis=1)[windows] if len(ids) else 0, 0).max(axis=1)
    rule = chain.Adam(*(v.shape for v in net.p.values()), rate=0.01)
    for turn in range(ROUNDS):
        order = np.lexsort((-score, doc))
        rank = np.arange(len(order)) - np.searchsorted(doc[order], doc[order])
        hard = order[rank < np.where(y[doc[order]] > 0, 1 + (turn > 0), 3)]
        plain = np.flatnonzero((y[doc] == 0) & (rng.random(len(doc)) < 4 * len(texts) / len(doc)))
        chosen = np.union1d(hard, plain)
        positive = y[doc[chosen]]
        if turn:  # a window of a toxic text that looks clean by now is left out, unless it is the text's worst
            worst = np.zeros(len(doc), bool)
            worst[order[rank == 0]] = True
            chosen = chosen[(positive == 0) | worst[chosen] | (score[chosen] > 0)]
            positive = y[doc[chosen]]
        weight = np.where(positive > 0, 0.5 / max(positive.mean(), 1e-6), 0.5 / max(1 - positive.mean(), 1e-6)).astype(np.float32)
        for _ in range(EPOCHS):
            mixed = rng.permutation(len(chosen))
            for a in range(0, len(mixed), BATCH):
                pick = mixed[a : a + BATCH]
                own, local = np.unique(windows[chosen[pick]], return_inverse=True)
                part = _part(inputs, own)
                drop = (rng.random(len(own)) > 0.3).astype(np.float32)
                _, g = net.gradients(part, local.reshape(len(pick), -1), mask[chosen[pick]], positive[pick], weight[pick], drop)
                rule.step(list(net.p.values()), [g[n] for n in net.p])
        table = net.gates(net.vectors(inputs)) if len(words) else np.tile(net.gates(np.zeros((1, DIM), np.float32)), (1, 1))
        score = np.concatenate([net.logits(table, windows[i : i + 8192], mask[i : i + 8192]) for i in range(0, len(windows), 8192)])
    worst = np.full(len(texts), -np.inf)
    np.maximum.at(worst, doc, score)
    net.scale, net.shift = _logistic(worst, y)
    return net


def _part(inputs, own: np.ndarray):
    word, flat, sizes = inputs
    starts = common.offsets(sizes)
    n = sizes[own]
    at = np.repeat(starts[:-1][own], n) + np.arange(int(n.sum())) - np.repeat(common.offsets(n)[:-1], n)
    return word[own], flat[at], n


def odds_of_words(net: Network, inputs, ids: np.ndarray, offs: np.ndarray, y: np.ndarray) -> None:
    """Puts the smoothed log-odds of words and grams over labelled texts into the vectors' first two places."""
    word, flat, sizes = inputs
    doc = common.owner(offs)
    pairs = np.unique(doc * np.int64(len(word) or 1) + ids)
    in_doc, kind = pairs // max(1, len(word)), pairs % max(1, len(word))
    good, bad = max(1.0, float((y == 0).sum())), max(1.0, float(y.sum()))
    for place, name, members in ((0, "word", None), (1, "gram", flat)):
        if members is None:
            at, own = word[kind], in_doc
        else:
            starts, n = common.offsets(sizes), sizes[kind]
            at = flat[np.repeat(starts[:-1][kind], n) + np.arange(int(n.sum())) - np.repeat(common.offsets(n)[:-1], n)]
            own = np.repeat(in_doc, n)
            seen = np.unique(own * np.int64(net.buckets) + at)
            own, at = seen // net.buckets, seen % net.buckets
        hit = np.bincount(at, y[own], net.buckets)
        clean = np.bincount(at, 1 - y[own], net.buckets)
        odds = np.log((hit + 0.5) / (bad + 1)) - np.log((clean + 0.5) / (good + 1))
        net.p[name][:, place] = np.where(hit + clean > 0, np.clip(odds, -3, 6), 0) * np.minimum(1, (hit + clean) / 3) / 3


def _logistic(x: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Scale and shift of a logistic fit with equal weight for both labels, by damped Newton steps."""
    a, b = 1.0, 0.0
    w = np.where(y > 0, 0.5 / max(y.mean(), 1e-6), 0.5 / max(1 - y.mean(), 1e-6))
    for _ in range(50):
        q = _sigmoid(a * x + b)
        r, s = w * (q - y), w * q * (1 - q) + 1e-6
        g = np.array([(r * x).mean() + 1e-2 * (a - 1), r.mean()])
        h = np.array([[(s * x * x).mean() + 1e-2, (s * x).mean()], [(s * x).mean(), s.mean() + 1e-4]])
        step = np.linalg.solve(h, g)
        step /= max(1.0, np.abs(step).max())
        a, b = a - step[0], b - step[1]
    return float(a), float(b)


def words_of(text: str | None) -> list[str]:
    return lexical.LETTERS.findall(text.lower()) if text else []


def sample(labels: DataFrame, most: int) -> DataFrame:
    """doc_id and label of the training ids; ids whose labels differ are left out."""
    fold = F.pmod(common.crc_of_id(), F.lit(FOLDS))
    known = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull() & (fold != HELD_OUT))
    known = known.groupBy("doc_id").agg(F.min("toxic").alias("_y"), F.max("toxic").alias("_z")).where("_y = _z").select("doc_id", "_y")
    return common.least_hashed(known, "_y", most).select("doc_id", "_y")


def fit_on(docs: DataFrame, labels: DataFrame, most: int = PER_LABEL) -> Network | None:
    rows = docs.select("doc_id", "text").join(F.broadcast(sample(labels, most)), "doc_id").collect()
    rows = sorted(rows, key=lambda r: (zlib.crc32(str(r[0]).encode()), r[0], r[1] or ""))
    return fit([words_of(r[1]) for r in rows], [int(r[2] > 0) for r in rows])


_TABLES: dict[int, lexical.Table] = {}


def _table(net: Network) -> lexical.Table:
    if id(net) not in _TABLES:
        _TABLES.clear()
        _TABLES[id(net)] = lexical.Table(lambda words: net.gates(net.vectors(net.inputs(words))), 6 * net.hidden, 1 << 17)
    return _TABLES[id(net)]


def scores(net: Network | None, split: list[list[str]]) -> np.ndarray:
    if net is None:
        return np.zeros(len(split))
    table = _table(net)
    offs = common.offsets([len(w) for w in split])
    ids = table.ids([w for words in split for w in words])
    windows, mask, doc = cut_windows(ids, offs)
    worst = np.full(len(split), -np.inf)
    for i in range(0, len(windows), 8192):
        np.maximum.at(worst, doc[i : i + 8192], net.logits(table.rows, windows[i : i + 8192], mask[i : i + 8192]))
    return _sigmoid(net.scale * worst + net.shift)


def predict(docs: DataFrame, labels: DataFrame, most: int = PER_LABEL, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, held_out, score and predicted of every whole text."""
    held = docs.sparkSession.sparkContext.broadcast(fit_on(docs, labels, most))

    def work(batch):
        score = scores(held.value, [words_of(t) for t in batch.column("text").to_pylist()])
        folds = [None if d is None else common.crc_of(d) % FOLDS == HELD_OUT for d in batch.column("doc_id").to_pylist()]
        return {"doc_id": batch.column("doc_id"), "held_out": folds, "score": score, "predicted": (score >= threshold).astype(np.int32)}

    return common.map_arrow(docs.select("doc_id", "text"), work, "doc_id bigint, held_out boolean, score double, predicted int")
