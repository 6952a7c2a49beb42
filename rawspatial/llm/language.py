"""Language of words in mixed text by a linear-chain conditional random field.

A word's features are its affixes, its character n-grams and the lexicons that list it; transitions
are learned. Training sequences are spans of documents of several languages put one after the other,
so that the field sees switches. Forward-backward gives each word's posterior; a text's language is the
one with the largest expected share of its words, that share being the score.

It is fitted on at most `PER_LANGUAGE` documents of each language, those of least hash, with
crc32(doc_id as text) mod 4 other than 2. Null texts and texts without a letter are `und`, score 0.
With no labelled text every text is `und`. Repeated rows give repeated results; extra columns are ignored.
"""

from __future__ import annotations

import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import chain, common, lexical

PER_LANGUAGE, BUCKETS, STEPS = 400, 1 << 15, 40
HELD_OUT, FOLDS = 2, 4
NONE = "und"


class Model:
    def __init__(self, languages: list[str]):
        self.languages = languages
        k = len(languages)
        self.lexicon: dict[str, int] = {}
        self.weights = np.zeros((BUCKETS + k, k), np.float32)
        self.trans = np.zeros((k, k), np.float32)

    def features(self, word: str) -> list[int]:
        raw = word.encode()
        marks = [zlib.crc32(b"<" + raw[:i]) for i in (1, 2, 3)] + [zlib.crc32(b">" + raw[-i:]) for i in (1, 2, 3, 4)]
        own = [x % BUCKETS for x in lexical.grams(raw, 2, 3) + marks]
        listed = self.lexicon.get(word)
        return own if listed is None else own + [BUCKETS + listed] * 3

    def rows(self, words: list[str]) -> np.ndarray:
        flat, sizes = lexical.ragged([self.features(w) for w in words], BUCKETS + len(self.languages))
        return lexical.summed(self.weights, flat, sizes)

    def fit(self, texts: list[list[str]], labels: list[int], steps: int = STEPS, seed: int = 5) -> None:
        k, rng = len(self.languages), np.random.default_rng(seed)
        seen: dict[str, Counter] = {}
        for words, y in zip(texts, labels, strict=True):
            for w in words:
                seen.setdefault(w, Counter())[y] += 1
        for w, c in seen.items():
            (y, n), total = c.most_common(1)[0], c.total()
            if total >= 3 and n >= 0.8 * total:
                self.lexicon[w] = y
        spans = []
        for words, y in zip(texts, labels, strict=True):
            at = 0
            while at < len(words):
                n = int(rng.integers(6, 40))
                spans.append((words[at : at + n], y))
                at += n
        order = rng.permutation(len(spans))
        number = {w: i for i, w in enumerate(seen)}
        types = np.array([number[w] for i in order for w in spans[i][0]], np.int64)
        y = np.array([spans[i][1] for i in order for _ in spans[i][0]], np.int64)
        lengths = np.array([len(spans[i][0]) for i in order])
        offs = np.unique(np.concatenate([[0], np.cumsum(lengths)[9::10], [len(types)]]))
        flat, sizes = lexical.ragged([self.features(w) for w in seen], BUCKETS + k)
        share = np.bincount(y, minlength=k).astype(np.float32)
        weight = (len(y) / k / np.maximum(share, 1))[y].astype(np.float32)
        rule = chain.Adam(self.weights.shape, self.trans.shape, rate=0.15)
        for _ in range(steps):
            emit = lexical.summed(self.weights, flat, sizes)[types]
            _, d_emit, d_trans = chain.loss(emit, offs, self.trans, y)
            d_emit *= weight[:, None]
            by_type = np.stack([np.bincount(types, d_emit[:, j], len(seen)) for j in range(k)], axis=1)
            grown = lexical.spread(by_type, flat, sizes, BUCKETS + k)
            n = len(types)
            rule.step([self.weights, self.trans], [grown / n + 1e-6 * self.weights, (d_trans / n).astype(np.float32)])

    def shares(self, split: list[list[str]], table: lexical.Table) -> np.ndarray:
        """Expected share of each language in each text."""
        offs = common.offsets([len(w) for w in split])
        emit = table.look([w for words in split for w in words])
        posterior = chain.marginals(emit, offs, self.trans)
        sums = np.zeros((len(posterior) + 1, len(self.languages)))
        np.cumsum(posterior, axis=0, out=sums[1:])
        return (sums[offs[1:]] - sums[offs[:-1]]) / np.maximum(np.diff(offs), 1)[:, None]


def words_of(text: str | None) -> list[str]:
    return lexical.LETTERS.findall(text.lower()) if text else []


def sample(docs: DataFrame, most: int) -> DataFrame:
    """doc_id and lang of the training documents; only these two columns are read."""
    fold = F.pmod(common.crc_of_id(), F.lit(FOLDS))
    known = docs.where(F.col("doc_id").isNotNull() & F.col("lang").isNotNull() & (fold != HELD_OUT)).select("doc_id", "lang")
    return common.least_hashed(known, "lang", most).select("doc_id", F.col("lang").alias("_lang")).distinct()


def fit_on(docs: DataFrame, most: int = PER_LANGUAGE) -> Model | None:
    rows = docs.where("text is not null").select("doc_id", "text").join(F.broadcast(sample(docs, most)), "doc_id").collect()
    rows = sorted(rows, key=lambda r: (zlib.crc32(str(r[0]).encode()), r[0], r[2], r[1]))
    split = [(words_of(r[1]), r[2]) for r in rows]
    split = [(w, y) for w, y in split if w]
    if not split:
        return None
    model = Model(sorted({y for _, y in split}))
    model.fit([w for w, _ in split], [model.languages.index(y) for _, y in split])
    return model


_TABLES: dict[int, lexical.Table] = {}


def _table(model: Model) -> lexical.Table:
    if id(model) not in _TABLES:
        _TABLES.clear()
        _TABLES[id(model)] = lexical.Table(model.rows, len(model.languages))
    return _TABLES[id(model)]


def predict(docs: DataFrame, most: int = PER_LANGUAGE) -> DataFrame:
    """doc_id, held_out, lang_pred and score of every whole text."""
    held = docs.sparkSession.sparkContext.broadcast(fit_on(docs, most))

    def work(batch):
        model = held.value
        split = [words_of(t) for t in batch.column("text").to_pylist()]
        lang, score = [NONE] * len(split), [0.0] * len(split)
        if model and any(split):
            shares = model.shares(split, _table(model))
            for i, words in enumerate(split):
                if words:
                    best = int(shares[i].argmax())
                    lang[i], score[i] = model.languages[best], float(min(1.0, max(0.0, shares[i, best])))
        folds = [None if d is None else common.crc_of(d) % FOLDS == HELD_OUT for d in batch.column("doc_id").to_pylist()]
        return {"doc_id": batch.column("doc_id"), "held_out": folds, "lang_pred": lang, "score": score}

    return common.map_arrow(docs.select("doc_id", "text"), work, "doc_id bigint, held_out boolean, lang_pred string, score double")


def word_labels(docs: DataFrame, most: int = PER_LANGUAGE) -> DataFrame:
    """doc_id, word number, word, language and posterior of every word."""
    held = docs.sparkSession.sparkContext.broadcast(fit_on(docs, most))
    ddl = "doc_id bigint, position bigint, word string, lang string, posterior double"

    def work(batch):
        model = held.value
        split = [words_of(t) for t in batch.column("text").to_pylist()]
        offs = common.offsets([len(w) for w in split])
        flat = [w for words in split for w in words]
        doc = common.owner(offs)
        if model and flat:
            table = _table(model)
            posterior = chain.marginals(table.look(flat), offs, model.trans)
            best = posterior.argmax(axis=1)
            lang, share = [model.languages[b] for b in best], posterior.max(axis=1)
        else:
            lang, share = [NONE] * len(flat), np.zeros(len(flat))
        return {"doc_id": batch.column("doc_id").take(pa.array(doc)), "position": np.arange(len(flat)) - offs[doc], "word": flat, "lang": lang, "posterior": share}

    return common.map_arrow(docs.select("doc_id", "text"), work, ddl)
