import hashlib
import random
import re

import numpy as np
import pytest

from rawspatial.llm import bitmap, substring

WORD = re.compile("[^\\x20\\x09-\\x0D]+")


def brute(docs, length):
    first = {}
    split = [WORD.findall(t or "") for _, t in docs]
    for (d, _), w in zip(docs, split):
        for s in range(len(w) - length + 1) if d is not None else ():
            key = tuple(w[s : s + length])
            first[key] = min(d, first.get(key, d))
    out = []
    for (d, _), w in zip(docs, split):
        gone = set()
        for s in range(len(w) - length + 1) if d is not None else ():
            if first[tuple(w[s : s + length])] < d:
                gone.update(range(s, s + length))
        kept = " ".join(x for i, x in enumerate(w) if i not in gone)
        out.append((d, len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize(("length", "gram", "bits"), [(6, 3, 6), (50, 8, 20), (5, 5, 16)])
def test_brute_force(spark, length, gram, bits):
    random.seed(length)
    words = [f"w{i}" for i in range(40)] + ["É", "x\x85y"]
    passage = [" ".join(random.choices(words, k=length + i)) for i in range(5)]
    docs = []
    for i in range(120):
        parts = [" ".join(random.choices(words, k=random.randint(0, 30))) for _ in range(3)]
        if i % 3:
            parts.insert(1, passage[i % 5])
        docs.append((random.randint(0, 1000), random.choice(["\n", "\t ", " "]).join(parts)))
    docs = list({d: (d, t) for d, t in docs}.values())
    docs += [(2000 + i, docs[0][1]) for i in range(20)] + [(3000, None), (3001, ""), (None, docs[0][1]), (3002, docs[0][1]), (3002, docs[0][1])]
    docs += [(3003, " ".join(["same"] * 200)), (3004, " ".join(["same"] * 90))]
    random.shuffle(docs)
    frame = spark.createDataFrame([(*x, 7) for x in docs], "doc_id bigint, text string, _runs int").repartition(5)
    got = sorted((tuple(r) for r in substring.digests(frame, length, gram, bits).collect()), key=str)
    assert got == brute(docs, length)
    texts = {r.doc_id: r.text for r in substring.dedup(frame, length, gram, bits).collect() if r.doc_id is not None}
    sha = {d: s for d, _, _, s in got if d is not None}
    assert all(hashlib.sha256(" ".join(WORD.findall(t or "")).encode()).hexdigest() == sha[d] for d, t in texts.items())
    assert substring.digests(frame.limit(0), length, gram, bits).count() == 0


def test_phrase_common_to_many_texts_is_no_hot_anchor(spark):
    """Texts that share one phrase and no window: next to nothing passes the sketch, whatever the phrase's hash."""
    random.seed(5)
    phrase = "one two three four five six seven eight"
    docs = [(i, " ".join([f"a{random.random()}" for _ in range(45)] + [phrase] + [f"b{random.random()}" for _ in range(45)])) for i in range(800)]
    frame = spark.createDataFrame(docs, "doc_id bigint, text string").repartition(4)
    shape = bitmap.Shape(20, 2)
    seen = spark.sparkContext.broadcast(substring.repeated_anchors(frame, shape, 50, 8))
    assert substring.candidates(frame, seen, shape, 50, 8).count() < 80
    assert substring.digests(frame).agg({"n_removed": "sum"}).first()[0] == 0


def test_groups_stream_by(spark, monkeypatch):
    """One passage in every document, in batches of two rows: the windows seen are carried from batch to batch."""
    passage = " ".join(f"p{i}" for i in range(70))
    docs = [(i, f"x{i} " + passage + f" y{i}") for i in range(60)]
    frame = spark.createDataFrame(docs, "doc_id bigint, text string").repartition(30)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "2")
    try:
        got = sorted((tuple(r) for r in substring.digests(frame).collect()), key=str)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert got == brute(docs, 50)


def test_sketch_never_misses(spark):
    shape = bitmap.Shape(8, 2)
    keys = np.arange(300, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    frame = spark.range(600).repartition(7)
    take = lambda b: keys[b.column("id").to_numpy() % 450 % 300]
    bits = bitmap.merged(bitmap.sketch(frame, take, shape), shape)
    twice = np.array(sorted({i % 450 % 300 for i in range(600) if sum(j % 450 % 300 == i % 450 % 300 for j in range(600)) > 1}))
    assert bitmap.test(keys[twice], bits, shape).all()
