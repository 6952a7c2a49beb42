"""The pipeline against plain Python over the smallest tables."""

import hashlib
import re

import corpus_pipeline
from tests.llm import test_neardup, test_substring, test_winnow
from tests.llm.test_bpe import reference

from rawspatial.llm import quality
from rawspatial.llm.common import table

DIR = "/root/testdata/sf0.001"
WORD = re.compile("[^\\x20\\x09-\\x0D]+")


def test_stages_against_plain_python(spark):
    source = table(spark, DIR, "documents")
    kept = {r.doc_id for r in quality.measure(source, table(spark, DIR, "labels")).where("kept").collect()}
    docs = {r.doc_id: r.text for r in source.collect() if r.doc_id in kept}
    sets = {d: test_neardup.shingles(t, 5) for d, t in docs.items()}
    root = {d: d for d in docs}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(docs)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                lo, hi = sorted((find(a), find(b)))
                root[hi] = lo
    docs = {d: t for d, t in docs.items() if find(d) == d}
    left = {r[0]: r for r in test_substring.brute(list(docs.items()), 50)}
    benchmark = [(r.item_id, r.text) for r in table(spark, DIR, "benchmark").collect()]
    stages, frame = {}, source
    for name, stage in corpus_pipeline.STAGES[:4]:
        frame = stage(spark, frame, DIR)
        stages[name] = {r.doc_id: r.text for r in frame.collect()}
        assert frame.columns == source.columns
    assert set(stages["quality"]) == kept and stages["near duplicates"] == docs
    passages = stages["repeated passages"]
    assert {d: hashlib.sha256(" ".join(WORD.findall(t)).encode()).hexdigest() for d, t in passages.items()} == {d: r[3] for d, r in left.items()}
    clean = {r[0] for r in test_winnow.brute(list(passages.items()), benchmark) if not r[-1]}
    assert set(stages["benchmark leaks"]) == clean
    coder = reference()
    got = {r.doc_id: r.n_tokens for r in corpus_pipeline.run(spark, DIR).collect()}
    assert got == {d: len(coder.encode_ordinary(passages[d])) for d in clean}


def test_odd_tables(spark, tmp_path):
    """Nulls in every column, empty texts, repeated rows, clashing further columns and an empty table, through every stage."""
    plain = " ".join(f"word{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(70)) + "."
    rows = [
        (1, plain, "en", "s", 5), (1, plain, "en", "s", 5), (2, plain, None, None, None), (None, plain, "en", "s", 5), (None, None, None, None, None),
        (3, None, "en", "s", 0), (4, "", "en", "s", 0), (5, plain[::-1], "en", "s", 5), (6, plain[::-1] + " tail", "en", "s", 5), (None, plain, "en", "s", 5),
    ]
    docs = spark.createDataFrame([(*r, "x", 7, None) for r in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint, _runs string, _gone bigint, _hits string")
    for name in ("benchmark", "labels"):
        table(spark, DIR, name).write.parquet(str(tmp_path / f"{name}.parquet"))
    for frame, where in ((docs, tmp_path), (docs.limit(0), tmp_path)):
        seen = []
        for _, stage in corpus_pipeline.STAGES[:4]:
            frame = stage(spark, frame, str(where))
            assert frame.columns == docs.columns
            seen.append(sorted(str(r.doc_id) for r in frame.collect()))
        out = corpus_pipeline.STAGES[4][1](spark, frame, str(where)).collect()
        if seen[0]:
            assert seen[0] == ["1", "1", "2", "5", "6", "None", "None"] and seen[1] == ["1", "5", "None", "None"] == seen[2] == seen[3]
            assert sorted(str(r.doc_id) for r in out) == seen[3]
        else:
            assert not out
