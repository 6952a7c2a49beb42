import hashlib
import random
import re

import numpy as np

from rawspatial.llm import winnow

WORD = re.compile("[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+")


def lowered(t):
    return re.sub("[A-Z]", lambda m: m[0].lower(), t or "")


def brute(docs, items):
    windows = {}
    for i, t in items:
        w = WORD.findall(lowered(t))
        n = min(10, len(w))
        for s in range(len(w) - n + 1) if w and i is not None else ():
            windows.setdefault(tuple(w[s : s + n]), set()).add(i)
    out = []
    for d, t in docs:
        w, hit, found = WORD.findall(lowered(t)), set(), set()
        for n in {len(k) for k in windows}:
            for s in range(len(w) - n + 1):
                if got := windows.get(tuple(w[s : s + n])):
                    hit.update(range(s, s + n))
                    found |= got
        named = ",".join(sorted(map(str, found)))
        out.append((d, len(w), len(hit), len(found), hashlib.sha256(named.encode()).hexdigest(), bool(hit)))
    return sorted(out, key=str)


def test_brute_force(spark):
    random.seed(3)
    vocabulary = ["a", "b", "É", "x9", "Ño"]
    words = lambda n: [random.choice(vocabulary) for _ in range(n)]
    items = [(i, " ".join(words(random.choice([1, 3, 9, 10, 11, 30])))) for i in range(30) if i % 7 != 1]
    items += [(50, None), (51, ""), (None, "a b"), (3, "b x9 a É"), (items[0][0], items[0][1])]
    docs = [(i, ", ".join(words(random.choice([0, 4, 12, 80])) + items[i % 8][1].upper().split() + words(5))) for i in range(60)]
    docs += [(60, None), (61, ""), (61, ""), (62, "--"), (None, "b x9 a É")]
    frame = spark.createDataFrame([(*x, 1) for x in docs], "doc_id bigint, text string, item_id int")
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    got = sorted((tuple(r) for r in winnow.digests(frame, bench).collect()), key=str)
    assert got == brute(docs, items)
    assert {r.doc_id for r in winnow.clean(frame, bench).collect()} == {d for d, *_, bad in brute(docs, items) if not bad}
    covered = {}
    for r in winnow.spans(frame.where("doc_id is not null"), bench).collect():
        covered.setdefault(r.doc_id, set()).update(range(r.first_word, r.first_word + r.n_words))
    assert {d: len(c) for d, c in covered.items()} == {d: n for d, _, n, *_ in brute(docs[:-1], items) if n}
    assert winnow.digests(frame, bench.limit(0)).where("contaminated").count() == 0
    assert winnow.digests(frame.limit(0), bench).count() == 0


def test_joined_fingerprints_agree(spark):
    """A benchmark too large to broadcast: the join gives what the index gives, and brute force."""
    random.seed(8)
    vocabulary = ["a", "b", "É", "x9", "Ño"]
    words = lambda n: [random.choice(vocabulary) for _ in range(n)]
    items = [(i, " ".join(words(random.choice([1, 3, 9, 10, 11, 30])))) for i in range(40)] + [(50, None), (51, "--"), (None, "a b")]
    items += [items[0], (60, "one " * 40), (61, " ".join(f"w{i}" for i in range(3000)))]
    docs = [(i, ", ".join(words(random.choice([0, 4, 12, 80])) + items[i % 9][1].upper().split() + words(5))) for i in range(50)]
    docs += [(60, None), (61, ""), (62, docs[3][1]), (62, docs[3][1]), (None, docs[4][1]), (63, "ONE " * 300), (64, "x " + " ".join(f"w{i}" for i in range(100, 900))), (65, " ".join(f"w{i}" for i in range(9)))]
    frame = spark.createDataFrame([(*x, 1) for x in docs], "doc_id bigint, text string, _hits int").repartition(3)
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    want = brute(docs, items)
    for most in (None, 0):
        assert sorted((tuple(r) for r in winnow.digests(frame, bench, most=most).collect()), key=str) == want
        left = winnow.clean(frame, bench, most=most)
        assert left.columns == frame.columns and sorted(str(r.doc_id) for r in left.collect()) == sorted(str(d) for d, *_, bad in want if not bad)
    one, two = (sorted(map(tuple, winnow.spans(frame.where("doc_id is not null"), bench, most=m).collect())) for m in (None, 0))
    assert one == two


def test_each_shared_run_keeps_the_same_gram():
    """Any text that holds a run of an item joins it, at every place of the run and with equal grams in it."""
    random.seed(2)
    item = [random.choice("pq") for _ in range(40)]
    index = winnow.Index([(1, " ".join(item).encode())])
    for s in range(31):
        text = [random.choice("rs").encode() for _ in range(7)] + [w.encode() for w in item[s : s + 10]] + [b"t"]
        hits = index.scan([text], np.array([0, len(text)]))
        assert {x for a, n, _ in hits for x in range(a, a + n)} >= set(range(7, 17))
