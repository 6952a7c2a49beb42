import itertools
import re
from collections import Counter

import numpy as np

from rawspatial.llm import chain, quality

WORD = re.compile("[^\\x20\\x09-\\x0D]+")


def brute(text):
    text = text or ""
    w = WORD.findall(text)
    grams = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
    hit = {i + j for i in range(len(w) - 2) if grams[tuple(w[i : i + 3])] > 1 for j in range(3)}
    lines = text.split("\n")
    dup = sum(1 for i, x in enumerate(lines) if WORD.search(x) and x in lines[:i])
    failed = len(w) < 50 or 100 * len(hit) > 50 * len(w)
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(hit), failed


def test_base_counts(spark):
    texts = [None, "", "a b c a b c", "x\n\nx\nx y\n x\nx\r", "é ü z #<>|", "\n".join(["nav | home"] * 30), "w " * 60, "\x1c \x85 a"]
    texts += [" ".join(f"w{i}" for i in range(80)), " ".join(f"w{i}" for i in range(80)) + "\n" + "q " * 3]
    docs = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id bigint, text string, quality int")
    labels = spark.createDataFrame([], "doc_id bigint, quality int, toxic int")
    got = {r.doc_id: r for r in quality.measure(docs, labels).collect()}
    for i, t in enumerate(texts):
        assert tuple(got[i][1:7]) == brute(t), (i, t)
        assert got[i].kept == (not got[i].base_failed)
    assert quality.measure(docs.limit(0), labels).count() == 0
    assert {r.doc_id for r in quality.keep(docs, labels).collect()} == {i for i in got if got[i].kept}


def test_field_by_enumeration():
    rng = np.random.default_rng(1)
    offs = np.array([0, 4, 4, 5, 8])
    emit, trans = rng.normal(size=(8, 3)), rng.normal(size=(3, 3))
    posterior, log_z, joint = chain.marginals(emit, offs, trans, pairs=True)
    path = chain.viterbi(emit, offs, trans)
    total = 0.0
    for a, b in zip(offs, offs[1:]):
        if a == b:
            continue
        score = {y: sum(emit[a + i, k] for i, k in enumerate(y)) + sum(trans[p, q] for p, q in zip(y, y[1:])) for y in itertools.product(range(3), repeat=b - a)}
        z = sum(np.exp(list(score.values())))
        total += np.log(z)
        for i in range(b - a):
            for k in range(3):
                assert np.isclose(posterior[a + i, k], sum(np.exp(s) for y, s in score.items() if y[i] == k) / z)
        assert tuple(path[a:b]) == max(score, key=score.get)
    assert np.isclose(log_z, total) and np.isclose(joint.sum(), 5)


def test_gradient():
    rng = np.random.default_rng(2)
    offs, labels = np.array([0, 3, 7]), np.array([0, 1, 1, 0, 0, 1, 0])
    emit, trans = rng.normal(size=(7, 2)), rng.normal(size=(2, 2))
    _, d_emit, d_trans = chain.loss(emit, offs, trans, labels)
    for x, g in ((emit, d_emit), (trans, d_trans)):
        for at in np.ndindex(x.shape):
            x[at] += 1e-5
            up = chain.loss(emit, offs, trans, labels)[0]
            x[at] -= 2e-5
            down = chain.loss(emit, offs, trans, labels)[0]
            x[at] += 1e-5
            assert np.isclose((up - down) / 2e-5, g[at], atol=1e-4)


def test_poor_lines_are_dropped(spark):
    good = "\n".join(" ".join(f"word{chr(97 + i)}{chr(97 + j)}" for j in range(9)) + ", and so on." for i in range(12))
    poor = "\n".join(" ".join(f"W{i}{j}%%% ###" for j in range(8)) for i in range(12))
    rows = [(i, (good if i % 2 else poor) + f"\nlast {i}") for i in range(40)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(20)], "doc_id bigint, quality int, toxic int")
    assert {r.doc_id for r in quality.keep(docs, labels).collect()} == set(range(1, 40, 2))
    lines = quality.line_labels(docs, labels).where("boilerplate").groupBy("doc_id").count().collect()
    assert {r.doc_id % 2 for r in lines} == {0}


def test_very_long_text():
    text = "\n".join(f"line {i} of a long text with words in it" for i in range(60_000)) + "\nline 5 of a long text with words in it"
    out = quality.judged([text.encode(), None], quality.Model())
    assert (out["n_words"][0], out["n_dup_lines"][0], out["n_words"][1]) == (600_010, 1, 0) and not out["kept"][1]


def test_verdict_against_best_paths_by_enumeration(spark):
    """kept beyond the base rules: the content share of the best of all label paths, for short texts."""
    rng = np.random.default_rng(7)
    good = "\n".join(" ".join(f"word{chr(97 + i)}{chr(97 + j)}" for j in range(9)) + ", and so on." for i in range(6))
    poor = "\n".join(" ".join(f"W{i}{j}%%% ###" for j in range(8)) for i in range(6))
    model = quality.fit([(good if i % 2 else poor).encode() for i in range(20)], [i % 2 for i in range(20)])
    lines = good.split("\n") + poor.split("\n")
    texts = ["\n".join(rng.choice(lines, rng.integers(1, 8))).encode() for _ in range(40)]
    counts, offs = quality.line_counts(texts)
    x = quality.features(counts, offs)
    out = quality.judged(texts, model)
    for d in range(len(texts)):
        rows = range(offs[d], offs[d + 1])
        emit = [x[i] @ model.weights for i in rows]
        paths = {y: sum(e[k] for e, k in zip(emit, y)) + sum(model.trans[a, b] for a, b in zip(y, y[1:])) for y in itertools.product((0, 1), repeat=len(emit))}
        best = max(paths, key=paths.get)
        content = sum(int(counts["words"][i]) for i, y in zip(rows, best) if y == 0)
        n = int(out["n_words"][d])
        assert bool(out["kept"][d]) == (not out["base_failed"][d] and content / n >= quality.CONTENT_SHARE)
