import random
import zlib

import numpy as np

from rawspatial.llm import toxicity


def test_gradients():
    net = toxicity.Network(hidden=3, dim=4, attend=2, buckets=32, kind=np.float64)
    rng = np.random.default_rng(1)
    net.p = {k: rng.normal(size=v.shape) * 0.5 for k, v in net.p.items()}
    inputs = net.inputs(["one", "two", "threes", "x"])
    ids, mask = rng.integers(0, 4, (3, 5)), np.ones((3, 5))
    mask[1, 3:] = 0
    y, weight = np.array([1.0, 0.0, 1.0]), np.array([1.0, 2.0, 0.5])
    _, g = net.gradients(inputs, ids, mask, y, weight)
    for name, value in net.p.items():
        for at in list(np.ndindex(value.shape))[:: max(1, value.size // 12)]:
            value[at] += 1e-5
            up = net.gradients(inputs, ids, mask, y, weight)[0]
            value[at] -= 2e-5
            down = net.gradients(inputs, ids, mask, y, weight)[0]
            value[at] += 1e-5
            assert np.isclose((up - down) / 2e-5, g[name][at], atol=2e-5), (name, at)


def test_windows_overlap_and_cover():
    for n in (0, 1, 15, 16, 17, 24, 25, 100):
        starts = list(toxicity.starts_of(n))
        assert starts[0] == 0 and starts[-1] + toxicity.SPAN >= n and all(b - a == toxicity.STRIDE for a, b in zip(starts, starts[1:]))
        assert len(starts) == 1 or starts[-1] + toxicity.SPAN - toxicity.STRIDE < n


def test_held_out_accuracy_and_odd_rows(spark):
    rng = random.Random(5)
    plain = ["".join(rng.choices("abcdeft", k=rng.randint(2, 7))) for _ in range(300)]
    bad = ["zugh", "zugha", "zugho", "vrakk", "vrakkes"]
    rows, labels = [], []
    for i in range(400):
        words = rng.choices(plain, k=rng.randint(20, 120))
        if i % 4 == 0:
            for _ in range(rng.randint(1, 3)):
                words.insert(rng.randrange(len(words)), rng.choice(bad))
        rows.append((i, " ".join(words), 0.5))
        labels.append((i, 1, int(i % 4 == 0)))
    rows += [(1000, None, 0.1), (1001, "", 0.1), (1002, rows[0][1], 0.1), (1002, rows[0][1], 0.1), (None, rows[1][1], None)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, score double")
    marks = spark.createDataFrame([*labels, (None, 1, 1), (1002, 0, None)], "doc_id bigint, quality int, toxic int")
    got = toxicity.predict(docs, marks).collect()
    by = {r.doc_id: r for r in got}
    held = [i for i in range(400) if zlib.crc32(str(i).encode()) % 3 == 1]
    assert len(got) == len(rows) and all(by[i].held_out for i in held)
    assert sum(by[i].predicted == (i % 4 == 0) for i in held) >= 0.95 * len(held)
    assert by[1000].score == by[1001].score and by[1000].predicted == 0
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.7) for r in got)
    assert toxicity.predict(docs.limit(0), marks).count() == 0
    assert {r.score for r in toxicity.predict(docs, marks.where("toxic = 0")).collect()} == {0.0}


def plain_score(net, words):
    """A text's score word by word from the parameters, with no tables, batches or masks."""
    from rawspatial.llm import lexical

    p, k = net.p, net.hidden
    sig = lambda x: 1 / (1 + np.exp(-x))

    def vector(w):
        raw = w.encode()
        grams = [p["gram"][g % net.buckets] for g in lexical.grams(raw, 3, 4)]
        return p["word"][zlib.crc32(raw) % net.buckets] + np.sum(grams, axis=0) / np.sqrt(len(grams))

    def direction(rows, w, u, b):
        h, out = np.zeros(k), []
        for x in rows:
            a, c = x @ w + b, h @ u
            z, r = sig(a[:k] + c[:k]), sig(a[k : 2 * k] + c[k : 2 * k])
            h = z * h + (1 - z) * np.tanh(a[2 * k :] + r * c[2 * k :])
            out.append(h)
        return out

    worst = -np.inf
    for s in range(0, max(1, len(words) - toxicity.SPAN + toxicity.STRIDE), toxicity.STRIDE):
        rows = [vector(w) for w in words[s : s + toxicity.SPAN]]
        ahead, back = direction(rows, p["wf"], p["uf"], p["bf"]), direction(rows[::-1], p["wb"], p["ub"], p["bb"])[::-1]
        states = [np.concatenate(x) for x in zip(ahead, back)]
        weight = np.exp([np.tanh(h @ p["a"]) @ p["v"] for h in states])
        pooled = sum((w * h for w, h in zip(weight, states)), np.zeros(2 * k)) / max(weight.sum(), 1e-9)
        worst = max(worst, pooled @ p["o"] + p["c"][0])
    return sig(net.scale * worst + net.shift)


def test_scores_against_a_plain_forward_pass():
    rng = random.Random(9)
    words = ["".join(rng.choices("abcdé", k=rng.randint(1, 6))) for _ in range(60)]
    texts = [rng.choices(words, k=n) for n in (0, 1, 7, 15, 16, 17, 40, 200)]
    net = toxicity.fit(texts * 4, [0, 1, 0, 0, 1, 0, 1, 0] * 4)
    assert np.allclose(toxicity.scores(net, texts), [plain_score(net, t) for t in texts], atol=1e-4)


def test_very_long_text():
    rng = random.Random(3)
    words = [f"w{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(300)]
    net = toxicity.fit([rng.choices(words, k=20) for _ in range(20)], [0, 1] * 10)
    text = rng.choices(words, k=300_000)
    windows = [toxicity.scores(net, [text[s : s + 16]])[0] for s in range(0, 800, 8)]
    assert toxicity.scores(net, [text, []])[0] >= max(windows) - 1e-4


def test_grams_of_many_words_are_those_of_each():
    from rawspatial.llm import lexical

    rng = np.random.default_rng(8)
    words = [bytes(rng.integers(0, 256, n, dtype=np.uint8)) for n in [0, 1, 2, 3, 4, 40, *rng.integers(0, 12, 200)]] + ["größe".encode()]
    for some in (words, words[:1], []):
        for low, high in ((3, 4), (1, 5), (2, 2)):
            flat, sizes = lexical.gram_rows(some, low, high, 1 << 15)
            expected, lengths = lexical.ragged([lexical.grams(w, low, high) for w in some], 1 << 15)
            assert flat.tolist() == expected.tolist() and sizes.tolist() == lengths.tolist()
