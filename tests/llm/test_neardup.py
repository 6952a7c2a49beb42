import random
import re

import numpy as np
import pytest

from rawspatial.llm import neardup
from rawspatial.llm.components import components

WORD = re.compile("[^\\x20\\x09-\\x0D]+")


def shingles(t, size=2):
    w = [re.sub("[A-Z]", lambda m: m[0].lower(), x) for x in WORD.findall(t or "")]
    return {tuple(w[i : i + size]) for i in range(len(w) - size + 1)} if len(w) >= size else {tuple(w)} - {()}


def brute(docs):
    ids = [d for d, _ in docs]
    root = {d: d for d in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    sets = [shingles(t) for _, t in docs]
    for i in range(len(docs)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = sorted((find(ids[i]), find(ids[j])))
                root[b] = a
    return sorted((d, len(s), find(d), find(d) == d) for (d, _), s in zip(docs, sets))


@pytest.mark.parametrize(("seed", "fan"), [(11, 1), (12, 2)])
def test_brute_force(spark, monkeypatch, seed, fan):
    monkeypatch.setattr(neardup, "CHUNK", 8)
    monkeypatch.setattr(neardup, "FAN", fan)
    monkeypatch.setattr(neardup, "MOST_PAIRS", 0 if fan == 1 else 200_000)
    random.seed(seed)
    vocabulary = [f"w{i}" for i in range(400)]
    docs, i = [], 0
    for _ in range(6):
        base = random.choices(vocabulary, k=random.choice([3, 20, 60, 150]))
        for _ in range(40):
            own = list(base)
            for _ in range(random.randint(0, max(1, len(base) // 12))):
                own[random.randrange(len(own))] = random.choice(vocabulary)
            docs.append((i := i + random.randint(1, 5), random.choice([" ", "\n"]).join(own)))
    docs += [(5000 + k, docs[k % 3][1].upper()) for k in range(30)] + [(6000, None), (6001, ""), (6002, " \n"), (6003, "one"), (6004, "ONE"), (6005, "one one")]
    random.shuffle(docs)
    frame = spark.createDataFrame([(*d, "x") for d in docs], "doc_id bigint, text string, _gone string").repartition(4)
    got = sorted(tuple(r) for r in neardup.digests(frame).collect())
    assert got == brute(docs)
    kept = sorted(r.doc_id for r in neardup.keep(frame, size=2).collect())
    assert kept == [d for d, *_, k in got if k]


def test_odd_cases(spark):
    rows = [(None, "a b c"), (None, "a b c"), (1, "a b c"), (1, "a b c"), (2, "A b  c"), (3, None)]
    frame = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = sorted(map(tuple, neardup.digests(frame).collect()), key=str)
    assert got == sorted([(None, 2, None, True)] * 2 + [(1, 2, 1, True)] * 2 + [(2, 2, 1, False), (3, 0, 3, True)], key=str)
    assert neardup.digests(frame.limit(0)).count() == 0
    assert sorted(str(r.doc_id) for r in neardup.keep(frame, size=2).collect()) == ["1", "3", "None", "None"]


def test_one_id_with_two_texts(spark):
    """A link to either text of an id is a link to the id, whichever text's class is met first."""
    a, b = (" ".join(f"{c}{i}" for i in range(60)) for c in "ab")
    for first, second in ((a, b), (b, a)):
        rows = [(5, first), (5, second), (9, b + " end"), (12, a + " end"), (20, "far away words here")]
        got = {(r.doc_id, r.component_id) for r in neardup.digests(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
        assert got == {(5, 5), (9, 5), (12, 5), (20, 20)}


def test_hot_bucket_is_dealt_out(spark, monkeypatch):
    """One key that all share: no group of a chunk and a part is larger than the two together, and every near pair is met."""
    monkeypatch.setattr(neardup, "CHUNK", 16)
    sets = [(i, [((i // 2) * 1000 + j) for j in range(20)] + [10**6 + i]) for i in range(200)]
    rows = [(7, 200, 200 - 1, 0, i, i) for i, _ in sets]
    apart = spark.createDataFrame(rows, "key bigint, size bigint, outer bigint, main bigint, rep bigint, label bigint")
    blobs = spark.createDataFrame([(i, np.array(v, np.uint64).tobytes()) for i, v in sets], "rep bigint, set binary")
    bands = spark.createDataFrame([(i, [7] * neardup.BANDS) for i, _ in sets], "rep bigint, bands array<bigint>")
    fine = neardup._fine(blobs, apart.select("rep")).join(bands, "rep")
    met = {tuple(r) for r in neardup._partners(apart, fine, 80).collect()}
    assert {(i, i + 1) for i in range(0, 200, 2)} <= met


@pytest.mark.parametrize("true", [0.9, 0.8, 0.6])
def test_odd_sketch_estimates(true):
    rng = np.random.default_rng(4)
    samples, bits = neardup.BANDS * neardup.ROWS, neardup.SKETCH_BITS
    guesses = []
    for _ in range(300):
        differ = rng.random(samples) > true
        left, right = rng.integers(0, bits, samples), rng.integers(0, bits, samples)
        right = np.where(differ, right, left)
        parity = np.bincount(left, minlength=bits) ^ np.bincount(right, minlength=bits)
        guesses.append((parity & 1).sum())
    guess = neardup.estimate(np.array(guesses), samples, bits)
    assert abs(guess.mean() - true) < 0.02 and guess.min() > true - neardup.MARGIN


def test_components(spark):
    random.seed(3)
    links = [(random.randint(0, 300), random.randint(0, 300)) for _ in range(220)] + [(1000 + i, 1001 + i) for i in range(60)] + [(2000, 2000 + i) for i in range(50)]
    root = {}

    def find(x):
        root.setdefault(x, x)
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        lo, hi = sorted((find(a), find(b)))
        root[hi] = lo
    want = {x: find(x) for x in root if any(find(y) == find(x) and y != x for y in root)}
    got = {r.node: r.label for r in components(spark.createDataFrame(links, "u bigint, v bigint")).collect()}
    assert got == want


def test_whole_set_sketch_bounds():
    rng = np.random.default_rng(9)
    bits = neardup.FINE_BITS
    for size in (5, 40, 150, 2000, 20000):
        for _ in range(60):
            shared = int(size * 0.8)
            extra = size - shared
            places = rng.integers(0, bits, extra)
            differ = np.array([(np.bincount(places, minlength=bits) & 1).sum()])
            assert neardup.unshared(differ, bits)[0] <= neardup.most_unshared(np.array([2 * shared + extra]), 80, bits)[0]


def test_texts_are_not_shuffled_to_the_ids_that_go(spark):
    rng = random.Random(5)
    text = lambda: " ".join(f"{rng.getrandbits(64):x}" for _ in range(60))
    rows = [(i, text(), "x") for i in range(1500)]
    rows += [(5000 + i, rows[3 * i][1], "y") for i in range(300)] + [(None, rows[0][1], "z"), (None, None, "z"), (9000, "", "e")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, more string")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        left = neardup.keep(docs)
        spark.sparkContext.setJobGroup("kept", "kept")
        kept = left.collect()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert sorted(map(str, (tuple(r) for r in kept))) == sorted(map(str, (r for r in rows if r[0] is None or not 5000 <= r[0] < 9000)))
    tracker, store = spark.sparkContext.statusTracker(), spark.sparkContext._jsc.sc().statusStore()
    stages = {s for j in tracker.getJobIdsForGroup("kept") for s in tracker.getJobInfo(j).stageIds}
    shuffled = sum(store.lastStageAttempt(s).shuffleWriteBytes() for s in stages)
    assert shuffled < 0.1 * sum(len(r[1] or "") for r in rows)


def test_whole_sets_are_sketched_where_they_lie(spark):
    sets = spark.createDataFrame([(i, np.arange(i, i + 30, dtype=np.uint64).tobytes()) for i in range(2000)], "rep bigint, set binary")
    wanted = spark.range(0, 2000, 7).toDF("rep")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        fine = neardup._fine(sets, wanted, banded=True)
        assert "Exchange" not in fine._jdf.queryExecution().executedPlan().toString()
        found = {r.rep: r for r in fine.collect()}
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert set(range(0, 2000, 7)) <= set(found) and len(found) < 600
    assert all(r.n == 30 and len(r.sketch) == neardup.FINE_BITS // 64 and len(r.bands) == neardup.BANDS for r in found.values())
