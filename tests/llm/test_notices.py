import random

from rawspatial.llm import notices


def test_pieces_cover_the_phrase():
    for phrase, _, k in notices.NOTICES:
        parts = notices.pieces(phrase, k)
        assert b"".join(p for _, p in parts) == phrase and len(parts) == k + 1 and all(p for _, p in parts)


def test_seeds_lose_no_match():
    random.seed(5)
    for n in notices.notices():
        for _ in range(15):
            own = bytearray(n.phrase)
            for _ in range(random.randint(0, n.edits)):
                at = random.randrange(len(own))
                kind = random.randrange(3)
                if kind == 0:
                    own[at] = random.choice(b"abcz")
                elif kind == 1:
                    del own[at]
                else:
                    own.insert(at, random.choice(b"abcz"))
            text = b" some words " + bytes(own) + b" and more "
            whole = [m.span() for m in n.near.finditer(text)]
            assert whole, own
            found = n.find(text)
            assert found and all(e <= n.edits for *_, e in found)
        assert not n.find(b" plain words with nothing of the kind ")


def test_base_counts(spark):
    rows = [
        (1, "CC BY cc-by, cc by-nc. All Rights Reserved"), (2, "gnu general public licence"), (3, None), (4, ""),
        (5, "acc by all rights"), (5, "acc by all rights"), (None, "under the MIT License"), (6, "GENERAL\npublic;license"),
    ]
    frame = spark.createDataFrame([(*r, "x") for r in rows], "doc_id bigint, text string, labels string")
    got = {(r.doc_id, r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels, r.labels) for r in notices.measure(frame).collect()}
    assert got == {
        (1, 10, 4, 0, 7, "cc-by,reserved", "cc-by,reserved"), (2, 4, 0, None, None, "", "gpl"), (3, 0, 0, None, None, "", ""),
        (4, 0, 0, None, None, "", ""), (5, 4, 0, None, None, "", ""), (None, 4, 0, None, None, "", "mit"), (6, 3, 1, 0, 0, "gpl", "gpl"),
    }
    assert [r.edits for r in notices.matches(frame.where("doc_id = 2")).collect()] == [1]


def test_long_runs_of_notices_take_linear_time():
    import time

    text = b"Licensed under the Apache Licence, Version 2.0.\n" * 20000
    began = time.perf_counter()
    found = notices.scan(text)["found"]
    assert len(found) >= 20000 and time.perf_counter() - began < 20


def edits_within(phrase, text, most):
    """Least edits of the phrase against any stretch of the text, by the textbook table; None beyond `most`."""
    row = [0] * (len(text) + 1)
    for i, c in enumerate(phrase, 1):
        last, row = row, [i] + [0] * len(text)
        for j, d in enumerate(text, 1):
            row[j] = min(last[j - 1] + (c != d), last[j] + 1, row[j - 1] + 1)
    return min(row) if min(row) <= most else None


def test_labels_by_edit_tables():
    """Labels and score of texts with changed notices against edit distances of every notice to every stretch."""
    rng = random.Random(12)
    for _ in range(60):
        words = rng.choices(["alpha", "beta", "the", "public", "license", "under", "mit"], k=rng.randint(0, 12))
        for phrase, _, k in rng.sample(notices.NOTICES, rng.randint(0, 2)):
            own = bytearray(phrase)
            for _ in range(rng.randint(0, k + 2)):
                own[rng.randrange(len(own))] = rng.choice(b"abcz ")
            words.insert(rng.randint(0, len(words)), own.decode())
        text = " ".join(words).encode()
        form, _ = notices.normal(text)
        want, best = set(), 0.0
        for phrase, label, k in notices.NOTICES:
            e = edits_within(phrase, form, k)
            if e is not None:
                want.add(label)
                best = max(best, 1 - e / (k + 1))
        base = {label for phrase, label in notices.BASE if b" " + phrase + b" " in form}
        got = notices.scan(text)
        assert got["base"] == base and got["base"] | {f[0] for f in got["found"]} == base | want, text
        assert abs(got["score"] - max(best, float(bool(base)))) < 1e-9


def test_many_base_phrases_take_linear_time():
    import time

    text = b"cc by all rights reserved " * 200000
    began = time.perf_counter()
    found = notices.scan(text)
    assert found["starts"][-1] == 5 * 199999 + 2 and len(found["starts"]) == 400000 and time.perf_counter() - began < 60


def test_empty_table(spark):
    frame = spark.createDataFrame([], "doc_id bigint, text string")
    assert notices.measure(frame).count() == 0 and notices.matches(frame).count() == 0
