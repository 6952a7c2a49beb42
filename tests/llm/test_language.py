import random
import zlib

from rawspatial.llm import language

WORDS = {
    "aa": ["the", "thing", "other", "with", "that", "those"], "bb": ["der", "und", "nicht", "schön", "über"],
    "cc": ["que", "ção", "não", "mais", "você"],
}


def text(rng, lang, n):
    return " ".join(rng.choice(WORDS[lang]) + rng.choice(["", "", "s", "n"]) for _ in range(n))


def test_held_out_accuracy_and_odd_rows(spark):
    rng = random.Random(2)
    rows = [(i, text(rng, lang := "abc"[i % 3] * 2, rng.randint(1, 60)), lang, "s") for i in range(240)]
    rows += [(1000, None, "aa", "s"), (1001, "", "aa", "s"), (1002, "12 34 ²", None, "s"), (1003, "the thing", None, None), (1003, "the thing", None, None), (None, "und nicht", "bb", "s")]
    frame = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, score string")
    got = language.predict(frame).collect()
    assert len(got) == len(rows)
    by = {r.doc_id: r for r in got}
    held = [(by[i], lang) for i, _, lang, _ in rows[:240] if zlib.crc32(str(i).encode()) % 4 == 2]
    assert all(r.held_out for r, _ in held) and sum(r.lang_pred == y for r, y in held) >= 0.97 * len(held)
    assert [by[i].lang_pred for i in (1000, 1001, 1002, 1003)] == ["und", "und", "und", "aa"] and by[1000].score == 0
    assert by[None].lang_pred == "bb" and all(0 <= r.score <= 1 for r in got)
    assert language.predict(frame.limit(0)).count() == 0
    assert {r.lang_pred for r in language.predict(frame.drop("lang").selectExpr("*", "cast(null as string) lang")).collect()} == {"und"}


def test_switches_within_a_text(spark):
    rng = random.Random(4)
    rows = [(i, text(rng, lang := "abc"[i % 3] * 2, 40), lang) for i in range(150)] + [(999, text(rng, "aa", 12) + ". " + text(rng, "bb", 12), None)]
    frame = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    words = sorted((r.position, r.lang) for r in language.word_labels(frame).where("doc_id = 999").collect())
    assert [y for _, y in words] == ["aa"] * 12 + ["bb"] * 12


def test_scores_against_plain_forward_backward(spark):
    """Language and score of every text by sums over all paths' prefixes, word by word, in plain Python."""
    import numpy as np

    rng = random.Random(6)
    rows = [(i, text(rng, lang := "abc"[i % 3] * 2, rng.randint(1, 30)), lang) for i in range(90)]
    rows += [(500 + i, text(rng, "aa", 5) + " " + text(rng, "bb", 4 + i), None) for i in range(4)]
    frame = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    model = language.fit_on(frame)
    k, move = len(model.languages), np.exp(model.trans.astype(float))
    got = {r.doc_id: r for r in language.predict(frame).collect()}
    for i, t, _ in rows[::4] + rows[-4:]:
        emit = [np.exp(sum(model.weights[f % len(model.weights)].astype(float) for f in fs) / np.sqrt(len(fs))) for fs in map(model.features, language.words_of(t))]
        ahead, back = [emit[0] / emit[0].sum()], [np.ones(k)]
        for e in emit[1:]:
            ahead.append(ahead[-1] @ move * e)
            ahead[-1] = ahead[-1] / ahead[-1].sum()
        for e in emit[:0:-1]:
            back.append(move @ (e * back[-1]))
            back[-1] = back[-1] / back[-1].sum()
        posterior = np.array([a * b / (a * b).sum() for a, b in zip(ahead, back[::-1])]).mean(axis=0)
        assert model.languages[int(posterior.argmax())] == got[i].lang_pred and abs(posterior.max() - got[i].score) < 1e-3


def test_very_long_text_and_many_rows_of_a_language(spark):
    """The sample of a language is its rows of least hash, found without a window over all its rows."""
    from pyspark.sql import functions as F

    rng = random.Random(8)
    rows = [(i, text(rng, "aa" if i % 9 else "bb", 5), "aa" if i % 9 else "bb") for i in range(3000)] + [(9000, text(rng, "bb", 200_000), None)]
    frame = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    fold = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4))
    want = [r.doc_id for y in ("aa", "bb") for r in frame.where(fold != 2).where(F.col("lang") == y).orderBy(F.xxhash64("doc_id")).limit(20).collect()]
    assert sorted(r.doc_id for r in language.sample(frame, 20).collect()) == sorted(want)
    long = language.predict(frame, 20).where("doc_id = 9000").first()
    assert long.lang_pred == "bb" and long.score > 0.9
