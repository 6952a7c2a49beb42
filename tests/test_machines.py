import json
import random

import pytest

from rawspatial.machine import core, folds, jsonlex, markup, pushdown
from rawspatial.machine import spark as M


def test_worked_example():
    m = core.pattern_machine(b"ab")
    assert core.lift(m, b"a").ends == (1, 1, 1)
    b = core.lift(m, b"b")
    assert b.ends == (0, 2, 0) and b.outs == ((), (0,), ())
    both = core.lift(m, b"abab")
    assert both.ends == (2, 2, 2) and all(len(o) == 2 for o in both.outs)
    assert core.converged(both) and len(core.close_under_composition(m)) <= 27


@pytest.mark.parametrize(("machine", "letters"), [(core.pattern_machine(b"aba"), b"abc"), (markup.machine(), b"<>/!-scriptyle \"'x=")])
def test_any_cuts_and_any_bracketing(machine, letters):
    random.seed(4)
    for _ in range(150):
        data = bytes(random.choices(letters, k=random.randint(0, 80)))
        parts = core.cut_text(data, sorted(random.choices(range(len(data) + 1), k=4)))
        frags = [core.lift(machine, p) for p in parts]
        while len(frags) > 1:
            i = random.randrange(len(frags) - 1)
            frags[i : i + 2] = [core.merge(frags[i], frags[i + 1])]
        end, out = machine.serial(data)
        assert frags[0].apply(machine.start) == (end, tuple(out)) and frags[0].ends == core.lift_maps(machine, data)


def test_end_states_never_grow():
    random.seed(5)
    m = markup.machine()
    data, last = bytes(random.choices(b"<>-!script\"' ", k=60)), m.n
    for i in range(len(data) + 1):
        now = len(set(core.lift_maps(m, data[:i])))
        assert now <= last
        last = now


def test_anchor_prunes_states():
    m = markup.machine()
    assert len(m.restrict(ord("<"))) < m.n


def test_composition_of_machines():
    tags, pairs = core.pattern_machine(b"a"), core.pattern_machine(b"xx")
    both = core.compose(tags, lambda s, b: ord("x") if tags.emit[s, b] else ord("-") if b == ord("-") else -1, pairs)
    data = b"ab-aab"
    assert both.serial(data)[1] == [4]  # the second 'a' in a row, 'b' in between being silent


def test_nondeterministic_form_agrees():
    m = core.determinise({0: {ord("a"): {1}}, 1: {ord("b"): {2}}}, 0, {2})
    random.seed(1)
    for _ in range(50):
        data = bytes(random.choices(b"abc", k=20))
        assert m.serial(data)[1] == core.pattern_machine(b"ab").serial(data)[1]


def test_json_lexer_any_start():
    random.seed(6)
    for _ in range(2000):
        data = bytes(random.choices(b'"\\{}[]1,a ', k=random.randint(0, 14)))
        for s in range(3):
            lexed, end = jsonlex.lex(data, s), jsonlex.serial(data, s)
            assert lexed.alive == (end != jsonlex.DEAD)
            assert not lexed.alive or lexed.end == end
    for data, want in ((b'"type": ', (0, 1, 0)), (b'{"a":[1,2],', (0, 1, 1)), (b'"', (1, 0, 1)), (b'\\"x"', (0, 0, 1))):
        got = [jsonlex.lex(data, s) for s in range(3)]
        assert all(g.end == w for g, w in zip(got, want) if g.alive)


def test_brackets_merge_associatively():
    random.seed(7)
    for _ in range(800):
        data = bytes(random.choices(b"{}[]", k=12))
        parts = [pushdown.Brackets.of(p) for p in core.cut_text(data, sorted(random.choices(range(13), k=3)))]
        left = parts[0].merge(parts[1]).merge(parts[2]).merge(parts[3])
        right = parts[0].merge(parts[1].merge(parts[2].merge(parts[3])))
        assert left == right == pushdown.Brackets.of(data)


def test_fold_and_flush_machines():
    total = folds.FoldMachine(lambda x: x, lambda a, b: a + b, 0)
    chain = folds.FoldMachine(lambda x: x, lambda a, b: (a * 31 + b) % 1009, 7, associative=False)
    flush = folds.FlushMachine(lambda x: x, lambda a, b: a + b, 0, lambda x: x == 0, lambda s: s)
    assert folds.MapMachine(lambda x: [x, x]).run([1, 2]) == [1, 1, 2, 2]
    random.seed(8)
    for _ in range(200):
        data = [random.randint(0, 4) for _ in range(20)]
        i, j = sorted(random.choices(range(21), k=2))
        for m in (total, chain, flush):
            a, b, c = (m.fragment(p) for p in (data[:i], data[i:j], data[j:]))
            whole = m.result(m.fragment(data))
            assert m.result(m.merge(m.merge(a, b), c)) == m.result(m.merge(a, m.merge(b, c))) == whole


@pytest.mark.parametrize("size", [1, 3, 64])
def test_fragments_as_frames(spark, size):
    texts = {1: "banananana anan", 2: "é<b>anan", 3: "x"}
    frame = spark.createDataFrame(list(texts.items()), "id bigint, t string")
    m = core.pattern_machine(b"anan")
    blocks = M.cut_column(frame, "id", "t", size)
    frags = M.lift_blocks(blocks, m)
    want = sorted((k, p) for k, t in texts.items() for p in m.serial(t.encode())[1])
    for starts in (M.resolve_starts(frags, m.start), M.resolve_starts(frags, m.start, "tree", fan=2)):
        assert sorted(map(tuple, M.select(frags, starts).collect())) == want
        assert sorted(map(tuple, M.rerun(blocks, starts, m).collect())) == want


def test_lexer_and_brackets_in_small_chunks(monkeypatch):
    """The vectorised forms against the ones byte by byte, with chunks of a few bytes."""
    monkeypatch.setattr(jsonlex, "FIRST", 3)
    monkeypatch.setattr(jsonlex, "CHUNK", 5)
    random.seed(1)
    for _ in range(3000):
        data = bytes(random.choice(b'"\\a{[]},1 ') for _ in range(random.randint(0, 25)))
        for s in range(3):
            end, outside = s, []
            for b in data:
                before, end = end, jsonlex.serial(bytes([b]), end)
                outside.append(before == jsonlex.OUTSIDE and b != 34)
            lexed = jsonlex.lex(data, s)
            assert lexed.alive == (end != jsonlex.DEAD)
            assert not lexed.alive or (lexed.end, lexed.outside.tolist()) == (end, outside)
        symbols = bytes(random.choice(b"{}[]()x") for _ in range(random.randint(0, 12)))
        assert pushdown.Brackets.of(symbols) == pushdown.Brackets.serial(symbols)


def test_forms_of_the_geometry_grammar():
    """Finite, nondeterministic and pushdown machines agree on where coordinates close, for any nesting up to the depth."""
    random.seed(3)
    finite, guessed = pushdown.geometry_finite(3), pushdown.geometry_nondeterministic(3)
    assert finite.n == 5 and core.close_under_composition(pushdown.geometry_finite(1)) is not None
    for _ in range(2000):
        data = bytes(random.choice(b"[[]],1 x") for _ in range(random.randint(0, 14)))
        end, out = finite.serial(data)
        fits, closes = pushdown.geometry_pushdown(data.replace(b"x", b""))
        deep = max((data[:i].count(b"[") - data[:i].count(b"]") for i in range(len(data) + 1)), default=0)
        assert out == guessed.serial(data)[1]
        if b"x" not in data and deep <= 3 and fits:
            assert (end, out) == (finite.start, closes)


def test_path_filters():
    data = b'{"k": {"k": [1, {"k": 2}], "a": "x\\"k\\": 5"}, "a": {"k": -3.5}, "b": "say \\"k\\"", "z": null, "t": true}'
    for path, want in ((["a", "k"], -3.5), (["k", "a"], 'x"k": 5'), (["k", "k"], None), (["b"], 'say "k"'), (["z"], None), (["t"], True), (["q"], None), (["a", "q"], None), (["b", "k"], None)):
        assert pushdown.extract(data, path) == want, path


def test_folds_over_rows(spark):
    """Fragments of batches of any size merge to what one run gives, in order where the machine needs it."""
    rows = [(i % 3, i, 1000 - i, random.choice([("gap", 0.0), ("event", 1.5), ("event", 2.0)])) for i in range(300)]
    frame = spark.createDataFrame([(k, i, j, *s) for k, i, j, s in rows], "k bigint, i bigint, j bigint, s string, v double").repartition(7)
    flush = folds.FlushMachine(lambda x: (1, x[1]), lambda a, b: (a[0] + b[0], a[1] + b[1]), (0, 0.0), lambda x: x[0] == "gap", lambda s: s)
    chain = folds.FoldMachine(lambda x: x, lambda s, x: (s * 31 + x) % 1000003, 0, associative=False)
    for k in range(3):
        mine = [r for r in rows if r[0] == k]
        got = M.fold_rows(frame, "k", ["s", "v"], flush, order=["i"]).where(f"k = {k}").first().result
        assert got == json.dumps(flush.result(flush.fragment([r[3] for r in mine])))
        got = M.fold_rows(frame, "k", ["j"], chain, order=["i"]).where(f"k = {k}").first().result
        assert int(got) == chain.result([r[2] for r in mine])
