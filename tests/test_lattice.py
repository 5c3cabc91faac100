"""The lattice by an automaton gives the path of the lattice by look-ups, ties included."""

import pickle
import random

import pyarrow as pa
import pytest

from gaprank.operators import baselines


def test_automaton_equals_look_ups():
    r = random.Random(4)
    for _ in range(3000):
        words = {"".join(r.choice("ab") for _ in range(r.randint(1, 4))): r.randint(1, 4) for _ in range(r.randint(0, 7))}
        units = [r.choice("abc") for _ in range(r.randint(0, 14))]
        total = sum(words.values())
        assert baselines.Lattice(words, 4, total)(units) == baselines.best_path(units, words, 4, total)
    assert baselines.Lattice({"ab": 2}, 2, 2)(["ab", "c"]) == baselines.best_path(["ab", "c"], {"ab": 2}, 2, 2)  # tokens as units


@pytest.mark.parametrize("top", [0, 30, 1000])
@pytest.mark.parametrize("slice_", [1, 20, 1 << 17])
def test_sentences_that_move_on_together_equal_look_ups(monkeypatch, top, slice_):
    monkeypatch.setattr(baselines.Lattice, "TOP", top)
    monkeypatch.setattr(baselines.Lattice, "SLICE", slice_)
    r = random.Random(7)
    for _ in range(60):
        words = {"".join(r.choice("abé中𠀀") for _ in range(r.randint(1, 6))): r.randint(1, 3) for _ in range(r.randint(0, 12))}
        sents = [[r.choice("abcé中𠀀") for _ in range(r.randint(0, 15))] for _ in range(r.randint(1, 8))] + [list("ab") * r.randint(0, 60)]
        total = sum(words.values())
        want = [baselines.best_path(u, words, 6, total) for u in sents]
        lattice = pickle.loads(pickle.dumps(baselines.Lattice(words, 6, total)))
        column = pa.array([["x"], *sents, ["a"]], pa.list_(pa.string())).slice(1, len(sents))
        with monkeypatch.context() as m:
            if any(sents):
                m.setattr(baselines, "best_path", None)  # single letters are never looked up string by string
            assert lattice.lists(column).to_pylist() == want


def test_words_inside_words_and_tokens():
    words = {"a": 5, "ab": 5, "abc": 5, "abcd": 1, "cd": 4, "longwordalone": 2, "zero": 0}
    sents = [list("abcdabab"), list("longwordalonelongwordalon"), list("zero"), [], ["ab", "cd"]]
    lattice, total = baselines.Lattice(words, 13, 22), 22
    want = [baselines.best_path(u, words, 13, total) for u in sents]
    assert lattice.lists(pa.array(sents[:4], pa.list_(pa.string()))).to_pylist() == want[:4]
    assert lattice.lists(pa.array(sents, pa.list_(pa.string()))).to_pylist() == want  # one sentence of tokens
    assert lattice.lists(pa.array([None, list("cd")], pa.list_(pa.string()))).to_pylist() == [[], ["cd"]]
