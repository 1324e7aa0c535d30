import random

import brute_match as bm
import numpy as np
import pytest

from kdiff.operators import kernels, online
from kdiff.operators.kernels import Texts


@pytest.mark.parametrize("method", online.METHODS)
def test_ends_against_brute_force(method):
    rng = random.Random(31)
    for _ in range(120):
        sigma = rng.choice(["ab", "acgt", "abcdefgh"])
        strings = ["".join(rng.choice(sigma) for _ in range(rng.randrange(0, 60))) for _ in range(3)]
        xs = ["".join(rng.choice(sigma) for _ in range(rng.randrange(3, 14))) for _ in range(2)]
        if rng.random() < 0.5 and len(strings[0]) > 20:
            xs[0] = strings[0][3:15]
        k = rng.randrange(min(3, min(map(len, xs))))
        texts = Texts.of(range(3), strings)
        for number, at, d, work in online.run(method, texts, strings, xs, k):
            row, pos = texts.locate(at)
            got = {(int(r), int(p) + 1, int(v)) for r, p, v in zip(row, pos, d, strict=True)}
            assert got == {(r, e, v) for r, t in enumerate(strings) for e, v in bm.ends(t, xs[number], k)}, (method, strings, xs[number], k)
            assert work["cells"] <= sum(map(len, strings)) * len(xs[number]) or method == "suffix_tree_walk"  # which has more nodes than such short texts have symbols


def test_filters_do_less_work_than_the_full_matrix():
    rng = random.Random(1)
    text = "".join(rng.choice("abcdefghijklmnopqrstuvwxyz ") for _ in range(20000))
    texts = Texts.of([0], [text])
    work = {m: next(online.run(m, texts, [text], [text[500:560]], 3))[3] for m in online.METHODS}
    assert work["online_cutoff"]["cells"] < work["dp"]["cells"] / 4
    assert work["online_stretch_sublinear"]["verified"] < 2000 and work["exact_pieces"]["verified"] < 2000


def test_split():
    assert online.even_pieces("abcdefghij", 6) == [(0, "a"), (1, "bc"), (3, "de"), (5, "f"), (6, "gh"), (8, "ij")]


def test_automaton_against_substrings():
    rng = random.Random(4)
    for _ in range(100):
        x, text = ("".join(rng.choice("abc") for _ in range(rng.randrange(1, n))) for n in (20, 60))
        texts = Texts.of([0], [text])
        got = online.Substrings(kernels.encode(x)).lengths(texts.codes, texts.starts[0] + np.arange(len(text)))
        assert got.tolist() == [max(n for n in range(len(text) - i + 1) if text[i : i + n] in x) for i in range(len(text))]


def test_greedy_cuts_are_made_once_for_all_k(monkeypatch):
    rng = random.Random(8)
    strings = ["".join(rng.choice("acgt") for _ in range(400)) for _ in range(3)]
    texts, xs, made = Texts.of(range(3), strings), [strings[1][50:90], strings[2][7:40]], []
    cuts = online.greedy_cuts
    monkeypatch.setattr(online, "greedy_cuts", lambda *a: made.append(1) or cuts(*a))
    shared = online.Shared(xs, 3)
    for k in (1, 2, 3):
        for number, at, d, _ in online.Scanner("online_stretch_linear", xs, k, shared).run(texts, strings):
            want = kernels.ends(texts.codes, kernels.encode(xs[number]), k)
            assert (at.tolist(), d.tolist()) == (want[0].tolist(), want[1].tolist())
    assert len(made) == len(xs)
