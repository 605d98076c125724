"""Invariants on random instances."""

import itertools
import random

import pytest

from formharvest.assign.topk import _form_fold
from formharvest.match.blockedit import WORD, char_block, char_blocks, unit_cover, word_block

import pandas as pd


def _score(kind, ws):
    if kind == "min":
        return min(ws)
    if kind == "mean":
        return sum(ws) / len(ws)
    p = 1.0
    for w in ws:
        p *= 1 - w
    return 1 - p


@pytest.mark.parametrize("kind", ["min", "mean", "noisy_or"])
def test_fold_is_exact(kind):
    rng = random.Random(7)
    for _ in range(150):
        sets = [[round(rng.random(), 2) if rng.random() < 0.8 else 1.0 for _ in range(rng.randint(1, 6))] for _ in range(rng.randint(1, 4))]
        most = rng.randint(1, 12)
        every = sorted((round(_score(kind, c), 9) for c in itertools.product(*sets)), reverse=True)[:most]
        rows = [("f", i, str(w), w, p) for i, ws in enumerate(sets) for p, w in enumerate(sorted(ws, reverse=True)[:most], 1)]
        got = _form_fold(pd.DataFrame(rows, columns=["form_id", "idx", "value", "weight", "pos"]), kind, most, "form_id")
        assert [round(x, 6) for x in got["score"]] == [round(x, 6) for x in every]


def test_scores_are_nested():
    rng = random.Random(3)
    for _ in range(1000):
        ws = [rng.random() for _ in range(rng.randint(1, 6))]
        assert _score("min", ws) <= _score("mean", ws) + 1e-12 <= _score("noisy_or", ws) + 2e-12
        assert _score("noisy_or", [*ws, 1.0]) == 1.0


def test_word_block_is_a_bounded_symmetric_distance():
    rng = random.Random(5)
    words = ["part", "name", "type", "order", "brand", "segment", "market"]
    for _ in range(200):
        a, b = (" ".join(rng.choices(words, k=rng.randint(1, 4))) for _ in "ab")
        d = word_block(a, b)
        assert 0 <= d <= 1 and abs(d - word_block(b, a)) < 1e-9 and (d == 0) == (a == b)


def test_word_block_against_all_pairings():
    rng = random.Random(9)
    from formharvest.match.blockedit import _rising, edits

    for _ in range(60):
        x, y = (["".join(rng.choices("abc", k=rng.randint(1, 3))) for _ in range(rng.randint(1, 3))] for _ in "ab")
        if len(x) > len(y):
            x, y = y, x
        best = 99.0
        for picks in itertools.product([-1, *range(len(y))], repeat=len(x)):
            used = [p for p in picks if p >= 0]
            if len(set(used)) == len(used):
                c = sum(edits(x[i], y[p]) / max(len(x[i]), len(y[p])) if p >= 0 else 1 for i, p in enumerate(picks)) + len(y) - len(used) + 0.25 * (len(used) - _rising(used))
                best = min(best, c)
        assert word_block(" ".join(x), " ".join(y), norm="raw") == pytest.approx(best)


def test_char_blocks_of_all_pairs_equal_those_of_one():
    rng = random.Random(11)
    for most, letters in ((4, "ab"), (12, "abc "), (30, "abcdefgh "), (WORD + 9, "abcé")):
        xs, ys = (["", "a" * WORD, "a" * (WORD + 1), *("".join(rng.choices(letters, k=rng.randint(0, most))) for _ in range(9))] for _ in "ab")
        got = char_blocks([*xs, "xyz"], ys)
        for x, row in zip([*xs, "xyz"], got):
            assert list(row) == [char_block(x, y) for y in ys] == [max(unit_cover(x, y), unit_cover(y, x)) for y in ys]
    assert char_blocks([], ["a"]).shape == (0, 1) and char_blocks(["a"], []).shape == (1, 0)
