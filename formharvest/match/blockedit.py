"""Distances between labels: plain edit distance and two block models that forgive re-ordered words."""

from __future__ import annotations

from collections.abc import Sequence
from functools import lru_cache

import numpy as np

MOST_WORDS = 7
#: Letters of a text whose places, and the one before them, are the bits of one machine word.
WORD = 63


def edits(a: str, b: str) -> int:
    """Insertions, deletions and replacements between two strings."""
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def _rising(seq: list[int]) -> int:
    """Length of the longest rising subsequence."""
    best: list[int] = []
    for x in seq:
        k = next((i for i, y in enumerate(best) if y >= x), len(best))
        best[k : k + 1] = [x]
    return len(best)


def _assign(cost: list[list[float]]) -> list[int]:
    """The column of each row in a cheapest one-to-one pairing, rows no more than columns: shortest augmenting paths."""
    n, m = len(cost), len(cost[0])
    row_of, u, v = [-1] * m, [0.0] * n, [0.0] * m
    for start in range(n):
        least, came, done = [float("inf")] * m, [-1] * m, [False] * m
        i, last = start, -1
        while True:
            for j in range(m):
                if not done[j] and (c := cost[i][j] - u[i] - v[j]) < least[j]:
                    least[j], came[j] = c, last
            j = min((j for j in range(m) if not done[j]), key=least.__getitem__)
            step = least[j]
            u[start] += step
            for k in range(m):
                if done[k]:
                    u[row_of[k]] += step
                    v[k] -= step
                else:
                    least[k] -= step
            done[j], last = True, j
            if row_of[j] < 0:
                break
            i = row_of[j]
        while j >= 0:
            before = came[j]
            row_of[j] = start if before < 0 else row_of[before]
            j = before
    out = [0] * n
    for j, i in enumerate(row_of):
        if i >= 0:
            out[i] = j
    return out


def word_block(a: str, b: str, move_cost: float = 0.25, norm: str = "words") -> float:
    """Cheapest one-to-one pairing of words; a pair costs its relative edits, a lone word 1, a moved block `move_cost`.

    norm 'words' divides by the larger number of words, which keeps the value at or below 1. Where both labels have more
    than MOST_WORDS words, the pairing is the cheapest without regard to moves, whose cost is added: on the same scale, and
    never below the cheapest.
    """
    x, y = a.split(), b.split()
    if max(len(x), len(y)) == 0:
        return 0.0
    if len(x) > len(y):
        x, y = y, x
    cost = [[edits(u, v) / max(len(u), len(v)) for v in y] for u in x]
    if len(x) > MOST_WORDS:
        picks = _assign(cost)
        best = sum(c[j] for c, j in zip(cost, picks)) + len(y) - len(x) + move_cost * (len(x) - _rising(picks))
        return best / len(y) if norm == "words" else best
    best = float(len(x) + len(y))

    def place(i: int, taken: tuple[int, ...], so_far: float, used: int) -> None:
        nonlocal best
        if so_far >= best:
            return
        if i == len(x):
            picks = [j for j in taken if j >= 0]
            total = so_far + (len(y) - len(picks)) + move_cost * (len(picks) - _rising(picks))
            best = min(best, total)
            return
        for j in sorted((j for j in range(len(y)) if not used >> j & 1), key=lambda j: cost[i][j]):
            place(i + 1, (*taken, j), so_far + cost[i][j], used | 1 << j)
        place(i + 1, (*taken, -1), so_far + 1, used)

    place(0, (), 0.0, 0)
    return best / max(len(x), len(y)) if norm == "words" else best


def _cover(a: str, b: str, block_cost: float) -> float:
    """Cheapest cut of a into blocks, each aligned to any substring of b."""
    n = len(a)
    best = [0.0] + [float("inf")] * n
    for start in range(n):
        row = [0] * (len(b) + 1)  # free start in b
        for stop in range(start + 1, n + 1):
            new = [stop - start]
            for j, y in enumerate(b, 1):
                new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (a[stop - 1] != y)))
            row = new
            extra = block_cost if start else 0.0
            best[stop] = min(best[stop], best[start] + min(row) + extra)  # free end in b
    return best[n]


def char_block(a: str, b: str, block_cost: float = 1.0) -> float:
    """The larger of both directions' covers."""
    return max(_cover(a, b, block_cost), _cover(b, a, block_cost))


def unit_cover(a: str, b: str) -> int:
    """`_cover` with a block cost of 1, for texts of any length.

    With such blocks a place of b costs the least so far or one more, as a new block may start there; so the places of the
    least are bits of a number, and a letter of a moves them all at once.
    """
    places: dict[str, int] = {}
    for j, y in enumerate(b, 1):
        places[y] = places.get(y, 0) | 1 << j
    every = (1 << len(b) + 1) - 1
    least, cost = every, 0
    for x in a:
        there = places.get(x, 0)
        on = least << 1 & there
        if not on:
            on, cost = (least | least << 1 | there) & every, cost + 1
        least = on
    return cost


def char_blocks(xs: Sequence[str], ys: Sequence[str]) -> np.ndarray:
    """`char_block` of each of xs (rows) with each of ys (columns); texts of up to WORD letters meet all others at once."""
    out = np.empty((len(xs), len(ys)))
    short = [j for j, y in enumerate(ys) if len(y) <= WORD]
    size = np.array([len(ys[j]) for j in short], "int64")
    letters = {c: k for k, c in enumerate(sorted({c for j in short for c in ys[j]}))}
    code = np.full((int(size.max(initial=0)), len(short)), len(letters))
    place = np.zeros((len(letters) + 1, len(short)), "uint64")  # the last row: letters that none has
    for col, j in enumerate(short):
        for i, c in enumerate(ys[j]):
            code[i, col] = letters[c]
            place[letters[c], col] |= np.uint64(1 << i + 1)
    one, ones = np.uint64(1), np.uint64(2**64 - 1)
    every = ones >> (WORD - size).astype("uint64")

    def step(least, there, every):
        moved = least << one
        on = moved & there
        miss = on == 0
        return np.where(miss, (least | moved | there) & every, on), miss

    for i, x in enumerate(xs):
        if len(x) > WORD:
            out[i] = [max(unit_cover(x, y), unit_cover(y, x)) for y in ys]
            continue
        least, to = every, np.zeros(len(short), "int64")
        for c in x:
            least, miss = step(least, place[letters.get(c, len(letters))], every)
            to += miss
        there = np.zeros(len(letters) + 1, "uint64")
        for j, c in enumerate(x):
            there[letters.get(c, len(letters))] |= np.uint64(1 << j + 1)
        there[len(letters)] = 0
        of_x = ones >> np.uint64(WORD - len(x))
        least, fro = np.full(len(short), of_x), np.zeros(len(short), "int64")
        for j, codes in enumerate(code):
            least, miss = step(least, there[codes], of_x)
            fro += miss & (size > j)
        out[i, short] = np.maximum(to, fro)
        for j in (j for j, y in enumerate(ys) if len(y) > WORD):
            out[i, j] = max(unit_cover(x, ys[j]), unit_cover(ys[j], x))
    return out


def jaccard(a: str, b: str) -> float:
    x, y = set(a.split()), set(b.split())
    return 1 - len(x & y) / len(x | y) if x | y else 0.0


@lru_cache(maxsize=200_000)
def distance(a: str, b: str, model: str = "word_block", norm: str = "words", move_cost: float = 0.25) -> float:
    if model == "word_block":
        return word_block(a, b, move_cost, norm)
    if model == "char_block":
        d = char_block(a, b)
        return d / max(len(a), len(b), 1) if norm != "raw" else d
    if model == "jaccard":
        return jaccard(a, b)
    if model == "lev":
        return float(edits(a, b))
    if model == "lev_norm":
        return edits(a, b) / max(len(a), len(b), 1)
    if model == "exact":
        return float(a != b)
    raise ValueError(f"unknown model {model}")


def distance_table(xs: Sequence[str], ys: Sequence[str], model: str = "word_block", norm: str = "words", move_cost: float = 0.25) -> np.ndarray:
    """`distance` of each of xs (rows) with each of ys (columns)."""
    if model == "char_block":
        d = char_blocks(xs, ys)
        n, m = np.array([len(x) for x in xs], "int64"), np.array([len(y) for y in ys], "int64")
        return d / np.maximum(np.maximum.outer(n, m), 1) if norm != "raw" else d
    return np.array([[distance(x, y, model, norm, move_cost) for y in ys] for x in xs], "float64").reshape(len(xs), len(ys))
