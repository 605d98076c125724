"""Token counts by compiled finite-state machines.

Two transducers. The first reads characters and marks where pre-tokens begin; its transition table is fixed, and long
inputs are cut into chunks whose state maps are computed side by side for all entry states, composed by a prefix scan,
and read again from the then known entry states. The second reads the bytes of a pre-token; each transition carries the
change of the token count. Its states are compiled on demand: a state is the longest suffix that can still grow into a
vocabulary entry, with the last token and the relative count at each place inside it, which is all that merging can
depend on. Counts equal those of byte-level BPE because an encoding is valid exactly if all its neighbours are.
"""

from __future__ import annotations

import json
import unicodedata

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batches, text_of

SPECIAL = "<|endoftext|>"
#: Beyond this many entries a worker's tables start anew, which bounds its memory.
MAX_STATES, MAX_WORDS = 400_000, 400_000

# ---------------------------------------------------------------- pre-token transducer

_CLASSES = ("letter", "stmd", "s_e", "s_r", "s_v", "s_l", "number", "space", "blank", "quote", "other", "end")
_C = {n: i for i, n in enumerate(_CLASSES)}
_STATES = ("start", "word", "digits", "signs", "space1", "blank1", "space2", "blank2", "quote", "quote_r", "quote_v", "quote_l", "closed")
_S = {n: i for i, n in enumerate(_STATES)}
HERE, BEFORE = 1, 2


def _machine() -> tuple[np.ndarray, np.ndarray]:
    """next[state, class] and emit[state, class]: a token starts HERE, or at the character BEFORE."""
    nxt, emit = np.zeros((len(_STATES), len(_CLASSES)), np.uint8), np.zeros((len(_STATES), len(_CLASSES)), np.uint8)
    letters = ("letter", "stmd", "s_e", "s_r", "s_v", "s_l")
    for s in _STATES:
        for c in _CLASSES:
            kind = "word" if c in letters else {"number": "digits", "other": "signs", "quote": "signs"}.get(c)
            out = 0
            if c == "end":
                to = "start"
                out = BEFORE if s in ("quote_r", "quote_v", "quote_l") else 0
            elif s == "quote" and c in letters:
                to = {"stmd": "closed", "s_r": "quote_r", "s_v": "quote_v", "s_l": "quote_l"}.get(c, "word")
                out = HERE if to == "word" else 0
            elif (s, c) in (("quote_r", "s_e"), ("quote_v", "s_e"), ("quote_l", "s_l")):
                to = "closed"
            elif c in ("space", "blank"):
                white = s in ("space1", "blank1", "space2", "blank2")
                to = c + ("2" if white else "1")
                out = 0 if white else HERE
                if s.startswith("quote_"):
                    out |= BEFORE
            else:
                to = kind
                if s in ("space1", "space2"):
                    out = BEFORE if s == "space2" else 0
                elif s in ("blank1", "blank2"):
                    out = HERE | (BEFORE if s == "blank2" else 0)
                elif s.startswith("quote_"):
                    out = BEFORE | (0 if kind == "word" else HERE)
                else:
                    same = {"word": "word", "digits": "digits", "signs": "signs", "quote": "signs"}.get(s)
                    out = 0 if same == kind else HERE
                if c == "quote" and out & HERE:
                    to = "quote"
            nxt[_S[s], _C[c]], emit[_S[s], _C[c]] = _S[to], out
    return nxt, emit


NEXT, EMIT = _machine()


class _Chars:
    """Class of each code point, filled in as they are met."""

    def __init__(self) -> None:
        self.of = np.full(0x110001, 255, np.uint8)
        self.of[0x110000] = _C["end"]
        for c, n in {" ": "space", "'": "quote", "e": "s_e", "r": "s_r", "v": "s_v", "l": "s_l", **dict.fromkeys("stmd", "stmd")}.items():
            self.of[ord(c)] = _C[n]

    def __call__(self, points: np.ndarray) -> np.ndarray:
        out = self.of[points]
        if (new := out == 255).any():
            for p in np.unique(points[new]):
                kind = unicodedata.category(chr(p))
                blank = p in (9, 10, 11, 12, 13, 0x85, 0xA0, 0x1680, 0x2028, 0x2029, 0x202F, 0x205F, 0x3000) or 0x2000 <= p <= 0x200A
                self.of[p] = _C["blank" if blank else "letter" if kind[0] == "L" else "number" if kind[0] == "N" else "other"]
            out = self.of[points]
        return out


_chars: _Chars | None = None


def scan(classes: np.ndarray, chunk: int = 64) -> np.ndarray:
    """Emissions at each character, by chunk state maps and a prefix scan over their composition."""
    n = len(classes)
    k = -(-n // chunk)
    grid = np.full(k * chunk, _C["end"], np.uint8)
    grid[:n] = classes
    grid = np.ascontiguousarray(grid.reshape(k, chunk).T)
    flat, width = NEXT.ravel(), np.uint16(NEXT.shape[1])
    maps = np.tile(np.arange(len(_STATES), dtype=np.uint8), (k, 1))
    for row in grid:
        maps = flat[maps * width + row[:, None]]
    step = 1
    while step < k:  # inclusive scan: maps[i] becomes the map of all chunks up to i
        maps[step:] = np.take_along_axis(maps[step:], maps[:-step], axis=1)
        step *= 2
    state = np.concatenate([[_S["start"]], maps[:-1, _S["start"]]]).astype(np.uint8)
    out = np.empty_like(grid)
    marks = EMIT.ravel()
    for j, row in enumerate(grid):
        at = state * width + row
        out[j], state = marks[at], flat[at]
    return out.T.ravel()[:n]


def pretokens(pieces: list[str]) -> tuple[list[str], np.ndarray]:
    """All pre-tokens of the pieces in order, and the number of them in each piece."""
    global _chars
    _chars = _chars or _Chars()
    joined = "\0".join(pieces) + "\0"
    points = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
    ends = np.cumsum(np.fromiter((len(p) + 1 for p in pieces), np.int64, len(pieces))) - 1
    kinds = _chars(points)
    kinds[ends] = _C["end"]
    marks = scan(kinds)
    starts = (marks & HERE).astype(bool)
    starts[:-1] |= (marks[1:] & BEFORE).astype(bool)
    starts[ends] = True
    at = np.flatnonzero(starts)
    per = np.diff(np.searchsorted(at, np.concatenate([[-1], ends]), "right")) - 1
    cut, stop = at[:-1].tolist(), at[1:].tolist()
    words = [joined[i:j] for i, j in zip(cut, stop)]
    if len(pieces) > 1:
        keep = np.ones(len(words), bool)
        keep[np.searchsorted(at, ends[:-1])] = False
        words = [w for w, k in zip(words, keep.tolist()) if k]
    return words, per


# ---------------------------------------------------------------- byte transducer


def byte_chars() -> dict[str, int]:
    """The printable stand-ins that byte-level vocabularies use for the 256 bytes."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class ByteTransducer:
    """Byte-level BPE as a transducer whose transitions carry the change of the token count."""

    def __init__(self, spec: str) -> None:
        model = json.loads(spec)["model"]
        of = byte_chars()
        raw = lambda t: bytes(of[c] for c in t)
        self.ids = {raw(t): i for t, i in model["vocab"].items()}
        pairs = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        self.rank = {(raw(a), raw(b)): i for i, (a, b) in enumerate(pairs)}
        self.prefixes = {t[:i] for t in self.ids for i in range(1, len(t) + 1)}
        self.fits: dict[tuple[bytes, bytes], bool] = {}
        self.clear()

    def clear(self) -> None:
        self.words: dict[str, int] = {}
        self.root: dict = {None: (b"", ((b"", 0),))}
        self.known = {self.root[None]: self.root}

    def merged(self, word: bytes) -> list[bytes]:
        parts = [word[i : i + 1] for i in range(len(word))]
        while len(parts) > 1:
            best = min(range(len(parts) - 1), key=lambda i: self.rank.get((parts[i], parts[i + 1]), 1 << 60))
            if (parts[best], parts[best + 1]) not in self.rank:
                break
            parts[best : best + 2] = [parts[best] + parts[best + 1]]
        return parts

    def _pair(self, a: bytes, b: bytes) -> bool:
        key = (a, b)
        if (found := self.fits.get(key)) is None:
            if len(self.fits) > MAX_STATES:
                self.fits.clear()
            found = self.fits[key] = not a or self.merged(a + b) == [a, b]
        return found

    def _compile(self, state: dict, byte: int) -> tuple[dict, int]:
        """Adds the transition from a state on a byte: (next state, change of the count)."""
        tail, marks = state[None]  # marks[-1-j]: last token and relative count, j bytes before the end
        grown = tail + bytes([byte])
        for size in range(len(grown), 0, -1):
            piece = grown[len(grown) - size :]
            if piece in self.ids and self._pair(marks[len(marks) - size][0], piece):
                count = marks[len(marks) - size][1] + 1
                break
        marks = (*marks, (piece, count))
        keep = next(i for i in range(len(grown) + 1) if i == len(grown) or grown[i:] in self.prefixes)
        new = (grown[keep:], tuple((t, c - count) for t, c in marks[keep:]))
        to = self.known.get(new)
        if to is None:
            to = self.known[new] = {None: new}
        step = state[byte] = (to, count)
        return step

    def count(self, word: str) -> int:
        """Tokens of one pre-token."""
        state, total = self.root, 0
        for b in word.encode("utf-8", "surrogatepass"):
            step = state.get(b) or self._compile(state, b)
            state = step[0]
            total += step[1]
        return total

    def counts(self, texts: list[str]) -> np.ndarray:
        """Tokens of each text; the special string inside a text is one token, as the library has it."""
        if len(self.known) > MAX_STATES:
            self.clear()
        if len(self.words) > MAX_WORDS:
            self.words = {}
        pieces, owner, extra = [], [], np.zeros(len(texts), np.int64)
        for i, t in enumerate(texts):
            parts = t.split(SPECIAL) if SPECIAL in t else [t]
            extra[i] = len(parts) - 1
            pieces += parts
            owner += [i] * len(parts)
        words, per = pretokens(pieces)
        known = self.words
        for w in set(words):
            if w not in known:
                known[w] = self.count(w)
        n = np.fromiter(map(known.__getitem__, words), np.int64, len(words))
        sums = np.concatenate([[0], np.cumsum(n)])
        ends = np.cumsum(per)
        return extra + np.bincount(owner, sums[ends] - sums[ends - per], len(texts)).astype(np.int64)


_machines: dict[str, ByteTransducer] = {}


def machine(path: str) -> ByteTransducer:
    """The transducer of a vocabulary file, once a worker process."""
    if path not in _machines:
        with open(path, encoding="utf-8") as f:
            _machines[path] = ByteTransducer(f.read())
    return _machines[path]


def vocabulary(name: str) -> str:
    """Path of a public vocabulary file on this machine."""
    from formharvest import _tokenizer_assets

    return _tokenizer_assets.path(name)


def count_tokens(docs: DataFrame, text: str = "text", name: str = "byte_bpe_50k.json") -> DataFrame:
    """Columns `row` (the input row), `n_bytes` and `n_tokens`; one pass, no shuffle.

    Null text counts as empty (0 tokens); long texts are read whole; repeated rows are counted each.
    """

    def run(frames):
        m = machine(vocabulary(name))
        for pdf in frames:
            out = np.zeros(len(pdf), np.int64)
            for lo, hi in batches(pdf, col="t"):
                out[lo:hi] = m.counts(pdf["t"].iloc[lo:hi].tolist())
            yield pd.DataFrame({"row": pdf["row"], "n_bytes": pdf["b"], "n_tokens": out})

    cols = [F.col(f"`{c}`") for c in docs.columns if c != text]
    df = docs.select(F.struct(*cols).alias("row"), text_of(f"`{text}`").alias("t")).withColumn("b", F.octet_length("t").cast("long"))
    return df.mapInPandas(run, df.select("row", "b", F.lit(0).cast("long").alias("n")).withColumnsRenamed({"b": "n_bytes", "n": "n_tokens"}).schema)


def op5(docs: DataFrame) -> DataFrame:
    out = count_tokens(docs.select("doc_id", "text"))
    return out.select("row.doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > 1024).alias("over_limit"))
