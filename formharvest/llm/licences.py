"""Licence scan by a positional index of rare template words.

Templates are short licence notices. Document frequencies of the templates' words are counted over the whole corpus
(a bounded vocabulary). A template counts only where its mandatory phrase stands, so each template looks up its own
rarest mandatory word in the file; around every phrase found, the words vote by the template's postings for its relative
positions that cover the phrase, and the share of inverse frequency that meets decides. No template's lookup depends on
which other notices or words the file holds. Base phrases are found exactly.

Words are runs of ASCII letters and digits and of all characters beyond ASCII, after lower-casing A-Z only. Null text
counts as empty: no places, empty labels, score 0. Repeated rows are scanned each; long texts are scanned whole.
"""

from __future__ import annotations

import math
import re
from collections import Counter

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batches, text_of

# Base phrases and their labels; notices with label, words and mandatory phrase.
BASE = (("cc by", "cc-by"), ("general public license", "gpl"), ("all rights reserved", "reserved"))
TEMPLATES = (
    ("apache-2.0", "licensed under the apache license version 2 0", "apache license"),
    ("mit", "released under the mit license", "mit license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software", "permission is hereby granted free of charge"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", "redistribution and use in source and binary forms"),
    ("gpl", "this work is licensed under the gnu general public license version 3", "general public license"),
    ("lgpl", "under the terms of the gnu lesser general public license", "lesser general public license"),
    ("agpl", "under the terms of the gnu affero general public license", "affero general public license"),
    ("mpl-2.0", "this source code form is subject to the terms of the mozilla public license v 2 0", "mozilla public license"),
    ("cc-by-nc", "licensed under cc by nc 4 0", "cc by nc"),
    ("cc-by-sa", "licensed under cc by sa 4 0", "cc by sa"),
    ("cc-by", "licensed under cc by 4 0", "cc by"),
    ("cc0", "dedicated to the public domain under cc0 1 0 universal", "cc0 1 0"),
    ("unlicense", "this is free and unencumbered software released into the public domain", "free and unencumbered software"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", "with or without fee is hereby granted"),
    ("reserved", "copyright all rights reserved", "all rights reserved"),
)
LEAST_SHARE = 0.6

_WORD = re.compile(rb"[0-9a-z\x80-\xff]+")
_KIND = np.zeros(256, np.int8)
_KIND[[*range(0x30, 0x3A), *range(0x61, 0x7B), *range(0x80, 0x100)]] = 1


def _lower(text: str) -> bytes:
    return text.encode("utf-8", "surrogatepass").lower()


def _vocabulary(templates) -> list[bytes]:
    return sorted({w for _, body, _ in templates for w in body.encode().split()})


def frequencies(docs: DataFrame, templates=TEMPLATES, text: str = "text") -> tuple[int, dict[bytes, int]]:
    """Documents, and documents holding each template word; the result is bounded by the templates."""
    vocab = set(_vocabulary(templates))

    def run(frames):
        n, seen = 0, Counter()
        for pdf in frames:
            for t in pdf["t"]:
                n += 1
                seen.update(vocab.intersection(_WORD.findall(_lower(t))))
        yield pd.DataFrame([("", n), *((w.decode(), k) for w, k in seen.items())], columns=["w", "n"])

    got = {r["w"]: r["n"] for r in docs.select(text_of(f"`{text}`").alias("t")).mapInPandas(run, "w string, n long").groupBy("w").agg(F.sum("n").alias("n")).collect()}
    return got.pop("", 0), {w.encode(): k for w, k in got.items()}


class Scanner:
    """Postings of the templates with the corpus' inverse frequencies."""

    def __init__(self, n_docs: int, df: dict[bytes, int], templates=TEMPLATES) -> None:
        self.templates = [(label, body.encode().split(), key.encode().split()) for label, body, key in templates]
        self.own: list[dict[bytes, list[int]]] = []  # each template's postings
        for _, body, _ in self.templates:
            self.own.append({})
            for p, w in enumerate(body):
                self.own[-1].setdefault(w, []).append(p)
        self.idf = {w: math.log((n_docs + 1) / (df.get(w, 0) + 1)) + 1 for _, body, _ in self.templates for w in body}
        self.whole = [sum(self.idf[w] for w in body) for _, body, _ in self.templates]
        # the rarest word of each mandatory phrase, and where it first stands there
        rare = [max(key, key=lambda w: (self.idf[w], w)) for _, _, key in self.templates]
        self.keys = [(w, key.index(w)) for w, (_, _, key) in zip(rare, self.templates)]
        self.base = [(phrase.encode().split(), label) for phrase, label in BASE]
        # each template needs one word of its own to be looked at
        self.gates = sorted({*rare} | {b"license", b"reserved", b"cc"})

    def scan(self, text: str) -> tuple:
        """n_words, n_base, first, last, base labels, labels, score."""
        raw = _lower(text)
        data = _KIND[np.frombuffer(raw, np.uint8)]
        n_words = int((np.diff(data, prepend=np.int8(0)) == 1).sum()) if len(data) else 0
        if not any(g in raw for g in self.gates):
            return n_words, 0, None, None, "", "", 0.0
        words = _WORD.findall(raw)
        where: dict[bytes, list[int]] = {}
        wanted = self.idf
        for i, w in enumerate(words):
            if w in wanted:
                where.setdefault(w, []).append(i)
        places, base = [], set()
        for phrase, label in self.base:
            for i in where.get(phrase[0], ()):
                if words[i : i + len(phrase)] == phrase:
                    places.append(i)
                    base.add(label)
        labels, score = set(base), 1.0 if base else 0.0
        for (label, body, key), (rare, at), places_of, whole in zip(self.templates, self.keys, self.own, self.whole):
            for i in where.get(rare, ()):
                if label in labels and score == 1.0:
                    break
                k = i - at
                if k < 0 or words[k : k + len(key)] != key:
                    continue
                votes: dict[int, float] = {}  # of positions of the template at which the phrase begins within it
                for j in range(max(0, k - len(body) + 1), min(len(words), k + len(body))):
                    for p in places_of.get(words[j], ()):
                        if k - len(body) < j - p <= k:
                            votes[j - p] = votes.get(j - p, 0.0) + self.idf[words[j]]
                share = max(votes.values(), default=0.0) / whole
                if share >= LEAST_SHARE:
                    labels.add(label)
                    score = max(score, min(1.0, share))
        show = lambda s: ",".join(sorted(s))
        return n_words, len(places), min(places, default=None), max(places, default=None), show(base), show(labels), float(score)


def scan(docs: DataFrame, templates=TEMPLATES, text: str = "text") -> DataFrame:
    """doc_id and the findings of every row; two passes, no shuffle of texts."""
    scanner = Scanner(*frequencies(docs, templates, text), templates)
    cols = ["n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score"]

    def run(frames):
        for pdf in frames:
            for lo, hi in batches(pdf, 4_000_000, "t"):
                out = pd.DataFrame([scanner.scan(t) for t in pdf["t"].iloc[lo:hi]], columns=cols)
                out["first_word"], out["last_word"] = out["first_word"].astype("Int64"), out["last_word"].astype("Int64")
                out.insert(0, "doc_id", pdf["doc_id"].iloc[lo:hi].to_numpy())
                yield out

    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of(f"`{text}`").alias("t"))
    return src.mapInPandas(run, "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double")


def op7(docs: DataFrame) -> DataFrame:
    return scan(docs.select("doc_id", "text"))
