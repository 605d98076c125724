"""Toxicity by maximum-scoring segments over token log-odds.

Learning, from a bounded sample of labelled rows of the training folds, each text once: for each term (a word, or a stem
of its first letters) the log-odds between toxic and clean documents under a prior of one document a term, split by class
size. Terms that clearly mark toxic text keep their log-odds; how clearly is chosen on texts of the training folds that
are set aside, which also give the logistic fit. A word scores as its best term, and all
other words score a little below zero, so that random text has negative drift. Scoring: a linear scan finds every
maximal-scoring segment. Over random text the best segment of n tokens follows an extreme-value law whose rate is the
positive root of E[exp(rate * score)] = 1 under the background; a segment's excess is rate * score - log(K n). Documents
are scored from the largest excess and the sum of the significant ones by that fit.

Labels, language, source and id never enter a score. Null text counts as empty and gets the score of no evidence; rows
repeated are scored each; without labelled rows of both kinds every score is the prior 0.5 rounded down to 0.49.
"""

from __future__ import annotations

import math
import re

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batches, materialise, text_of

#: Bounds of what is learnt from: labelled rows of each class, and tokens kept in the model.
SAMPLE_ROWS = 20_000
MODEL_TOKENS = 20_000
#: A worker's memo of scored words starts anew beyond this.
MODEL_WORDS = 500_000
PRIOR_DOCS = 1.0
#: Cut-offs of z to choose from, and the one where too few texts can be set aside to choose.
LEAST_Z = (1.5, 2.0, 2.5, 3.0, 4.0, 5.0)
USUAL_Z = 2.0
#: One labelled text in so many is set aside, and the fewest of a class to choose by.
ASIDE, LEAST_ASIDE = 4, 5
LEAST_ODDS = 2.5
DRIFT = -0.08
STEMS = (4, 5)
FOLDS = 5

_TOKEN = re.compile(r"[^\W\d_]+")


def tokens(text: str) -> list[str]:
    return _TOKEN.findall(text.lower())


def terms(word: str) -> list[str]:
    return [word, *(f"{word[:n]}*" for n in STEMS if len(word) > n)]


def fold(doc_id: str = "doc_id"):
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % FOLDS


# ---------------------------------------------------------------- segments


def maximal_segments(scores: np.ndarray) -> list[tuple[int, int, float]]:
    """All maximal-scoring segments (start, stop, score) in linear time.

    Positive runs are the only places where candidates begin, so the scan visits those and reads the sums between them
    from one cumulative array.
    """
    up = scores > 0
    if not up.any():
        return []
    edge = np.diff(np.concatenate([[0], up.view(np.int8), [0]]))
    lo, hi = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    total = np.concatenate([[0.0], np.cumsum(scores)])
    stack: list[list] = []  # start, stop, sum before, sum after
    links: list[int] = []  # nearest earlier entry with a smaller sum before
    for a, b, left, right in zip(lo.tolist(), hi.tolist(), total[lo].tolist(), total[hi].tolist()):
        seg = [a, b, left, right]
        while True:
            j = len(stack) - 1
            while j >= 0 and stack[j][2] >= seg[2]:
                j = links[j]
            if j < 0 or stack[j][3] >= seg[3]:
                stack.append(seg)
                links.append(j)
                break
            seg = [stack[j][0], seg[1], stack[j][2], seg[3]]
            del stack[j:], links[j:]
    return [(a, b, r - x) for a, b, x, r in stack]


class Model:
    """Token scores, extreme-value parameters and the logistic fit."""

    def __init__(self, scores: dict[str, float], rate: float, k: float) -> None:
        self.scores, self.rate, self.k = scores, rate, k
        self.words: dict[str, float] = {}
        self.weights = np.zeros(3)
        self.least_z = USUAL_Z

    def passages(self, words: list[str]) -> list[tuple[int, int, float]]:
        """Significant passages: (first word, stop, excess over what random text of this length gives)."""
        if not words:
            return []
        known = self.words
        for w in set(words):
            if w not in known:
                known[w] = max(self.scores.get(t, DRIFT) for t in terms(w))
        s = np.fromiter(map(known.__getitem__, words), np.float64, len(words))
        if len(known) > MODEL_WORDS:
            known.clear()
        floor = math.log(self.k * len(words) + 1.0)
        return [(a, b, e) for a, b, x in maximal_segments(s) if (e := self.rate * x - floor) > 0]

    def features(self, words: list[str]) -> tuple[float, float]:
        found = [min(e, 30.0) for _, _, e in self.passages(words)]
        return (max(found), math.log1p(sum(found))) if found else (0.0, 0.0)

    def probability(self, x: np.ndarray) -> np.ndarray:
        z = self.weights[0] + x @ self.weights[1:]
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def _rate(values: np.ndarray, shares: np.ndarray) -> float:
    """Positive root of the moment equation, by bisection."""
    lo, hi = 1e-6, 1.0
    f = lambda r: float((shares * np.exp(np.minimum(r * values, 600))).sum()) - 1
    if (values * shares).sum() >= 0 or not (values > 0).any():
        return 1.0
    while f(hi) < 0 and hi < 1e3:
        hi *= 2
    for _ in range(100):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if f(mid) < 0 else (lo, mid)
    return hi


def _logistic(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Newton steps with a small ridge."""
    a, w = np.column_stack([np.ones(len(x)), x]), np.zeros(x.shape[1] + 1)
    ridge = np.diag([1e-3] + [1e-2] * x.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        h = (a * (p * (1 - p))[:, None]).T @ a + ridge
        step = np.linalg.solve(h, a.T @ (y - p) - ridge @ w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w


def sample(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(t, toxic) of a bounded sample of labelled training rows: of each class the first by hash."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), "toxic").filter("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    known = known.filter((fold() != 0) & F.col("toxic").isin(0, 1))
    pick = [known.filter(F.col("toxic") == c).orderBy(F.xxhash64("doc_id", F.lit(3)), "doc_id").limit(SAMPLE_ROWS) for c in (0, 1)]
    pick = F.broadcast(materialise(pick[0].unionByName(pick[1]), tag="picked"))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("t")).join(pick, "doc_id").select("t", "toxic")


def _clear(words: DataFrame, c: str, t: str, clean: int, toxic: int) -> pd.DataFrame:
    """The terms that mark toxic text at the lowest cut-off, clearest first: w, c, delta and z."""
    # rates per document of each class, smoothed towards the pooled rate
    prior = {t: PRIOR_DOCS * toxic / (clean + toxic), c: PRIOR_DOCS * clean / (clean + toxic)}
    count = lambda n: F.col(n) + F.lit(prior[n])
    delta = F.log(count(t) / F.lit(toxic + prior[t])) - F.log(count(c) / F.lit(clean + prior[c]))
    z = delta / F.sqrt(1 / count(t) + 1 / count(c))
    found = words.select("w", F.col(c).alias("c"), delta.alias("delta"), z.alias("z")).filter((F.col("z") >= min(LEAST_Z)) & (F.col("delta") >= LEAST_ODDS))
    return found.orderBy(F.col("z").desc(), "w").limit(MODEL_TOKENS).toPandas()


def _model(clear: pd.DataFrame, least_z: float, length: int) -> Model:
    """The model of the terms from a cut-off on; length: words (once a text) of the clean texts."""
    kept = clear[clear["z"] >= least_z]
    values = np.append(np.minimum(kept["delta"].to_numpy(dtype=float), 6.0), DRIFT)
    shares = np.append((kept["c"].to_numpy(dtype=float) + 0.5) / max(1, length), 0.0)
    shares[-1] = max(0.0, 1 - shares.sum())
    return Model(dict(zip(kept["w"], values.tolist())), _rate(values, shares), max(float(shares[values > 0].sum()), 1e-6))


def _described(rows: DataFrame, models: list[Model]) -> tuple[list[np.ndarray], np.ndarray]:
    """Features of the rows under each model, and the labels."""

    def describe(frames):
        for pdf in frames:
            words = [tokens(t) for t in pdf["t"]]
            x = {f"{c}{k}": v for k, m in enumerate(models) for c, v in zip("ab", np.array([m.features(w) for w in words]).reshape(-1, 2).T)}
            yield pd.DataFrame(x | {"y": pdf["toxic"].to_numpy()})

    got = rows.mapInPandas(describe, ", ".join(f"a{k} double, b{k} double" for k in range(len(models))) + ", y int").toPandas()
    return [got[[f"a{k}", f"b{k}"]].to_numpy(dtype=float) for k in range(len(models))], got["y"].to_numpy(dtype=float)


def fit(docs: DataFrame, labels: DataFrame) -> Model:
    rows = sample(docs, labels).groupBy(F.md5("t").alias("key")).agg(F.first("t").alias("t"), F.max("toxic").cast("int").alias("toxic"))
    rows = materialise(rows.withColumn("aside", F.crc32("key") % ASIDE == 0).drop("key"), tag="labelled")

    def count(frames):
        for pdf in frames:
            seen: dict[str, list[int]] = {}
            for t, y, aside in zip(pdf["t"], pdf["toxic"], pdf["aside"]):
                for w in {x for w in set(tokens(t)) for x in terms(w)}:
                    n = seen.setdefault(w, [0, 0, 0, 0])
                    n[y] += 1
                    n[y + 2] += not aside
            yield pd.DataFrame([(w, *n) for w, n in seen.items()], columns=["w", "c", "t", "c0", "t0"])

    counts = ("c", "t", "c0", "t0")
    words = materialise(rows.mapInPandas(count, "w string, c long, t long, c0 long, t0 long").groupBy("w").agg(*[F.sum(n).alias(n) for n in counts]), tag="counts")
    n = {(r["toxic"], r["aside"]): r["n"] for r in rows.groupBy("toxic", "aside").agg(F.count(F.lit(1)).alias("n")).collect()}
    inner, aside = ([n.get((y, k), 0) for y in (0, 1)] for k in (False, True))
    clean, toxic = inner[0] + aside[0], inner[1] + aside[1]
    if not clean or not toxic:
        model = Model({}, 1.0, 1.0)
        model.weights = np.array([-0.04, 0.0, 0.0])
        return model
    length = words.filter(~F.col("w").endswith("*")).agg(F.coalesce(F.sum("c"), F.lit(0)), F.coalesce(F.sum("c0"), F.lit(0))).first()
    least_z, weights = USUAL_Z, None
    if min(inner + aside) >= LEAST_ASIDE:
        clear = _clear(words, "c0", "t0", *inner)
        xs, y = _described(rows.filter("aside"), [_model(clear, z, length[1]) for z in LEAST_Z])
        fits = [_logistic(x, y) for x in xs]
        losses = [float(np.logaddexp(0, np.where(y > 0, -1, 1) * (w[0] + x @ w[1:])).sum()) for x, w in zip(xs, fits)]
        best = int(np.argmin(losses))
        least_z, weights = LEAST_Z[best], fits[best]
    model = _model(_clear(words, "c", "t", clean, toxic), least_z, length[0])
    model.least_z = least_z
    if weights is None:
        (x,), y = _described(rows, [model])
        weights = _logistic(x, y)
    model.weights = weights
    return model


def score(docs: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """doc_id, score, n_passages and the passages' word ranges as text, for every row; one pass, no shuffle."""

    def run(frames):
        for pdf in frames:
            for lo, hi in batches(pdf, 2_000_000, "t"):
                x, spans = [], []
                for t in pdf["t"].iloc[lo:hi]:
                    found = model.passages(tokens(t))
                    caps = [min(e, 30.0) for _, _, e in found]
                    x.append((max(caps), math.log1p(sum(caps))) if caps else (0.0, 0.0))
                    spans.append(",".join(f"{a}:{b}" for a, b, _ in found))
                yield pd.DataFrame({"doc_id": pdf["doc_id"].iloc[lo:hi], "score": model.probability(np.array(x).reshape(-1, 2)), "passages": spans})

    src = docs.select("doc_id", text_of(f"`{text}`").alias("t"))
    return src.mapInPandas(run, src.select("doc_id", F.lit(0.0).alias("score"), F.lit("").alias("passages")).schema)


def op1(docs: DataFrame, labels: DataFrame) -> DataFrame:
    out = score(docs.select("doc_id", "text"), fit(docs, labels))
    return out.select("doc_id", (fold() == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "passages")
