"""Near-duplicate documents by DartMinHash signatures, banded joining and exact verification.

A document is the set of its five-word shingles (or the multiset: an element of weight w stands for w unit columns, and
a fraction keeps the darts below it). Darts fall on each unit column as a Poisson process in rank, seeded by the column
alone; each dart also names a coordinate, and the earliest dart of a coordinate is the signature's entry. Only darts
below a rank that leaves few coordinates empty are thrown, so a signature costs one hash per column plus t log t darts,
whatever the number t of coordinates; empty coordinates let the rank bound double.

Bands of entries are joined. Exact copies are collapsed first. Within a bucket members meet a leader, chosen anew in
each band; pairs whose signatures agree enough are candidates, and connect candidate components. In a bucket whose
members are still in several components, signatures of different components are all compared, tile by tile, so that
every two members whose signatures agree enough end in one component, whoever leads. Verified
pairs form classes. A candidate component that is one class is settled, however large; in one that holds several classes
all members are compared exactly, tile by tile, so no link is lost and no list of pairs is ever made.

Texts are numbered when their signatures are written, so joins and components work on longs. Rows meet their class in
joins that deal frequent texts, buckets and leaders over several tasks.

Texts of one to four words are one shingle; texts without words (or null) link with nothing; equal texts are one class;
repeated rows give a row each, and exactly one row of a class is kept. A class is named by its least doc_id. A null
doc_id stays in its class and names none: a class that holds no id, or whose least id names another class too (rows of
one id with unlike texts), has a negative class_id made of a text's digest. Columns of any name pass through the stage.
The tables written between steps are deleted; the result's own table stays in the shared folder.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, Scratch, batches, components, hash_windows, hash_words, hot_join, hot_keys, materialise, mix, text_of

SHINGLE = 5
THRESHOLD = 0.8
BANDS, ROWS = 24, 4
COORDINATES = BANDS * ROWS
#: Most members and characters of a tile.
TILE, TILE_CHARS = 256, 8_000_000
#: Most members of a tile of signatures.
SIG_TILE = 1024
#: Pairs whose signatures agree in fewer entries than this are over six standard deviations below the threshold.
LEAST_AGREEMENT = 0.55

_ONE = np.uint64(1)


def _uniform(h: np.ndarray) -> np.ndarray:
    return ((h >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53


def dart_minhash_many(columns: np.ndarray, widths: np.ndarray, owner: np.ndarray, n: int, t: int = COORDINATES) -> np.ndarray:
    """Signatures of n weighted sets at once, an n x t array of 32-bit names; each set needs a positive weight.

    columns: seeds of the unit columns; widths: how much of each its element fills; owner: the set of each column.
    """
    most = t * (np.log(t) + 3.0) / np.maximum(np.bincount(owner, widths, n), 1e-12)
    names, rank = columns.copy(), -np.log(_uniform(columns))  # the first dart of each column
    key, ranks, marks = [], [], []
    look, narrow = np.arange(len(columns)), bool((widths < 1).any())
    while True:
        while len(look := look[rank[look] <= most[owner[look]]]):
            dart = mix(names[look] + _ONE)
            hit, seed = (look, dart) if not narrow else (look[ok := _uniform(mix(dart ^ np.uint64(0xA5A5A5A5))) <= widths[look]], dart[ok])
            key.append(owner[hit] * t + (seed % np.uint64(t)).astype(np.int64))
            ranks.append(rank[hit])
            marks.append((seed >> np.uint64(32)).astype(np.uint32))
            names[look] = mix(dart ^ np.uint64(0x5BF03635))
            rank[look] -= np.log(_uniform(names[look]))
        k, r, m = np.concatenate(key), np.concatenate(ranks), np.concatenate(marks)
        order = np.lexsort((r, k))
        k, r, m = k[order], r[order], m[order]
        first = np.concatenate([[True], k[1:] != k[:-1]])
        k, r, m = k[first], r[first], m[first]
        short = np.bincount(k // t, minlength=n) < t
        if not short.any():
            return m.reshape(n, t)
        key, ranks, marks = [k], [r], [m]
        most[short] *= 2
        look = np.flatnonzero(short[owner])


def dart_minhash(elements: np.ndarray, weights: np.ndarray | None = None, t: int = COORDINATES, seed: int = 0) -> np.ndarray:
    """Signature of one weighted set."""
    base = mix(elements.astype(np.uint64) ^ mix(np.array([seed], np.uint64)))
    if weights is None:
        return dart_minhash_many(base, np.ones(len(base)), np.zeros(len(base), np.int64), 1, t)[0]
    n = np.ceil(weights).astype(np.int64)
    j = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    cols = np.where(j > 0, mix(np.repeat(base, n) + j.astype(np.uint64)), np.repeat(base, n))
    return dart_minhash_many(cols, np.minimum(1.0, np.repeat(weights, n) - j), np.zeros(len(cols), np.int64), 1, t)[0]


def shingles(words: np.ndarray, k: int = SHINGLE) -> np.ndarray:
    """Hashes of the k-word shingles with repeats; a shorter text is one shingle."""
    return hash_windows(words, min(k, len(words))) if len(words) else np.zeros(0, np.uint64)


def signatures(texts: list[str], t: int = COORDINATES, weighted: bool = False) -> list[np.ndarray | None]:
    """One signature a text, None where it has no words."""
    hashed, at = hash_words(texts)
    out: list[np.ndarray | None] = [None] * len(texts)
    some = [k for k in range(len(texts)) if at[k + 1] > at[k]]
    sets = [np.unique(shingles(hashed[at[k] : at[k + 1]]), return_counts=weighted) for k in some]
    if weighted:
        for k, (found, n) in zip(some, sets):
            out[k] = dart_minhash(found, n.astype(float), t)
    elif some:
        cols = mix(np.concatenate(sets) ^ mix(np.zeros(1, np.uint64)))
        owner = np.repeat(np.arange(len(some)), [len(x) for x in sets])
        for k, s in zip(some, dart_minhash_many(cols, np.ones(len(cols)), owner, len(some), t)):
            out[k] = s
    return out


def similarity(a: np.ndarray, b: np.ndarray, weighted: bool = False) -> float:
    """Jaccard similarity of two texts' shingles, of the sets or of the multisets."""
    x, n = np.unique(a, return_counts=True)
    y, m = np.unique(b, return_counts=True)
    both, i, j = np.intersect1d(x, y, assume_unique=True, return_indices=True)
    if not weighted:
        return len(both) / max(1, len(x) + len(y) - len(both))
    low = np.minimum(n[i], m[j]).sum()
    return low / max(1, n.sum() + m.sum() - low)


def _sign(df: DataFrame, weighted: bool) -> DataFrame:
    def run(frames):
        for pdf in frames:
            pdf = pdf.drop_duplicates("tid")
            for lo, hi in batches(pdf, 1_000_000, "t"):
                part = pdf.iloc[lo:hi]
                sig = signatures(part["t"].tolist(), weighted=weighted)
                rows = [(k, None if s is None else s.view(np.int32)) for k, s in zip(part["tid"], sig)]
                yield pd.DataFrame(rows, columns=["tid", "sig"])

    signed = df.select("tid", "t").mapInPandas(run, "tid binary, sig array<int>").groupBy("tid").agg(F.first("sig").alias("sig"))
    return signed.select(F.monotonically_increasing_id().alias("vid"), "tid", "sig")  # the numbers hold once written


def _agree(pairs: DataFrame, sig: DataFrame) -> DataFrame:
    """Pairs with enough equal signature entries, and how many."""
    a, b = (sig.select(F.col("vid").alias(c), F.col("sig").alias(f"s{c}")) for c in "ab")
    n = F.size(F.filter(F.zip_with("sa", "sb", lambda x, y: x == y), lambda e: e))
    return _meet_twice(pairs, a, b).select("a", "b", n.alias("n")).filter(F.col("n") >= LEAST_AGREEMENT * COORDINATES)


def _meet_twice(pairs: DataFrame, a: DataFrame, b: DataFrame) -> DataFrame:
    """Stored pairs with what both ends hold; a leader of many pairs is dealt over several tasks."""
    hot = {c: hot_keys(pairs, c) for c in "ab"}
    return hot_join(hot_join(pairs, a, "a", hot=hot["a"], known=True), b, "b", hot=hot["b"], known=True)


def _verify(pairs: DataFrame, texts: DataFrame, threshold: float, weighted: bool) -> DataFrame:
    def run(frames):
        for pdf in frames:
            for lo, hi in batches(pdf, 500_000, "ta"):
                part = pdf.iloc[lo:hi]
                x, at = hash_words(part["ta"].tolist())
                y, bt = hash_words(part["tb"].tolist())
                ok = [similarity(shingles(x[at[i] : at[i + 1]]), shingles(y[bt[i] : bt[i + 1]]), weighted) >= threshold - 1e-12 for i in range(len(part))]
                yield part.loc[ok, ["a", "b"]]

    a, b = (texts.select(F.col("vid").alias(c), F.col("t").alias(f"t{c}")) for c in "ab")
    return _meet_twice(pairs, a, b).select("a", "b", "ta", "tb").mapInPandas(run, "a long, b long")


def _ordered(a, b):
    return F.least(a, b).alias("a"), F.greatest(a, b).alias("b")


def _digest(text) -> Column:
    """The text's identity; a text without words is like that of the same doc_id alone."""
    alone = F.concat(F.lit("row:"), F.coalesce(F.col("doc_id").cast("string"), F.lit("null")))
    return F.when(text.rlike(WORD), F.unhex(F.md5(text))).otherwise(F.substring(F.unhex(F.sha2(alone, 256)), 1, 16))


def classes(docs: DataFrame, threshold: float = THRESHOLD, weighted: bool = False, text: str = "text") -> DataFrame:
    """doc_id, tid (digest of the text), class_id, class_size and kept, one row per input row."""
    scratch = Scratch()
    store = scratch.store
    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of(f"`{text}`").alias("t")).withColumn("tid", _digest(F.col("t")))
    sig = store(_sign(src, weighted), "sig")
    bands = F.transform(F.sequence(F.lit(0), F.lit(BANDS - 1)), lambda b: F.xxhash64(b, F.slice("sig", b * ROWS + 1, F.lit(ROWS))))
    keys = store(sig.filter("sig is not null").select("vid", F.explode(bands).alias("key")), "bands")
    shared = keys.groupBy("key").agg(F.count(F.lit(1)).alias("m"), F.min_by("vid", F.xxhash64("vid", "key")).alias("leader")).filter("m > 1")
    keys = store(hot_join(keys, shared, "key"), "keys")
    led = store(keys.filter("vid <> leader").select(*_ordered(F.col("vid"), F.col("leader"))).distinct(), "led")
    tested = store(_agree(led, sig), "star")

    # texts that take part, once each
    near = sig.select("vid", "tid").join(keys.select("vid").distinct(), "vid", "left_semi")
    once = src.select("tid", "t").groupBy("tid").agg(F.first("t").alias("t"))
    texts = store(once.join(near, "tid").select("vid", "t"), "texts")

    # the likeliest partner of each text first; most other pairs then lie within a class and need no test
    one = tested.select(F.explode(F.array(F.struct(F.col("a").alias("v"), "a", "b", "n"), F.struct(F.col("b").alias("v"), "a", "b", "n"))).alias("x")).select("x.*")
    one = store(one.groupBy("v").agg(F.max(F.struct("n", "a", "b")).alias("x")).select("x.a", "x.b").distinct(), "one")
    links = store(_verify(one, texts, threshold, weighted), "links")
    roots = scratch.keep(components(links))
    rest = tested.select("a", "b").join(one, ["a", "b"], "left_anti")
    more = store(_verify(store(_across(rest, roots), "pairs"), texts, threshold, weighted), "links")
    roots = _merge(scratch, roots, more)
    supers = scratch.keep(components(tested))
    supers = _merge(scratch, supers, scratch.keep(_meetings(keys, sig, supers)))
    roots = _merge(scratch, roots, scratch.keep(_within(supers, roots, texts, threshold, weighted)))

    # one row a text: its rows, its least id and the first row that bears it
    rows = store(src.select(F.monotonically_increasing_id().alias("rid"), "doc_id", "tid"), "rows")
    unit = rows.groupBy("doc_id", "tid").agg(F.min("rid").alias("rid"), F.count(F.lit(1)).alias("n"))
    per = unit.groupBy("tid").agg(F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "rid")).alias("x"), F.sum("n").alias("n"))
    per = per.join(sig.select("tid", "vid"), "tid").join(roots.select(F.col("v").alias("vid"), "root"), "vid", "left")
    per = store(per.select("tid", F.coalesce("root", "vid").alias("root"), F.struct("x.no_id", "x.doc_id", "tid", "x.rid").alias("x"), "n"), "per-text")
    names = per.groupBy("root").agg(F.min("x").alias("x"), F.sum("n").alias("class_size"))
    names = store(names.select("root", "class_size", F.col("x.doc_id").alias("least"), F.col("x.tid").alias("first_tid"), F.col("x.rid").alias("kept_rid")), "names")
    bears = names.groupBy("least").agg(F.min("first_tid").alias("bearer"))
    names = hot_join(names, bears, "least", "left")
    made = -1 - F.xxhash64("first_tid").bitwiseAND(F.lit((1 << 62) - 1))
    names = names.select("root", "class_size", "kept_rid", F.when(F.col("first_tid") == F.col("bearer"), F.col("least")).otherwise(made).alias("class_id"))
    per = store(hot_join(per.select("tid", "root"), names, "root"), "classed")
    out = hot_join(rows, per, "tid").select("doc_id", "tid", "class_id", "class_size", (F.col("rid") == F.col("kept_rid")).alias("kept"))
    return scratch.result(out, "classes")


def _with_root(df: DataFrame, roots: DataFrame, col: str) -> DataFrame:
    return df.join(roots.select(F.col("v").alias(col), F.col("root").alias(f"r_{col}")), col, "left").withColumn(f"r_{col}", F.coalesce(f"r_{col}", col))


def _across(pairs: DataFrame, roots: DataFrame) -> DataFrame:
    return _with_root(_with_root(pairs, roots, "a"), roots, "b").filter("r_a <> r_b").select("a", "b")


def _merge(scratch: Scratch, roots: DataFrame, more: DataFrame) -> DataFrame:
    """roots after further edges: only the edges between components are walked, each component by its root."""
    ends = _with_root(_with_root(more.select("a", "b"), roots, "a"), roots, "b").select("r_a", "r_b")
    moved = scratch.keep(components(ends, "r_a", "r_b"))
    every = roots.unionByName(more.select(F.explode(F.array("a", "b")).alias("v")).select("v", F.col("v").alias("root")))
    every = every.groupBy("v").agg(F.min("root").alias("root"))
    moved = moved.select(F.col("v").alias("root"), F.col("root").alias("to"))
    return scratch.store(hot_join(every, moved, "root", "left").select("v", F.coalesce("to", "root").alias("root")), "roots")


def _meetings(keys: DataFrame, sig: DataFrame, supers: DataFrame) -> DataFrame:
    """Edges between candidate components with members of one bucket whose signatures agree enough.

    Only buckets of several components take part, and no two members of one component are compared. The bucket's
    commonest component is dealt apart from the rest: the rest meets itself and the commonest, in pairs of tiles, so
    that a large group of near copies costs its size times the few strangers in its bucket.
    """
    # a pair has met: one of it leads; a text meets its component once, with all its buckets
    at = keys.filter("m > 2").groupBy(F.col("vid").alias("a")).agg(F.collect_list("key").alias("keys"))
    at = at.join(supers.select(F.col("v").alias("a"), "root"), "a", "left").select("a", F.coalesce("root", "a").alias("root"), F.explode("keys").alias("key"))
    at = materialise(at, tag="at")
    per = at.groupBy("key", "root").agg(F.count(F.lit(1)).alias("m"))
    size = per.groupBy("key").agg(F.max(F.struct("m", "root")).alias("x"), F.sum("m").alias("m")).filter("x.m < m")
    tiles = lambda n: F.ceil(n / SIG_TILE).cast("int")
    size = size.select("key", F.col("x.root").alias("most"), tiles(F.col("x.m")).alias("n_common"), tiles(F.col("m") - F.col("x.m")).alias("n_rest"), (F.col("m") <= SIG_TILE).alias("small"))
    at = materialise(hot_join(at, size, "key").join(sig.select(F.col("vid").alias("a"), "sig"), "a"), tag="mixed")
    cell = lambda i, j: F.struct(i.cast("int").alias("i"), j.cast("int").alias("j"))
    own = F.pmod(F.xxhash64("a"), F.when(F.col("root") == F.col("most"), F.col("n_common")).otherwise(F.col("n_rest"))).cast("int")
    rest, common = F.sequence(F.lit(0), F.col("n_rest") - 1), F.sequence(F.lit(0), F.col("n_common") - 1)
    ahead = F.transform(rest, lambda y: cell(-1 - own, y))  # a tile of the commonest component against each of the rest
    among = F.concat(F.transform(rest, lambda y: cell(F.least(own, y), F.greatest(own, y))), F.transform(common, lambda x: cell(-1 - x, own)))
    cells = F.when(F.col("small"), F.array(cell(F.lit(0), F.lit(0)))).when(F.col("root") == F.col("most"), ahead).otherwise(among)
    at = at.select("key", "small", "root", "sig", own.alias("tile"), (F.col("root") == F.col("most")).alias("common"), F.explode(cells).alias("x")).select("*", "x.i", "x.j").drop("x")
    # small buckets share a task
    at = at.withColumn("lot", F.when(F.col("small"), F.shiftright("key", 48)).otherwise(F.col("key")))

    def meet(pdf: pd.DataFrame) -> pd.DataFrame:
        keep = []
        for _, part in pdf.groupby("key", sort=False):
            entries, (root, names) = np.stack(part["sig"].to_numpy()), pd.factorize(part["root"])
            i, j, tile, common = part["i"].iloc[0], part["j"].iloc[0], part["tile"].to_numpy(), part["common"].to_numpy()
            left, right = np.flatnonzero(~common), np.arange(len(part))
            if i < 0:
                right = np.flatnonzero(common)
            elif i != j:
                left, right = np.flatnonzero(tile == i), np.flatnonzero(tile == j)
            x, y = root[left], root[right]
            near = (agreement(entries[left], entries[right]) >= LEAST_AGREEMENT * COORDINATES) & (x[:, None] != y[None])
            p, q = np.nonzero(near)
            pairs = np.unique(np.minimum(x[p], y[q]) * len(names) + np.maximum(x[p], y[q]))
            keep += [(names[k // len(names)], names[k % len(names)]) for k in forest(pairs, len(names))]
        return pd.DataFrame(keep, columns=["a", "b"])

    return materialise(at.groupBy("lot", "small", "i", "j").applyInPandas(meet, "a long, b long"), tag="meetings")


def agreement(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Equal entries of each signature of a with each of b."""
    out = np.zeros((len(a), len(b)), np.uint8)
    for c in range(a.shape[1]):
        out += a[:, c, None] == b[None, :, c]
    return out


def forest(pairs: np.ndarray, n: int) -> list[int]:
    """Of pairs u * n + v of n vertices those that connect what the ones before don't."""
    up, keep = list(range(n)), []

    def top(k):
        while up[k] != k:
            up[k] = up[up[k]]
            k = up[k]
        return k

    for k in pairs.tolist():
        u, v = top(k // n), top(k % n)
        if u != v:
            up[v] = u
            keep.append(k)
    return keep


def _within(supers: DataFrame, roots: DataFrame, texts: DataFrame, threshold: float, weighted: bool) -> DataFrame:
    """Links between classes of one candidate component, by exact comparison of all its members.

    Candidate components that are one class already, as those of large groups of copies are, take no part. The members of
    the others are dealt in tiles; each pair of tiles is one task that returns a spanning forest of the links it finds.
    """
    at = _with_root(supers.select(F.col("v").alias("a"), F.col("root").alias("super")), roots, "a")
    mixed = at.groupBy("super").agg(F.min("r_a").alias("lo"), F.max("r_a").alias("hi")).filter("lo <> hi").select("super")
    at = materialise(at.join(mixed, "super").join(texts.select(F.col("vid").alias("a"), "t"), "a"), tag="mixed")
    size = at.groupBy("super").agg(F.count(F.lit(1)).alias("m"), F.sum(F.length("t")).alias("chars"))
    at = at.join(size.select("super", F.ceil(F.greatest(F.col("m") / TILE, F.col("chars") / TILE_CHARS)).cast("int").alias("tiles")), "super")
    at = at.withColumn("tile", F.pmod(F.xxhash64("a"), F.col("tiles")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)))
    at = at.select("super", F.least("tile", "other").alias("i"), F.greatest("tile", "other").alias("j"), "tile", "a", F.col("r_a").alias("root"), "t")

    def meet(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("a").reset_index(drop=True)
        near = similarities(pdf["t"].tolist(), weighted) >= threshold - 1e-12
        tile, same = pdf["tile"].to_numpy(), pd.factorize(pdf["root"])[0]
        if pdf["i"].iloc[0] != pdf["j"].iloc[0]:
            near &= tile[:, None] != tile[None]
        x, y = np.nonzero(np.triu(near & (same[:, None] != same[None]), 1))
        up = list(range(same.max() + 1))

        def top(k):
            while up[k] != k:
                up[k] = up[up[k]]
                k = up[k]
            return k

        keep = []
        for p, q in zip(x.tolist(), y.tolist()):
            u, v = top(same[p]), top(same[q])
            if u != v:
                up[v] = u
                keep.append((pdf["a"].iloc[p], pdf["a"].iloc[q]))
        return pd.DataFrame(keep, columns=["a", "b"])

    return materialise(at.groupBy("super", "i", "j").applyInPandas(meet, "a long, b long"), tag="met")


def similarities(texts: list[str], weighted: bool = False) -> np.ndarray:
    """All similarities among some texts: products of their incidence with the shingles that two or more of them share."""
    hashed, at = hash_words(texts)
    sets = [np.unique(shingles(hashed[a:b]), return_counts=True) for a, b in zip(at[:-1], at[1:])]
    size = np.array([c.sum() if weighted else len(h) for h, c in sets], float)
    every, where, n = np.unique(np.concatenate([h for h, _ in sets]), return_inverse=True, return_counts=True)
    shared = np.cumsum(n > 1) - 1
    rows = np.repeat(np.arange(len(sets)), [len(h) for h, _ in sets])
    counts = np.concatenate([c for _, c in sets])
    use = n[where] > 1
    rows, cols, counts = rows[use], shared[where[use]], counts[use]
    both = np.zeros((len(sets), len(sets)))
    for level in range(1, int(counts.max(initial=0)) + 1 if weighted else 2):  # the smaller count is a sum over levels
        r, c = rows[counts >= level], cols[counts >= level]
        for lo in range(0, int(c.max(initial=-1)) + 1, 20_000):
            part = (c >= lo) & (c < lo + 20_000)
            grid = np.zeros((len(sets), min(20_000, int(c.max()) + 1 - lo)), np.float32)
            grid[r[part], c[part] - lo] = 1
            both += grid @ grid.T
    return both / np.maximum(1, size[:, None] + size[None] - both)


def op6(docs: DataFrame) -> DataFrame:
    """doc_id, class_id, class_size and kept (true for one row of each class) of every row; empty tables give none."""
    return classes(docs.select("doc_id", "text")).select("doc_id", "class_id", "class_size", "kept")


def stage(docs: DataFrame) -> DataFrame:
    """One row of each class with the columns of docs: that of its least doc_id, of rows alike the first by hash.

    Rows of one id with unlike texts are different documents and stay. Copies of a text go before they are shuffled.
    """
    cols = docs.columns
    found = classes(docs.select("doc_id", "text")).filter("kept").select(F.col("tid").alias("__t"))
    row = F.struct(*[F.col(f"`{c}`") for c in cols])
    rows = docs.select(row.alias("row"), F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("t"))
    rows = rows.select("row", "doc_id", _digest(F.col("t")).alias("__t"))
    first = Window.partitionBy("__t").orderBy(F.col("doc_id").asc_nulls_last(), F.xxhash64("row"))
    one = rows.withColumn("n", F.row_number().over(first)).filter("n = 1")
    return one.join(found, "__t").select(*[F.col(f"row.`{c}`").alias(c) for c in cols])
