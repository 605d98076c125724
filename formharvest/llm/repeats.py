"""Passages of 50 or more words that occur twice or more, by sparse suffix arrays.

Of every text's suffixes only those are kept that start at minimisers: places whose 16-word hash (the head) is the least
of 35 neighbouring ones. Any 50 consecutive words hold the head of such a place, and which one depends on those words
alone, so equal passages keep equal suffixes. The kept suffixes are sorted and neighbours compared; a suffix whose head
occurs once is done with. For the others the 34 words before and behind the head are read. Suffixes alike in all of them
are one context. Contexts are sorted once by what follows the head and once by what precedes it; what a context shares
with its neighbours in each order is the farthest that any match of it extends to the right and to the left. Only where
both together reach 50 words are the alignments of 50 words between these bounds compared, a context once. A context that
occurs twice repeats as a whole. Alignments that repeat are merged into maximal passages.

Sorts are by ranges of (head, words, place), so one head in a third of all rows spreads over many tasks; what stands at
the borders of the ranges (two rows each) is compared apart. Equal texts are read once: a text of 50 words with copies
repeats whole. The union of the passages is exact up to hashes (128 bits of a text; 64 of a head joined with 32 of each
other word), with no cap on occurrences.

Words are separated by ASCII white space. Null and short texts hold nothing; repeats inside one document count; equal
rows (same id and text) repeat each other and give their passage once; a null doc_id stays null. Documents without repeats
give no row, nor do empty tables.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, Scratch, batches, hash_windows, hash_words, hot_join, mix, text_of

LEAST = 50
HEAD = 16
SPAN = LEAST - HEAD + 1
#: Words before and behind a head that an alignment about it can reach.
REACH = LEAST - HEAD


def minimisers(heads: np.ndarray, span: int = SPAN) -> np.ndarray:
    """Places of the least hash (all of equals) in every `span` neighbouring ones, ascending.

    Blocks of `span` are swept forwards and backwards; two running minima cover every window.
    """
    n = len(heads) - span + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    pad = -len(heads) % span
    grid = np.concatenate([heads, np.full(pad, np.iinfo(np.uint64).max, np.uint64)]).reshape(-1, span)
    ahead = np.minimum.accumulate(grid, axis=1).ravel()
    back = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    least = np.minimum(back[:n], ahead[span - 1 : span - 1 + n])
    # a place is kept if it is the minimum of some window that covers it: compare with the windows' minima
    return np.flatnonzero(_covers(heads, least, span))


def _covers(heads: np.ndarray, least: np.ndarray, span: int) -> np.ndarray:
    """Whether a head equals the minimum of any window that holds it: that is, the largest of those minima."""
    n = len(heads)
    wide = np.concatenate([np.zeros(span - 1, np.uint64), least, np.zeros(span - 1, np.uint64)])
    pad = -len(wide) % span
    grid = np.concatenate([wide, np.zeros(pad, np.uint64)]).reshape(-1, span)
    ahead = np.maximum.accumulate(grid, axis=1).ravel()
    back = np.maximum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.maximum(back[:n], ahead[span - 1 : span - 1 + n]) == heads


def suffixes(texts: DataFrame) -> DataFrame:
    """(text, place, head) of the kept suffixes of texts(tid, t)."""

    def run(frames):
        for pdf in frames:
            for lo, hi in batches(pdf, 1_000_000, "t"):
                words, at = hash_words(pdf["t"].iloc[lo:hi].tolist())
                rows, places, heads = [], [], []
                for key, a, b in zip(pdf["tid"].iloc[lo:hi], at[:-1], at[1:]):
                    if b - a >= LEAST:
                        h = mix(hash_windows(words[a:b], HEAD))
                        p = minimisers(h)
                        rows.append(np.full(len(p), key, np.int64))
                        places.append(p.astype(np.int32))
                        heads.append(h[p].view(np.int64))
                if rows:
                    yield pd.DataFrame({"tid": np.concatenate(rows), "place": np.concatenate(places), "head": np.concatenate(heads)})

    return texts.select("tid", "t").mapInPandas(run, "tid long, place int, head long")


_BEFORE = mix(np.arange(201, 201 + REACH, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03)) | np.uint64(1)
_BEHIND = mix(np.arange(301, 301 + REACH, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03)) | np.uint64(1)


def contexts(texts: DataFrame) -> DataFrame:
    """(text, place, head, before, behind, b, f) of the suffixes at `places` of texts(tid, t, places).

    before: the words before the head as 32-bit hashes, the nearest first; behind: those that follow it; 0 beyond the text, of which b and f
    words are inside.
    """

    def run(frames):
        for pdf in frames:
            for lo, hi in batches(pdf, 500_000, "t"):
                words, at = hash_words(pdf["t"].iloc[lo:hi].tolist())
                out = []
                for key, places, a, b in zip(pdf["tid"].iloc[lo:hi], pdf["places"].iloc[lo:hi], at[:-1], at[1:]):
                    p = np.sort(np.asarray(places, np.int64))
                    short = np.maximum((words[a:b] >> np.uint64(32)).astype(np.uint32), np.uint32(1))
                    wide = np.concatenate([np.zeros(REACH, np.uint32), short, np.zeros(REACH, np.uint32)])
                    before = wide[p[:, None] + np.arange(REACH - 1, -1, -1)]
                    behind = wide[p[:, None] + REACH + HEAD + np.arange(REACH)]
                    head = mix(hash_windows(words[a:b], HEAD))[p].view(np.int64)
                    out.append(pd.DataFrame({"tid": key, "place": p.astype(np.int32), "head": head, "before": [x.tobytes() for x in before], "behind": [x.tobytes() for x in behind], "b": (before != 0).sum(1).astype(np.int32), "f": (behind != 0).sum(1).astype(np.int32)}))
                yield pd.concat(out)

    return texts.select("tid", "t", "places").mapInPandas(run, "tid long, place int, head long, before binary, behind binary, b int, f int")


def _words(column) -> np.ndarray:
    return np.frombuffer(b"".join(column), np.uint32).reshape(-1, REACH)


def alignments(ctx: DataFrame) -> DataFrame:
    """(head, ctx, d, key): for each context the alignments of 50 words that begin d words before the head, if a match may reach them."""

    def run(frames):
        for pdf in frames:
            if not len(pdf):
                continue
            before, behind = (mix(_words(pdf[c])) for c in ("before", "behind"))
            zero = np.zeros((len(pdf), 1), np.uint64)
            left = np.concatenate([zero, np.cumsum(before * _BEFORE, axis=1, dtype=np.uint64)], axis=1)
            right = np.concatenate([zero, np.cumsum(behind * _BEHIND, axis=1, dtype=np.uint64)], axis=1)
            d = np.arange(REACH + 1)
            fits = (d >= REACH - pdf["right"].to_numpy()[:, None]) & (d <= pdf["left"].to_numpy()[:, None])
            row, d = np.nonzero(fits)
            key = mix(left[row, d] + right[row, REACH - d] + d.astype(np.uint64)).view(np.int64)
            yield pd.DataFrame({"head": pdf["head"].to_numpy()[row], "ctx": pdf["ctx"].to_numpy()[row], "d": d.astype(np.int32), "key": key})

    return ctx.select("head", "ctx", "before", "behind", "left", "right").mapInPandas(run, "head long, ctx long, d int, key long")


# ---------------------------------------------------------------- sorted neighbours


def shared_words(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Words that the rows of two arrays share from their beginning on; 0 is beyond a text and equals nothing."""
    same = (a == b) & (a != 0)
    return np.where(same.all(axis=1), a.shape[1], np.argmin(same, axis=1)).astype(np.int32)


def _match(a: pd.DataFrame, b: pd.DataFrame, same: list[str], along: str | None) -> np.ndarray:
    """Of each row of a and that of b: words shared in `along`, 0 without it, -1 where `same` differs."""
    pair = np.logical_and.reduce([a[c].to_numpy() == b[c].to_numpy() for c in same])
    n = np.where(pair, 0, -1).astype(np.int32)
    if along and pair.any():
        n[pair] = shared_words(_words(a[along].to_numpy()[pair]), _words(b[along].to_numpy()[pair]))
    return n


def neighbour_match(df: DataFrame, same: list[str], along: str | None, rest: list[str], out: str, scratch: Scratch) -> DataFrame:
    """df with `out`: the most words that a row shares in `along` with another row alike in `same`; -1 if there is none.

    Rows are sorted by same, along and rest, which tell rows apart; of all rows alike in `same` one of the two beside a
    row shares the most with it. Without `along` 0 says that there is another row. The first and the last row of each
    range of the sort are compared with those of the ranges beside it in a second step of two rows a range.
    """
    spark = df.sparkSession
    keys = [*same, *([along] if along else []), *rest]
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), df.count() // 2_000_000)
    ordered = df.repartitionByRange(parts, *keys).sortWithinPartitions(*keys)

    def compare(frames):
        part, held, held_best, held_edge = TaskContext.get().partitionId(), None, -1, True
        for pdf in frames:
            if not len(pdf):
                continue
            pdf = pdf if held is None else pd.concat([held, pdf], ignore_index=True)
            best, edge = np.full(len(pdf), -1, np.int32), np.zeros(len(pdf), bool)
            best[0], edge[0] = held_best, held_edge
            n = _match(pdf.iloc[:-1], pdf.iloc[1:], same, along)
            best[1:] = n
            best[:-1] = np.maximum(best[:-1], n)
            yield pdf.assign(**{out: best, "__part": part, "__edge": edge}).iloc[:-1]
            held, held_best, held_edge = pdf.iloc[[-1]], int(best[-1]), bool(edge[-1])
        if held is not None:
            yield held.assign(**{out: np.int32(held_best), "__part": part, "__edge": True})

    fields = ", ".join(f"{n} {t}" for n, t in df.dtypes)
    found = scratch.store(ordered.mapInPandas(compare, f"{fields}, {out} int, __part int, __edge boolean"), "sorted")

    def meet(pdfs):
        pdf = pd.concat(list(pdfs) or [pd.DataFrame()], ignore_index=True)
        if len(pdf):
            best = pdf[out].to_numpy().copy()
            if len(pdf) > 1:
                n = _match(pdf.iloc[:-1], pdf.iloc[1:], same, along)
                best[1:], best[:-1] = np.maximum(best[1:], n), np.maximum(best[:-1], n)
            yield pdf.assign(**{out: best})

    edges = found.filter("__edge").orderBy("__part", *keys).coalesce(1).drop("__edge").mapInPandas(meet, f"{fields}, {out} int, __part int")
    return found.filter("not __edge").drop("__edge", "__part").unionByName(edges.drop("__part"))


# ---------------------------------------------------------------- passages


def passages(docs: DataFrame, text: str = "text") -> DataFrame:
    """doc_id, start_word and n_words of every maximal repeated passage of every document."""
    scratch = Scratch()
    store = scratch.store
    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of(f"`{text}`").alias("t"))
    src = src.withColumn("same", F.unhex(F.md5("t"))).filter(F.regexp_count("t", F.lit(WORD)) >= LEAST)
    texts = src.groupBy("same").agg(F.first("t").alias("t"), F.count(F.lit(1)).alias("n"))
    texts = store(texts.select(F.monotonically_increasing_id().alias("tid"), "same", "n", F.regexp_count("t", F.lit(WORD)).alias("n_words"), "t"), "texts")

    # suffixes whose head another suffix has too
    again = neighbour_match(store(suffixes(texts), "suffixes"), ["head"], None, ["tid", "place"], "again", scratch).filter("again >= 0")
    places = again.groupBy("tid").agg(F.collect_list("place").alias("places"))
    seen = store(contexts(texts.select("tid", "t").join(places, "tid")).withColumn("ctx", F.xxhash64("before", "behind", "head")), "contexts")

    # each context once, and how far any other one of its head matches to either side
    ctx = seen.groupBy("head", "ctx").agg(F.first("before").alias("before"), F.first("behind").alias("behind"), F.first("b").alias("b"), F.first("f").alias("f"), F.count(F.lit(1)).alias("n"))
    ctx = store(neighbour_match(store(ctx, "distinct"), ["head"], "behind", ["before", "ctx"], "right", scratch), "right")
    ctx = store(neighbour_match(ctx, ["head"], "before", ["behind", "ctx"], "left", scratch), "both")
    near = alignments(ctx.filter(F.col("left") + F.col("right") >= REACH))
    hits = neighbour_match(store(near, "alignments"), ["head", "key"], None, ["ctx", "d"], "again", scratch).filter("again >= 0")
    by_d = Window.partitionBy("head", "ctx").orderBy("d")
    runs = hits.join(ctx.filter("n > 1").select("head", "ctx"), ["head", "ctx"], "left_anti").select("head", "ctx", "d", (F.col("d") - F.row_number().over(by_d)).alias("run"))
    runs = runs.groupBy("head", "ctx", "run").agg(F.min("d").alias("least"), F.max("d").alias("most")).drop("run")
    whole = ctx.filter("n > 1").filter(F.col("b") + F.col("f") >= REACH).select("head", "ctx", (REACH - F.col("f")).alias("least"), F.col("b").alias("most"))
    pair = F.struct("head", "ctx").alias("suffix")
    runs = store(runs.unionByName(whole).select(pair, "least", "most"), "runs")

    # intervals of each text, merged; a text with copies repeats whole
    at = hot_join(store(seen.select("tid", "place", pair), "places"), runs, "suffix")
    at = at.select("tid", (F.col("place") - F.col("most")).alias("lo"), (F.col("place") - F.col("least") + LEAST).alias("hi")).distinct()
    along = Window.partitionBy("tid").orderBy("lo", "hi")
    at = at.withColumn("new", F.coalesce(F.col("lo") > F.max("hi").over(along.rowsBetween(Window.unboundedPreceding, -1)), F.lit(True)).cast("int"))
    at = at.withColumn("k", F.sum("new").over(along)).groupBy("tid", "k").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    single = texts.filter("n = 1").select("tid", "same").join(at, "tid").select("same", "lo", "hi")
    spans = store(single.unionByName(texts.filter("n > 1").select("same", F.lit(0).alias("lo"), F.col("n_words").alias("hi"))), "spans")
    rows = store(src.select("doc_id", "same").distinct(), "rows")
    out = hot_join(rows, spans, "same").select("doc_id", F.col("lo").cast("long").alias("start_word"), (F.col("hi") - F.col("lo")).cast("long").alias("n_words"))
    return scratch.result(out, "passages")


def op8(docs: DataFrame) -> DataFrame:
    """doc_id, start_word and n_words of every maximal repeated passage."""
    return passages(docs.select("doc_id", "text"))
