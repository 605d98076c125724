"""Best-fit packing with a swap-based local search.

Texts become token ids (a terminator after each), are cut only where longer than a sequence, and each shard of pieces is
packed on its own: best fit by falling size, then exchanges between underfull sequences (move one piece, one for one,
two for one, one for two) that each raise the sum of squared fills; donors that run empty disappear. The search ends when
the shard has no more sequences than its tokens need, when a pass over the donors brings no gain, or after PATIENCE
donors in a row without gain. A shard holds a bounded number of pieces, dealt by the place of the row in the written
table, so rows alike spread too, no task grows with the corpus, and each shard wastes at most about one sequence.

Null and empty texts are one terminator; repeated rows are packed each; a null doc_id stays null; empty tables give no
rows. Ids are those of the tokenizers library for the json vocabulary: its entries and merges are read from that file and
applied by a faster merge loop of the same result.
"""

from __future__ import annotations

import json
import zlib
from bisect import bisect_left

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batches, materialise, text_of
from .tokens import SPECIAL, byte_chars, vocabulary

CAPACITY = 2048
SHARD = 16_384
END_ID = 0
#: Donors in a row without gain that end the search of a shard.
PATIENCE = 500

_encoders: dict = {}


def encoder(path: str):
    """The json vocabulary's tokenizer, once a worker process.

    Ids in the order of the merges are ranks, and byte-pair merging by rank is what the library does; a vocabulary whose
    ids aren't in that order, or with entries beyond merges, is left to the library itself.
    """
    if path not in _encoders:
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        of, vocab = byte_chars(), spec["model"]["vocab"]
        extra = {t["content"]: t["id"] for t in spec["added_tokens"]}
        merged = [vocab["".join(m.split(" ") if isinstance(m, str) else m)] for m in spec["model"]["merges"]]
        ranks = {bytes(of[c] for c in t): i for t, i in vocab.items() if t not in extra}
        if set(extra) == {SPECIAL} and merged == sorted(merged) and len(ranks) == len(merged) + 256:
            from formharvest import _tokenizer_assets
            import tiktoken

            own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=extra)
            _encoders[path] = lambda t: own.encode_to_numpy(t, allowed_special="all")
        else:
            from tokenizers import Tokenizer

            library = Tokenizer.from_file(path)
            _encoders[path] = lambda t: np.array(library.encode(t, add_special_tokens=False).ids)
    return _encoders[path]


def pieces(docs: DataFrame, capacity: int = CAPACITY, text: str = "text", name: str = "byte_bpe_50k.json") -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of every document; one pass, no shuffle."""

    def run(frames):
        ids_of = encoder(vocabulary(name))
        for pdf in frames:
            for lo, hi in batches(pdf, 4_000_000, "t"):
                rows = []
                for key, t in zip(pdf["doc_id"].iloc[lo:hi], pdf["t"].iloc[lo:hi]):
                    ids = np.append(ids_of(t).astype("<u4"), np.array([END_ID], "<u4"))
                    first = len(ids) % capacity if len(ids) > capacity and len(ids) % capacity else min(capacity, len(ids))
                    cuts = [0, *range(first, len(ids), capacity), len(ids)]
                    rows += [(key, k, a, b - a, zlib.crc32(ids[a:b].tobytes())) for k, (a, b) in enumerate(zip(cuts, cuts[1:]))]
                out = pd.DataFrame(rows, columns=["doc_id", "piece", "start", "length", "ids_crc32"])
                out["doc_id"] = out["doc_id"].astype("Int64")
                yield out

    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of(f"`{text}`").alias("t"))
    return src.mapInPandas(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


# ---------------------------------------------------------------- one shard


def best_fit(sizes: list[int], capacity: int = CAPACITY) -> list[list[int]]:
    """Best fit by falling size; a bit mask of free capacities finds the tightest bin at once."""
    order = sorted(range(len(sizes)), key=lambda i: -sizes[i])
    bins: list[list[int]] = []
    free: list[list[int]] = [[] for _ in range(capacity + 1)]
    mask = 0
    for i in order:
        s = sizes[i]
        if fits := mask >> s:
            room = s + (fits & -fits).bit_length() - 1
            b = free[room].pop()
            if not free[room]:
                mask &= ~(1 << room)
        else:
            room, b = capacity, len(bins)
            bins.append([])
        bins[b].append(i)
        if left := room - s:
            free[left].append(b)
            mask |= 1 << left
    return bins


def local_search(bins: list[list[int]], sizes: list[int], capacity: int = CAPACITY, patience: int = PATIENCE) -> list[list[int]]:
    """Exchanges between underfull bins while the sum of squared fills rises; empty bins go.

    The emptiest bin gives, fuller ones receive: a move, one piece for a smaller one, two pieces for one, or one for
    two smaller ones, whichever fills the receiver best. Ends as the module says.
    """
    fill = [sum(sizes[i] for i in b) for b in bins]
    least = -(-sum(fill) // capacity)
    left = sum(1 for b in bins if b)
    gained_any, stale = True, 0
    while gained_any and left > least and stale < patience:
        gained_any = False
        open_ = sorted((b for b in range(len(bins)) if 0 < fill[b] < capacity), key=lambda b: fill[b])
        for at, a in enumerate(open_):
            gained = False
            for b in reversed(open_[at + 1 :]):
                while bins[a] and fill[b] < capacity and (found := _exchange(bins[a], bins[b], sizes, capacity - fill[b], fill[b] - fill[a])):
                    out, back = found
                    d = sum(sizes[i] for i in out) - sum(sizes[i] for i in back)
                    bins[a] = [i for i in bins[a] if i not in out] + list(back)
                    bins[b] = [i for i in bins[b] if i not in back] + list(out)
                    fill[a], fill[b], gained = fill[a] - d, fill[b] + d, True
                if not bins[a]:
                    left -= 1
                    break
            gained_any |= gained
            stale = 0 if gained else stale + 1
            if left <= least or stale >= patience:
                break
    return [b for b in bins if b]


def _sizes_once(pieces: list[int], sizes: list[int]) -> list[tuple[int, int]]:
    """(size, piece) of at most two pieces of each size: more are interchangeable. Few, as sizes add up to a bin."""
    seen: dict[int, int] = {}
    out = []
    for i in pieces:
        s = sizes[i]
        if seen.get(s, 0) < 2:
            seen[s] = seen.get(s, 0) + 1
            out.append((s, i))
    return sorted(out)


def _exchange(give: list[int], take: list[int], sizes: list[int], gap: int, ahead: int):
    """(pieces out of give, pieces back) with the largest net 0 < d <= gap; any d > -ahead raises the squares."""
    best, found = max(0, -ahead), None
    back = _sizes_once(take, sizes)
    keys = [s for s, _ in back]
    once = _sizes_once(give, sizes)
    one = [((i,), s) for s, i in once]
    two = [((i, j), s + z) for n, (s, i) in enumerate(once) for z, j in once[n + 1 :]]
    for out, s in one + two:
        if best < s <= gap:
            best, found = s, (out, ())
        k = bisect_left(keys, s - gap)  # the smallest piece back that leaves room
        if k < len(keys) and s - keys[k] > best:
            best, found = s - keys[k], (out, (back[k][1],))
        if len(out) == 1 and len(back) > 1:
            lo, hi = 0, len(back) - 1
            while lo < hi:
                d = s - keys[lo] - keys[hi]
                if d > gap:
                    lo += 1
                else:
                    if d > best:
                        best, found = d, (out, (back[lo][1], back[hi][1]))
                    hi -= 1
    return found


def pack_shard(sizes: list[int], capacity: int = CAPACITY) -> list[list[int]]:
    return local_search(best_fit(sizes, capacity), sizes, capacity)


def pack(docs: DataFrame, capacity: int = CAPACITY, shard: int = SHARD, text: str = "text") -> DataFrame:
    """Pieces with their sequence and their place in it.

    Full pieces are sequences of their own and never leave their partition; the rest is dealt into shards.
    """
    cut = materialise(pieces(docs, capacity, text), tag="pieces")
    part = cut.filter(F.col("length") < capacity)
    n = max(1, -(-part.count() // shard))
    key = F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(n)).cast("int")  # the place in the written table

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["length", "doc_id", "piece", "ids_crc32"], kind="stable").reset_index(drop=True)
        sizes = pdf["length"].tolist()
        seq, off = np.zeros(len(sizes), np.int64), np.zeros(len(sizes), np.int64)
        for k, b in enumerate(pack_shard(sizes, capacity)):
            at = 0
            for i in sorted(b):
                seq[i], off[i] = k, at
                at += sizes[i]
        shard_no = int(pdf["shard"].iloc[0])
        pdf["sequence_id"], pdf["offset"] = (np.int64(shard_no) << np.int64(24)) + seq, off
        return pdf.drop(columns="shard")

    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"
    packed = part.withColumn("shard", key).groupBy("shard").applyInPandas(run, schema)
    whole = cut.filter(F.col("length") >= capacity).withColumns({"sequence_id": -1 - F.monotonically_increasing_id(), "offset": F.lit(0).cast("long")})
    return packed.unionByName(whole)


def op10(docs: DataFrame) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id and offset of every piece."""
    return pack(docs.select("doc_id", "text"))


def stage(docs: DataFrame) -> DataFrame:
    """The pieces of all docs packed; of their columns only doc_id and text are read, other names may clash freely."""
    return pack(docs.select("doc_id", "text"))
