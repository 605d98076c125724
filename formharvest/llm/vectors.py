"""Neighbouring vectors by a subspace pigeonhole join.

Unit vectors have cosine >= c exactly if their squared distance is at most D = 2 - 2c. A fixed rotation (the principal
axes of a bounded sample, which only decides speed) is split into blocks, each with a share of D proportional to the
block's variance: two vectors within D are within the share of at least one block. In each block vectors are joined by
ranges of its leading coordinates (a grid of cells as wide as the block's radius, each vector meeting its own cell and
half of those beside it), and a pair counts in the first block whose cells admit it. The sample says how many coordinates
pay for their copies of each vector; where vectors are spread so evenly that none do, the whole space is one block and a
label one cell.

What is copied is a code of the vector with a bound on its error: a pair's cosine by codes either decides it, or leaves it
to a list that is verified in double precision on the original components. Decided pairs are never listed: each task
returns a count per vector and a spanning forest of its links.

Equal vectors of a label are one point with a multiplicity. A cell with many points is dealt in tiles of bounded size,
each pair of tiles a task. Rows with a null label, and vectors that are null, zero or hold null or non-finite components,
link with nothing; a row without vec_id links like any other but names no component (null where none of its component has
an id); repeated rows count as other vectors; vectors of different lengths never link; empty tables give no rows.
"""

from __future__ import annotations

import itertools

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, components, hot_join, mix

LEAST_COSINE = 0.93
BLOCKS = 4
#: Points of a tile at most; smaller ones where the largest label has fewer than SHARES of them, down to LEAST_TILE.
TILE, SHARES, LEAST_TILE = 131_072, 6, 4096
SAMPLE = 10_000
#: Copies of a point beyond which its code is one byte a component, not four.
FULL_COPIES = 2
#: Seconds that a compared pair and a copy of a point are taken to cost when plans are weighed.
PAIR_S, COPY_S = 5e-9, 1e-5
#: Most coordinates of a block that cells are cut by, and cells to either side of zero along each.
MOST_AXES, EDGE = 4, 511


def usable():
    """Whether a row can link at all."""
    number = F.forall("embedding", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))
    return F.coalesce(F.col("label").isNotNull() & number & F.exists("embedding", lambda v: v != 0), F.lit(False))


def _units(e: np.ndarray) -> np.ndarray:
    big = np.abs(e).max(axis=1, keepdims=True)
    e = e / np.where(big > 0, big, 1)
    return e / np.linalg.norm(e, axis=1, keepdims=True)


def fit_rotation(pts: DataFrame, blocks: int = BLOCKS) -> tuple[np.ndarray, list[np.ndarray], np.ndarray, np.ndarray]:
    """Principal axes of a bounded sample, their deal into blocks of like variance, each block's share of D, the sample."""
    rows = pts.orderBy(F.xxhash64("pid")).limit(SAMPLE).select("e").toPandas()["e"]
    if not len(rows):
        return np.eye(1), [np.arange(1)], np.ones(1), np.zeros((0, 1))
    d = pd.Series([len(x) for x in rows]).mode().iloc[0]
    x = _units(np.stack([np.asarray(v, float) for v in rows if len(v) == d]))
    val, vec = np.linalg.eigh(np.cov(x.T) if len(x) > 1 else np.eye(d))
    order = np.argsort(-val)
    blocks = min(blocks, d)
    deal = [order[k::blocks] for k in range(blocks)]
    var = np.array([max(val[b].sum(), 1e-6) for b in deal])
    return vec, deal, var / var.sum(), x @ vec


def _cell(y: np.ndarray, axes: np.ndarray, radius: float, shift: tuple[int, ...]) -> np.ndarray:
    """Numbers of the cells beside those of y, along the leading axes; what lies beyond the edge is in the last cell."""
    out = np.zeros(len(y), np.int64)
    for a, s in zip(axes, shift):
        at = np.clip(np.floor(y[:, a] / radius), -EDGE, EDGE).astype(np.int64)
        out = (out << 11) + np.clip(at + s, -EDGE - 1, EDGE + 1) + 1024
    return out


def _axes_needed(sample: np.ndarray, deal: list[np.ndarray], radius: np.ndarray, most: int) -> int:
    """The number of leading coordinates that costs least for the largest label, as the sample tells; 0: no blocks."""
    some = sample[:1000]
    cost = [most * most / 2 * PAIR_S + most * COPY_S]
    for k in range(1, min(MOST_AXES, *map(len, deal)) + 1 if len(some) > 1 else 1):
        met = 0.0
        for axes, r in zip(deal, radius):
            cell = _cell(some, axes[:k], r, (0,) * k)
            met += (_beside(cell[:, None], cell[None], k).sum() - len(some)) / (len(some) * (len(some) - 1))
        cost.append(most * most / 2 * met * PAIR_S + most * len(deal) * (3**k + 1) / 2 * COPY_S)
    return int(np.argmin(cost))


def _beside(p: np.ndarray, q: np.ndarray, k: int) -> np.ndarray:
    """Whether cells are the same or beside each other along each of k coordinates."""
    ok = np.ones(np.broadcast_shapes(p.shape, q.shape), bool)
    for j in range(k):
        ok &= np.abs(((p >> 11 * j) & 2047) - ((q >> 11 * j) & 2047)) <= 1
    return ok


def _encode(u: np.ndarray, full: bool, homes: np.ndarray) -> list[bytes]:
    """Codes of unit vectors: components (scaled to a byte, or floats), the scale, a bound on the error, cells by block."""
    if full:
        q, scale = u.astype("f4"), np.ones(len(u), "f4")
    else:
        scale = (np.abs(u).max(1) / 127).astype("f4")
        q = np.rint(u / scale[:, None]).clip(-127, 127).astype("i1")
    error = np.linalg.norm(u - q.astype(float) * scale[:, None].astype(float), axis=1).astype("f4") * np.float32(1.0001) + np.float32(1e-7)
    whole = np.concatenate([np.ascontiguousarray(x).view("u1").reshape(len(u), -1) for x in (q, scale, error, homes)], axis=1)
    return [r.tobytes() for r in whole]


def _decode(codes, full: bool, blocks: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Approximate unit vectors, bounds on their errors, cells."""
    raw = np.frombuffer(b"".join(codes), "u1").reshape(len(codes), -1)
    end = raw.shape[1] - 8 * blocks
    part = lambda lo, hi, t: np.ascontiguousarray(raw[:, lo:hi]).view(t)
    u = part(0, end - 8, "f4" if full else "i1").astype("f4") * part(end - 8, end - 4, "f4")
    return u, part(end - 4, end, "f4")[:, 0], part(end, None, "i8")


def neighbours(vectors: DataFrame, cosine: float = LEAST_COSINE, blocks: int = BLOCKS) -> DataFrame:
    """vec_id, n_links, component_id of every row."""
    scratch = Scratch()
    vectors = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "label", F.col("embedding"), usable().alias("ok"))
    # a point's identity is two independent hashes, numbered once written
    alike = F.struct(F.xxhash64("label", "embedding").alias("a"), F.xxhash64(F.lit(11), F.reverse("embedding"), "label").alias("b"))
    rows = vectors.filter("ok").select("vec_id", "label", "embedding", alike.alias("same"))
    uniq = rows.groupBy("same").agg(F.first("label").alias("label"), F.first("embedding").alias("e"), F.min("vec_id").alias("first_id"), F.count(F.lit(1)).alias("n"))
    uniq = scratch.store(uniq.withColumn("pid", F.monotonically_increasing_id()), "points")
    vec, deal, share, sample = fit_rotation(uniq, blocks)
    limit, slack = 2 - 2 * cosine, 1e-9
    radius = np.sqrt(share * limit) + slack
    most = uniq.groupBy("label").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    axes = _axes_needed(sample, deal, radius, most)
    if not axes:
        deal, radius = [np.arange(len(vec))], np.array([limit**0.5])
    zero = (0,) * axes
    shifts = [x for x in itertools.product((-1, 0, 1), repeat=axes) if x >= zero]  # of two cells, one meets the other
    size = int(min(TILE, max(LEAST_TILE, most // SHARES)))
    full = len(deal) * len(shifts) * -(-most // size) <= FULL_COPIES
    kind = dict(uniq.dtypes)["label"]

    def cells(part: pd.DataFrame):
        """(rows of part, block, cell, whether it is their own), and a code of each row, by length of vectors."""
        for d, at in part.groupby(part["e"].str.len()).indices.items():
            u = _units(np.stack(part["e"].iloc[at]).astype(float))
            if d != len(vec):  # vectors of other lengths: one cell of their own in the first block
                homes = np.full((len(at), len(deal)), -1 - d)
                yield at, u, homes, [(0, homes[:, 0], True)]
                continue
            y = u @ vec
            homes = np.stack([_cell(y, b[:axes], r, zero) for b, r in zip(deal, radius)], axis=1)
            yield at, u, homes, [(k, _cell(y, b[:axes], r, shift), shift == zero) for k, (b, r) in enumerate(zip(deal, radius)) for shift in shifts]

    def sizes(frames):
        for pdf in frames:
            for at, _, _, spread in cells(pdf):
                for k, cell, home in spread:
                    yield pd.DataFrame({"label": pdf["label"].iloc[at].to_numpy(), "block": k, "cell": cell, "home": home})

    held = uniq.select("label", "e").mapInPandas(sizes, f"label {kind}, block int, cell long, home boolean").groupBy("label", "block", "cell")
    held = held.agg(F.count_if("home").alias("own"), F.count_if(~F.col("home")).alias("others")).filter(F.greatest("own", "others") > size).collect()
    tiles = {(r.label, r.block, r.cell): (-(-r.own // size), -(-r.others // size)) for r in held}  # few: those above a tile

    def deal_out(frames):
        """Own tiles of a cell meet each other once, and the tiles of those beside it."""
        for pdf in frames:
            for at, u, homes, spread in cells(pdf):
                base = pd.DataFrame({"pid": pdf["pid"].iloc[at].to_numpy(), "n": pdf["n"].iloc[at].to_numpy(), "label": pdf["label"].iloc[at].to_numpy(), "code": _encode(u, full, homes)})
                mixed = mix(base["pid"].to_numpy().astype(np.uint64))
                for k, cell, home in spread:
                    count = [tiles.get(x, (1, 1)) for x in zip(base["label"], itertools.repeat(k), cell.tolist())]
                    own, others = np.array(count, np.int64).reshape(-1, 2).T
                    mine = (mixed % (own if home else others).astype(np.uint64)).astype(np.int64) + (0 if home else own)
                    for x in range(int((own + others).max())):  # the other tile of a pair
                        meets = np.flatnonzero((x < own + others) if home else (x < own))
                        if len(meets):
                            lo, hi = np.minimum(mine, x)[meets], np.maximum(mine, x)[meets]
                            yield base.iloc[meets].assign(block=k, cell=cell[meets], tile=lo, other=hi, side=(mine[meets] > x).astype(np.int32))

    def meet(pdf: pd.DataFrame) -> pd.DataFrame:
        alone = pdf["tile"].iloc[0] == pdf["other"].iloc[0]
        a = pdf[pdf["side"] == 0]
        b = a if alone else pdf[pdf["side"] == 1]
        block = int(pdf["block"].iloc[0])
        ia, na, ib, nb = a["pid"].to_numpy(), a["n"].to_numpy(), b["pid"].to_numpy(), b["n"].to_numpy()
        if not len(a) or not len(b):
            return pd.DataFrame({"pid": ia[:0], "links": na[:0], "to": ia[:0]})
        ua, ra, ca = _decode(a["code"].tolist(), full, len(deal))
        ub, rb, cb = (ua, ra, ca) if alone else _decode(b["code"].tolist(), full, len(deal))
        slack = (ua.shape[1] + 16) * 1.2e-7  # of sums in single precision
        la, lb, tree, open_ = np.zeros(len(a), np.int64), np.zeros(len(b), np.int64), Forest(len(a) + (0 if alone else len(b))), []
        for s in range(0, len(a), ROWS):
            for t in range(s if alone else 0, len(b), COLUMNS):
                x, y = ua[s : s + ROWS], ub[t : t + COLUMNS]
                g = x @ y.T
                wide = (1 + ra[s : s + ROWS].max()) * (1 + rb[t : t + COLUMNS].max()) - 1 + slack
                if g.max() < cosine - wide:
                    continue
                i, j = np.nonzero(g >= cosine - wide)
                got = g[i, j].astype(float)
                i, j = i + s, j + t
                wide = (1 + ra[i].astype(float)) * (1 + rb[j]) - 1 + slack
                ok = got >= cosine - wide
                if alone:
                    ok &= i < j
                for k in range(block):
                    ok &= ~_beside(ca[i, k], cb[j, k], axes)
                sure = ok & (got >= cosine + wide)
                ok &= ~sure
                open_.append(np.stack([ia[i[ok]], ib[j[ok]]]))
                i, j = i[sure], j[sure]
                la += np.bincount(i, nb[j], len(a)).astype(np.int64)
                lb += np.bincount(j, na[i], len(b)).astype(np.int64)
                tree.add(i, j + (0 if alone else len(a)))
        both = ia if alone else np.concatenate([ia, ib])
        links = la + lb if alone else np.concatenate([la, lb])
        out = [pd.DataFrame({"pid": both, "links": links, "to": both})[links > 0]]
        out += [pd.DataFrame({"pid": both[p], "links": 0, "to": both[q]}) for p, q in tree.edges]
        out += [pd.DataFrame({"pid": p, "links": -1, "to": q}) for p, q in open_ if len(p)]
        return pd.concat(out)

    dealt = uniq.select("pid", "n", "label", "e").mapInPandas(deal_out, f"pid long, n long, label {kind}, code binary, block int, cell long, tile long, other long, side int")
    got = scratch.store(dealt.groupBy("label", "block", "cell", "tile", "other").applyInPandas(meet, "pid long, links long, to long"), "met")
    got = got.filter("links >= 0").unionByName(scratch.store(_verified(got.filter("links < 0"), uniq, cosine), "verified"))
    counts = got.groupBy("pid").agg(F.sum("links").alias("links"))
    roots = scratch.keep(components(got.filter("pid <> to").select(F.col("pid").alias("a"), F.col("to").alias("b"))))
    per = uniq.select("same", "pid", "first_id", "n").join(counts, "pid", "left").join(roots.select(F.col("v").alias("pid"), "root"), "pid", "left")
    per = per.select("same", "pid", "first_id", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("root", "pid").alias("root"))
    per = scratch.store(per, "per-point")
    names = per.groupBy("root").agg(F.min("first_id").alias("component_id"))
    per = hot_join(per, names, "root").select("same", "n_links", "component_id")
    linked = hot_join(scratch.store(rows.select("vec_id", "same"), "rows"), per, "same").select("vec_id", "n_links", "component_id")
    out = linked.unionByName(vectors.filter("not ok").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id")))
    return scratch.result(out, "neighbours")


def cosine_of(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Cosines of row pairs in double precision."""
    return (a * b).sum(1) / (np.sqrt((a * a).sum(1)) * np.sqrt((b * b).sum(1)))


def _verified(pairs: DataFrame, points: DataFrame, cosine: float) -> DataFrame:
    """Of pairs (pid, to) those that link, as counts (a row for each end) and edges."""
    points = points.select("pid", "e", "n")
    p = hot_join(pairs.select("pid", "to"), points, "pid")
    p = hot_join(p, points.select(F.col("pid").alias("to"), F.col("e").alias("e2"), F.col("n").alias("n2")), "to")

    def check(frames):
        for pdf in frames:
            ok = np.zeros(len(pdf), bool)
            for _, at in pdf.groupby(pdf["e"].str.len()).indices.items():
                ok[at] = cosine_of(np.stack(pdf["e"].iloc[at]).astype(float), np.stack(pdf["e2"].iloc[at]).astype(float)) >= cosine
            x = pdf[ok]
            yield pd.DataFrame({"pid": x["pid"], "links": x["n2"], "to": x["to"]})
            yield pd.DataFrame({"pid": x["to"], "links": x["n"], "to": x["to"]})

    return p.mapInPandas(check, "pid long, links long, to long")


#: Rows and columns of codes that are multiplied at once.
ROWS, COLUMNS = 1024, 8192


class Forest:
    """A spanning forest of the links of a task."""

    def __init__(self, n: int) -> None:
        self.up, self.edges = np.arange(n), []

    def top(self, x: np.ndarray) -> np.ndarray:
        r = self.up[x]
        while (self.up[r] != r).any():
            r = self.up[r]
        return r

    def add(self, i: np.ndarray, j: np.ndarray) -> None:
        """Joins trees along the first pair of each tree at either end, until every pair is within a tree."""
        while len(i):
            p, q = self.top(i), self.top(j)
            apart = p != q
            i, j, p, q = i[apart], j[apart], p[apart], q[apart]
            first = np.unique(np.concatenate([np.unique(p, return_index=True)[1], np.unique(q, return_index=True)[1]]))
            keep = []
            for k in first.tolist():
                x, y = (int(self.top(v)[0]) for v in (p[k : k + 1], q[k : k + 1]))
                if x != y:
                    self.up[max(x, y)] = min(x, y)
                    keep.append(k)
            if keep:
                self.edges.append((i[keep], j[keep]))


def op9(vectors: DataFrame) -> DataFrame:
    """vec_id, n_links, component_id and kept of every row."""
    out = neighbours(vectors.select("vec_id", "embedding", "label"))
    return out.select("vec_id", "n_links", "component_id", F.col("vec_id").eqNullSafe(F.col("component_id")).alias("kept"))
