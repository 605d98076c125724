"""What several operators share: tables, shared storage, word hashes, connected components."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space that separates words, as regex class content (Java, RE2 and Python alike).
SPACE = r"\x20\x09-\x0D"
WORD = rf"[^{SPACE}]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_of(col: str = "text"):
    """The text, empty where it is null."""
    return F.coalesce(F.col(col).cast("string"), F.lit(""))


def work_dir(spark: SparkSession) -> str:
    """The shared folder that the cluster names in spark.checkpoint.dir; without one a job on a cluster stops here.

    Only a local master, whose driver and executors are one process, gets a folder of its own.
    """
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        found = tempfile.mkdtemp(prefix="formharvest-")
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


def materialise(df: DataFrame, *, tag: str = "t") -> DataFrame:
    """df written once to shared storage and read back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{work_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.stored_at = path
    return out


def discard(df: DataFrame) -> None:
    """Deletes what materialise() wrote, once no later plan reads it."""
    path = getattr(df, "stored_at", None)
    if path:
        spark = df.sparkSession
        p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


class Scratch:
    """The tables that one operator writes between its steps; all but its result go at its end."""

    def __init__(self) -> None:
        self.held: list[DataFrame] = []

    def keep(self, df: DataFrame) -> DataFrame:
        self.held.append(df)
        return df

    def store(self, df: DataFrame, tag: str = "t") -> DataFrame:
        return self.keep(materialise(df, tag=tag))

    def result(self, df: DataFrame, tag: str = "result") -> DataFrame:
        """df written; every table before it is deleted."""
        out = materialise(df, tag=tag)
        for x in self.held:
            discard(x)
        self.held = []
        return out


# ---------------------------------------------------------------- joins on keys that may be hot

#: A key is hot beyond this many rows, or beyond one row in this share of all; so there are at most HOT_SHARE hot keys.
HOT_ROWS, HOT_SHARE = 1000, 10_000


def hot_keys(df: DataFrame, key: str) -> DataFrame | None:
    """(key, parts) of the keys that hold too many rows for one task, at most HOT_SHARE of them; None if there is none."""
    limit = max(HOT_ROWS, df.count() // HOT_SHARE)
    many = df.filter(F.col(key).isNotNull()).groupBy(key).agg(F.count(F.lit(1)).alias("__m")).filter(F.col("__m") > limit)
    rows = many.select(key, F.ceil(F.col("__m") / limit).cast("int").alias("__parts")).collect()
    return df.sparkSession.createDataFrame(rows, f"{key} {dict(df.dtypes)[key]}, __parts int") if rows else None


def hot_join(big: DataFrame, small: DataFrame, key: str, how: str = "inner", hot: DataFrame | None = None, known: bool = False) -> DataFrame:
    """big joined with small, which has few rows a key: rows of a hot key of big are dealt over several tasks.

    hot: what hot_keys() found for a stored table with the same rows a key (known: it was asked for and may be None).
    """
    if not known:
        hot = hot_keys(big, key)
    if hot is None and how == "inner":
        return big.join(small, key)
    number = F.monotonically_increasing_id()
    lone = F.when(F.col(key).isNull(), F.pmod(number, F.lit(1024)))  # rows that can meet nothing go anywhere
    if hot is None:
        b, s = big.withColumn("__salt", F.coalesce(lone, F.lit(0)).cast("int")), small.withColumn("__salt", F.lit(0))
    else:
        hot = F.broadcast(hot)
        b = big.join(hot, key, "left").withColumn("__salt", F.coalesce(lone, F.pmod(number, F.col("__parts")), F.lit(0)).cast("int")).drop("__parts")
        s = small.join(hot, key, "left").withColumn("__salt", F.explode(F.sequence(F.lit(0), F.coalesce("__parts", F.lit(1)) - 1))).drop("__parts")
    return b.join(s, [key, "__salt"], how).drop("__salt")


# ---------------------------------------------------------------- hashing

_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[[0x20, 9, 10, 11, 12, 13]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (xor-shift and multiply)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_BYTE = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
_BASE = 0x9E3779B97F4A7C15 | 1
_POW = np.ones(64, np.uint64)
for _i in range(1, 64):
    _POW[_i] = np.uint64((int(_POW[_i - 1]) * _BASE) & (2**64 - 1))


def _powers(n: int) -> np.ndarray:
    global _POW
    while len(_POW) < n:
        _POW = np.concatenate([_POW, _POW * np.uint64(pow(_BASE, len(_POW), 2**64))])
    return _POW


#: Bytes hashed at once; the working arrays take some thirty times as much.
SEGMENT = 1_000_000


def hash_words(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words of the texts in order, and n+1 offsets of each text's words among them."""
    raw = [t.encode("utf-8", "surrogatepass") for t in texts]
    data = np.frombuffer(b" ".join(raw) + b" ", np.uint8)
    ends = np.cumsum(np.fromiter((len(r) + 1 for r in raw), np.int64, len(raw)))
    starts, hashes, lo = [], [], 0
    while lo < len(data):
        hi = min(lo + SEGMENT, len(data))
        while hi < len(data) and not _IS_SPACE[data[hi - 1]]:  # a segment ends with white space
            ahead = np.flatnonzero(_IS_SPACE[data[hi : hi + SEGMENT]])
            hi = hi + int(ahead[0]) + 1 if len(ahead) else min(hi + SEGMENT, len(data))
        at, h = _hash_segment(data[lo:hi])
        starts.append(at + lo)
        hashes.append(h)
        lo = hi
    offsets = np.concatenate([[0], np.searchsorted(np.concatenate(starts), ends)]) if starts else np.zeros(len(raw) + 1)
    return np.concatenate(hashes) if hashes else np.zeros(0, np.uint64), offsets.astype(np.int64)


def _hash_segment(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and hashes of the words of some bytes that end with white space."""
    inside = ~_IS_SPACE[data]
    before = np.concatenate([[False], inside[:-1]])
    starts, stops = np.flatnonzero(inside & ~before), np.flatnonzero(~inside & before)
    if not len(starts):
        return starts, np.zeros(0, np.uint64)
    lengths = stops - starts
    first = np.cumsum(lengths) - lengths
    at = np.flatnonzero(inside)
    parts = _BYTE[data[at]] * _powers(int(lengths.max()) + 1)[np.arange(len(at)) - np.repeat(first, lengths)]
    return starts, mix(np.add.reduceat(parts, first) ^ (lengths.astype(np.uint64) << np.uint64(56)))


_LANES = mix(np.arange(101, 101 + 64, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03)) | np.uint64(1)


def hash_windows(words: np.ndarray, k: int) -> np.ndarray:
    """Hash of each k consecutive words (k up to 64): len(words) - k + 1 values."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for j in range(k):
        out += words[j : j + n] * _LANES[j]
    return mix(out)


def batches(pdf, chars: int = 400_000, col: str = "text"):
    """Row ranges of an Arrow batch with a bounded number of characters each (one long text may exceed it)."""
    lengths = pdf[col].str.len().fillna(0).to_numpy(dtype=np.int64, na_value=0)
    lo, total = 0, 0
    for i, n in enumerate(lengths):
        if total + n > chars and i > lo:
            yield lo, i
            lo, total = i, 0
        total += n
    if lo < len(lengths):
        yield lo, len(lengths)


# ---------------------------------------------------------------- components


def components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """Connected components of an edge list as (v, root): root is the least v of the component.

    Alternates large-star and small-star steps, each two shuffles of the edge list, and stores every round in shared
    storage; nothing but the count of changed edges reaches the driver. Vertices without an edge don't appear.
    """
    e = edges.select(F.least(a, b).alias("u"), F.greatest(a, b).alias("v")).filter("u is not null and v is not null and u <> v").distinct()
    e = materialise(e, tag="cc")
    stats = lambda d: d.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    old = stats(e)
    for _ in range(max_rounds):
        if not old[0]:
            break
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(low, "u").filter("v > u").select(F.col("m").alias("u"), "v").filter("u <> v").distinct()
        down = large.select(F.col("v").alias("c"), F.col("u").alias("p"))
        least = down.groupBy("c").agg(F.min("p").alias("m"))
        small = (
            down.join(least, "c")
            .select(F.explode(F.array(F.struct(F.col("m").alias("u"), F.col("c").alias("v")), F.struct(F.col("m").alias("u"), F.col("p").alias("v")))).alias("x"))
            .select("x.*")
            .filter("u <> v")
            .distinct()
        )
        grown = materialise(small, tag="cc")
        new = stats(grown)
        discard(e)
        e, done, old = grown, new == old, new
        if done:
            break
    else:
        raise RuntimeError("components did not settle")
    roots = e.groupBy("v").agg(F.min("u").alias("root"))
    roots = materialise(roots.unionByName(e.select(F.col("u").alias("v"), F.col("u").alias("root")).distinct()), tag="roots")
    discard(e)
    return roots
