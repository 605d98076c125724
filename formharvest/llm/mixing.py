"""Mixing sources to target weights by a low-discrepancy schedule.

Every source's documents are laid end to end in shuffled order and cut into equal blocks of words; a source due for
several passes offers its blocks again from the first. Golden-ratio points, mapped through the cumulative shares of the
sources' slots, fall on sources; a source that the points serve too rarely gets its last slots evenly spread. All slots
in the order of their points are the schedule: the k-th slot of a source in that order takes its k-th block, and the mix
ends at the slot where it holds all the words it may. So the order decides which blocks the mix still takes, and where
in it each document first stands.

Block length follows from the words and weights alone, so that the blocks a source may miss or exceed its target by are
a small share of it, up to BLOCK words. Ranks and prefix sums are two-level (bucket or chunk, then totals), so a source
with a third of all rows spreads over many tasks, and slots come from ranges, never from one array.

Null text has size 0; a null source is a source of its own, the last; equal rows (same id, source and size) are laid as
one unit and share its words evenly; empty tables give empty results; other columns pass through the stage.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import SPACE, WORD, Scratch, text_of

#: Weights by rank of the source, repeating.
WEIGHTS = (5, 2, 1)
MOST_PASSES = 3
#: Longest block, and the fewest blocks that a weight of one stands for while blocks are shorter.
BLOCK, FINE = 4096, 4096
GOLDEN = 0.6180339887498949
BUCKET_ROWS = 8192
CHUNK = 65_536


def sizes(docs: DataFrame, text: str = "text") -> DataFrame:
    """doc_id, source and size (words) of every row."""
    return docs.select("doc_id", F.col("source").cast("string").alias("source"), F.regexp_count(text_of(f"`{text}`"), F.lit(WORD)).cast("long").alias("size"))


def targets(sized: DataFrame, weights=WEIGHTS, passes: int = MOST_PASSES) -> DataFrame:
    """One row a source: size, target, docs. The level at which shares meet the caps follows from the caps' order.

    Windows here run over one row a source.
    """
    per = sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n_docs"))
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    ring = F.array(*[F.lit(w) for w in weights])
    per = per.withColumn("place", F.row_number().over(by_name) - 1)
    per = per.withColumn("weight", F.element_at(ring, (F.col("place") % len(weights) + 1).cast("int")))
    per = per.withColumn("cap", F.lit(passes) * F.col("source_size"))
    before = Window.orderBy(F.col("cap") / F.col("weight"), "place").rowsBetween(Window.unboundedPreceding, -1)
    every = Window.partitionBy(F.lit(0)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    per = per.withColumns({"cap_before": F.coalesce(F.sum("cap").over(before), F.lit(0)), "weight_before": F.coalesce(F.sum("weight").over(before), F.lit(0))})
    per = per.withColumns({"total": F.sum("source_size").over(every), "weights": F.sum("weight").over(every)})
    level = (F.col("total") - F.col("cap_before")) / (F.col("weights") - F.col("weight_before"))
    per = per.withColumn("level", level).withColumn("full", F.col("weight") * F.col("level") >= F.col("cap"))
    lowest = F.min(F.when(~F.col("full"), F.struct((F.col("cap") / F.col("weight")).alias("r"), "place", "level"))).over(every)["level"]
    per = per.withColumn("target", F.when(F.col("full"), F.col("cap").cast("double")).otherwise(F.col("weight") * lowest))
    return per.select("source", "place", "weight", "source_size", "n_docs", "target")


def block_length(per: DataFrame) -> int:
    """Words of a block: so few that a weight of one stands for FINE blocks, at most BLOCK."""
    total, weights = per.agg(F.coalesce(F.sum("source_size"), F.lit(0)), F.coalesce(F.sum("weight"), F.lit(1))).first()
    return int(max(1, min(BLOCK, total // (FINE * weights))))


def _laid(sized: DataFrame, per: DataFrame, seed: int) -> DataFrame:
    """Units with their first word's place in their source's shuffled order."""
    unit = sized.groupBy("source", "doc_id", "size").agg(F.count(F.lit(1)).alias("copies"))
    few = F.broadcast(per) if per.count() <= 100_000 else per
    unit = unit.join(few, unit["source"].eqNullSafe(few["source"])).drop(few["source"])
    h = F.xxhash64("doc_id", "size", F.lit(seed))
    unit = unit.withColumns({"h": h, "words": F.col("size") * F.col("copies"), "bucket": F.pmod(h, F.ceil(F.col("n_docs") / BUCKET_ROWS))})
    inner = Window.partitionBy("place", "bucket").orderBy("h", "doc_id", "size")
    unit = unit.withColumn("before", F.sum("words").over(inner) - F.col("words"))
    sums = unit.groupBy("place", "bucket").agg(F.sum("words").alias("bucket_words"))
    sums = sums.withColumn("bucket_start", F.sum("bucket_words").over(Window.partitionBy("place").orderBy("bucket")) - F.col("bucket_words"))
    unit = unit.join(sums.select("place", "bucket", "bucket_start"), ["place", "bucket"])
    return unit.withColumn("start", F.col("bucket_start") + F.col("before")).drop("h", "bucket", "before", "bucket_start", "n_docs", "weight")


def _quota(per: DataFrame, block: int) -> DataFrame:
    """Slots of each source: whole passes over its blocks, then as many blocks as reach the target."""
    q = F.round("target").cast("long")
    per = per.filter("source_size > 0").withColumns({"quota": q, "blocks": F.ceil(F.col("source_size") / block)})
    whole = F.floor(F.col("quota") / F.col("source_size"))
    slots = whole * F.col("blocks") + F.ceil((F.col("quota") - whole * F.col("source_size")) / block)
    return per.withColumn("slots", slots).filter("slots > 0")


def point(i: Column, n: int) -> Column:
    """The i-th golden-ratio point, from two short products so that no digits are lost at large i."""
    high, low = F.floor(i / CHUNK), i % CHUNK
    step = (GOLDEN * CHUNK) % 1.0
    return F.pmod(F.pmod(high * F.lit(step), F.lit(1.0)) + low * F.lit(GOLDEN) + F.lit(0.5 / max(1, n)), F.lit(1.0))


def _running(df: DataFrame, keys: list[str], value: Column, name: str) -> DataFrame:
    """df with the sum of value over the rows before in the order of (i, late, place), by chunks of i."""
    df = df.withColumn("__chunk", F.floor(F.col("i") / CHUNK)).withColumn("__v", value)
    sums = df.groupBy(*keys, "__chunk").agg(F.sum("__v").alias("__s"))
    chunks = Window.partitionBy(*keys).orderBy("__chunk") if keys else Window.orderBy("__chunk")
    sums = sums.withColumn("__ahead", F.sum("__s").over(chunks) - F.col("__s")).drop("__s")
    inner = Window.partitionBy(*keys, "__chunk").orderBy("i", "late", "place")
    df = df.withColumn("__in", F.sum("__v").over(inner) - F.col("__v")).join(sums, [*keys, "__chunk"])
    return df.withColumn(name, F.col("__ahead") + F.col("__in")).drop("__chunk", "__v", "__in", "__ahead")


def schedule(per: DataFrame, block: int = BLOCK, scratch: Scratch | None = None) -> DataFrame:
    """The mix as slots: order (i, late), source's place, block, words taken of the block (from its start), first word's place.

    Golden-ratio points fall into cells; each source's interval of the cumulative shares covers a run of cells, so points
    meet sources in an equi-join. Points beyond a source's slots go; slots that the points leave over stand where an even
    spread puts them (late = 1). The mix ends with the words of all sources.
    """
    spark, store = per.sparkSession, (scratch or Scratch()).store
    q = _quota(per, block)
    total = F.sum("slots").over(Window.partitionBy(F.lit(0)))
    upto = F.sum("slots").over(Window.orderBy("place"))
    q = store(q.withColumns({"lo": (upto - F.col("slots")) / total, "hi": upto / total}), "quota")
    n, m = q.agg(F.coalesce(F.sum("slots"), F.lit(0)), F.count(F.lit(1))).first()
    full = per.agg(F.coalesce(F.round(F.sum("target")), F.lit(0)).cast("long")).first()[0]
    cells = max(1, 4 * m)
    points = spark.range(n).select(F.col("id").alias("i"), point(F.col("id"), n).alias("u")).withColumn("cell", F.floor(F.col("u") * cells).cast("long"))
    spans = q.withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") * cells), F.floor(F.col("hi") * cells)))).select("place", "lo", "hi", "cell", "slots")
    hit = points.join(F.broadcast(spans) if m <= 100_000 else spans, "cell").filter("u >= lo and u < hi").select("i", F.lit(0).alias("late"), "place", "slots")
    hit = _running(hit, ["place"], F.lit(1), "rank").filter("rank < slots").select("i", "late", "place")
    hit = store(hit, "points")
    met = hit.groupBy("place").agg(F.count(F.lit(1)).alias("met"))
    left = q.join(met, "place", "left").withColumn("met", F.coalesce("met", F.lit(0))).filter("met < slots")
    left = left.withColumn("k", F.explode(F.sequence(F.lit(0).cast("long"), F.col("slots") - F.col("met") - 1)))  # a discrepancy: few
    left = left.select(F.floor((F.col("k") + 0.5) / (F.col("slots") - F.col("met")) * n).alias("i"), F.lit(1).alias("late"), "place")
    slots = _running(hit.unionByName(left), ["place"], F.lit(1), "rank")
    few = q.select("place", "blocks", "source_size")
    slots = slots.join(F.broadcast(few) if m <= 100_000 else few, "place").withColumn("block", F.col("rank") % F.col("blocks"))
    slots = slots.withColumn("length", F.least(F.lit(block), F.col("source_size") - F.col("block") * block))
    slots = _running(slots.select("i", "late", "place", "block", "length"), [], F.col("length"), "at").filter(F.col("at") < full)
    words = F.least(F.col("length"), full - F.col("at"))
    return slots.select(F.col("i").alias("order"), "late", "place", "block", words.alias("words"), (words == F.col("length")).alias("whole"), "at")


def mix(sized: DataFrame, block: int | None = None, seed: int = 7) -> DataFrame:
    """Per row: doc_id, source, size, source_size, target, taken (words that the mix takes of it), first_at.

    first_at is the place in the mix, in words, of the first block that holds words of the document; null if none does.
    Places and words are sums over the schedule's slots, joined with the blocks that the documents lie in.
    """
    scratch = Scratch()
    sized = scratch.store(sized, "sizes")
    per = scratch.store(targets(sized), "targets")
    block = block or block_length(per)
    laid = scratch.store(_laid(sized, per, seed), "laid")
    slots = schedule(per, block, scratch)
    takes = slots.groupBy("place", "block").agg(
        F.count_if("whole").alias("times"), F.coalesce(F.max(F.when(~F.col("whole"), F.col("words"))), F.lit(0)).alias("part"),
        F.min(F.when(F.col("whole"), F.col("at"))).alias("whole_at"), F.min("at").alias("any_at"))
    seg = laid.filter("words > 0").withColumn("block", F.explode(F.sequence(F.floor(F.col("start") / block), F.floor((F.col("start") + F.col("words") - 1) / block))))
    lo = F.greatest(F.col("start"), F.col("block") * block) - F.col("block") * block
    hi = F.least(F.col("start") + F.col("words"), (F.col("block") + 1) * block) - F.col("block") * block
    seg = seg.withColumns({"lo": lo, "hi": hi}).join(takes, ["place", "block"])
    got = (F.col("hi") - F.col("lo")) * F.col("times") + F.greatest(F.lit(0), F.least(F.col("hi"), F.col("part")) - F.col("lo"))
    first = F.when(F.col("part") > F.col("lo"), F.col("any_at")).otherwise(F.col("whole_at"))
    unit = seg.groupBy("place", "doc_id", "size").agg(F.sum(got).alias("got"), F.min(first).alias("first_at"))
    unit = unit.select(F.col("place").alias("p"), F.col("doc_id").alias("d"), F.col("size").alias("z"), "got", "first_at")
    same = F.col("d").eqNullSafe(F.col("doc_id")) & (F.col("z") == F.col("size")) & (F.col("p") == F.col("place"))
    unit = laid.join(unit, same, "left").withColumn("got", F.coalesce("got", F.lit(0)))
    copy = unit.withColumn("k", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies"))))
    share = F.floor(F.col("got") / F.col("copies")) + F.when(F.col("k") <= F.col("got") % F.col("copies"), 1).otherwise(0)
    out = copy.select("doc_id", "source", "size", "source_size", F.col("target").cast("double").alias("target"), share.cast("long").alias("taken"), F.when(share > 0, F.col("first_at")).alias("first_at"))
    return scratch.result(out, "mix")


def op3(docs: DataFrame) -> DataFrame:
    """doc_id, size, source_size, target, taken and first_at of every row."""
    return mix(sizes(docs.select("doc_id", "source", "text"))).drop("source")


def stage(docs: DataFrame) -> DataFrame:
    """The mix as documents: each row whole as often as it is taken whole, then its first words for the rest.

    Rows that the mix doesn't reach go; `n_chars` of a cut row is that of its text. Rows alike in id, source and size get
    the same share each, rounded by the row's hash, so the rounding loses and adds words alike.
    """
    cols = docs.columns
    taken = mix(sizes(docs)).groupBy("doc_id", "source", "size").agg(F.sum("taken").alias("got"), F.count(F.lit(1)).alias("copies")).filter("got > 0")
    taken = taken.select(F.col("doc_id").alias("__d"), F.col("source").alias("__s"), F.col("size").alias("__z"), "got", "copies")
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in cols]).alias("row"), F.col("source").cast("string").alias("source"), F.regexp_count(text_of(), F.lit(WORD)).cast("long").alias("size"))
    rows = rows.join(taken, F.col("row.doc_id").eqNullSafe(F.col("__d")) & F.col("source").eqNullSafe(F.col("__s")) & (F.col("size") == F.col("__z")))
    up = F.pmod(F.xxhash64("row"), F.col("copies")) < F.col("got") % F.col("copies")
    rows = rows.withColumn("__taken", F.floor(F.col("got") / F.col("copies")) + up.cast("long")).filter(F.col("__taken") > 0)
    whole = F.floor(F.col("__taken") / F.col("size"))
    rest = (F.col("__taken") % F.col("size")).cast("int")
    body = F.regexp_replace(text_of("row.text"), f"^[{SPACE}]+", "")
    after = F.element_at(F.split(body, f"[{SPACE}]+", rest + 1), rest + 1)
    cut = F.rtrim(F.substring(body, F.lit(1), F.length(body) - F.length(after)))
    copies = F.concat(F.array_repeat(F.lit(0), whole.cast("int")), F.when(rest > 0, F.array(F.lit(1))).otherwise(F.array().cast("array<int>")))
    rows = rows.withColumn("cut", F.explode(copies)).withColumn("short", F.when(F.col("cut") == 1, cut))
    text = F.when(F.col("cut") == 1, F.col("short")).otherwise(F.col("row.text"))
    shown = {"text": text, "n_chars": F.when(F.col("cut") == 1, F.length("short").cast("long")).otherwise(F.col("row.n_chars"))} if "n_chars" in cols else {"text": text}
    return rows.select(*[shown.get(c, F.col(f"row.`{c}`")).alias(c) for c in cols])
