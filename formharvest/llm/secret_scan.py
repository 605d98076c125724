"""Secret scan in DataFrame functions only: fixed patterns, and a battery of randomness tests for unlabelled strings.

Candidates are runs of 16 or more key-like characters, with padding. For each the encoding is inferred (the narrowest
alphabet that holds it: digits, hex, letters or base 32 or base 36 of one case, letters of both, base 62, base 64) and
three tests look for departures from uniformly drawn characters: chi-squared over the alphabet,
Wald-Wolfowitz runs about the alphabet's middle, and lag-one serial correlation of alphabet positions. A string that any
test rejects (Bonferroni) isn't random. What passes must also be unlike ordinary long words: its chi-squared is compared
with that which the all-letter candidates of its length class, over the whole corpus, would have in its alphabet, and a
false-discovery rule per length class and encoding (Benjamini-Hochberg on a fixed grid of the statistic) sets the
cut-off, so that the share of ordinary words among what is reported stays bounded at every length. So short strings of
letters alone are reported only where few ordinary words are as long.

Null text counts as empty; ties can't occur between spans of one kind; repeated rows are scanned each; empty tables give
no rows; columns of any name pass through.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_of

# Patterns of the base kinds, in the order that breaks ties.
ASSIGN = r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{12,}"
HEX = r"[0-9a-f]{32,}"
KINDS = ("assign", "access", "hex", "random")

CANDIDATE = r"(?<![\p{L}\p{N}+/_-])[A-Za-z0-9+/_-]{16,}={0,2}(?![\p{L}\p{N}+/_-])"
LENGTHS = (16, 20, 24, 32, 48, 64)
# Alphabets, the narrowest first.
_UPPER, _LOWER, _DIGITS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz", "0123456789"
ALPHABETS = {
    "digits": (r"^[0-9]+$", _DIGITS),
    "hex": (r"^([0-9a-f]+|[0-9A-F]+)$", "0123456789abcdef"),
    "upper": (r"^[A-Z]+$", _UPPER),
    "lower": (r"^[a-z]+$", _LOWER),
    "base32": (r"^[A-Z2-7]+$", _UPPER + "234567"),
    "base32_lower": (r"^[a-z2-7]+$", _LOWER + "234567"),
    "base36": (r"^[A-Z0-9]+$", _UPPER + _DIGITS),
    "base36_lower": (r"^[a-z0-9]+$", _LOWER + _DIGITS),
    "letters": (r"^[A-Za-z]+$", _UPPER + _LOWER),
    "base62": (r"^[A-Za-z0-9]+$", _UPPER + _LOWER + _DIGITS),
    "base64": (r"^[A-Za-z0-9+/_-]+$", _UPPER + _LOWER + _DIGITS + "+/"),
}
ALPHA, FALSE_DISCOVERIES = 0.001, 0.01


def _spans(text: Column, pattern: str, kind: int, group: int | None = None) -> Column:
    """array<struct<start,kind,stop,word>> of the leftmost non-overlapping matches, places in code points.

    The pieces between matches give the places: both come from one regex, cut and extracted.
    """
    match = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    value = match if group is None else F.regexp_extract_all(text, F.lit(pattern), F.lit(group))
    gaps = F.split(text, pattern, -1)
    rows = F.transform(F.arrays_zip(gaps.alias("g"), match.alias("m"), value.alias("v")), lambda x: F.struct(F.length(x["g"]).alias("g"), F.length(x["m"]).alias("m"), x["v"].alias("v")))
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,kind:int,stop:int,word:string>>").alias("out"))

    def step(acc, x):
        lo = acc["at"] + x["g"]
        hi = lo + x["m"]
        span = F.struct(lo.alias("start"), F.lit(kind).alias("kind"), hi.alias("stop"), x["v"].alias("word"))
        return F.struct(hi.alias("at"), F.concat(acc["out"], F.array(span)).alias("out"))

    return F.aggregate(F.filter(rows, lambda x: x["m"].isNotNull()), start, step, lambda acc: acc["out"])


_NONE = "array<struct<start:int,kind:int,stop:int,word:string>>"


def _found(text: Column, pattern: str, kind: int, group: int | None = None) -> Column:
    """Spans where the pattern occurs; the costly part runs for those texts only."""
    return F.when(text.rlike(pattern), _spans(text, pattern, kind, group)).otherwise(F.array().cast(_NONE))


def base_spans(text: Column) -> Column:
    assign = F.filter(_found(text, ASSIGN, 0, 2), lambda s: F.length(s["word"]) >= 8)
    return F.concat(assign, _found(text, ACCESS, 1), _found(text, HEX, 2))


def candidates(text: Column) -> Column:
    return _found(text, CANDIDATE, 3)


# ---------------------------------------------------------------- battery


def normal_tail(z: Column) -> Column:
    """Upper tail of the normal distribution for z >= 0, by the rational form of Abramowitz and Stegun 26.2.17."""
    t = F.lit(1.0) / (1 + 0.2316419 * z)
    poly = t * (0.319381530 + t * (-0.356563782 + t * (1.781477937 + t * (-1.821255978 + t * 1.330274429))))
    return F.exp(-z * z / 2) / math.sqrt(2 * math.pi) * poly


def let(value: Column, f) -> Column:
    """f(value) with the value computed once: a lambda binds it, which keeps the plan small."""
    return F.transform(F.array(value), f)[0]


def chi_z(squares, n, m):
    """Standardised chi-squared of n characters with this sum of squared counts, drawn from m."""
    return (m / n * squares - n - (m - 1)) / F.sqrt(2 * (m - 1) * (n - 1) / n)


def battery(word: Column) -> Column:
    """struct(encoding, n, squares, z_chi, z_runs, z_serial) of a candidate: encoding is its number among ALPHABETS."""
    word = F.regexp_replace(word, "=+$", "")
    name = alphabet = shown = None
    for number, (key, (pattern, letters)) in reversed(list(enumerate(ALPHABETS.items()))):
        w = F.lower(word) if key == "hex" else F.translate(word, "-_", "+/") if key == "base64" else word
        fits = word.rlike(pattern)
        name = F.when(fits, F.lit(number)) if name is None else F.when(fits, F.lit(number)).otherwise(name)
        alphabet = F.when(fits, F.lit(letters)) if alphabet is None else F.when(fits, F.lit(letters)).otherwise(alphabet)
        shown = F.when(fits, w) if shown is None else F.when(fits, w).otherwise(shown)

    def places(s):
        at = F.transform(F.split(s["w"], ""), lambda c: F.instr(s["alphabet"], c) - 1)
        return F.struct(s["name"].alias("name"), F.length(s["alphabet"]).cast("double").alias("m"), at.alias("at"))

    def counted(s):
        at, half = s["at"], s["m"] / 2
        pairs = F.zip_with(F.slice(at, F.lit(1), F.size(at) - 1), F.slice(at, F.lit(2), F.size(at) - 1), lambda a, b: F.struct(a.alias("a"), b.alias("b")))
        squares = F.aggregate(F.sequence(F.lit(0), s["m"].cast("int") - 1), F.lit(0.0), lambda acc, k: acc + F.pow(F.size(F.filter(at, lambda v: v == k)).cast("double"), F.lit(2.0)))
        runs = 1 + F.size(F.filter(pairs, lambda p: (p["a"] >= half) != (p["b"] >= half)))
        serial = F.aggregate(pairs, F.lit(0.0), lambda acc, p: acc + (p["a"] - (s["m"] - 1) / 2) * (p["b"] - (s["m"] - 1) / 2))
        high = F.size(F.filter(at, lambda v: v >= half)).cast("double")
        return F.struct(s["name"].alias("name"), s["m"].alias("m"), F.size(at).cast("double").alias("n"), squares.alias("squares"), runs.cast("double").alias("runs"), serial.alias("serial"), high.alias("high"))

    def tested(s):
        m, n = s["m"], s["n"]
        chi = chi_z(s["squares"], n, m)
        mean = 1 + 2 * s["high"] * (n - s["high"]) / n
        var = (mean - 1) * (mean - 2) / (n - 1)
        z_runs = F.when(var > 0, (s["runs"] - mean) / F.sqrt(F.greatest(var, F.lit(1e-9)))).otherwise(F.lit(9.0))
        z_serial = s["serial"] / ((m * m - 1) / 12 * F.sqrt(n - 1))
        return F.struct(s["name"].alias("encoding"), n.alias("n"), s["squares"].alias("squares"), chi.alias("z_chi"), z_runs.alias("z_runs"), z_serial.alias("z_serial"))

    first = F.struct(name.alias("name"), alphabet.alias("alphabet"), shown.alias("w"))
    return let(let(let(first, places), counted), tested)


def uniform_p(b: Column) -> Column:
    """p of the hypothesis that the characters are drawn uniformly: the least of three tests, times three."""
    two = lambda z: 2 * normal_tail(F.abs(z))
    chi = F.when(b["z_chi"] > 0, normal_tail(F.abs(b["z_chi"]))).otherwise(F.lit(1.0))
    return F.least(F.lit(1.0), 3 * F.least(chi, two(b["z_runs"]), two(b["z_serial"])))


def length_class(n: Column) -> Column:
    out = F.lit(0)
    for k, least in enumerate(LENGTHS):
        out = F.when(n >= least, k).otherwise(out)
    return out


def _is_word(word: Column) -> Column:
    """The reference population: letters only, at most the first a capital, or capitals throughout."""
    return word.rlike("^([A-Z]?[a-z]+|[A-Z]+)$")


#: Chance that two letters of ordinary English text are equal: the reference of length classes with too few words.
COINCIDENCE, LEAST_WORDS = 0.066, 30


def thresholds(docs: DataFrame, text: str = "text") -> dict[tuple[int, int], float]:
    """The largest chi z to report by length class and encoding (as numbers); -inf where nothing can be told apart.

    One pass over all texts; what reaches the driver is bounded by length classes, encodings and grid steps.
    """
    t = text_of(f"`{text}`")
    words = docs.filter(t.rlike(CANDIDATE)).select(F.explode(candidates(t)).alias("s")).select(F.col("s.word").alias("word"))
    tested = words.select(_is_word(F.col("word")).alias("plain"), battery(F.col("word")).alias("b")).withColumn("k", length_class(F.col("b.n")))
    size = [len(letters) for _, letters in ALPHABETS.values()]
    # ordinary words in every alphabet, and the histogram of all candidates in steps of z, from the same pass
    step = F.greatest(F.lit(-100), F.least(F.lit(1000), F.floor(F.col("b.z_chi") * 10)))
    sums = [f(chi_z(F.col("b.squares"), F.col("b.n"), float(m))).alias(f"{c}{m}") for m in sorted(set(size)) for c, f in (("s", F.sum), ("q", lambda z: F.sum(z * z)))]
    rows = tested.groupBy("k", "plain", F.col("b.encoding").alias("e"), step.alias("z"), (uniform_p(F.col("b")) >= ALPHA).alias("random")).agg(F.count(F.lit(1)).alias("n"), *sums).collect()
    out = {}
    for k, least in enumerate(LENGTHS):
        plain = [r for r in rows if r["k"] == k and r["plain"]]
        n = sum(r["n"] for r in plain)
        for e, m in enumerate(size):
            cell = [r for r in rows if r["k"] == k and r["e"] == e]
            # words can't have fewer equal letters than the language: below that random letters are among the reference
            mean, spread = (least - 1) * (COINCIDENCE * m - 1) / math.sqrt(2 * (m - 1) * (least - 1) / least), 2.0
            if n >= LEAST_WORDS and (found := sum(r[f"s{m}"] for r in plain) / n) >= mean:
                mean, spread = found, max(1.0, math.sqrt(max(0.0, sum(r[f"q{m}"] for r in plain) / n - found * found)))
            total, seen, cut = sum(r["n"] for r in cell), 0, -math.inf
            for z in sorted({r["z"] for r in cell}):
                seen += sum(r["n"] for r in cell if r["z"] == z and r["random"])
                if 0.5 * math.erfc((mean - (z + 1) / 10) / spread / math.sqrt(2)) * total <= FALSE_DISCOVERIES * seen:
                    cut = (z + 1) / 10
            out[k, e] = cut
    return out


def random_spans(text: Column, limits: dict[tuple[int, int], float], base: Column) -> Column:
    """Candidates that the battery and the cut-offs report, without those that touch a base span."""

    cuts = F.array(*[F.lit(float(limits[k, e])) for k in range(len(LENGTHS)) for e in range(len(ALPHABETS))])
    fresh = F.filter(candidates(text), lambda s: ~F.exists(base, lambda o: (o["start"] < s["stop"]) & (s["start"] < o["stop"])))
    tested = F.transform(fresh, lambda s: F.struct(s.alias("s"), battery(s["word"]).alias("b")))
    good = F.filter(tested, lambda x: (x["b"]["z_chi"] < F.element_at(cuts, length_class(x["b"]["n"]) * len(ALPHABETS) + x["b"]["encoding"] + 1)) & (uniform_p(x["b"]) >= ALPHA))
    return F.transform(good, lambda x: x["s"])


def scan(docs: DataFrame, text: str = "text") -> DataFrame:
    """Columns `row` (the input row), `base` and `spans`: arrays of (start, kind, stop, word) in order."""
    limits = thresholds(docs, text)
    df = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), text_of(f"`{text}`").alias("t"))
    df = df.withColumn("base", F.sort_array(base_spans(F.col("t"))))
    return df.withColumn("spans", F.when(F.col("t").rlike(CANDIDATE), F.sort_array(F.concat("base", random_spans(F.col("t"), limits, F.col("base"))))).otherwise(F.col("base")))


def _listed(spans: Column) -> Column:
    kinds = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(kinds, s["kind"] + 1), s["start"], s["stop"])), ",")


def op2(docs: DataFrame) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256 and spans of every row."""
    df = scan(docs.select("doc_id", "text"))
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long")
    return df.select("row.doc_id", count(0).alias("n_assign"), count(1).alias("n_access"), count(2).alias("n_hex"), F.sha2(_listed(F.col("base")), 256).alias("base_sha256"), _listed(F.col("spans")).alias("spans"))


def stage(docs: DataFrame, text: str = "text", mark: str = "[SECRET]") -> DataFrame:
    """docs with every span replaced by a mark; all rows and columns stay (n_chars follows the text)."""
    df = scan(docs, text)
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(acc, s):
        fresh = s["start"] >= acc["at"]
        piece = F.concat(acc["out"], F.substring(F.col("t"), acc["at"] + 1, s["start"] - acc["at"]), F.lit(mark))
        return F.struct(F.greatest(acc["at"], s["stop"]).alias("at"), F.when(fresh, piece).otherwise(acc["out"]).alias("out"))

    clean = F.aggregate("spans", start, step, lambda acc: F.concat(acc["out"], F.substring(F.col("t"), acc["at"] + 1, F.length("t"))))
    hit = F.size("spans") > 0
    df = df.withColumn("clean", F.when(hit, clean).otherwise(F.col(f"row.`{text}`")))
    shown = {text: F.col("clean")} | ({"n_chars": F.when(hit, F.length("clean").cast("long")).otherwise(F.col("row.n_chars"))} if "n_chars" in docs.columns else {})
    return df.select(*[shown.get(c, F.col(f"row.`{c}`")).alias(c) for c in docs.columns])
