"""The operators against brute force on small tables, and on awkward rows."""

import collections
import hashlib
import itertools
import random
import re
import string
import zlib

import numpy as np
import pytest

from formharvest.llm import licences, mixing, near_duplicates, packing, quality_rules, repeats, secret_scan, tokens, toxicity, vectors
from formharvest.llm.common import components, hash_windows, hash_words

WORD = r"[^\x20\x09-\x0D]+"
DOC = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, repeated rows, ties, and columns whose names operators use inside."""
    long = " ".join(f"word{i % 977}" for i in range(30_000))
    rows = [(1, None, "en", None, None), (2, "", None, "s", 0), (None, "a b c", "en", "s", 5), (3, "same row " * 30, "en", "t", 270), (3, "same row " * 30, "en", "t", 270), (4, "same row " * 30, "de", None, 270), (5, long, "en", "s", len(long)), (6, " \n\t ", "en", "s", 4), (7, "é 漢字 👍 <|endoftext|> x", "en", "s", 20)]
    df = spark.createDataFrame(rows, DOC)
    for name in ("row", "t", "m", "size", "quality", "tid", "words"):
        df = df.withColumn(name, df["lang"])
    return df


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOC)


PLAIN = {"op2": secret_scan.op2, "op3": mixing.op3, "op4": quality_rules.op4, "op5": tokens.op5, "op6": near_duplicates.op6, "op7": licences.op7, "op8": repeats.op8, "op10": packing.op10}


@pytest.mark.parametrize("name", PLAIN)
def test_awkward_rows_and_empty_tables(odd, empty, name):
    n = PLAIN[name](odd).count()
    assert n == odd.count() or name in ("op8", "op10")
    assert PLAIN[name](empty).count() == 0


# ---------------------------------------------------------------- 4


def _measures(t):
    t = t or ""
    words = re.findall(WORD, t)
    seen = collections.Counter(tuple(words[i : i + 8]) for i in range(len(words) - 7))
    hit = set()
    for i in range(len(words) - 7):
        if seen[tuple(words[i : i + 8])] > 1:
            hit.update(range(i, i + 8))
    lines = [x for x in t.split("\n") if re.search(WORD, x)]
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(hit)


def test_quality_measures(docs, odd):
    for d in (docs, odd):
        texts = {(r.doc_id, r.text) for r in d.select("doc_id", "text").collect()}
        got = quality_rules.op4(d).collect()
        want = collections.Counter((k, *_measures(t)) for k, t in ((r.doc_id, r.text) for r in d.select("doc_id", "text").collect()))
        assert collections.Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in got) == want
        assert all(r.base_failed == (r.n_words < 20 or 100 * r.n_repeat_words > 30 * r.n_words) and not (r.base_failed and r.kept) for r in got)
        assert texts


# ---------------------------------------------------------------- 2


def _base(t):
    t, out = t or "", []
    for m in re.finditer(r"""(?:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", t, re.I | re.A):
        out += [(m.start(), 0, m.end())] if len(m[1]) >= 8 else []
    out += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", t) if len(m[0]) >= 16]
    out += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", t) if len(m[0]) >= 32]
    return ",".join(f"{('assign', 'access', 'hex')[k]}:{a}:{b}" for a, k, b in sorted(out))


def test_base_secrets(spark, docs):
    hard = ["token=secret=abcdefghij 👍 password: 'abcdefgh' AKIA" + "A" * 16, "éé token: secret: abcdefghijk " + "0a" * 20 + " x AKIA123", '👍api_key="ABC+/=-_.123" ' + "f" * 32 + "AKIA" + "B" * 12, "tokentoken==x PASSWD:abcdefgh"]
    d = docs.select("doc_id", "text").unionByName(spark.createDataFrame([(10**6 + i, t) for i, t in enumerate(hard)], "doc_id long, text string"))
    texts = {r.doc_id: r.text for r in d.collect()}
    for r in secret_scan.op2(d).collect():
        want = _base(texts[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(want.encode()).hexdigest()
        assert [s for s in r.spans.split(",") if s and not s.startswith("random")] == [s for s in want.split(",") if s]


def test_random_strings_are_found_and_words_are_not(spark):
    rng = random.Random(3)
    words = ["internationalisation", "counterrevolutionary", "the", "misunderstandings", "uncharacteristically"]
    rows = [(i, " ".join(rng.choice(words) for _ in range(60))) for i in range(300)]
    rows += [(1000 + i, "see " + "".join(rng.choice(string.ascii_letters + string.digits + "+/") for _ in range(40)) + " there") for i in range(30)]
    got = secret_scan.op2(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sum("random" in r.spans for r in got if r.doc_id >= 1000) >= 27
    assert not any("random" in r.spans for r in got if r.doc_id < 1000)


def test_random_strings_of_each_encoding(spark):
    """Every alphabet is inferred; lengths at which a random string differs from words of the language are found."""
    rng = random.Random(5)
    low, up, dig = string.ascii_lowercase, string.ascii_uppercase, string.digits
    kinds = {"base64": (low + up + dig + "+/", 32), "base62": (low + up + dig, 32), "base36_lower": (low + dig, 64), "base32_lower": (low + "234567", 64), "lower": (low, 64), "upper": (up, 64), "base36": (up + dig, 64)}
    rows, of = [], {}
    for name, (letters, least) in kinds.items():
        for n in (least, 96):
            for k in range(30):
                of[len(rows)] = (name, n)
                rows.append((len(rows), "see " + "".join(rng.choice(letters) for _ in range(n)) + ("==" if k % 2 else "") + " there"))
    words = ["internationalisation", "counterrevolutionary", "misunderstandings", "uncharacteristically"]
    rows += [(10**6 + i, " ".join(rng.choice(words) for _ in range(60))) for i in range(100)]
    got = secret_scan.op2(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    found = collections.Counter(of[r.doc_id] for r in got if r.doc_id < 10**6 and "random" in r.spans)
    assert all(found[name, n] >= 24 for name, (_, least) in kinds.items() for n in (least, 96))
    assert not any(r.spans for r in got if r.doc_id >= 10**6)


def test_randomness_battery_against_brute_force(spark):
    from pyspark.sql import functions as F

    rng = random.Random(6)
    words = ["".join(rng.choice(a) for _ in range(n)) for a in (string.digits, "0123456789abcdef", string.ascii_lowercase, string.ascii_letters + string.digits + "+/-_") for n in (16, 33, 70)]
    got = spark.createDataFrame([(w,) for w in words], "w string").select("w", secret_scan.battery(F.col("w")).alias("b")).collect()
    for r in got:
        letters = list(secret_scan.ALPHABETS.values())[r.b.encoding][1]
        at = [letters.index(c) for c in r.w.translate(str.maketrans("-_", "+/"))] if len(letters) == 64 else [letters.index(c) for c in r.w]
        n, m = len(at), len(letters)
        chi = sum(m / n * k * k for k in collections.Counter(at).values()) - n
        assert r.b.z_chi == pytest.approx((chi - (m - 1)) / (2 * (m - 1) * (n - 1) / n) ** 0.5)
        high = sum(v >= m / 2 for v in at)
        runs = 1 + sum((a >= m / 2) != (b >= m / 2) for a, b in zip(at, at[1:]))
        mean = 1 + 2 * high * (n - high) / n
        assert r.b.z_runs == pytest.approx((runs - mean) / ((mean - 1) * (mean - 2) / (n - 1)) ** 0.5)
        assert r.b.z_serial == pytest.approx(sum((a - (m - 1) / 2) * (b - (m - 1) / 2) for a, b in zip(at, at[1:])) / ((m * m - 1) / 12 * (n - 1) ** 0.5))


def test_redaction_keeps_rows(spark):
    d = spark.createDataFrame([(1, "x password=abcdefgh1 y", "en", "s", 22), (2, "clean text", "en", "s", 10), (3, None, None, None, None)], DOC)
    got = {r.doc_id: (r.text, r.n_chars) for r in secret_scan.stage(d).collect()}
    assert got == {1: ("x [SECRET] y", 12), 2: ("clean text", 10), 3: (None, None)}


# ---------------------------------------------------------------- 3


def _targets(sizes):
    names = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    w = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    left, rest, out = set(names), float(sum(sizes.values())), {}
    while left:
        level = rest / sum(w[s] for s in left)
        full = {s for s in left if w[s] * level >= 3 * sizes[s]}
        if not full:
            return out | {s: w[s] * level for s in left}
        for s in full:
            out[s] = 3.0 * sizes[s]
            rest -= out[s]
        left -= full
    return out


def test_mix(docs, odd):
    for d in (docs, odd):
        rows = d.select("doc_id", "source", "text").collect()
        size = collections.Counter()
        for r in rows:
            size[r.source] += len(re.findall(WORD, r.text or ""))
        want, got = _targets(dict(size)), mixing.mix(mixing.sizes(d)).collect()
        assert len(got) == len(rows)
        taken = collections.Counter()
        for r in got:
            taken[r.source] += r.taken
            assert 0 <= r.taken <= 3 * r.size and r.source_size == size[r.source] and abs(r.target - want[r.source]) < 1e-6
        assert all(abs(taken[s] - want[s]) <= 2 for s in size)
        again = mixing.mix(mixing.sizes(d.repartition(5))).collect()
        key = lambda rs: sorted(map(repr, rs))
        assert key(got) == key(again)


def test_schedule_is_even(docs):
    per = mixing.targets(mixing.sizes(docs))
    slots = mixing.schedule(per, 64).orderBy("order").collect()
    n, share = len(slots), collections.Counter(s.place for s in slots)
    seen = collections.Counter()
    for i, s in enumerate(slots, 1):
        seen[s.place] += 1
        assert abs(seen[s.place] - share[s.place] * i / n) < 8


def test_order_of_the_schedule_decides_the_mix(docs, monkeypatch):
    """Other points for the same slots change what is taken and where documents first stand, and nothing else is to."""
    from pyspark.sql import functions as F

    sized = mixing.sizes(docs)
    golden = {r.doc_id: r for r in mixing.mix(sized, 64).collect()}
    monkeypatch.setattr(mixing, "point", lambda i, n: F.pmod(i * F.lit(0.41421356237309515), F.lit(1.0)))
    other = {r.doc_id: r for r in mixing.mix(sized, 64).collect()}
    assert any(golden[k].first_at != other[k].first_at for k in golden) and any(golden[k].taken != other[k].taken for k in golden)
    assert sum(r.taken for r in golden.values()) == sum(r.taken for r in other.values())


def test_mix_against_slots_read_one_by_one(docs, odd):
    """Words and first places of every document, from the schedule's slots laid one after another."""
    for d in (docs, odd):
        sized = mixing.sizes(d)
        per = mixing.targets(sized)
        laid = mixing._laid(sized, per, 7).collect()
        slots = sorted(mixing.schedule(per, 64).collect(), key=lambda s: (s.order, s.late, s.place))
        taken, first, at, rank = collections.Counter(), {}, 0, collections.Counter()
        blocks = {r.place: -(-r.source_size // 64) for r in per.collect()}
        for s in slots:
            assert s.at == at and s.block == rank[s.place] % blocks[s.place]
            rank[s.place] += 1
            lo, hi = s.block * 64, s.block * 64 + s.words
            for u in laid:
                n = min(hi, u.start + u.words) - max(lo, u.start) if u.place == s.place else 0
                if n > 0:
                    key = (u.place, u.doc_id, u.size)
                    taken[key] += n
                    first.setdefault(key, at)
            at += s.words
        place = {r.source: r.place for r in per.collect()}
        got = collections.defaultdict(list)
        for r in mixing.mix(sized, 64).collect():
            got[place[r.source], r.doc_id, r.size].append(r)
        assert at == round(sum(r.target for r in per.collect()))
        for key, rs in got.items():
            assert sum(r.taken for r in rs) == taken[key] and max(r.taken for r in rs) - min(r.taken for r in rs) <= 1
            assert {r.first_at for r in rs if r.taken} <= {first.get(key)}


def test_mix_stage_on_awkward_rows(odd, empty):
    got = mixing.stage(odd).collect()
    assert mixing.stage(odd).columns == odd.columns and mixing.stage(empty).count() == 0
    words = sum(len(re.findall(WORD, r.text or "")) for r in odd.collect())
    assert abs(sum(len(re.findall(WORD, r.text or "")) for r in got) - words) <= 4


# ---------------------------------------------------------------- 5, 10


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokens.vocabulary("byte_bpe_50k.json"))


def test_token_counts(spark, docs, odd, library):
    rng = random.Random(1)
    alphabet = [*"abcdeT'srtvlmd  \n\t!.é1 9", "'re", "'ll", "'ve", " ' ", "　", "\u0085", "\x1c", "ñ", "漢", "٣", "½", "👍", "<|endoftext|>", "\r\n", "  \n "]
    fuzz = spark.createDataFrame([(i, "".join(rng.choice(alphabet) for _ in range(rng.randint(0, 60)))) for i in range(1500)], "doc_id long, text string")
    for d in (docs.select("doc_id", "text"), odd.select("doc_id", "text"), fuzz):
        texts = [(r.doc_id, r.text or "") for r in d.collect()]
        want = collections.Counter((k, len(t.encode()), len(e.ids)) for (k, t), e in zip(texts, library.encode_batch([t for _, t in texts], add_special_tokens=False)))
        assert collections.Counter((r.doc_id, r.n_bytes, r.n_tokens) for r in tokens.op5(d).collect()) == want


def test_chunked_scan_equals_one_state_at_a_time():
    rng = np.random.default_rng(2)
    classes = rng.integers(0, tokens.NEXT.shape[1], 5000).astype(np.uint8)
    state, want = 0, []
    for c in classes:
        want.append(tokens.EMIT[state, c])
        state = tokens.NEXT[state, c]
    for chunk in (7, 64, 1000):
        assert (tokens.scan(classes, chunk) == np.array(want)).all()


def test_packing(docs, odd, library):
    for d in (docs, odd):
        texts = collections.defaultdict(list)
        for r in d.select("doc_id", "text").collect():
            ids = np.array(library.encode(r.text or "", add_special_tokens=False).ids + [0], "<u4")
            first = len(ids) % 2048 if len(ids) > 2048 and len(ids) % 2048 else min(2048, len(ids))
            cuts = [0, *range(first, len(ids), 2048), len(ids)]
            texts[r.doc_id] += [(k, a, b - a, zlib.crc32(ids[a:b].tobytes())) for k, (a, b) in enumerate(zip(cuts, cuts[1:]))]
        got, bins = collections.defaultdict(list), collections.defaultdict(list)
        for r in packing.op10(d).collect():
            got[r.doc_id].append((r.piece, r.start, r.length, r.ids_crc32))
            bins[r.sequence_id].append((r.offset, r.length))
        assert {k: sorted(v) for k, v in got.items()} == {k: sorted(v) for k, v in texts.items()}
        for b in bins.values():
            at = 0
            for off, n in sorted(b):
                assert off == at
                at += n
            assert at <= 2048
        assert len(bins) <= -(-sum(n for b in bins.values() for _, n in b) // 2048) + 2


def test_local_search_raises_squares_and_empties_bins():
    sizes = [6, 6, 5, 5, 4, 3, 1]
    start = [[0], [1], [2], [3], [4, 5], [6]]
    out = packing.local_search([list(b) for b in start], sizes, 10)
    assert sorted(i for b in out for i in b) == list(range(7)) and len(out) < len(start) and max(sum(sizes[i] for i in b) for b in out) <= 10
    rng = random.Random(4)
    for _ in range(30):
        sizes = [rng.randint(1, 60) for _ in range(80)]
        bad = [[i] for i in range(80)]
        after = packing.local_search([list(b) for b in bad], sizes, 100)
        assert sorted(i for b in after for i in b) == list(range(80)) and sum(sum(sizes[i] for i in b) ** 2 for b in after) >= sum(s * s for s in sizes)
        best = packing.pack_shard(sizes, 100)
        assert len(best) <= -(-sum(sizes) // 100) + 2


# ---------------------------------------------------------------- 6


def test_dart_signatures_estimate_similarity():
    rng = np.random.default_rng(1)
    a = rng.integers(1, 2**63, 400).astype(np.uint64)
    for k in (20, 60, 200):
        b = a.copy()
        b[:k] = rng.integers(1, 2**63, k)
        got = np.mean([(near_duplicates.dart_minhash(a, seed=s) == near_duplicates.dart_minhash(b, seed=s)).mean() for s in range(20)])
        assert abs(got - (400 - k) / (400 + k)) < 0.04
    w = rng.uniform(0.2, 4, 400)
    v = w.copy()
    v[:150] *= 0.5
    got = np.mean([(near_duplicates.dart_minhash(a, w, seed=s) == near_duplicates.dart_minhash(a, v, seed=s)).mean() for s in range(40)])
    assert abs(got - np.minimum(w, v).sum() / np.maximum(w, v).sum()) < 0.04
    assert (near_duplicates.dart_minhash(a, np.ones(400)) == near_duplicates.dart_minhash(a)).all()


def _classes(rows):
    sets = []
    for _, t in rows:
        w = (t or "").split()
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    up = list(range(len(rows)))

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    for i, j in itertools.combinations(range(len(rows)), 2):
        a, b = sets[i], sets[j]
        if a and b and len(a & b) >= 0.8 * len(a | b):
            up[top(j)] = top(i)
    groups = collections.defaultdict(list)
    for i in range(len(rows)):
        groups[top(i)].append(rows[i][0])
    return {k: min(g) for g in groups.values() for k in g}


def test_near_duplicates(spark, docs):
    rng = random.Random(8)
    base = [f"w{rng.randint(0, 400)}" for _ in range(120)]
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    for i in range(60):  # a group whose members are near, but not always within the threshold of each other
        w = list(base)
        for _ in range(rng.randint(1, 4)):
            w[rng.randrange(len(w))] = f"x{rng.randint(0, 9999)}"
        rows.append((10**6 + i, " ".join(w)))
    rows += [(2 * 10**6 + i, " ".join(base)) for i in range(20)]
    got = near_duplicates.op6(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r.doc_id: r.class_id for r in got} == _classes(rows)
    assert all(r.kept == (r.doc_id == r.class_id) for r in got)


def test_near_duplicates_among_many_that_share_a_passage(spark):
    rng = random.Random(3)
    own = lambda n: [f"w{rng.randint(0, 10**9)}" for _ in range(n)]
    rows, pairs = [], []
    for g in range(3):  # similarity 100 / 122 of the two, 100 / 231 of either and another
        passage = own(104)
        rows += [(10**4 * g + i, " ".join(passage + own(120))) for i in range(1000)]
        pairs.append((10**4 * g + 5000, 10**4 * g + 5001))
        rows += [(k, " ".join(passage + own(11))) for k in pairs[-1]]
    got = {r.doc_id: r.class_id for r in near_duplicates.op6(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {k: k for k, _ in rows} | {b: a for a, b in pairs}


def test_rows_of_one_id_with_unlike_texts_stay(spark, odd, empty):
    texts = ["a b c d e f g", "q w e r t y u i o p", "z x c v b n m a s d", "z x c v b n m a s d", "z x c v b n m a s d"]
    rows = [(3, t) for t in texts] + [(None, "only here a null id"), (None, "another text with a null id"), (4, ""), (4, " "), (5, None), (6, "q w e r t y u i o p")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = near_duplicates.op6(df).collect()
    assert len(got) == len(rows) and sum(r.kept for r in got) == len({r.class_id for r in got}) == 7
    assert sorted(r.class_size for r in got) == [1, 1, 1, 1, 2, 2, 2, 2, 3, 3, 3]
    kept = near_duplicates.stage(df).collect()
    assert sorted((r.doc_id or 0, r.text or "") for r in kept if (r.text or "").strip()) == sorted([(3, texts[0]), (3, texts[1]), (3, texts[2]), (0, "only here a null id"), (0, "another text with a null id")])
    strange = odd.withColumn("a.b", odd["lang"])
    out = near_duplicates.stage(strange)
    assert out.columns == strange.columns and near_duplicates.stage(empty).count() == 0
    assert out.filter("text like 'same row%'").count() == 1 and out.count() == odd.select("doc_id", "text").distinct().count() - 1


def test_hot_keys_are_dealt_over_tasks(spark, monkeypatch):
    from formharvest.llm import common

    monkeypatch.setattr(common, "HOT_ROWS", 10)
    big = spark.createDataFrame([(i % 7 if i % 3 else 1, i) for i in range(500)] + [(None, -1), (99, -2)], "k long, v long")
    small = spark.createDataFrame([(k, f"s{k}") for k in range(7)], "k long, s string")
    hot = {r.k: r["__parts"] for r in common.hot_keys(big, "k").collect()}
    assert hot[1] >= 10
    for how in ("inner", "left"):
        want = sorted(map(repr, big.join(small, "k", how).collect()))
        assert sorted(map(repr, common.hot_join(big, small, "k", how).collect())) == want


def test_members_of_a_bucket_meet_in_tiles(spark, monkeypatch):
    monkeypatch.setattr(near_duplicates, "SIG_TILE", 4)
    rng = np.random.default_rng(1)
    fresh = lambda: rng.integers(-(2**31), 2**31, near_duplicates.COORDINATES).astype(np.int32)
    sigs, root = [], {}
    for size in (11, 1, 1, 1, 3, 2, 1, 1, 1, 1, 1):  # groups of equal signatures, one of them the bucket's commonest
        s = fresh()
        sigs += [s.copy() for _ in range(size)]
    for a, b in ((0, 12), (11, 13), (14, 18)):  # groups that should be connected
        sigs[b] = np.where(np.arange(near_duplicates.COORDINATES) < 60, sigs[a], fresh()).astype(np.int32)
    tid = [i + 1 for i in range(len(sigs))]
    for lo, hi in ((0, 11), (14, 17), (17, 19)):
        root |= {tid[i]: tid[lo] for i in range(lo, hi)}
    keys = spark.createDataFrame([(k, t, len(tid)) for k in (7, 1 << 50) for t in tid], "key long, vid long, m long")
    sig = spark.createDataFrame([(t, s.tolist()) for t, s in zip(tid, sigs)], "vid long, sig array<int>")
    supers = spark.createDataFrame(list(root.items()), "v long, root long")
    got = {frozenset((r.a, r.b)) for r in near_duplicates._meetings(keys, sig, supers).collect()}
    top = [root.get(t, t) for t in tid]
    want = {frozenset((top[i], top[j])) for i in range(len(tid)) for j in range(i) if top[i] != top[j] and (sigs[i] == sigs[j]).sum() >= 53}
    assert got == want and len(want) == 3


def test_all_similarities_agree_with_pairs():
    texts = ["a b c d e f g h", "a b c d e f g x", "a b", "", "q r s t u v q r s t u v", "a b c d e f g h"]
    for weighted in (False, True):
        m = near_duplicates.similarities(texts, weighted)
        h, at = hash_words(texts)
        s = [near_duplicates.shingles(h[a:b]) for a, b in zip(at[:-1], at[1:])]
        for i, j in itertools.product(range(6), repeat=2):
            if i != j:
                assert m[i, j] == pytest.approx(near_duplicates.similarity(s[i], s[j], weighted))


# ---------------------------------------------------------------- 8


def test_repeats(docs, odd, spark):
    for d in (docs.select("doc_id", "text"), odd.filter("doc_id is not null").select("doc_id", "text")):
        words = collections.defaultdict(set)
        count = collections.Counter()
        for r in d.collect():
            w = tuple(re.findall(WORD, r.text or ""))
            words[r.doc_id].add(w)
            for i in range(len(w) - 49):
                count[w[i : i + 50]] += 1
        want = set()
        for k, ws in words.items():
            for w in ws:
                span = None
                for i in range(len(w) - 49):
                    if count[w[i : i + 50]] > 1:
                        if span and i <= span[1]:
                            span[1] = i + 50
                        else:
                            want |= {(k, span[0], span[1] - span[0])} if span else set()
                            span = [i, i + 50]
                want |= {(k, span[0], span[1] - span[0])} if span else set()
        assert {tuple(r) for r in repeats.op8(d).collect()} == want


def test_repeats_across_ranges_of_the_sort(spark):
    """Neighbours on both sides of the borders of the sort's ranges, groups of copies over several of them, odd overlaps."""
    rng = random.Random(9)
    own = lambda n: [f"w{rng.randint(0, 10**9)}" for _ in range(n)]
    p, q = own(80), own(60)
    rows = [p[20:50] + own(30) for _ in range(40)] + [own(rng.randint(0, 30)) + p + own(rng.randint(0, 30)) for _ in range(40)] + [own(20) + p[:55] + q[5:] for _ in range(5)] + [q + own(9), p + p, q[:49] + own(40), own(200), own(49), q, q, ["x"] * 120]
    d = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(rows)], "doc_id long, text string")
    before = spark.conf.get("spark.sql.shuffle.partitions")
    empty_docs = spark.createDataFrame([], DOC)
    for n in ("1", "37"):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        try:
            test_repeats(d, empty_docs, spark)
        finally:
            spark.conf.set("spark.sql.shuffle.partitions", before)


def test_minimisers_cover_every_window():
    rng = np.random.default_rng(5)
    heads = rng.integers(0, 50, 500).astype(np.uint64)
    want = set()
    for i in range(500 - repeats.SPAN + 1):
        w = heads[i : i + repeats.SPAN]
        want |= {i + int(j) for j in np.flatnonzero(w == w.min())}
    assert set(repeats.minimisers(heads).tolist()) == want


def test_word_hashes_do_not_depend_on_segments(monkeypatch):
    from formharvest.llm import common

    texts = ["one two  three", "", "x" * 300, " é 漢字 ", "a\nb\tc"]
    h, at = hash_words(texts)
    monkeypatch.setattr(common, "SEGMENT", 7)
    g, bt = hash_words(texts)
    assert (h == g).all() and (at == bt).all() and list(np.diff(at)) == [3, 0, 1, 2, 3]
    assert len(hash_windows(h, 5)) == len(h) - 4


# ---------------------------------------------------------------- 7


def test_licence_places(docs, odd, spark):
    more = spark.createDataFrame([(10**6, "ALL rights, reserved. CC-BY 4.0 Licensed under CC BY-NC 4.0; GNU General   Public\nLicense"), (10**6 + 1, "Released under the MIT License."), (10**6 + 2, "allrights reserved general public licenses")], "doc_id long, text string")
    d = docs.select("doc_id", "text").unionByName(odd.select("doc_id", "text")).unionByName(more)
    want = collections.Counter()
    for r in d.collect():
        t = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in r.text or "")
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", t)
        at = [(i, l) for p, l in licences.BASE for i in range(len(w)) if w[i : i + len(p.split())] == p.split()]
        want[(r.doc_id, len(w), len(at), min((i for i, _ in at), default=None), max((i for i, _ in at), default=None), ",".join(sorted({l for _, l in at})))] += 1
    got = licences.op7(d).collect()
    assert collections.Counter((r.doc_id, r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) for r in got) == want
    labels = {r.doc_id: r.labels for r in got}
    assert labels[10**6 + 1] == "mit" and "cc-by-nc" in labels[10**6].split(",") and labels[10**6 + 2] == ""
    assert all(0 <= r.score <= 1 and set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(",")) for r in got)


# ---------------------------------------------------------------- 1


def test_licences_of_a_file_with_all_notices(spark):
    bodies = [body for _, body, _ in licences.TEMPLATES]
    every = {label for label, _, _ in licences.TEMPLATES}
    filler = " ".join(["the software is under version 2 of the and to any"] * 50)
    rows = [(1, ". ".join(bodies)), (2, f" {filler}\n".join(reversed(bodies)))]
    rows += [(10 + k, f"{licences.TEMPLATES[3][1]}; {b}") for k, b in enumerate(bodies)]
    rows += [(100 + k, "licensed under the apache license, the mit license, cc by nc 4.0") for k in range(60)]  # these words are not the rarest
    got = {r.doc_id: set(r.labels.split(",")) for r in licences.op7(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[1] >= every and got[2] >= every
    for k, (label, _, _) in enumerate(licences.TEMPLATES):
        assert {"bsd", label} <= got[10 + k]


def test_segments_against_brute_force():
    """Each maximal segment can't be made better by growing or shrinking, and the best one is the best of all."""
    rng = np.random.default_rng(6)
    for _ in range(200):
        s = rng.choice([-2.0, -1.0, -0.5, 1.0, 2.0, 0.7], rng.integers(1, 30))
        got = toxicity.maximal_segments(s)
        total = np.concatenate([[0], np.cumsum(s)])
        best = max(total[j] - total[i] for i in range(len(s)) for j in range(i + 1, len(s) + 1))
        assert (max(x for _, _, x in got) == pytest.approx(best)) if best > 0 else not got
        assert all(b1 <= a2 for (_, b1, _), (a2, _, _) in zip(got, got[1:]))
        for a, b, x in got:
            assert x == pytest.approx(total[b] - total[a]) and x > 0
            assert all(total[i] - total[a] > -1e-12 for i in range(a, b)) and all(total[b] - total[i] > 0 for i in range(a, b))


def test_toxicity_on_planted_words(spark):
    rng = random.Random(2)
    clean = [f"plain{i}" for i in range(300)]
    rows, labels = [], []
    for i in range(1500):
        bad = i % 6 == 0
        w = rng.choices(clean, k=120)
        if bad:
            for _ in range(4):
                w.insert(rng.randrange(len(w)), rng.choice(["awful", "nasty", "rotten"]))
        rows.append((i, " ".join(w)))
        labels.append((i, 1, int(bad)))
    rows += [(5000, None), (5001, "")]
    out = toxicity.op1(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")).collect()
    truth = {i: y for i, _, y in labels}
    held = [r for r in out if r.held_out and r.doc_id in truth]
    assert len(out) == len(rows) and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in out)
    assert np.mean([r.predicted == truth[r.doc_id] for r in held]) > 0.97
    assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in out)


def test_toxicity_in_languages_with_few_toxic_texts(spark):
    rng = random.Random(4)
    rows, labels = [], []
    for i in range(700):
        lang = "abc"[i % 3]
        toxic = i % 21 < 3  # a hundred texts in three languages of different words
        words = [f"{lang}{rng.choice(string.ascii_lowercase)}{rng.choice(string.ascii_lowercase)}" for _ in range(60)]
        if toxic:
            words[20:26] = rng.sample([f"{lang}{x}" for x in ("qworu", "xilmep", "zoctan", "vubrid", "jenfos", "kypgar", "hadlus", "womtik")], 6)
        rows.append((i, " ".join(words), lang))
        labels.append((i, int(toxic)))
    d = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    got = {r.doc_id: r for r in toxicity.op1(d, spark.createDataFrame(labels, "doc_id long, toxic int")).collect()}
    for lang in "abc":
        found = [got[i].predicted for (i, y), r in zip(labels, rows) if r[2] == lang and y and got[i].held_out]
        assert found and np.mean(found) >= 0.8
    assert np.mean([got[i].predicted for i, y in labels if not y and got[i].held_out]) <= 0.05


def test_toxicity_without_labels(spark, odd):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert {r.predicted for r in toxicity.op1(odd, none).collect()} == {0}


# ---------------------------------------------------------------- 9


def test_vectors(spark):
    rng = np.random.default_rng(3)
    rows = []
    for k in range(40):
        c = rng.normal(size=16)
        for _ in range(rng.integers(1, 8)):
            rows.append((len(rows), (c + rng.normal(size=16) * 0.12).astype("f4").tolist(), int(k % 3)))
    rows += [(1000, rows[0][1], rows[0][2]), (1001, rows[0][1], 9), (1002, None, 1), (1003, [0.0] * 16, 1), (1004, [float("nan")] * 16, 1), (1005, rows[0][1], None), (1006, [1.0, 0.0], 1), (1007, [2.0, 0.0], 1), (1008, [None] + [1.0] * 15, 1)]
    schema = "vec_id long, embedding array<float>, label int"
    out = vectors.op9(spark.createDataFrame([*rows, (None, [9.0, 1.0], 2), (None, [9.0, 1.1], 2), (None, None, 2)], schema)).collect()
    assert sorted(r.n_links for r in out if r.vec_id is None) == [0, 1, 1] and all(r.component_id is None for r in out if r.vec_id is None)
    assert vectors.op9(spark.createDataFrame([], schema)).count() == 0
    got = {r.vec_id: r for r in out if r.vec_id is not None}
    ok = {i: np.array(e, float) for i, e, l in rows if e and l is not None and None not in e and np.isfinite(e).all() and any(e)}
    lab = {i: l for i, _, l in rows}
    link = {i: set() for i, _, _ in rows}
    for i, j in itertools.combinations(ok, 2):
        if lab[i] == lab[j] and len(ok[i]) == len(ok[j]) and ok[i] @ ok[j] / np.linalg.norm(ok[i]) / np.linalg.norm(ok[j]) >= 0.93:
            link[i].add(j)
            link[j].add(i)
    assert len(got) == len(rows)
    for i in link:
        seen, todo = {i}, [i]
        while todo:
            for j in link[todo.pop()] - seen:
                seen.add(j)
                todo.append(j)
        assert (got[i].n_links, got[i].component_id, got[i].kept) == (len(link[i]), min(seen), i == min(seen))


@pytest.mark.parametrize("axes", [1, 2, 4])
def test_vectors_with_each_number_of_axes(spark, monkeypatch, axes):
    monkeypatch.setattr(vectors, "_axes_needed", lambda *a: axes)
    monkeypatch.setattr(vectors, "TILE", 16)
    test_vectors(spark)


def test_vectors_spread_evenly_are_not_copied_to_cells(spark, monkeypatch):
    rng = np.random.default_rng(5)
    x = rng.normal(size=(900, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    deal = [np.arange(k, 64, 4) for k in range(4)]
    assert vectors._axes_needed(x, deal, np.full(4, (0.14 / 4) ** 0.5), 1_000_000) == 0
    # one cell in tiles, by byte codes; cosines close to the least are left to the original components
    monkeypatch.setattr(vectors, "TILE", 16)
    monkeypatch.setattr(vectors, "FULL_COPIES", 0)
    monkeypatch.setattr(vectors, "_axes_needed", lambda *a: 0)
    y = np.concatenate([x[:60], *[x[:60] + rng.normal(size=(60, 64)) * s for s in (0.02, 0.049, 0.051)]]).astype("f4")
    got = {r.vec_id: r.n_links for r in vectors.op9(spark.createDataFrame([(i, v.tolist(), 1) for i, v in enumerate(y)], "vec_id long, embedding array<float>, label int")).collect()}
    u = y.astype(float) / np.linalg.norm(y.astype(float), axis=1, keepdims=True)
    want = (u @ u.T >= 0.93).sum(1) - 1
    assert 0 < np.count_nonzero(want) < len(want) and [got[i] for i in range(len(y))] == want.tolist()


def test_components(spark):
    edges = [(1, 2), (2, 3), (3, 4), (10, 11), (7, 7), (12, 11), *[(100 + i, 101 + i) for i in range(12)]]
    got = {r.v: r.root for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert {got[i] for i in (1, 2, 3, 4)} == {1} and {got[i] for i in (10, 11, 12)} == {10} and {got[100 + i] for i in range(13)} == {100} and 7 not in got
