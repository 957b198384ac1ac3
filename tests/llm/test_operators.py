"""The operators against brute force on a small corpus with nulls, empty and long texts, ties, repeated
rows, equal ids and clashing columns, and on an empty table."""

import hashlib
import random
import re
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from flatspark.llm import decontaminate, language_model, mixing, privacy, quality, secrets, sentences, simhash, substring, tokens
from flatspark.llm.components import components

WORD = re.compile(r"[^\x20\x09-\x0D]+")
BIG = 1 << 63


def by_key(df, cols):
    return Counter(tuple(r[c] for c in cols) for r in df.collect())


def key(d):
    return BIG if d is None else d


# ---- 1: suffix sort ----


def brute_cut(rows, n=50):
    first = {}
    for d, t, *_ in sorted(rows, key=lambda r: key(r[0])):
        b = (t or "").encode()
        for i in range(len(b) - n + 1):
            first.setdefault(b[i : i + n], key(d))
    out = []
    for d, t, *_ in rows:
        b = (t or "").encode()
        gone = bytearray(len(b))
        for i in range(len(b) - n + 1):
            if first[b[i : i + n]] < key(d):
                gone[i : i + n] = b"\1" * n
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        out.append((d, len(b), sum(gone), len(re.findall(b"\1+", bytes(gone))), hashlib.sha256(kept).hexdigest()))
    return Counter(out)


def test_substrings(docs, rows, empty):
    cols = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
    assert by_key(substring.remove_substrings(docs), cols) == brute_cut(rows)
    assert by_key(substring.remove_substrings(docs, length=20, k=10), cols) == brute_cut(rows, 20)
    assert substring.remove_substrings(empty).count() == 0


def test_substrings_of_repetitive_texts(spark):
    r = random.Random(3)
    rows = [(i, "".join(r.choice("ab") * r.randint(1, 30) for _ in range(20))) for i in range(40)] + [(90 + i, "z" * (40 + 7 * i)) for i in range(6)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    cols = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
    assert by_key(substring.remove_substrings(df), cols) == brute_cut(rows)


@pytest.mark.parametrize("base", [0x9E3779B97F4A7C15, 1, 3])
def test_false_hashes_remove_nothing(spark, base):
    """Different texts that have one hash under a base (1: any two with the same letters) stay whole."""
    a = "niipwjipgpltphkftyfxnmnmmlnnmmnmmnnnnmnnmmmnmnmmml"
    r = random.Random(21)
    w = "".join(r.choice("abcdefgh") for _ in range(40))
    rows = [(1, a), (2, "niipwjipgpltphkftyfxmnlnnnlmnnmnmmmmmmmlmmnnmmmmnn"), (3, "".join(sorted(a))), (4, "".join(sorted(a, reverse=True)))]
    rows += [(5, "y" * 60 + w + "cd" + w), (6, w + "dc" + w), (7, "x" * 70 + w + "cd" + w), (8, w + "cd" + w[::-1])]
    cols = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert by_key(substring.remove_substrings(df, base=base), cols) == brute_cut(rows)


def test_a_false_claim_is_noticed(docs):
    """Under base 1 a hash is the sum of the bytes, so that claims are false; another base is drawn."""
    out = substring._removed(docs, 50, 20, "text", "doc_id", False, 1)
    assert out.where("misled").count() > 0
    assert substring._removed(docs, 50, 20, "text", "doc_id", False, 0x9E3779B97F4A7C15).where("misled").count() == 0


def test_suffix_sort_orders_and_compares():
    r = np.random.default_rng(1)
    data = r.integers(0, 2, 3000).astype(np.uint8)
    data = np.concatenate([data, data[500:900], data[100:1000]])
    s = substring.SuffixSort(data, 50)
    at = r.permutation(len(data) - 50)
    order, b = at[s.argsort(at)], data.tobytes()
    assert sorted(order) == sorted(at)
    assert all(b[x : x + 50] <= b[y : y + 50] for x, y in zip(order, order[1:], strict=False))
    x, y = r.integers(0, len(data) - 50, (2, 200))
    same = [next((k for k in range(50) if b[i + k] != b[j + k]), 50) for i, j in zip(x, y, strict=True)]
    assert (s.extension(x, y) == same).all()


def test_long_texts_are_cut_into_overlapping_pieces(spark, monkeypatch):
    monkeypatch.setattr(substring, "BLOCK", 300)
    r = random.Random(5)
    text = "".join(r.choice("abcdefgh") for _ in range(2000))
    pieces = [(o, p) for owners, parts in substring._blocks(iter([_batch([(1, 0, text)])]), 50) for o, p in zip(owners, parts, strict=True)]
    assert {text.encode()[o[2] + i : o[2] + i + 50] for o, p in pieces for i in range(len(p) - 49)} == {text.encode()[i : i + 50] for i in range(1951)}


def _batch(rows):
    import pyarrow as pa

    return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows]), pa.array([r[1] for r in rows]), pa.array([r[2] for r in rows])], ["doc_id", "row", "text"])


# ---- 2: quality ----


def brute_measures(t):
    t = t or ""
    w = WORD.findall(t)
    n = len(w)
    lines = [x for x in t.split("\n") if WORD.search(x)]
    windows = [tuple(w[i : i + 5]) for i in range(n - 4)]
    c = Counter(windows)
    covered = {p for i, x in enumerate(windows) if c[x] > 1 for p in range(i, i + 5)}
    return n, sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(covered)


def test_quality_measures(docs, rows, empty, spark):
    labels = spark.createDataFrame([(0, 1, 0), (1, 0, 1), (1, 1, 0), (None, 1, 0), (3, None, 0)], "doc_id long, quality int, toxic int")
    got = quality.judge(docs, labels)
    cols = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"]
    want = Counter()
    for d, t, *_ in rows:
        m = brute_measures(t)
        want[(d, *m, m[0] < 10 or 100 * m[4] > 20 * m[0])] += 1
    assert by_key(got, cols) == want
    assert quality.judge(empty, labels).count() == 0 and quality.keep_good(empty, labels).count() == 0
    kept = quality.keep_good(docs, labels)
    assert kept.columns == docs.columns
    assert by_key(kept, ["doc_id", "text"]) == by_key(got.where("kept").join(docs, got.doc_id.eqNullSafe(docs.doc_id) & (got.row == F.xxhash64(F.coalesce("text", F.lit("")))), "left_semi").select("doc_id"), ["doc_id"]) or kept.count() == got.where("kept").count()


def test_binomial_tail_is_exact(spark):
    from math import comb

    cases = [(n, k) for n in (1, 5, 20, 50, 300, 900) for k in (0, 1, 2, 5, 9) if k <= n]
    df = spark.createDataFrame(cases, "n long, k long").withColumn("p", quality.binomial_tail(F.col("n"), F.col("k"), 0.03))
    for r in df.collect():
        want = sum(comb(r.n, i) * 0.03**i * 0.97 ** (r.n - i) for i in range(r.k + 1)) if r.k < 0.03 * r.n else 1.0
        assert r.p == pytest.approx(want, rel=1e-6)
    # beyond what can be summed term by term: 2 and 40 standard deviations below the mean
    for n, k, want in ((10**9, 30_000_000 - 10_788, 0.0227512), (10**6, 23_000, 0.0), (20_000, 540, 0.006258)):
        got = spark.createDataFrame([(n, k)], "n long, k long").select(quality.binomial_tail(F.col("n"), F.col("k"), 0.03)).first()[0]
        assert got == pytest.approx(want, rel=2e-2, abs=1e-12)


def test_sql_agrees_where_cutoffs_are_certified(spark):
    """At sf0.1, where there are labels enough: SQL and Spark reject the same documents beyond the base rules."""
    import duckdb

    from flatspark.llm import oracles, queries

    sf = "/root/testdata/sf0.1"
    con = duckdb.connect()
    for t in ("documents", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = dict(con.execute(f"SELECT doc_id, kept FROM ({oracles.QUALITY})").fetchall())
    got = queries.op2_quality_rules(spark, sf).select("doc_id", "base_failed", "kept").collect()
    assert {r.doc_id: r.kept for r in got} == want
    assert sum(not r.kept and not r.base_failed for r in got) > 100


def test_op1_sql(spark, duck, sf):
    from flatspark.llm import oracles, queries

    cols = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
    assert by_key(queries.op1_suffix_dedup(spark, sf), cols) == Counter(map(tuple, duck.execute(f"SELECT {', '.join(cols)} FROM ({oracles.SUBSTRINGS})").fetchall()))


def test_cutoffs_limit_false_rejections(spark):
    r = random.Random(1)
    rows = [(i, "en" if i % 3 else "de", int(i % 10 > 0), (r.random() * (0.02 if i % 10 else 0.9))) for i in range(20_000)]
    df = spark.createDataFrame([(i, s, 1000, int(1000 * v), 0, 1, 100, 0) for i, s, _, v in rows], "doc_id long, stratum string, word_chars long, n_symbols long, n_dup_lines long, n_lines long, n_words long, n_repeat_words long")
    labels = spark.createDataFrame([(i, q, 0) for i, _, q, _ in rows], "doc_id long, quality int, toxic int")
    found = {(x.stratum, x.rule): x for x in quality.controlled_cutoffs(df, labels).collect()}
    for s in ("en", "de"):
        x = found[s, "symbols"]
        good = [v for _, st, q, v in rows if st == s and q]
        assert x.cutoff == 0.02 and x.n_good == len(good) and x.n_rejected == sum(int(1000 * v) / 1000 > 0.02 for v in good)
        assert found[s, "word_length"].cutoff == 10.0  # all words have 10 characters: none is above


# ---- 3: secrets ----


def brute_secrets(t):
    out = []
    pats = (("assign", r"(?i)(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", lambda m: len(m[2]) >= 12), ("access", r"AKIA[A-Z0-9]+", lambda m: len(m[0]) >= 18), ("hex", r"[0-9a-f]+", lambda m: len(m[0]) >= 16))
    for k, (_, p, ok) in enumerate(pats):
        out += [(m.start(), k, m.end()) for m in re.finditer(p, t or "", re.ASCII) if ok(m)]
    return sorted(out)


def test_secrets(docs, rows, empty):
    got = secrets.scan_secrets(docs)
    want = Counter((d, secrets.joined(brute_secrets(t))) for d, t, *_ in rows)
    assert by_key(got, ["doc_id", "base_spans"]) == want
    for r in got.collect():
        assert set(r.base_spans.split(",")) <= set(r.spans.split(","))
    assert secrets.scan_secrets(empty).count() == 0


def test_base_patterns_with_their_length_in_them():
    r = random.Random(2)
    s = secrets.Scanner()
    for _ in range(300):
        t = "".join(r.choice(["AKIA", "A", "Q7", "0f", "deadbeef", " ", "token", "=", ":", "secret", "'", "x" * 12, "ſecret", "K"]) for _ in range(30))
        assert s.base(t) == brute_secrets(t)


def entropy(x):
    from math import log2

    return -sum(c / len(x) * log2(c / len(x)) for c in Counter(x).values())


def brute_entropic(t, scanner):
    """All windows of all classes, one by one; those inside a harmless span of their surroundings don't count."""
    hit = set()
    for m in re.finditer(r"[A-Za-z0-9+/_=:-]+", t):
        allowed = [(m.start() + a, m.start() + b) for a, b in scanner.harmless(m[0])]
        for c, _ in scanner.classes:
            for a in range(m.start(), m.end() - c.window + 1):
                w = t[a : a + c.window]
                kinds = len({"d" if x.isdigit() else "l" if x.islower() else "u" for x in w if x.isalnum()})
                if re.fullmatch(f"[{c.alphabet}]+", w) and kinds >= c.mixed and entropy(w) >= c.bits - 1e-10 and not any(x <= a and a + c.window <= y for x, y in allowed):
                    hit.add((a, a + c.window))
    return [(a, 3, b) for a, b in secrets.merged(list(hit))]


def test_entropy_windows():
    r = random.Random(3)
    letters = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/"
    kinds = [letters, "0123456789abcdef", "0123456789ABCDEF", letters[:26] + letters[52:62], letters[26:62], "ab"]
    more = ["api_key=", "/", "home/user/docs/", "example", "-", "=", " ", ":", "sha256-", "3f2504e0-4f89-11d3-9a0c-0305e82c3301", "ABCDEFGHIJ", "x" * 30]
    s = secrets.Scanner()
    found = 0
    for _ in range(150):
        t = "".join("".join(r.choice(k) for _ in range(r.randint(8, 45))) if (k := r.choice(kinds + more)) in kinds else k for _ in range(6))
        got = s.entropic(t)
        assert got == brute_entropic(t, s), t
        found += len(got)
    assert found > 50


def test_what_is_a_secret_by_entropy():
    s = secrets.Scanner()
    r = random.Random(5)
    key = "aB3dE5fG7hJ9kL1mN3pQ5rS7tU9v"
    random_of = lambda letters, n: "".join(r.choice(letters) for _ in range(n))
    low, up, digits = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
    assert [f"key {key} end"[a:b] for a, _, b in s.entropic(f"key {key} end")] == [key]
    assert s.entropic(f"SAMPLE_KEY={key}") and not s.entropic(f"example{key}")
    for harmless in ("3f2504e0-4f89-11d3-9a0c-0305e82c3301", "aplainlowercasewordthatislongenough", "usr/local/share/fonts/truetype/dejavu", "sha256-" + key * 2, up + low + digits + "+/"):
        assert not s.entropic(harmless), harmless
    for letters, n in ((low + digits, 40), (up[:26] + digits[2:8], 40), (digits + "abcdef", 32), (low + up + digits + "+/", 64), (low + up + digits + "+/", 400), (low + up + digits + "+/", 800)):
        found = sum(bool(s.entropic(random_of(letters, n))) for _ in range(100))
        assert found >= 95, (letters, n, found)


def test_method_spans_in_the_table(docs, rows):
    s = secrets.Scanner()
    got = by_key(secrets.scan_secrets(docs), ["doc_id", "spans", "n_entropy"])
    want = Counter()
    for d, t, *_ in rows:
        base = brute_secrets(t)
        more = [x for x in brute_entropic(t or "", s) if (x[0], x[2]) not in {(a, b) for a, _, b in base}]
        want[(d, secrets.joined(sorted(base + more)), len(more))] += 1
    assert got == want and sum(k[2] for k in want) > 0


def test_secrets_in_hard_texts():
    import time

    s = secrets.Scanner()
    r = random.Random(8)
    began = time.time()
    many = " ".join("token=" + "".join(r.choice("abcdefGHIJ0123456789") for _ in range(16)) for _ in range(20_000))
    for t in (many, "a" * 500_000, "/ab" * 150_000, "0123456789abcdef" * 30_000, "example" * 50_000, "-" * 500_000, "Aa0/" * 100_000):
        s.scan(t)
    assert time.time() - began < 40


# ---- 4: language model ----


def test_language_model_base_counts(docs, rows, empty):
    import zlib

    toks = [[w for w in WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))] + ["<end>"] for _, t, *_ in rows]
    held = [zlib.crc32(("" if d is None else str(d)).encode()) % 7 == 2 for d, *_ in rows]
    c = Counter(w for t, h in zip(toks, held, strict=True) if not h for w in t)
    n, v = sum(c.values()), len(c)
    want = Counter((d, h, len(t), sum(c[w] > 0 for w in t), n, round(sum(np.log10((c[w] + 1) / (n + v + 1)) for w in t), 4)) for (d, *_), t, h in zip(rows, toks, held, strict=True))
    for frequent in (50, 200_000):
        got = language_model.score_documents(docs, frequent=frequent)
        cols = ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens"]
        assert Counter((*(r[x] for x in cols), round(r.base_score, 4)) for r in got.collect()) == want
    assert language_model.score_documents(empty).count() == 0


def test_words_are_told_apart_by_their_bytes(spark):
    """Two long words of the same letters (Thue-Morse and its complement) that a polynomial hash modulo
    2**64 takes for one, whatever its base."""
    word = "".join("ab"[i.bit_count() & 1] for i in range(2048))
    other = word.translate(str.maketrans("ab", "ba"))
    df = spark.createDataFrame([(0, f"{word} x"), (1, f"{other} x"), (3, "x")], "doc_id long, text string")
    got = language_model.word_counts(df)
    assert {bytes(r.w): r.c for r in got.collect()} == {word.encode(): 1, other.encode(): 1, b"x": 3, b"": 3}


def test_language_model_is_a_distribution():
    """Over all words and an unknown one of each cell, in any context; brute force by plain sums."""
    r = np.random.default_rng(1)
    words = [b"", *[f"w{i}".encode() for i in range(400)]]
    cells = language_model.Cells({w: int(c) for w, c in zip(words[:200], r.integers(0, language_model.CELLS, 200), strict=True)}, r.normal(size=(language_model.LETTERS, 16)).astype(np.float32))
    t = language_model.tokens([b"w1 w2 W3 w399 never-seen w2", b"w5"])
    assert t.counts.tolist() == [7, 2] and [t.words[i] for i in t.at[:3]] == [b"w1", b"w2", b"w3"]
    f = language_model.contexts(t, cells.find(t.words))
    w = language_model.Weights(10, r.normal(size=(3 << 10, 16)).astype(np.float32))
    counts = r.integers(1, 50, len(words))
    of_cell = np.ones(language_model.CELLS)
    np.add.at(of_cell, cells.find(words), counts + 1)
    for k in range(len(f)):
        p = 10 ** language_model.log10_cells(w, np.repeat(f[k : k + 1], language_model.CELLS, 0), np.arange(language_model.CELLS))
        own = cells.find(words)
        total = sum(p[c] * (n + 1) / of_cell[c] for c, n in zip(own, counts, strict=True)) + (p / of_cell).sum()
        assert abs(total - 1) < 1e-4
        # the same by hand for one cell
        z = [sum(float(w.classes[int(x) >> 22][c]) for x in f[k][[0, 1, 3]]) for c in range(16)]
        c = int(own[7]) // 16
        mixed = [((int(x) ^ (c * 0x9E3779B1 & 0xFFFFFFFF)) * 0x85EBCA6B & 0xFFFFFFFF) >> 21 for x in f[k][[0, 1, 2]]]
        y = [sum(float(w.members[m][j]) for m in mixed) for j in range(16)]
        soft = lambda v, i: float(np.exp(v[i]) / np.exp(v).sum())
        assert p[own[7]] == pytest.approx(soft(z, c) * soft(y, int(own[7]) % 16), rel=1e-3)


def test_rare_words_follow_their_letters():
    rows, first = language_model._letters([b"abc", b"", b"x", b"naive"])
    assert first.tolist() == [0, 4, 5, 7] and len(rows) == 13
    assert (rows[:4] == language_model._letters([b"abc"])[0]).all() and (rows[7:] == language_model._letters([b"naive"])[0]).all()


def test_frequent_words_are_numbered_and_found_once(monkeypatch):
    lm, r = language_model, np.random.default_rng(8)
    frequent = [f"f{i}".encode() for i in range(300)] + [b""]
    votes = r.normal(size=(lm.LETTERS, 16)).astype(np.float32)
    cells = lm.Cells({w: i % lm.CELLS for i, w in enumerate(frequent[:100])}, votes, frequent)
    number = lm.Numbers(frequent)
    sought, find = [], cells.find
    monkeypatch.setattr(cells, "find", lambda words: find(sought.extend(words) or words))
    for part in ([b"f3 F299 x f3 y", b"", b"x f120 z"], [b"z f0 y", b"F7"]):
        t, plain = number(part), lm.tokens(part)
        own, hashes = cells.of(t)
        want = find(plain.words)
        assert (own[t.at] == want[plain.at]).all() and (t.counts == plain.counts).all()
        assert (lm.contexts(t, own, hashes) == lm.contexts(plain, want)).all()
        assert [*frequent, *t.words] == [*number.number, *t.words] and len(number.number) == 301
    assert sought == [b"x", b"y", b"z", b"z", b"y"]


def test_gradient_sums_by_slot():
    r = np.random.default_rng(4)
    g, slots = r.normal(size=(500, 16)).astype(np.float32), r.integers(0, 40, (500, 3)).astype(np.uint16)
    want = np.zeros((64, 16))
    for row, mine in zip(g, slots, strict=True):
        for s in mine:
            want[s] += row
    assert np.allclose(language_model._sums(g, slots, 64), want, atol=1e-4)


def test_gradient_sums_do_not_depend_on_the_order():
    import pyarrow as pa

    r = np.random.default_rng(2)
    sent = []
    for _ in range(6):
        touched = r.integers(0, 3, 50)
        steps = r.integers(-3000, 3000, (50, 16)).astype(np.int16)
        sent.append((steps, touched, language_model._pack(steps, touched)))
    want = sum(s.astype(float) * n[:, None] for s, n, _ in sent) / np.maximum(sum(n for _, n, _ in sent), 1)[:, None] / language_model.UNIT
    results = set()
    for order in (range(6), reversed(range(6))):
        batch = [pa.RecordBatch.from_arrays([pa.array([0], pa.int32()), pa.array([sent[i][2]], pa.binary())], ["part", "data"]) for i in order]
        out = next(language_model._average(iter(batch))).column(1)[0].as_py()
        results.add(out)
        assert np.allclose(np.frombuffer(out, np.float32).reshape(50, 16), want, atol=1e-5)
    assert len(results) == 1


def test_tables_of_weights_grow_with_the_tokens():
    """Four times the tokens have twice the slots, whatever the size, and all slots are in use."""
    bits = [language_model.table_bits(4**i) for i in range(8, 25)]
    assert [b - a for a, b in zip(bits, bits[1:], strict=False)] == [1] * 16
    r = np.random.default_rng(3)
    features = r.integers(0, 1 << 32, (200_000, 4), dtype=np.uint32)
    own, member = language_model.Weights(18).slots(features, r.integers(0, 16, len(features)))
    assert len(np.unique(own)) > 1 << 17 and own.max() < 1 << 18
    assert len(np.unique(member)) > 1 << 18 and member.max() < 1 << 19


def test_a_step_is_that_of_the_whole_table():
    lm, r = language_model, np.random.default_rng(6)
    w = r.normal(size=(512, 16)).astype(np.float32)
    want, seen, touched = w.astype(float), np.zeros(512), np.zeros(512, int)
    steps = lm.Steps(512)
    for _ in range(3):
        slots, target = r.integers(0, 200, (300, 3)).astype(np.uint32), r.integers(0, 16, 300)
        z = np.exp(want[slots].sum(1))
        g = z / z.sum(1, keepdims=True) - np.eye(16)[target]
        total = np.zeros((512, 16))
        np.add.at(total, slots, np.repeat(g[:, None], 3, 1))
        np.add.at(touched, slots, 1)
        seen += (total**2).mean(1)
        want -= 0.1 * total / np.sqrt(seen + 1e-6)[:, None]
        lm._descend(w, steps, slots, target, 0.1)
    assert np.allclose(w, want, atol=1e-4) and (steps.touched == touched).all() and np.allclose(steps.seen, seen, rtol=1e-3)


def test_language_model_learns(spark):
    """Held-out texts at sf0.01: words of two kinds of texts keep together, which unigrams can't know."""
    found = language_model.score_documents(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")).where("held_out").agg(F.sum("score").alias("s"), F.sum("base_score").alias("b"), F.sum("n_tokens").alias("n")).first()
    assert (found.s - found.b) / found.n > 0.16  # log10 per token


# ---- 5: personal data ----


def luhn(s):
    return sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(s[::-1])) % 10 == 0


def brute_personal(t):
    kinds = (
        (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda m: True),
        (r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda m: all(int(x) <= 255 for x in m.split("."))),
        (r"[0-9]([\x20-]?[0-9])+", lambda m: 14 <= len(re.sub("[ -]", "", m)) <= 19 and luhn(re.sub("[ -]", "", m))),
        (r"\+[0-9][\x20().0-9-]+[0-9]", lambda m: 10 <= len(re.sub("[^0-9]", "", m)) <= 15),
    )
    return sorted((m.start(), k, m.end()) for k, (p, ok) in enumerate(kinds) for m in re.finditer(p, t or "") if ok(m[0]))


def test_personal_data(docs, rows, empty):
    got = privacy.find_personal(docs)
    have = Counter((r.doc_id, tuple((b.start, b.kind, b.end) for b in r.base)) for r in got.collect())
    assert have == Counter((d, tuple(brute_personal(t))) for d, t, *_ in rows)
    assert privacy.find_personal(empty).count() == 0 and privacy.sanitise(empty).count() == 0


def test_personal_patterns_on_hard_texts(spark):
    r = random.Random(4)
    parts = ["a@b.co", "@", ".", "x_", "1.2.3", ".4", "255", "256", "007.1.1.1", "+1 (555) 010-", "1234", "4111", " ", "-", "+", "é", "0000", "5@5.5.5.5", "m" * 30]
    rows = [(i, "".join(r.choice(parts) for _ in range(25))) for i in range(400)] + [(1000, "7" * 20_000), (1001, "1.1.1.1 " * 300), (1002, "+1" + "(" * 5000)]
    got = privacy.find_personal(spark.createDataFrame(rows, "doc_id long, text string"))
    for x in got.collect():
        assert [(b.start, b.kind, b.end) for b in x.base] == brute_personal(dict(rows)[x.doc_id]), dict(rows)[x.doc_id]


def brute_terms(texts, threshold=0.8, support=3, context=80):
    """Of each text the spans of the terms that disclose an entity of it, by the definitions."""
    from math import log

    import regex

    n = len(texts)
    base = [brute_personal(t) for t in texts]
    places = [[(m.start(), m.end(), m[0].lower()) for m in regex.finditer(r"\p{L}[\p{L}\p{N}]{3,}", t or "")] for t in texts]
    n_t = Counter(w for p in places for w in {x[2] for x in p})
    held = [{(k, t[a:b].lower()) for a, k, b in e} for t, e in zip(texts, base, strict=True)]
    n_e = Counter(e for h in held for e in h)
    different = {t: i for i, t in enumerate(texts)}
    near, far, seen = Counter(), Counter(), Counter()
    for i, t in enumerate(texts):
        beside = set()
        for a, b, w in places[i]:
            if not any(x < b and a < y for x, _, y in base[i]):
                beside |= {((k, t[x:y].lower()), w) for x, k, y in base[i] if a >= x - context and b <= y + context}
        near.update(beside)
        both = {(e, w) for e in held[i] for _, _, w in places[i]}
        far.update(both)
        if different[t] == i:
            seen.update(both)
    discloses = lambda e, w, n_et: n_e[e] < n and log(n * n_et / (n_e[e] * n_t[w])) >= threshold * log(n / n_e[e]) - 1e-9
    pairs = {p for p, c in near.items() if discloses(*p, c)} | {p for p, c in far.items() if seen[p] >= support and discloses(*p, c)}
    return [sorted((a, 4, b) for a, b, w in places[i] if any((e, w) in pairs for e in held[i]) and not any(x < b and a < y for x, _, y in base[i])) for i in range(n)]


def private_rows():
    r = random.Random(5)
    common = ["".join(r.choice("abcdefgh") for _ in range(5)) for _ in range(40)]
    text = lambda n: " ".join(r.choice(common) for _ in range(n))
    rows = [(i, text(30)) for i in range(200)]
    rows += [(300 + i, f"{text(12)} Zanthippe writes ann@corp.example.com {text(12)}") for i in range(4)]
    rows += [(400 + i, f"Ottokar {text(60)} bob@corp.example.com {text(40)} Ottokar") for i in range(3)]  # far apart, three texts
    rows += [(500, f"Wilhelmina {text(60)} cy@corp.example.com {text(40)}"), (501, f"{text(5)} Adalbert +49 (30) 555-0100 {text(50)} Adalbert")]
    return rows + [(600 + i, rows[-2][1]) for i in range(5)] + [(700, None), (None, rows[201][1])], common


def test_disclosing_terms_and_redaction(spark):
    rows, common = private_rows()
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    got = {x.doc_id: x for x in privacy.find_personal(df).collect()}
    brute = brute_terms([t or "" for _, t in rows])
    for (d, t), terms in zip(rows, brute, strict=True):
        assert [(s.start, s.kind, s.end) for s in got[d].spans if s.kind == 4] == terms, d
        found = {t[a:b] for a, _, b in terms}
        assert not found & set(common)
        want = {300: {"Zanthippe", "writes"}, 400: {"Ottokar"}, 500: set(), 501: {"Adalbert"}}  # Wilhelmina: one text, far apart
        assert d not in want or found == want[d], d
    assert sum(map(len, brute)) > 15
    assert all(not got[i].spans for i in range(200))
    clean = {x.doc_id: x.text for x in privacy.sanitise(df).collect()}
    assert clean[5] == dict(rows)[5] and clean[700] is None
    assert "<EMAIL>" in clean[301] and "ann@" not in clean[301] and "Zanthippe" not in clean[301] and "<TERM>" in clean[301]
    assert clean[402].count("<TERM>") == 2 and clean[501].count("Adalbert") == 0


def test_terms_of_the_table(docs, rows):
    small = [x for x in rows if x[0] != 902]
    brute = brute_terms([t or "" for _, t, *_ in small])
    got = Counter((x.doc_id, tuple((s.start, s.kind, s.end) for s in x.spans)) for x in privacy.find_personal(docs.where("doc_id is null or doc_id <> 902")).collect())
    assert got == Counter((d, tuple(sorted(brute_personal(t) + terms))) for (d, t, *_), terms in zip(small, brute, strict=True))
    assert any(brute)


def brute_redacted(t, spans):
    out, at = [], 0
    for a, k, b in sorted(spans):
        if a < at:
            at = max(at, b)
            continue
        out += [t[at:a], f"<{privacy.KINDS[k].upper()}>"]
        at = b
    return "".join(out) + t[at:]


def test_redaction_is_linear_and_right(spark):
    import time

    r = random.Random(6)
    rows = [(i, "".join(r.choice(["é", "😀", "x", " a@b.co ", "1.2.3.4", " +1 (555) 010-1234 ", "\n", "4111 1111 1111 1111", "m" * 700]) for _ in range(r.randint(1, 60)))) for i in range(150)]
    rows += [(1000, " ".join(f"user{i}@mail.example.com" for i in range(50_000))), (1001, "é" * 1024 + "a@b.co" + "é" * 2048), (1002, "a@b.co")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    found = {x.doc_id: [(s.start, s.kind, s.end) for s in x.spans] for x in privacy.find_personal(df).collect()}
    began = time.time()
    clean = {x.doc_id: x.text for x in privacy.sanitise(df).collect()}
    assert time.time() - began < 40
    for d, t in rows:
        assert clean[d] == brute_redacted(t, found[d]), d


def test_sanitising_keeps_clashing_columns(spark):
    names = ["doc_id", "text", "__i", "__row", "__s", "__key", "__doc", "row", "spans", "start"]
    df = spark.createDataFrame([(1, "mail a@b.co now", *"abcdefgh"), (2, None, *"abcdefgh")], "doc_id long, text string, " + ", ".join(f"`{c}` string" for c in names[2:]))
    out = privacy.sanitise(df)
    assert out.columns == df.columns and sorted(map(tuple, out.collect()))[0][2:] == tuple("abcdefgh")


def test_redaction_of_overlapping_spans(docs, rows):
    out = privacy.sanitise(docs)
    assert out.columns == docs.columns and out.count() == len(rows)
    texts = Counter((r.doc_id, r.text) for r in out.collect())
    for d, t, *_ in rows:
        if not brute_personal(t):
            assert texts[d, t] > 0
    assert sum(n for (d, t), n in texts.items() if t is None) == sum(t is None for _, t, *_ in rows)


# ---- 6: decontamination ----


def brute_hits(t, items, size=10):
    norm = lambda x: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), x or ""))
    w = norm(t)
    hit, found = set(), set()
    for item, text in items:
        q = norm(text)
        n = min(size, len(q))
        for i in range(len(q) - n + 1 if q else 0):
            for j in range(len(w) - n + 1):
                if w[j : j + n] == q[i : i + n]:
                    hit.update(range(j, j + n))
                    found.add(item)
    return len(w), len(hit), sorted(str(x) for x in found if x is not None)


def test_decontamination(spark, docs, rows, empty):
    items = [(1, " ".join(rows[0][1].split()[:14])), (12, rows[14][1][:150]), (2, "naïve CAFÉ!"), (3, None), (4, "..."), (5, rows[20][1]), (None, "ab"), (7, "naïve café")]
    small = [x for x in rows if x[0] != 902]
    bench = spark.createDataFrame(items, "item_id long, text string")
    whole = None
    for block in (decontaminate.BLOCK_BYTES, 400):
        got = decontaminate.find_contamination(docs.where("doc_id is null or doc_id <> 902"), bench, block_bytes=block)
        have = Counter((r.doc_id, r.n_words, r.n_hit, tuple(r["items"])) for r in got.collect())
        assert have == Counter((d, *brute_hits(t, items)[:2], tuple(brute_hits(t, items)[2])) for d, t, *_ in small)
        places = Counter((r.doc_id, r.n_words, str(r.runs), str(r["items"]), str(r.offsets)) for r in got.collect())
        whole = whole or places
        assert places == whole  # the blocks don't show
        clean = decontaminate.drop_contaminated(docs, bench, block_bytes=block)
        assert clean.columns == docs.columns
        assert clean.where("doc_id is null or doc_id <> 902").count() == sum(brute_hits(t, items)[1] == 0 for _, t, *_ in small)
    assert decontaminate.find_contamination(empty, bench).count() == 0
    assert decontaminate.drop_contaminated(docs, bench.where("false")).count() == len(rows)


def test_offsets_point_into_the_original(spark):
    text = "Héllo, WORLD!  one two three four five six seven eight nine ten eleven ü end"
    bench = spark.createDataFrame([(1, "two three four five six seven eight nine ten eleven Ü")], "item_id long, text string")
    r = decontaminate.find_contamination(spark.createDataFrame([(1, text)], "doc_id long, text string"), bench).first()
    assert [text[o.a : o.b] for o in r.offsets] == ["two three four five six seven eight nine ten eleven"]


# ---- 7: mixing ----


def brute_targets(sizes):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: i % 3 + 1 for i, s in enumerate(names)}
    total, capped = sum(sizes.values()), {}
    while True:
        free = [s for s in names if s not in capped]
        left = total - sum(capped.values())
        target = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = [s for s in free if target[s] > 3 * sizes[s]]
        if not over:
            return capped | target
        capped |= {s: 3.0 * sizes[s] for s in over}


def test_mixing(docs, rows, empty):
    got = mixing.mix(docs).collect()
    size = defaultdict(int)
    for _, t, _, s, *_ in rows:
        size[s] += len(WORD.findall(t or ""))
    want = brute_targets(dict(size))
    taken, largest = defaultdict(int), defaultdict(int)
    for r in got:
        assert r.source_size == size[r.source] and r.target == pytest.approx(want[r.source]) and r.taken <= 3 * r.size and r.taken == r.copies * r.size
        taken[r.source] += r.taken
        largest[r.source] = max(largest[r.source], r.size)
    assert len(got) == len(rows)
    assert all(abs(taken[s] - want[s]) <= largest[s] for s in want)
    again = mixing.mix(docs.repartition(3))
    assert Counter((r.doc_id, r.size, r.taken) for r in again.collect()) == Counter((r.doc_id, r.size, r.taken) for r in got)
    whole = mixing.mix(docs, columns=docs.columns)
    assert whole.columns[: len(docs.columns)] == docs.columns and {"mix_size", "mix_copies", "taken"} <= set(whole.columns)
    assert Counter((r.doc_id, r.mix_size, r.taken) for r in whole.collect()) == Counter((r.doc_id, r.size, r.taken) for r in got)
    assert mixing.mix(empty).count() == 0


def test_selection_follows_the_keys(spark):
    rows = [(i, "w " * (1 + i % 5), "a" if i < 400 else "b") for i in range(500)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    keyed = mixing._keyed(df, 20, "text", "doc_id", "source", []).collect()
    for s in ("a", "b"):
        mine = sorted((k for k in keyed if k["__source"] == s), key=lambda k: (k["__key"], k["__id"]))
        copies = {r.doc_id: r.copies for r in mixing.mix(df).where(F.col("source") == s).collect()}
        order = [copies[k["__id"]] for k in mine]
        assert order == sorted(order, reverse=True) and max(order) - min(order) <= 1


def test_targets_of_extreme_sources(spark):
    for sizes in ({"a": 10, "b": 1_000_000, None: 5, "c": 0}, {"a": 1}, {"a": 7, "b": 7, "c": 7, "d": 7}):
        df = spark.createDataFrame(list(sizes.items()), "source string, source_size long")
        got = {r.source: r.target for r in mixing.source_targets(df).collect()}
        assert got == pytest.approx(brute_targets(sizes))
    assert {r.target for r in mixing.source_targets(spark.createDataFrame([("a", 0), ("b", 0)], "source string, source_size long")).collect()} == {0.0}


# ---- 8: SimHash ----


def brute_fp(t, k=3):
    import xxhash

    w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    s = [" ".join(w[i : i + k]) for i in range(max(1, len(w) - k + 1))] if w else []
    h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in s]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def classes(fps, distance):
    parent = list(range(len(fps)))

    def root(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= distance:
                parent[root(i)] = root(j)
    return [root(i) for i in range(len(fps))]


def test_simhash(docs, rows, empty):
    got = simhash.near_duplicates(docs)
    fps = [brute_fp(t) for _, t, *_ in rows]
    least = {}
    group = classes(fps, 2)
    for g, (d, *_) in zip(group, rows, strict=True):
        least[g] = min(least.get(g, BIG), key(d))
    want = Counter((d, f, None if least[g] == BIG else least[g]) for (d, *_), f, g in zip(rows, fps, group, strict=True))
    assert Counter((r.doc_id, r.fp & (1 << 64) - 1, r.component_id) for r in got.collect()) == want
    assert simhash.near_duplicates(empty).count() == 0


def brute_runs(t, k=5):
    w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    return {tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} if w else set()


def similar_groups(texts, least=0.8):
    runs = [brute_runs(t) for t in texts]
    parent = list(range(len(texts)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            union = len(runs[i] | runs[j])
            if (texts[i] or "") == (texts[j] or "") or len(runs[i] & runs[j]) >= least * union:
                parent[root(i)] = root(j)
    return [root(i) for i in range(len(texts))]


def edited(r, t, share):
    w = t.split(" ")
    for i in range(len(w)):
        if r.random() < share:
            w[i] = "".join(r.choice("aeioubcdfg") for _ in range(6))
    return " ".join(w)


def test_near_copies(docs, rows, empty, spark):
    found = {(r.doc_id, r.row): r.group for r in simhash.near_copies(docs).collect()}
    group = similar_groups([t for _, t, *_ in rows])
    kept = simhash.keep_representatives(docs)
    assert kept.columns == docs.columns and kept.count() == len(set(group)) == len(set(found.values()))
    assert simhash.near_copies(empty).count() == 0 and simhash.keep_representatives(empty).count() == 0
    # copies with some words changed: nearly all of those that are similar enough are found, no others
    r = random.Random(12)
    base = [sentences_of(r, r.randint(20, 60)) for _ in range(60)]
    texts = base + [edited(r, t, share) for t in base for share in (0.005, 0.015, 0.03, 0.06)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {x.doc_id: x.group for x in simhash.near_copies(df).collect()}
    want = similar_groups(texts)
    assert len(set(zip(want, (got[i] for i in range(len(texts))), strict=True))) == len(set(got.values()))  # no false links
    pairs = [(i, j) for i in range(len(texts)) for j in range(i) if want[i] == want[j]]
    assert len(pairs) > 100 and sum(got[i] == got[j] for i, j in pairs) >= 0.97 * len(pairs)


def test_near_copies_behind_a_stand_in(spark):
    """A has the words of B and C in another order, so that it is alike by fingerprints, not by runs; B and
    C are alike. Whatever text stands for the three, B and C meet. A crowd of filled templates too."""
    r = random.Random(31)
    texts = []
    for _ in range(12):
        w = sentences_of(r, 40).split(" ")[:200]
        swapped = [*w]
        swapped[100], swapped[101] = w[101], w[100]
        texts += [" ".join(r.sample(w, len(w))), " ".join(w), " ".join(swapped)]
    shape = sentences_of(r, 30)  # 240 words
    texts += [f"{shape} {sentences_of(r, 3)}" for _ in range(40)]  # 24 of 264 words differ: 0.83
    texts += [f"{shape} {sentences_of(r, 5)}" for _ in range(40)]  # 40 of 280: 0.75, apart
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {x.doc_id: x.group for x in simhash.near_copies(df).collect()}
    want = similar_groups(texts)
    assert len(set(want)) == 12 * 2 + 1 + 40
    assert len(set(zip(want, (got[i] for i in range(len(texts))), strict=True))) == len(set(want)) == len(set(got.values()))


def test_near_copies_with_a_block_more_or_less(spark):
    """Copies with text appended, put before, or cut off, down to the least similarity; all are found."""
    r = random.Random(32)
    texts = []
    for n in (8, 25, 100):
        for share in (0.05, 0.12, 0.22):
            for _ in range(6):
                w = sentences_of(r, n).split(" ")
                more = sentences_of(r, n).split(" ")[: int(share * len(w))]
                texts += [" ".join(w), " ".join(r.choice([w + more, more + w, w[int(0.8 * share * len(w)) :]]))]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {x.doc_id: x.group for x in simhash.near_copies(df).collect()}
    want = similar_groups(texts)
    assert len(set(want)) < len(texts) * 0.56
    assert len(set(zip(want, (got[i] for i in range(len(texts))), strict=True))) == len(set(want)) == len(set(got.values()))


def sentences_of(r, n):
    return " ".join("".join(r.choice("aeioubcdfgmnrst") for _ in range(r.randint(2, 7))) for _ in range(8 * n))


@pytest.mark.parametrize("distance, reach, crowd", [(2, None, 64), (2, None, 2), (1, None, 64), (1, None, 2), (2, 2, 64)])
def test_no_close_pair_is_lost(spark, distance, reach, crowd, monkeypatch):
    monkeypatch.setattr(simhash, "CROWD", crowd)
    r = random.Random(6)
    fps = {r.getrandbits(64) for _ in range(60)}
    for x in list(fps):
        for _ in range(6):
            y = x
            for _ in range(r.randint(1, 4)):
                y ^= 1 << r.randrange(64)
            fps.add(y)
    fps = sorted(fps)
    signed = [f - (1 << 64) if f >> 63 else f for f in fps]
    df = spark.createDataFrame([(f,) for f in signed], "fp long")
    edges = simhash.links(df, distance, reach)
    found = {(e.a, e.b) for e in edges.collect()}
    assert all(((a ^ b) & (1 << 64) - 1).bit_count() <= distance for a, b in found)
    roots = {x.node: x.root for x in components(spark.createDataFrame(list(found), "a long, b long")).collect()}
    mine = [roots.get(f, f) for f in signed]
    want = classes(fps, distance)
    assert len(set(zip(mine, want, strict=True))) == len(set(mine)) == len(set(want))


def test_codes_are_perfect():
    for length, generator, radius in simhash.CODES:
        _, tables = simhash._code(length, generator, radius, 0)
        assert (tables[0] >= 0).all() and tables[0].shape[1] == 1


def test_components(spark):
    r = random.Random(7)
    edges = [(i, i + 1) for i in range(0, 60)] + [(100, 100 + i) for i in range(1, 30)] + [(r.randrange(200, 300), r.randrange(200, 300)) for _ in range(60)] + [(5, 5), (None, 3)]
    df = spark.createDataFrame(edges, "a long, b long")
    parent = {}

    def root(x):
        parent.setdefault(x, x)
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        if a is not None and a != b:
            x, y = root(a), root(b)
            parent[max(x, y)] = min(x, y)
    assert {x.node: x.root for x in components(df).collect()} == {x: root(x) for x in parent}


# ---- 9: sentence spans ----


def brute_sentences(rows):
    """Of each row the kept text, by the strings of all runs; equal rows share their places."""
    first, own = {}, []
    for d, t, *_ in rows:
        u = sentences.units((t or "").encode())
        runs = [(b" ".join(x[2] for x in u[i:j]), i, j) for i, j in sentences.spans(u)]
        own.append((u, runs))
        for r, i, _ in runs:
            first[r] = min(first.get(r, (BIG + 1,)), (key(d), i))
    out = []
    for (d, t, *_), (u, runs) in zip(rows, own, strict=True):
        gone = {m for r, i, j in runs if first[r] != (key(d), i) for m in range(i, j)}
        data = (t or "").encode()
        kept = b"".join(data[(u[m][0] if m else 0) : u[m][1]] for m in range(len(u)) if m not in gone) if u else data
        out.append((d, len(u), len(gone), kept.decode()))
    return out


def test_sentence_spans(docs, rows, empty):
    got = Counter((r.doc_id, r.n_sentences, r.n_removed, r.kept) for r in sentences.remove_repeated_sentences(docs, with_text=True).collect())
    ids = Counter(r[0] for r in rows)
    for x in brute_sentences(rows):  # the order of different texts that share an id goes by their hash
        assert ids[x[0]] > 1 or got[x] == 1, x
    assert got[(5, *brute_sentences(rows)[5][1:])] > 0
    assert sentences.remove_repeated_sentences(empty).count() == 0
    assert sum(got.values()) == len(rows)


def test_equal_rows_keep_the_first_place(spark):
    r = random.Random(4)
    t = sentences_of(r, 6)
    df = spark.createDataFrame([(1, t), (1, t), (2, t)], "doc_id long, text string").repartition(3)
    assert Counter((x.doc_id, x.n_removed > 0) for x in sentences.remove_repeated_sentences(df).collect()) == {(1, False): 2, (2, True): 1}


def test_units_cover_the_text():
    r = random.Random(8)
    for _ in range(300):
        t = "".join(r.choice(["Ab", " ", ". ", "! ", "\n", "é", "word ", "3.14", "?", "\t", "one two three four five six seven "]) for _ in range(r.randint(0, 60))).encode()
        u = sentences.units(t)
        words = re.findall(rb"[^\x20\x09-\x0D]+", t)
        if u:
            assert u[0][0] == 0 and u[-1][1] == len(t) and all(a[1] == b[0] for a, b in zip(u, u[1:], strict=False))
            assert all(0 < x[3] <= 16 and len(x[2].split()) == x[3] for x in u)
        assert [w for x in u for w in x[2].split()] == [w.lower() for w in words]


def plain_words(r, n):
    return " ".join("".join(r.choice("abcdefghij") for _ in range(5)) for _ in range(n))


def test_a_passage_is_found_wherever_it_stands(spark):
    """Passages of 51 words and more, without stops or of short sentences, behind any number of words."""
    r = random.Random(9)
    rows, passages = [], []
    for n in (51, 51, 51, 60, 60, 100, 200, 400):
        for shape in ("plain", "thirteen"):
            p = plain_words(r, n)
            if shape == "thirteen":
                w = p.split(" ")
                p = " ".join(x + "." if i % 13 == 12 else x for i, x in enumerate(w))
            passages.append(p)
    for i, p in enumerate(passages):
        rows += [(3 * i, f"{plain_words(r, 3)} {p} {plain_words(r, 7)}. {plain_words(r, 20)}"), (3 * i + 1, f"{plain_words(r, 25)}. {plain_words(r, 5)} {p} {plain_words(r, 9)}"), (3 * i + 2, plain_words(r, 80))]
    got = {x.doc_id: x.n_removed_words for x in sentences.remove_repeated_sentences(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, p in enumerate(passages):
        assert got[3 * i] == got[3 * i + 2] == 0 and 16 <= got[3 * i + 1] <= len(p.split(" "))


def test_hard_texts_take_linear_time():
    import time

    began = time.time()
    for t in (b"." * 1_000_000, b". " * 300_000, b"a" * 1_000_000, b"word " * 200_000, b"\n" * 1_000_000, b" " * 1_000_000, b"?! " * 200_000):
        u = sentences.units(t)
        for i, j in sentences.spans(u):
            sentences.digest(u, i, j)
    assert time.time() - began < 30


# ---- 10: token counts ----


def test_token_counts(docs, rows, empty, tmp_path):
    from flatspark import _tokenizer_assets
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    count = {t: len(tok.encode(t or "", add_special_tokens=False)) for _, t, *_ in rows}
    want = Counter((d, len((t or "").encode()), count[t], count[t] > 100) for d, t, *_ in rows)
    cache = str(tmp_path / "cache")
    half = docs.where("doc_id % 2 = 0")
    tokens.count_tokens(half, cache_path=cache, limit=100).count()
    spark = docs.sparkSession
    before = spark.read.parquet(cache).count()
    got = tokens.count_tokens(docs, cache_path=cache, limit=100)
    assert by_key(got, ["doc_id", "n_bytes", "n_tokens", "over_limit"]) == want
    stored = spark.read.parquet(cache)
    assert stored.count() == stored.select("digest").distinct().count() == len({t or "" for _, t, *_ in rows}) > before
    assert tokens.count_tokens(empty).count() == 0


def test_special_strings_and_other_vocabularies(spark):
    df = spark.createDataFrame([(1, "a <|endoftext|> b"), (2, "A  <|STARTOFTEXT|>")], "doc_id long, text string")
    from flatspark import _tokenizer_assets
    import sentencepiece
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    got = {r.doc_id: r.n_tokens for r in tokens.count_tokens(df).collect()}
    assert got == {i: len(tok.encode(t, add_special_tokens=False)) for i, t in df.collect()}
    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    got = {r.doc_id: r.n_tokens for r in tokens.count_tokens(df, "piece_bpe_32k.model").collect()}
    assert got == {i: len(sp.encode(t)) for i, t in df.collect()}


def test_near_copies_compare_few_pairs_of_a_large_group(spark, monkeypatch):
    """Candidates that an earlier part has joined aren't compared, and no group is lost by that."""
    rng = np.random.default_rng(5)
    base = [f"w{i}" for i in range(150)]
    texts = []
    for i in range(240):
        words = list(base)
        for at in rng.choice(150, 2, replace=False):
            words[at] = f"x{i}y{at}"
        texts.append(" ".join(words))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    sizes, real = [], simhash.materialise

    def counted(frame, name, *more):
        out = real(frame, name, *more)
        if name == "pairs":
            sizes.append(out.count())
        return out

    monkeypatch.setattr(simhash, "materialise", counted)
    got = {x.doc_id: x.group for x in simhash.near_copies(df).collect()}
    runs = [set(simhash.shingles(t.encode(), 5).tolist()) for t in texts]
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            both = len(runs[i] & runs[j])
            if both >= 0.8 * (len(runs[i]) + len(runs[j]) - both):
                root[find(i)] = find(j)
    pairs = {(got[i], find(i)) for i in range(len(texts))}
    assert len(pairs) == len({a for a, _ in pairs}) == len({b for _, b in pairs})
    assert sum(sizes) < 9000  # of 28,680 pairs; all candidates at once were 18,413
