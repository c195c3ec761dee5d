"""Each text operator against brute force on small fixtures, and on hard inputs."""

import hashlib
import math
import random
import re
import zlib
from array import array
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from taxotime.llm import bpe, components, covertree, decontaminate, linedup, pii, pitmanyor, queries, simhash, suffixes, toxicity, urlrules

WORDS = [a + b for a in ("ka", "lo", "mi", "ne", "ru", "ti") for b in ("da", "fe", "go", "hi", "su", "ve", "xo")]


def prose(rnd, n):
    return " ".join(rnd.choice(WORDS) + rnd.choice(WORDS) for _ in range(n))


@pytest.fixture(scope="module")
def hard(spark):
    """Nulls, empty and blank texts, one very long text, ties, repeated rows and ids, columns of clashing names."""
    rnd = random.Random(4)
    long = prose(rnd, 30_000)
    rows = [(1, None), (2, ""), (3, " \n\t "), (4, long), (5, "same words here are five\nsame words here are five"), (5, "same words here are five\nsame words here are five"),
            (None, "a text without id that is long enough"), (7, "x"), (8, "é" * 300), (9, "word " * 400), (10, prose(rnd, 80)), (11, "\n\n\n")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    return df.select("*", F.lit("z").alias("row"), F.lit(1).alias("line"), F.lit("k").alias("key"), F.lit(2.0).alias("score"), F.lit("s").alias("s"))


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string")


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")


def test_components(spark):
    rnd = random.Random(1)
    edges = [(rnd.randrange(400), rnd.randrange(400)) for _ in range(250)] + [(500 + i, 501 + i) for i in range(60)] + [(7, 7), (None, 3)]
    up = list(range(600))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for a, b in edges:
        if a is not None:
            x, y = root(a), root(b)
            up[max(x, y)] = min(x, y)
    got = {r.node: r.component for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got and all(root(n) == c for n, c in got.items())
    assert {n for e in edges if e[0] is not None and e[0] != e[1] for n in e} == set(got)
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0


# --- 1 ------------------------------------------------------------------------------------------------------------


def test_bpe(spark, docs, hard, empty):
    path = queries.tokenizer_path()
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(path)
    odd = [(10**6, "<|endoftext|> it's <|startoftext|>x<|endoftext|>don't 12 3.4 Å é Ａ İ ß \u00a0\u2003mixed\x0bwhite\x85space 日本語 한국어 😀👍🏽 Σας"), (10**6 + 1, "a" * 5000), (10**6 + 2, "日本" * 3000)]
    both = docs.limit(60).union(spark.createDataFrame(odd, "doc_id long, text string")).union(hard.filter("doc_id is not null").select("doc_id", "text"))
    for mean in (8, 256):
        rows = both.select("doc_id", "text").collect()
        got = bpe.encode(both, path, mean).collect()
        assert len(got) == len(rows)
        want = Counter()
        for r in rows:
            ids = tok.encode(r.text or "", add_special_tokens=False).ids
            want[(r.doc_id, len(ids), tuple(ids), tok.decode(ids, skip_special_tokens=False))] += 1
        assert Counter((r.doc_id, r.n_tokens, tuple(r.ids), r.decoded) for r in got) == want
    again = {(r.doc_id, r.decoded) for r in bpe.decode(bpe.encode(both, path), path).collect()}
    assert again == {(r.doc_id, r.decoded) for r in got}
    d = bpe.encode(both, path, digest=True).filter("doc_id = 1000000").first()
    ids = tok.encode(odd[0][1], add_special_tokens=False).ids
    assert d.ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
    assert bpe.encode(empty, path).count() == 0
    own = bpe.ChunkCoder(path, 16)
    data = np.frombuffer(("the quick brown fox jumps over it all day long " * 50).encode(), np.uint8)
    own.encode(data, np.array([0, len(data)]))
    assert own.encoded < own.segments / 3  # repeated chunks are coded once
    shared = bpe.shared_chunks(both, path, 64, 50)
    assert 0 < len(shared) <= 50 and all(array("I", i).tolist() == tok.encode(c.decode(), add_special_tokens=False).ids for c, (i, _) in shared.items())


def test_bpe_keeps_blanks(spark, docs):
    """A tokenizer that keeps white space: joins are encoded anew until both sides agree, and the ids are the whole text's."""
    path = queries.tokenizer_path("byte_bpe_50k.json")
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(path)
    rnd = random.Random(16)
    odd = ["  two  blanks\n\n and   \t more \n", " ", "x", "a" * 700 + "   " + "b" * 700, "it's  é 日本語  😀 \u00a0 x " * 40, "".join(rnd.choice("ab c  \n.'1é") for _ in range(5_000)), "".join(rnd.choice(" \n\ta") for _ in range(3_000)), None]
    df = docs.limit(30).union(spark.createDataFrame([(10**6 + i, t) for i, t in enumerate(odd)], "doc_id long, text string"))
    rows = {r.doc_id: r.text or "" for r in df.collect()}
    for mean in (8, 64):
        got = {r.doc_id: r for r in bpe.encode(df, path, mean).collect()}
        for k, t in rows.items():
            ids = tok.encode(t, add_special_tokens=False).ids
            assert got[k].ids == ids and got[k].decoded == tok.decode(ids, skip_special_tokens=False)
    own = bpe.ChunkCoder(path, 16)
    assert not own.apart and bpe.ChunkCoder(queries.tokenizer_path()).apart
    data = np.frombuffer(("the quick brown fox jumps over it all day long " * 50).encode(), np.uint8)
    own.encode(data, np.array([0, len(data)]))
    assert own.repaired > 10 and own.encoded < own.segments / 2


# --- 2 ------------------------------------------------------------------------------------------------------------


def test_repeats(spark, hard, empty):
    rnd = random.Random(2)
    shared = [prose(rnd, n) for n in (49, 50, 51, 130)]
    texts = [prose(rnd, rnd.randrange(60)) + " " + s + " " + prose(rnd, rnd.randrange(60)) for s in shared for _ in range(3)]
    texts += [prose(rnd, 200) for _ in range(10)] + ["ta " * 300, "ta " * 120, shared[3] + " " + shared[3]]
    rows = list(enumerate(texts))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    spots = defaultdict(list)
    for k, t in rows:
        w = t.split()
        for i in range(len(w) - 49):
            spots[tuple(w[i : i + 50])].append((k, i))
    want = defaultdict(set)
    for v in spots.values():
        if len(v) > 1:
            for k, i in v:
                want[k] |= set(range(i, i + 50))
    got = defaultdict(set)
    for r in suffixes.repeated(df).collect():
        assert not got[r.doc_id] & set(range(r.start, r.end))
        got[r.doc_id] |= set(range(r.start, r.end))
    assert got == want and any(want.values())
    assert {r.doc_id for r in suffixes.repeated(hard).collect()} == {9}
    assert suffixes.repeated(empty).count() == 0
    n = {r.doc_id: (r.n_words, r.n_repeated) for r in suffixes.shares(df).collect()}
    assert n == {k: (len(t.split()), len(want[k])) for k, t in rows}


def test_repeats_differ_by_a_word(spark, monkeypatch):
    """Passages of one beginning that differ in one word, in many batches: right and left are told apart, and witnesses are
    enough."""
    monkeypatch.setattr(suffixes, "_MANY", 40)
    rnd = random.Random(12)
    base = prose(rnd, 120).split()
    texts = []
    for k in range(120):
        w = list(base)
        if k % 3:
            w[rnd.randrange(len(w))] = f"other{rnd.randrange(25)}"
        texts.append(" ".join(w[rnd.randrange(30) : len(w) - rnd.randrange(30)]))
    spots = defaultdict(list)
    for k, t in enumerate(texts):
        w = t.split()
        for i in range(len(w) - 49):
            spots[tuple(w[i : i + 50])].append((k, i))
    want = defaultdict(set)
    for v in spots.values():
        if len(v) > 1:
            for k, i in v:
                want[k] |= set(range(i, i + 50))
    got = defaultdict(set)
    for r in suffixes.repeated(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(9)).collect():
        got[r.doc_id] |= set(range(r.start, r.end))
    assert got == want


# --- 3 ------------------------------------------------------------------------------------------------------------

BASE = [("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")]


def base_spans(t):
    out = []
    for kind, pattern in BASE:
        for m in re.finditer(pattern, t):
            digits = re.sub("[^0-9]", "", m[0])
            luhn = sum(int(c) if i % 2 == 0 else int(c) * 2 - 9 * (int(c) > 4) for i, c in enumerate(reversed(digits))) % 10 == 0
            if (kind == "ip" and max(map(int, m[0].split("."))) > 255) or (kind == "card" and not (16 <= len(digits) <= 19 and luhn)) or (kind == "phone" and not 8 <= len(digits) <= 15):
                continue
            out.append(f"{kind}:{m.start()}:{m.end()}")
    return out


def test_pii(spark, docs, hard, empty):
    odd = ["a@b.c_x@d.e a@b.c@d.e x..y@z.q-r.t, 1.2.3.4.5.6.7.8 999.1.1.1 0255.0.0.1 é 4111 1111-1111 1111 41111111111111111 +1 (22) 333-4444. +12 +1234567890123456 é +1 2345678", "a." * 3000 + "@x.y 1" * 200, "1 " * 2000 + "a@b" + ".c" * 5000]
    both = docs.union(spark.createDataFrame([(10**6 + i, t) for i, t in enumerate(odd)], "doc_id long, text string")).union(hard.select("doc_id", "text"))
    texts = defaultdict(list)
    for r in both.collect():
        texts[r.doc_id].append(r.text or "")
    got = pii.report(both).collect()
    assert len(got) == sum(map(len, texts.values()))
    for r in got:
        wants = [base_spans(t) for t in texts[r.doc_id]]
        assert r.base_sha256 in {hashlib.sha256(",".join(w).encode()).hexdigest() for w in wants}
        assert any(set(w) <= set(r.spans.split(",")) | {""} for w in wants)
        assert any(r.n_email == sum(x.startswith("email") for x in w) for w in wants)
    assert pii.report(empty).count() == 0


def test_pii_learns_contexts(spark):
    """Identifiers in learned contexts are found, those in others aren't: precision and recall of the added spans."""
    luhn = [str(x) for x in range(4 * 10**15, 4 * 10**15 + 900) if base_spans(str(x))]
    far = "x" * 200  # a context may be longer than any window
    rows = [(i, f"paid by card number {x} today") for i, x in enumerate(luhn)]
    rows += [(1000 + i, f"mail me {far} {far}: u{i}@host{i}.org, thanks") for i in range(40)]
    rows += [(2000 + i, f"call phone line +1 22 333 44{i:02d} now") for i in range(40)]
    rows += [(3000 + i, f"seen in lot number {x} there") for i, x in enumerate(range(7 * 10**15, 7 * 10**15 + 60))]  # not of a kind
    hidden = {5000: ("paid by card number 7777-12 today", "card", "7777-12"), 5001: (f"me {far} {far}: who@intern ok", "email", "who@intern"), 5002: ("new phone line 555-77 now", "phone", "555-77"), 5003: ("the card number 12.34, ok", "card", "12.34")}
    other = {6000: "parcel 7777-12 today", 6001: "in lot number 99-1 there", 6002: "number 12 only", 6003: "we saw 2024-01-01 and card 7"}
    rows += [(k, v[0]) for k, v in hidden.items()] + list(other.items())
    got = {r.doc_id: r for r in pii.report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    text = dict(rows)
    added = {(k, s) for k, r in got.items() for s in set(r.spans.split(",")) - set(base_spans(text[k])) - {""}}
    want = {(k, f"{kind}:{t.index(x)}:{t.index(x) + len(x)}") for k, (t, kind, x) in hidden.items()}
    assert len(luhn) > 20 and len(added & want) >= 0.9 * len(want) and len(added & want) >= 0.9 * len(added)
    assert not {k for k, _ in added} & set(other)


def test_pii_spans_do_not_touch_base(spark):
    """A telephone number over several phrases keeps new spans away."""
    rows = [(i, f"the ( - ) +1 22 333 44{i:02d} rings") for i in range(20)] + [(99, "x +49 ( - ) 1234567 y"), (98, "a - ) 1234567 b")]
    got = {r.doc_id: r.spans for r in pii.report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[98] == "phone:6:13" and got[99] == ",".join(base_spans(rows[20][1])) == "phone:2:19"


@pytest.mark.parametrize("run", ["1", "a", "1.", "a.", "@", "x 1 ", "1.2 ", "+1 ", "a1"])
def test_long_runs_take_linear_time(spark, run):
    """A megabyte of one run: the time is of the order of the length, not of its square."""
    import time

    text = run * (1_000_000 // len(run))
    lexicon = toxicity.Lexicon({" blarg": 1.0}, [" blarg hunting "])
    start = time.perf_counter()
    toxicity.measure(toxicity.fold(text), lexicon.automaton())
    assert time.perf_counter() - start < 3
    df = spark.createDataFrame([(1, text)], "doc_id long, text string")
    start = time.perf_counter()
    assert pii.scan(df).select(F.size("seen")).first()[0] >= 0
    assert time.perf_counter() - start < 30


# --- 4 ------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("long,enough", [(1_024, 48), (16, 2)])
def test_lines(spark, hard, empty, monkeypatch, long, enough):
    monkeypatch.setattr(linedup, "LONG", long)
    monkeypatch.setattr(linedup, "ENOUGH", enough)
    monkeypatch.setattr(linedup, "SURE", 1 if enough == 2 else 6)
    rnd = random.Random(3)
    vocabulary = [f"w{i}" for i in range(6000)]
    docs = []
    for _ in range(25):
        base = rnd.sample(vocabulary, rnd.choice([1, 2, 3, 4, 5, 8, 20, 60, 150, 400, 1500, 3000]))
        for _ in range(rnd.choice([2, 5, 30])):
            line = [w if rnd.random() > rnd.choice([0.02, 0.08, 0.12]) else rnd.choice(vocabulary) for w in base]
            docs.append("\n".join([" ".join(line), " ".join(rnd.sample(vocabulary[:30], rnd.randint(1, 12)))]))
    rnd.shuffle(docs)
    lines = [(i, k, frozenset(x.split())) for i, t in enumerate(docs) for k, x in enumerate(t.split("\n"))]
    lines = [x for x in lines if x[2]]
    want = set()
    for i, (a, k, s) in enumerate(lines):
        if any(len(s & t) >= 0.8 * len(s | t) - 1e-9 for _, _, t in lines[:i]):
            want.add((a, k))
    df = spark.createDataFrame(list(enumerate(docs)), "doc_id long, text string")
    assert {(r.doc_id, r.line) for r in linedup.later_matches(df).collect()} == want and want
    if long == 1_024:
        kept = {r.doc_id: r.text for r in linedup.without_later_lines(df).collect()}
        assert kept == {i: "\n".join(x for k, x in enumerate(t.split("\n")) if (i, k) not in want) for i, t in enumerate(docs)}
        out = linedup.without_later_lines(hard)
        assert out.columns == hard.columns and out.count() == hard.count()
        assert {r.doc_id: r.text for r in out.collect()}[2] == "" and {r.doc_id: r.text for r in out.collect()}[1] is None
        assert linedup.removed_by_document(empty).count() == 0 and linedup.without_later_lines(empty).count() == 0
        clash = df.limit(3).withColumns({c: F.lit(c) for c in ("_gone", "_doc", "_k", "_l", "_d", "line", "words")})
        assert linedup.without_later_lines(clash).columns == clash.columns and linedup.without_later_lines(clash).count() == 3


# --- 5 ------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("held,top", [(400_000, 2_000_000), (400_000, 50), (300, 20)])
def test_language_model(spark, docs, hard, empty, held, top):
    both = docs.union(hard.select("doc_id", "text"))
    rows = both.collect()
    words = lambda t: (t or "").encode().lower().split() + [b""]
    out_of = lambda i: i is not None and zlib.crc32(str(i).encode()) % 10 == 0
    c = Counter(w for r in rows if not out_of(r.doc_id) for w in words(r.text))
    n, v = sum(c.values()), len(c)
    got = pitmanyor.score(both, held=held, top=top).collect()
    want = Counter()
    for r in rows:
        w = words(r.text)
        want[(r.doc_id, out_of(r.doc_id), len(w), sum(c[x] > 0 for x in w), n, round(sum(math.log10((c[x] + 0.1) / (n + 0.1 * (v + 1))) for x in w), 5))] += 1
    assert Counter((r.doc_id, r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 5)) for r in got) == want
    gain = [sum(r.score - r.base_score for r in got if r.held_out == h) / sum(r.n_tokens for r in got if r.held_out == h) for h in (False, True)]
    assert gain[0] > 0 and gain[1] > 0
    assert all((r.spelled_score == pytest.approx(r.score)) == (r.n_known == r.n_tokens) for r in got if r.n_tokens < 10_000)
    assert pitmanyor.score(empty).count() == 0
    if top == 50:  # however rows are dealt, and whatever is sent out, the scores are the same
        again = pitmanyor.score(both.repartition(7)).collect()
        assert sorted((str(r.doc_id), round(r.score, 6)) for r in again) == sorted((str(r.doc_id), round(r.score, 6)) for r in got)


def test_model_is_a_distribution(spark, docs):
    """All words and strings add up to one, in the word restaurant and in every context; so do letters in theirs."""
    model, rare, pairs = pitmanyor.train(docs.limit(80), held=500)
    ends = np.append(model.words.offsets, model.words.offsets[-1])
    assert model.chance.sum() + sum(r.p for r in rare.collect()) + model.unseen == pytest.approx(1.0, abs=1e-9)
    assert 0 < model.spelled(model.words.data, ends).sum() < np.mean(model.share)
    sums = Counter()
    for r in pairs.collect():
        for k, a in zip(np.frombuffer(r.keys, np.uint64) >> np.uint64(32), np.frombuffer(r.a)):
            sums[int(k)] += a
    assert len(sums) > 20 and all(model.left[u] == pytest.approx(1 - x, abs=1e-9) and 0 < x < 1 for u, x in sums.items())
    s = model.spelling[0]
    assert len(s.cells) == 3
    p0 = np.zeros(pitmanyor._SYMBOLS) + s.left[0][0] / pitmanyor._SYMBOLS
    p0[s.cells[0].astype(int)] = s.chance[0]
    assert p0.sum() == pytest.approx(1.0, abs=1e-9)


def test_pairs_met_once_have_a_place(spark, docs):
    """Every pair of words with restaurants is a dish, and scores are those of the whole table of them."""
    some = docs.limit(60).localCheckpoint()
    model, rare, pairs = pitmanyor.train(some)
    number = {int(h): i for i, h in enumerate(model.words.hashes)}

    def ids(text):
        data = pitmanyor.LOWER[np.frombuffer((text or "").encode(), np.uint8)]
        h = pitmanyor.token_hashes(data, *pitmanyor.tokens(data, np.array([0, len(data)])))
        return [model.words.start, *(number.get(int(x), -1) for x in h), model.words.end]

    seqs = {r.doc_id: (zlib.crc32(str(r.doc_id).encode()) % 10 == 0, ids(r.text)) for r in some.collect()}
    want = Counter((u, w) for out, s in seqs.values() if not out for u, w in zip(s, s[1:]) if u >= 0 and w >= 0)
    got, a = {}, {}
    for r in pairs.collect():
        for k, c, x in zip(np.frombuffer(r.keys, np.uint64).tolist(), np.frombuffer(r.n, np.int64).tolist(), np.frombuffer(r.a).tolist()):
            got[k >> 32, k & 0xFFFFFFFF], a[k >> 32, k & 0xFFFFFFFF] = c, x
    assert got == want and sum(c == 1 for c in got.values()) > 1_000
    chance = lambda u, w: (model.left[u] if u >= 0 else 1.0) * (model.chance[w] if w >= 0 else model.unseen) + a.get((u, w), 0.0)
    whole = {d: sum(math.log10(chance(u, w)) for u, w in zip(s, s[1:])) for d, (_, s) in seqs.items()}
    met = {(u, w) for out, s in seqs.values() if out for u, w in zip(s, s[1:]) if got.get((u, w)) == 1}
    assert met and any(out and min(s) < 0 for out, s in seqs.values())
    for top in (10_000_000, 50):
        told = {r.doc_id: r.score for r in pitmanyor.score(some, top=top).collect()}
        assert told == {d: pytest.approx(x, abs=1e-4) for d, x in whole.items()}


def test_order_of_words_counts(spark):
    rnd = random.Random(15)
    rows = [(i, " ".join(rnd.choice(["red apple", "green pear", "blue plum"]) for _ in range(30))) for i in range(200)]
    rows += [(500, "red apple green pear"), (501, "apple red pear green"), (502, "red applet"), (503, "red zzqqz")]
    got = {r.doc_id: r.spelled_score for r in pitmanyor.score(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[500] > got[501] + 2 and got[502] > got[503]  # an unseen word has the chance of its spelling


def test_seats_follow_the_law():
    """Mean tables after some customers came in, against the exact law."""
    discount, weight, n = 0.6, 1.7, 30
    law = np.zeros(n + 2)
    law[1] = 1.0
    for i in range(1, n):
        new = np.zeros(n + 2)
        for t in range(1, i + 1):
            p = weight / (i - discount * t + weight)
            new[t + 1] += law[t] * p
            new[t] += law[t] * (1 - p)
        law = new
    mean = float((law * np.arange(n + 2)).sum())
    keys = np.arange(40_000, dtype=np.uint64)
    t = pitmanyor.reseat(np.full(40_000, n), np.full(40_000, weight), discount, keys, 3)
    assert t.mean() == pytest.approx(mean, rel=0.01) and (pitmanyor.reseat(np.full(40_000, n), np.full(40_000, weight), discount, keys[::-1].copy(), 3) == t[::-1]).all()


# --- 6 ------------------------------------------------------------------------------------------------------------


def test_leaks(spark, sf, duck, hard, empty):
    d, b = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    want = duck.execute(queries.ORACLES["op6_leaks"]).fetchdf()
    for rows in (2_000_000, 1):
        got = decontaminate.leaks(d, b, broadcast_rows=rows).toPandas()
        assert sorted(zip(got.doc_id, got.item_id, got.n_shared)) == sorted(zip(want.doc_id, want.item_id, want.n_shared))
    rnd = random.Random(6)
    items = [(i, prose(rnd, rnd.choice([6, 30, 60]))) for i in range(40)]
    # one document holds all items: its remainder is far larger than any of them
    texts = [(0, " ".join(t for _, t in items)), (1, items[3][1].rsplit(" ", 1)[0]), (2, prose(rnd, 50)), (3, None)]
    i = spark.createDataFrame(items + [(98, None), (99, "")], "item_id long, text string")
    got = {(r.doc_id, r.item_id) for r in decontaminate.leaks(spark.createDataFrame(texts, "doc_id long, text string"), i).collect()}
    sh = lambda t: {tuple(t.split()[k : k + 5]) for k in range(max(len(t.split()) - 4, 1))}
    want = {(k, j) for k, t in texts for j, s in items if t and len(sh(s) & sh(t)) >= math.ceil(0.8 * len(sh(s)) - 1e-9)}
    assert got == want and len([g for g in got if g[0] == 0]) == 40
    kept = decontaminate.without_leaks(hard, i)
    assert kept.columns == hard.columns and kept.count() == hard.count()
    assert decontaminate.leaks(empty, i).count() == 0 and decontaminate.leaks(hard, i.limit(0)).count() == 0


# --- 7 ------------------------------------------------------------------------------------------------------------


def test_toxicity(spark, hard, empty):
    rnd = random.Random(7)
    rows, marks = [], []
    for k in range(900):
        bad = k % 5 == 0
        text = prose(rnd, rnd.randint(5, 60)).split()
        if bad:
            for _ in range(rnd.randint(1, 3)):
                text.insert(rnd.randrange(len(text)), rnd.choice(["blarg", "Blarg,", "snot" + rnd.choice(WORDS)]))
        rows.append((k, " ".join(text)))
        marks.append((k, int(bad)))
    df, lab = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(marks, "doc_id long, toxic int")
    lex = toxicity.learn(df, lab)
    got = {r.doc_id: r for r in toxicity.score(df, lex).collect()}
    out = [k for k, _ in marks if zlib.crc32(str(k).encode()) % 5 == 0]
    assert all(got[k].held_out == (k in out) for k, _ in marks) and all(0 <= r.score <= 1 for r in got.values())
    assert sum(got[k].predicted == m for k, m in marks if k in out) >= 0.98 * len(out)
    tricks = spark.createDataFrame([(1, "kada lofe bl4rg mihi"), (2, "kada ЬLАRG".replace("Ь", "B") + " lofe"), (3, "kada bl\u200barg lofe"), (4, None), (5, "kada lofe")], "doc_id long, text string")
    p = {r.doc_id: r.predicted for r in toxicity.score(tricks, lex).collect()}
    assert p == {1: 1, 2: 1, 3: 1, 4: 0, 5: 0}
    # the same sums as a plain search of every entry at every place
    def plain(folded, lexicon):
        found = [(i, e) for i in range(len(folded)) for e in lexicon.weights if folded.startswith(e, i)]
        best = {i: max((e for j, e in found if j == i), key=len) for i, _ in found}
        spared = [(i, i + len(x) - 1) for i in range(len(folded)) for x in lexicon.exceptions if folded.startswith(x, i)]
        return sum(lexicon.weights[e] for i, e in best.items() if not any(lo <= i and i + len(e) - 1 <= hi for lo, hi in spared))

    toy = toxicity.Lexicon({" bad": 1.0, " badly ": 2.5, " worse ": 4.0, " so": 0.5}, [" not bad ", " so so ", " badly made thing "])
    for _ in range(200):
        words = " ".join(rnd.choice(["bad", "b4d", "badly", "made", "thing", "so", "worse", "not", "fine", "BADLY"]) for _ in range(rnd.randrange(30)))
        folded = toxicity.fold(words)
        assert toxicity.measure(folded, toy.automaton())[0] == pytest.approx(plain(folded, toy))
    spared = toxicity.Lexicon(lex.weights, [" blarg hunting "], lex.curve)
    assert toxicity.measure(toxicity.fold("a blarg hunting trip"), spared.automaton())[0] == 0 < toxicity.measure(toxicity.fold("a blarg trip"), spared.automaton())[0]
    assert toxicity.score(hard, lex).count() == hard.count() and toxicity.score(empty, lex).count() == 0
    kept = toxicity.keep_clean(hard, lex)
    assert kept.columns == hard.columns and kept.count() == hard.count()
    none = toxicity.learn(empty, lab)
    assert {r.predicted for r in toxicity.score(df, none).collect()} == {0}


# --- 8 ------------------------------------------------------------------------------------------------------------


def brute_url(url, rules):
    host, path = "", ""
    if url and "://" in url:
        host, path = re.match(r"([^/?#]*)([^?#]*)", url.split("://", 1)[1]).groups()
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in host)
    fit = [r for r in rules if (host == r[0] or host.endswith("." + r[0])) and path.startswith(r[1])]
    best = max(fit, key=lambda r: len(r[0] + r[1]), default=None)
    return host, path, best and best[0] + best[1], best[2] if best else "allow"


@pytest.mark.parametrize("method", ["cascade", "join"])
def test_urls(spark, sf, method):
    pages = [r.url for r in spark.read.parquet(f"{sf}/pages.parquet").select("url").collect()]
    odd = [None, "", "no scheme", "http://", "HTTP://WWW.Example.COM/en/", "http://www.example.com/en/x?q=/es/", "x://a.net/es/#y", "x://net/fr/", "x://notnet/fr/", "x://a.com", "x://a.com/", "x://é.COM/ü", "a://b://c.com/en/", "x://example.com/en", "x://.com/", "x://a.b.c.d.e.f.www.example.com/en/1"]
    rows = list(enumerate(pages + odd + odd[:3]))
    df = spark.createDataFrame(rows, "page_id long, url string").withColumn("key", F.lit("k")).withColumn("host", F.lit("h"))
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in urlrules.url_verdicts(df, method=method).collect()}
    assert got == {i: brute_url(u, urlrules.RULES) for i, u in rows}
    assert urlrules.url_verdicts(df.limit(0), method=method).count() == 0


@pytest.mark.parametrize("how", [{}, {"method": "join"}, {"most_bytes": 40}])
def test_url_list(spark, how):
    """Behind the rules a list of thousands of hosts and paths decides, exactly; so does the join that stands in for it."""
    rnd = random.Random(17)
    hosts = [f"{rnd.choice('abcdef')}{i}.{rnd.choice(['org', 'net', 'com'])}" for i in range(1500)]
    listed = [(h, rnd.choice(["/", "/ads/", "/x/y/"])) for h in hosts[:700]] + [("org", "/bad/"), (None, "/"), (hosts[3], None)]
    urls = [f"http://{rnd.choice(['', 'www.', 'a.b.'])}{rnd.choice(hosts)}{rnd.choice(['/', '/ads/1', '/x/y/z', '/fr/q', '/bad/', ''])}" for _ in range(2000)] + [None, ""]
    rows = list(enumerate(urls))
    got = {r.page_id: (r.rule, r.verdict) for r in urlrules.url_verdicts(spark.createDataFrame(rows, "page_id long, url string"), listed=spark.createDataFrame(listed, "host string, path string"), **how).collect()}
    want = {}
    for i, u in rows:
        host, path, rule, verdict = brute_url(u, urlrules.RULES)
        on = any(h and (host == h or host.endswith("." + h)) and path.startswith(p or "") for h, p in listed)
        want[i] = (rule, verdict if rule else "block" if on else "allow")
    assert got == want and 200 < sum(v == "block" for r, v in want.values() if not r) < 1800


def test_cascade_is_exact(spark):
    listed = spark.range(0, 3000, 7).select(F.concat(F.lit("k"), "id").alias("key"))
    universe = spark.range(3000).select(F.concat(F.lit("k"), "id").alias("key"))
    c = urlrules.Cascade(listed, universe, bits_per_key=4, hashes=2)
    assert len(c.levels) > 2
    got = {r[0] for r in universe.filter(c.has(F.col("key"))).collect()}
    assert got == {r[0] for r in listed.collect()}
    with pytest.raises(ValueError):
        urlrules.Cascade(listed, universe, most_bytes=10)


# --- 9 ------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("block", [4096, 40])
def test_vectors(spark, block):
    rng = np.random.default_rng(9)
    rows = []
    for g in range(12):
        centre = rng.normal(size=16)
        for _ in range(20):
            rows.append((len(rows), (centre + rng.normal(size=16) * rng.choice([0.05, 0.15, 0.3])).astype(np.float32).tolist(), g % 3))
    rows += [(len(rows) + i, rows[i % 5][1], 0) for i in range(30)]
    rows += [(1000, None, 0), (1001, [], 0), (1002, [0.0] * 16, 0), (1003, [float("nan")] * 16, 0), (1004, rows[0][1], None), (1005, [None] + [1.0] * 15, 0), (1006, [1.0, 2.0], 0), (1007, [2.0, 4.0], 0), (1008, [float("inf")] * 16, 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").withColumn("v", F.lit("clash")).withColumn("node", F.lit(3))
    ok = [(i, np.array(v, float), lab) for i, v, lab in rows if lab is not None and v and None not in v and np.isfinite(v).all() and any(v)]
    links = defaultdict(set)
    for a, x, p in ok:
        for b, y, q in ok:
            if a != b and p == q and len(x) == len(y) and x @ y / math.sqrt(x @ x) / math.sqrt(y @ y) >= 0.93:
                links[a].add(b)
    comp = {i: i for i, _, _ in rows}
    for _ in range(len(rows)):
        new = {i: min([comp[i], *(comp[j] for j in links[i])]) for i in comp}
        if new == comp:
            break
        comp = new
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in covertree.link(df, block=block).collect()}
    assert got == {i: (len(links[i]), comp[i], comp[i] == i) for i in comp}
    assert covertree.link(df.limit(0)).count() == 0


# --- 10 -----------------------------------------------------------------------------------------------------------


def brute_fp(t, k=4):
    w = (t or "").encode()
    w = bytes(c + 32 if 65 <= c <= 90 else c for c in w).split()
    s = [b" ".join(w[i : i + k]) for i in range(max(len(w) - k + 1, 1))] if w else []
    h = [xxhash.xxh64_intdigest(x, 42) for x in s]
    return sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > len(h))


def test_masks_cover():
    rnd = random.Random(10)
    for radius in (1, 3, 4):
        masks = simhash.covering_masks(radius)
        assert len(masks) == 2 ** (radius + 1) - 1
        for _ in range(3000):
            diff = sum(1 << b for b in rnd.sample(range(64), radius))
            assert any(diff & m == 0 for m in masks)


@pytest.mark.parametrize("block", [20_000, 3])
def test_simhash(spark, docs, hard, block):
    rnd = random.Random(11)
    base = prose(rnd, 400).split()
    near = []
    for i in range(40):
        w = list(base)
        for _ in range(rnd.randrange(4)):
            w[rnd.randrange(len(w))] = rnd.choice(WORDS)
        near.append((10**6 + i, " ".join(w)))
    both = docs.limit(120).union(spark.createDataFrame(near, "doc_id long, text string")).union(hard.filter("doc_id is not null").select(F.col("doc_id") + 2_000_000, "text"))
    rows = both.collect()
    fps = {(r.doc_id, r.text): brute_fp(r.text) for r in rows}
    ids = sorted({r.doc_id for r in rows})
    comp = {k: k for k in ids}
    fp_of = {k[0]: v for k, v in fps.items()}
    pairs = [(a, b) for a in ids for b in ids if a < b and (fp_of[a] ^ fp_of[b]).bit_count() <= 4]
    while True:
        new = dict(comp)
        for a, b in pairs:
            new[a] = new[b] = min(new[a], new[b])
        if new == comp:
            break
        comp = new
    got = simhash.near_duplicates(both, block=block).collect()
    assert len(got) == len(rows)
    for r in got:
        assert r.fp % (1 << 64) == fp_of[r.doc_id] and r.component_id == comp[r.doc_id]
    if block == 3:
        kept = simhash.keep_one(hard)
        assert kept.columns == hard.columns and kept.filter("doc_id is null").count() == 1
        assert simhash.near_duplicates(hard.limit(0)).count() == 0
