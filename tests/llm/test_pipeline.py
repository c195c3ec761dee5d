"""The pipeline stage by stage."""

import random

from pyspark.sql import functions as F

import corpus_pipeline as P
from taxotime.llm import bpe, decontaminate, linedup, simhash, toxicity
from taxotime.llm.queries import tokenizer_path


def shingles(text):
    w = (text or "").encode().lower().split()
    return {tuple(w[i : i + 5]) for i in range(max(len(w) - 4, 1))} if w else set()


def alike(a, b):
    return len(a & b) >= 0.8 * len(a | b) - 1e-9


def test_near_copies_are_found(spark):
    """Recall of pairs of similarity 0.8 and more, and no pair below it goes."""
    rnd = random.Random(8)
    words = [a + b + c for a in ("ka", "lo", "mi", "ne") for b in ("da", "fe", "go", "hi") for c in ("", "s", "t", "n")]
    vocabulary = [a + b for a in words for b in words[:20]]
    docs = []
    for _ in range(60):
        base = [rnd.choice(vocabulary) for _ in range(rnd.randrange(60, 600))]
        docs.append(base)
        for _ in range(rnd.choice([1, 2, 4])):
            share = rnd.choice([0.003, 0.01, 0.02, 0.03, 0.08])
            docs.append([rnd.choice(vocabulary) if rnd.random() < share else w for w in base])
    rnd.shuffle(docs)
    rows = [(i, " ".join(w)) for i, w in enumerate(docs)] + [(1000, docs[3][0]), (1001, " ".join(docs[7]).upper()), (1002, None), (1003, ""), (1004, None), (None, " ".join(docs[7]))]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumns({c: F.lit(1) for c in ("node", "fp", "copy", "_k", "_d", "group")})
    kept = simhash.keep_one(df, share=2, few=0)
    assert sorted(map(tuple, simhash.copies(df).collect())) == sorted(map(tuple, simhash.copies(df, few=0).collect()))
    assert kept.columns == df.columns and simhash.keep_one(df.limit(0)).count() == 0
    left = {r.doc_id for r in kept.collect()}
    assert None in left and 1002 in left and not left & {1001, 1003, 1004}
    sets = {i: shingles(t) for i, t in rows if i is not None and i < 1000}
    pairs = [(a, b) for a in sets for b in sets if a < b and alike(sets[a], sets[b])]
    assert len(pairs) > 60 and sum(not (a in left and b in left) for a, b in pairs) >= 0.9 * len(pairs)
    for d in sets:
        assert d in left or any(alike(sets[d], sets[e]) for e in sets if e < d and e in left)


HARD = [(1, None), (2, ""), (3, " \n "), (4, "word " * 30_000), (5, "same words here are five"), (5, "same words here are five"), (None, "no id"), (7, "x"), (8, "é" * 3000)]


def test_stages_take_hard_rows(spark, sf):
    """Nulls, empty and long texts, repeated ids, more columns and no rows at all, in every stage."""
    df = spark.createDataFrame([(i, t, None, None, None) for i, t in HARD], "doc_id long, text string, lang string, source string, n_chars long")
    df = df.withColumns({c: F.lit("z") for c in ("_gone", "_bad", "key", "line", "row", "score", "_k", "_d", "h", "es")})
    for name, stage in P.STAGES[:-1]:
        out = stage(spark, df, sf)
        assert out.columns == df.columns, name
        assert {r.doc_id for r in out.collect()} <= {r[0] for r in HARD}
        assert stage(spark, df.limit(0), sf).count() == 0, name
    assert P.STAGES[-1][1](spark, df, sf).count() == len(HARD) and P.STAGES[-1][1](spark, df.limit(0), sf).count() == 0


def test_stages(spark, sf):
    assert [n for n, _ in P.STAGES] == ["toxicity", "line dedup", "near-dedup", "decontamination", "encoding"]
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, labels = docs.columns, spark.read.parquet(f"{sf}/labels.parquet")
    kept = [docs]
    for _, stage in P.STAGES:
        kept.append(P.staged(stage(spark, kept[-1], sf), "test"))
    for df in kept[1:5]:
        assert df.columns == columns
    lex = toxicity.learn(docs, labels)
    bad = {r.doc_id for r in toxicity.score(docs, lex).filter("predicted = 1").collect()}
    ids = [{r.doc_id for r in df.select("doc_id").collect()} for df in kept]
    assert ids[0] - ids[1] == bad and bad
    assert ids[2] == ids[1]
    gone = {(r.doc_id, r.line) for r in linedup.later_matches(kept[1]).collect()}
    before = {r.doc_id: r.text for r in kept[1].collect()}
    after = {r.doc_id: r.text for r in kept[2].collect()}
    assert all(after[d] == "\n".join(x for k, x in enumerate(t.split("\n")) if (d, k) not in gone) for d, t in before.items())
    assert ids[3] == ids[2] - {r.doc_id for r in simhash.copies(kept[2]).collect()}
    sets = {d: shingles(t) for d, t in after.items()}
    order = sorted(ids[2])
    for i, d in enumerate(order):
        if d not in ids[3]:  # what goes is similar enough to something that stays
            assert any(alike(sets[d], sets[e]) for e in order[:i] if e in ids[3])
    leaks = {r.doc_id for r in decontaminate.leaks(kept[3], spark.read.parquet(f"{sf}/benchmark.parquet")).collect()}
    assert ids[4] == ids[3] - leaks
    assert sorted(map(str, kept[5].collect())) == sorted(map(str, bpe.encode(kept[4], tokenizer_path()).collect()))


def test_run(spark, sf):
    assert P.run(spark, sf).count() > 0
