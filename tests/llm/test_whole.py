"""The operators do their whole job: cases that a cut would lose."""

import numpy as np

from taxotime.llm import pitmanyor, queries


def test_short_lines(spark, tmp_path):
    """Lines of one to four words go too, as op4_lines is registered."""
    texts = ["Home\nabout us\nmenu", "home\nus About us\na b c d\nb", "a b c\nd c b a\n\nb\nmenu", "\n\nmenu x"] * 2
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    seen, want = [], {}
    for i, t in enumerate(texts):
        want[i] = []
        for k, line in enumerate(t.split("\n")):
            s = set(line.lower().split())
            if any(len(s & x) >= 0.8 * len(s | x) for x in seen):
                want[i].append(k)
            if s:
                seen.append(s)
    got = {r.doc_id: r.removed for r in queries.op4_lines(spark, str(tmp_path)).collect()}
    assert got == want and want[1] == [0, 1]


def test_spelling_order_is_fixed(spark):
    """A corpus of very many spellings has the same spelling model as a small one."""
    letters = np.random.default_rng(1).integers(97, 123, (60_000, 8)).astype(np.uint8)
    letters[:, 7] = 32
    size = len(letters) // 16
    texts = [(i, letters[i * size : (i + 1) * size].tobytes().decode()) for i in range(16)]
    for rows in (texts, texts[:1]):
        model, _, _ = pitmanyor.train(spark.createDataFrame(rows, "doc_id long, text string"))
        assert [len(s.cells) for s in model.spelling] == [pitmanyor.ORDER + 1] * 2
