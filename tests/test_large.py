"""What only larger or odd inputs show: joins planned by a file's size, the first key, streams of several batches."""

from collections import Counter
from itertools import permutations, product

import numpy as np
import pytest

from pyspark.sql import functions as F

from taxotime.functions import timeline
from taxotime.operators import history
from taxotime.plans import queries as Q
from taxotime.sources import io
from taxotime.streaming import stream


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_open_ends_are_not_cut_endlessly(spark):
    """A row a bucket up to the latest start of all, and no broadcast of the cut rows."""
    rows = [(1, "2001-01-01", "9999-12-31"), (1, "1999-01-01", "2001-01-01"), (2, "2000-01-01", "9999-12-31")]
    df = spark.createDataFrame(rows, "k int, f string, t string").select("k", F.col("f").cast("timestamp_ntz").alias("valid_from"), F.col("t").cast("timestamp_ntz").alias("valid_to"))
    j = timeline.overlap_join(df, df, ["k"], 30)
    got = sorted((r.k, f"{r.valid_from:%Y-%m-%d}", f"{r.valid_to:%Y-%m-%d}") for r in j.collect())
    assert got == sorted(rows)
    assert "BroadcastHashJoin" not in plan(j)
    metrics = []

    def walk(p):
        if p.nodeName() == "Generate":
            metrics.append(p.metrics().get("numOutputRows").get().value())
        for i in range(p.children().size()):
            walk(p.children().apply(i))
        if p.nodeName() == "AdaptiveSparkPlan":
            walk(p.executedPlan())
        elif "QueryStage" in p.nodeName():
            walk(p.plan())

    walk(j._jdf.queryExecution().executedPlan())
    assert metrics and max(metrics) < 100


def test_query_mix_asks_for_the_first_customer(spark, tmp_path, sf, duck):
    """The customer of number 0 is a hundredth one too; no change touches it here."""
    for t in ("region", "nation", "customer", "orders", "events"):
        df = spark.read.schema(io.TABLES[t]).parquet(f"{sf}/{t}.parquet")
        (df.filter("user_id != 0") if t == "events" else df).coalesce(1).write.parquet(f"{tmp_path}/{t}.parquet")
    got = {(r.as_of, r.cx, r.depth): r.answers for r in Q.QUERIES["query_mix"](spark, str(tmp_path)).collect()}
    assert {cx for _, cx, _ in got if cx.startswith("C")} == {"C0", "C100"}
    own = duck.execute("SELECT count(*) FROM (SELECT o_orderkey, o_orderdate, lead(o_orderdate, 1, TIMESTAMP '9999-12-31') OVER (ORDER BY o_orderdate, o_orderkey) AS n FROM orders WHERE o_custkey = 0) WHERE o_orderkey % 10 < 7 AND o_orderdate <= TIMESTAMP '1998-06-01' AND TIMESTAMP '1998-06-01' < n").fetchone()[0]
    assert got["1998-06-01", "C0", 0] == own


def test_sessions_of_several_batches(spark, tmp_path):
    """Bursts that later batches extend, join or precede; the driver gets none of them."""
    days = [[("a", 1, 0), ("a", 1, 14), ("b", 2, 3)], [("c", 1, 7), ("d", 2, 20)], [("e", 1, -3), ("f", 3, None), ("g", 3, None)]]
    for k, rows in enumerate(days):
        df = spark.createDataFrame([(u, h) for _, u, h in rows], "user_id bigint, h int")
        at = F.timestamp_add("HOUR", F.col("h"), F.expr("TIMESTAMP_NTZ '2024-01-02 00:00:00'"))
        io_ = df.select(F.lit(k).cast("bigint").alias("event_id"), at.alias("ts"), "user_id", F.lit("click").alias("event_type"), F.lit(0.0).alias("value"), F.lit("{}").alias("props"))
        io_.coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    feed = spark.readStream.schema(io.TABLES["events"]).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    w = stream.SessionWriter(spark, f"{tmp_path}/out", "8 hours")
    w.start(feed, f"{tmp_path}/state").awaitTermination()
    got = Counter((r.user_id, str(r.start)[8:13] if r.start else None, r.n) for r in w.state().collect())
    assert got == Counter({(1, "01 21", 4): 1, (2, "02 03", 1): 1, (2, "02 20", 1): 1, (3, None, 1): 2})


def test_neighbours_tell_trees(spark):
    """All codes of up to four classes: right where each has its level less one above it, one of them a level above."""
    for n in range(1, 5):
        pre = np.arange(1, n + 1)
        for post in map(np.array, permutations(range(1, n + 1))):
            for lev in map(np.array, product(range(1, n + 1), repeat=n)):
                over = (pre[None, :] < pre[:, None]) & (post[None, :] > post[:, None])
                tree = (lev == 1 + over.sum(1)).all() and (over & (lev[None, :] == lev[:, None] - 1)).sum() == n - 1
                rows = np.stack([pre, post, lev, np.zeros(n), np.full(n, 9)]).astype(np.int64)
                got = sum(len(history.misplaced(rows, side, 0)[0]) for side in (0, 1))
                assert (got == 0) == tree, rows


def test_codes_that_are_wrong_for_a_while(spark):
    """Codes missing or held twice for a part of the time, and periods that overlap in another file."""
    day = lambda x: f"20{x:02d}-01-01 00:00:00"
    good = [("a", 1, 3, 1, 0, 20), ("b", 2, 1, 2, 0, 20), ("c", 3, 2, 2, 0, 20)]
    cases = {
        (): good,
        (("pre is no permutation", None, day(5)), ("post is no permutation", None, day(5))): [good[0], ("b", 2, 1, 2, 0, 5), ("b", 2, 1, 2, 8, 20), good[2]],
        (("overlapping periods", "b", day(3)), ("pre is no permutation", None, day(3)), ("post is no permutation", None, day(3))): [good[0], ("b", 2, 1, 2, 0, 6), ("b", 2, 1, 2, 3, 6), ("b", 2, 1, 2, 6, 20), good[2]],
    }
    for want, rows in cases.items():
        tree = spark.createDataFrame([("o", c, p, q, l, day(f), day(t)) for c, p, q, l, f, t in rows], "ontology string, class_id string, pre bigint, post bigint, lev int, f string, t string")
        tree = tree.withColumns({"valid_from": F.col("f").cast("timestamp_ntz"), "valid_to": F.col("t").cast("timestamp_ntz")}).drop("f", "t")
        got = {(r.rule, r.class_id, str(r.valid_from)) for r in history.violations(tree).collect()}
        assert {g for g in got if not g[0].startswith("level")} == set(want), got
    v = history.suspect_periods(tree)
    assert not any(x in plan(v) for x in ("Generate", "Expand", "BroadcastNestedLoopJoin", "Join"))


@pytest.mark.parametrize("name", ["create_root", "delete_leaf", "ex_history_t1", "ex_history_t2", "ex_history_t3", "ex_inheritance"])
def test_examples_on_a_given_table(spark, sf, duck, name):
    """They read the customers: a row each at least, less the one that goes."""
    df = Q.QUERIES[name](spark, sf)
    want = duck.execute(Q.ORACLES[name])
    cols = [c[0] for c in want.description]
    got = Counter(map(tuple, df.select(*cols).collect()))
    assert got == Counter(want.fetchall())
    assert sum(got.values()) >= duck.execute("SELECT count(*) FROM customer").fetchone()[0]
