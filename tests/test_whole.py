"""Registered queries take all rows: compared with brute force in Python, which shares nothing with their SQL."""

from collections import Counter

import pytest

from taxotime.operators import dag
from taxotime.plans import queries as Q
from taxotime.plans import workloads as W


def test_lca_pairs(spark, sf):
    region = {r.n_nationkey: r.n_regionkey for r in spark.read.parquet(f"{sf}/nation.parquet").collect()}
    nation = {r.c_custkey: r.c_nationkey for r in spark.read.parquet(f"{sf}/customer.parquet").collect()}
    want = set()
    for a, x in nation.items():
        if a + 1 in nation:
            y = nation[a + 1]
            want.add((f"C{a}", f"C{a + 1}", f"N{x}" if x == y else f"R{region[x]}" if region[x] == region[y] else "W"))
    got = [(r.a, r.b, r.lca) for r in Q.lca_pairs(spark, sf).select("a", "b", "lca").collect()]
    assert len(got) == len(want) and set(got) == want
    assert len(want) > len(nation) // 2


def test_overlap_join(spark, sf, duck):
    classes = {}
    for h in W.geo_history(spark, sf).select("class_id", "pre", "valid_from", "valid_to").collect():
        classes.setdefault(h.class_id, []).append(h)
    want = Counter()
    resources = W.dossiers(spark, sf).select("resource_id", "version", "class_id", "valid_from", "valid_to").collect()
    for r in resources:
        for h in classes.get(r.class_id, []):
            lo, hi = max(r.valid_from, h.valid_from), min(r.valid_to, h.valid_to)
            if lo < hi:
                want[r.resource_id, r.version, h.pre, f"{lo:%Y-%m-%d}", f"{hi:%Y-%m-%d}"] += 1
    cols = ["resource_id", "version", "pre", "valid_from", "valid_to"]
    assert Counter(map(tuple, Q.overlap_join(spark, sf).select(*cols).collect())) == want
    assert {r.resource_id for r in resources} >= {k[0] for k in want} and any(k[0] % 10 for k in want)
    assert Counter(duck.execute(f"SELECT {', '.join(cols)} FROM ({Q.ORACLES['overlap_join']})").fetchall()) == want


def test_dag_hops_do_not_end_silently(spark):
    """B reaches D, and D its ancestor B, only over the further instance of C."""
    edges = [("R", None), ("A", "R"), ("B", "R"), ("C", "A"), ("C", "B"), ("D", "C")]
    d = dag.encode_dag(spark.createDataFrame(edges, "class_id string, parent_id string"), "x").persist()
    assert {r.class_id for r in dag.reachable(d, "B").collect()} == {"C", "D"}
    assert {r.class_id for r in dag.ancestors(d, "D").collect()} == {"A", "B", "C", "R"}
    for cut in (lambda: dag.reachable(d, "B", most_hops=1), lambda: dag.ancestors(d, "D", most_hops=1)):
        with pytest.raises(ValueError):
            cut()
