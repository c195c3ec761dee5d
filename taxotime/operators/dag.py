"""Hierarchies with several parents: a spanning tree, and an extra instance for each further parent.

Every class has one tree instance with its subtree; a further parent gets a childless instance of the class. What is
below a class is what is below any of its instances, hopping from a childless instance to the class's tree instance.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import nav
from ..functions.timeline import coalesce
from ..schemas import DAG, conform
from ..sources.shared import staged
from . import encode


def encode_dag(edges: DataFrame, ontology: str) -> DataFrame:
    """Instances (schema DAG) from edges (class_id, parent_id); the tree edge of a class is that of its least parent."""
    w = Window.partitionBy("class_id").orderBy("parent_id")
    ranked = edges.distinct().withColumn("n", F.row_number().over(w))
    inst = F.when(F.col("n") == 1, F.col("class_id")).otherwise(F.concat("class_id", F.lit("@"), "parent_id"))
    nodes = ranked.select(inst.alias("inst"), "class_id", "parent_id", (F.col("n") == 1).alias("is_tree"))
    coded = encode.encode_tree(nodes.select(F.col("inst").alias("class_id"), "parent_id", F.col("inst").alias("sort_key")), ontology)
    return conform(coded.withColumnRenamed("class_id", "inst_id").join(nodes.select(F.col("inst").alias("inst_id"), "class_id", "is_tree"), "inst_id"), DAG)


def _subtrees(rows: DataFrame, *keep: str) -> DataFrame:
    return rows.select("ontology", *keep, F.col("pre").alias("lo"), nav.last_pre(F.col("post"), F.col("lev")).alias("hi"))


def reachable(dag: DataFrame, top: str, most_hops: int = 64) -> DataFrame:
    """(class_id, hops): all classes below ``top``; each round takes whole subtrees, and hops once for all instances.

    The subtrees of a round are ranges of preorder codes that instances meet by buckets, so a front may be most of the DAG."""
    found = dag.limit(0).select("class_id", F.lit(0).alias("hops"))
    front = dag.filter((F.col("class_id") == top) & F.col("is_tree"))
    for hop in range(most_hops):
        tops = _subtrees(front).withColumn("_from", F.col("lo"))
        below = nav.contained(dag.select("ontology", "pre", "class_id", "is_tree"), tops).filter(F.col("pre") > F.col("_from")).select("class_id", "is_tree").distinct()
        below = staged(below, "below")
        new = below.select("class_id").distinct().join(found, "class_id", "left_anti").withColumn("hops", F.lit(hop))
        new = staged(new, "reach")
        if new.isEmpty():
            return found
        found = staged(found.unionByName(new), "found")
        jump = below.filter("NOT is_tree").select("class_id").distinct().join(new.select("class_id"), "class_id", "left_semi")
        front = dag.filter("is_tree").join(jump, "class_id", "left_semi")
    if not front.isEmpty():
        raise ValueError(f"more than {most_hops} hops")
    return found


def ancestors(dag: DataFrame, class_id: str, most_hops: int = 64) -> DataFrame:
    """(class_id, steps): all classes above, with the fewest steps: from each instance up, then from theirs."""
    found = dag.select("class_id", F.lit(0).alias("steps")).limit(0)
    trees = _subtrees(dag, "class_id", "lev").withColumnsRenamed({"class_id": "above", "lev": "a_lev"}).withColumn("a_pre", F.col("lo"))
    front = dag.filter(F.col("class_id") == class_id).select("ontology", "pre", "lev", F.lit(0).alias("s"))
    for _ in range(most_hops):
        up = nav.contained(front, trees).filter(F.col("a_pre") < F.col("pre"))
        now = up.groupBy(F.col("above").alias("class_id")).agg(F.min(F.col("s") + F.col("lev") - F.col("a_lev")).alias("steps"))
        both = staged(found.unionByName(now).groupBy("class_id").agg(F.min("steps").alias("steps")), "above")
        better = staged(both.join(found.withColumnRenamed("steps", "old"), "class_id", "left").filter("old IS NULL OR steps < old").select("class_id", "steps"), "better")
        found = both
        if better.isEmpty():
            break
        front = dag.filter("NOT is_tree").join(better, "class_id").select("ontology", "pre", "lev", F.col("steps").alias("s"))
    else:
        if not front.isEmpty():
            raise ValueError(f"more than {most_hops} hops")
    return found


def resolve(dag: DataFrame, class_id: str, depth: int | None) -> DataFrame:
    """The classes of a pattern: those above within ``depth`` steps by the shortest way, and the class itself."""
    up = ancestors(dag, class_id)
    up = up if depth is None else up.filter(F.col("steps") <= depth)
    own = dag.filter((F.col("class_id") == class_id) & F.col("is_tree")).select("class_id", F.lit(0).cast("bigint").alias("steps"))
    return own.unionByName(up.select("class_id", F.col("steps").cast("bigint").alias("steps")))


def resolve_over(edges: DataFrame, class_id: str, depth: int | None = None, most_hops: int = 64) -> DataFrame:
    """(class_id, valid_from, valid_to): when each class is above ``class_id`` within ``depth`` steps, in a hierarchy of
    several parents whose ``edges(class_id, parent_id, valid_from, valid_to)`` come and go; the class itself while it has an
    edge, to a parent or, as a root, to none.

    From parent to parent the periods of the edges are intersected; a way that lasts at no time ends there. By the fewest
    steps means: within the depth at a time if some way of that many edges lasts then."""
    e = edges.filter("valid_from < valid_to")
    now = coalesce(e.filter(F.col("class_id") == class_id).select("class_id", "valid_from", "valid_to"), ["class_id"])
    found = [now]
    up = e.filter("parent_id is not null").select(F.col("class_id").alias("_c"), "parent_id", F.col("valid_from").alias("_f"), F.col("valid_to").alias("_t"))
    hops = 0
    while depth is None or hops < depth:
        if hops == most_hops:
            raise ValueError(f"more than {most_hops} hops")
        hops += 1
        met = now.join(up, F.col("class_id") == F.col("_c")).select(F.col("parent_id").alias("class_id"), F.greatest("valid_from", "_f").alias("valid_from"), F.least("valid_to", "_t").alias("valid_to"))
        now = staged(coalesce(met, ["class_id"]), "up")
        if now.isEmpty():
            break
        found.append(now)
    return coalesce(reduce(DataFrame.unionByName, found), ["class_id"])
