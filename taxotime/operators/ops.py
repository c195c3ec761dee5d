"""Analytic operators around hierarchies: roll-ups, pivots, nearest and top classes, set operations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import nav
from ..sources.shared import staged
from . import history


def class_usage(index: DataFrame, exact: bool = True) -> DataFrame:
    """(class_id, refs, resources) by class."""
    n = F.countDistinct("resource_id") if exact else F.approx_count_distinct("resource_id")
    return index.groupBy("class_id").agg(F.count(F.lit(1)).alias("refs"), n.alias("resources"))


def subtree_sum(facts: DataFrame, snap: DataFrame, measure: str) -> DataFrame:
    """(ontology, class_id, total): a measure summed over each class and all below it.

    Facts (class_id, perhaps ontology) are summed by class first. The hierarchy's rows carry running sums in preorder; a
    subtree is a stretch of pre, so its total is the difference of two of them. Only hierarchy rows are windowed, in blocks.
    """
    key = [c for c in ("ontology", "class_id") if c in facts.columns]
    per = facts.groupBy(*key).agg(F.sum(measure).alias("own"))
    run = staged(nav.prefix_sums(snap.join(per, key, "left"), F.coalesce("own", F.lit(0)), "upto"), "prefix-sums")
    size = nav.subtree_size(F.col("pre"), F.col("post"), F.col("lev"))
    ends = run.select("ontology", F.col("pre").alias("e_pre"), F.col("upto").alias("e_upto"))
    j = run.withColumn("e_pre", F.col("pre") + size).join(ends, ["ontology", "e_pre"])
    return j.select("ontology", "class_id", (F.col("e_upto") - F.col("upto") + F.coalesce("own", F.lit(0))).alias("total"))


def rollup_levels(df: DataFrame, cols: list[str], measure: str) -> DataFrame:
    return df.rollup(*cols).agg(F.sum(measure).alias("total"), F.count(F.lit(1)).alias("n"))


def cube_level_year(tree: DataFrame) -> DataFrame:
    """(lev, year, n): history rows by level and year of start, with all sums."""
    return tree.withColumn("year", F.year("valid_from")).cube("lev", "year").agg(F.count(F.lit(1)).alias("n"))


def pivot_versions(tree: DataFrame, times: list[str]) -> DataFrame:
    """(class_id, one column a time with the preorder code): classes against versions."""
    at = tree.sparkSession.createDataFrame([(t,) for t in times], "t string").withColumn("at", F.col("t").cast("timestamp_ntz"))
    j = tree.join(F.broadcast(at), (F.col("valid_from") <= F.col("at")) & (F.col("at") < F.col("valid_to")))
    return j.groupBy("class_id").pivot("t", times).agg(F.first("pre"))


def nearest_ancestors(snap: DataFrame, class_id: str, k: int) -> DataFrame:
    return nav.ancestors(snap, class_id).orderBy("steps").limit(k)


def topk_per_class(df: DataFrame, key: str, by: list, k: int) -> DataFrame:
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(key).orderBy(*by))).filter(F.col("rank") <= k)


def sample_classes(snap: DataFrame, one_in: int, salt: int = 0) -> DataFrame:
    """A fixed part of the classes, by hash: the same on every run."""
    return snap.filter(F.pmod(F.xxhash64("class_id", F.lit(salt)), F.lit(one_in)) == 0)


def in_both(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.intersect(b)


def only_first(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.exceptAll(b)


def moved(tree: DataFrame, one, two) -> DataFrame:
    """(ontology, class_id, before, after): classes with another parent."""
    a, b = (nav.parents(history.snapshot(tree, t)).withColumnRenamed("parent_id", n) for t, n in ((one, "before"), (two, "after")))
    return a.join(b, ["ontology", "class_id"]).filter(~F.col("before").eqNullSafe(F.col("after")))


def lca_agg(snap: DataFrame, members: DataFrame, group: str) -> DataFrame:
    """(ontology, group, lca): the nearest class above (or at) all classes of each group of ``members(group, class_id)``.

    It is that of the first in preorder and the last in postorder, so a group is two aggregates and one pair."""
    key = [c for c in ("ontology", "class_id") if c in members.columns]
    ends = members.select(group, *key).join(snap, key).groupBy("ontology", group).agg(F.min_by("class_id", "pre").alias("a"), F.max_by("class_id", "post").alias("b"))
    found = nav.lca(snap, ends.select("ontology", "a", "b").distinct())
    return ends.join(found, ["ontology", "a", "b"]).select("ontology", group, "lca")


def ranked_classes(df: DataFrame, key: str, by: list) -> DataFrame:
    """``df`` with its row number, ranks with and without gaps, quarter and relative rank inside each key."""
    w = Window.partitionBy(key).orderBy(*by)
    return df.withColumns({"row": F.row_number().over(w), "rank": F.rank().over(w), "dense": F.dense_rank().over(w), "quarter": F.ntile(4).over(w), "share": F.percent_rank().over(w)})


def moving_sum(df: DataFrame, key: str, at_day: str, value: str, days: int) -> DataFrame:
    """``df`` with the sum of a value over the last ``days`` days of its key, by a frame of days, not of rows."""
    w = Window.partitionBy(key).orderBy(at_day).rangeBetween(1 - days, 0)
    return df.withColumn("moving", F.sum(value).over(w))
