"""Navigation on pre, post and level codes. Ancestors and descendants are inequalities; a subtree is a range of pre."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.shared import staged
from .timeline import valid_at


def is_descendant(a: str, b: str) -> Column:
    """``b`` is a proper descendant of ``a`` (aliases)."""
    return (F.col(f"{a}.pre") < F.col(f"{b}.pre")) & (F.col(f"{b}.post") < F.col(f"{a}.post"))


def is_ancestor(a: str, b: str) -> Column:
    return is_descendant(b, a)


def is_ancestor_or_self(a: str, b: str) -> Column:
    """``b`` is ``a`` or above it."""
    return (F.col(f"{b}.pre") <= F.col(f"{a}.pre")) & (F.col(f"{a}.post") <= F.col(f"{b}.post"))


def subtree_size(pre: Column, post: Column, lev: Column) -> Column:
    """Proper descendants."""
    return post - pre + lev - 1


def last_pre(post: Column, lev: Column) -> Column:
    """The greatest pre in the subtree, itself included."""
    return post + lev - 1


def is_leaf(pre: Column, post: Column, lev: Column) -> Column:
    return subtree_size(pre, post, lev) == 0


def in_region(pre: Column, post: Column, lo: tuple[Column, Column], hi: tuple[Column, Column]) -> Column:
    return pre.between(lo[0], lo[1]) & post.between(hi[0], hi[1])


def at_time(tree: DataFrame, at) -> DataFrame:
    return tree.filter(valid_at(at)).select("ontology", "class_id", "pre", "post", "lev")


def _one(snap: DataFrame, class_id: str) -> DataFrame:
    return F.broadcast(snap.filter(F.col("class_id") == class_id).select(*[F.col(c).alias(f"x_{c}") for c in snap.columns]))  # at most one row for each ontology


def descendants(snap: DataFrame, class_id: str) -> DataFrame:
    """Proper descendants: a range of pre, so sorted files are pruned."""
    j = snap.join(_one(snap, class_id), (F.col("ontology") == F.col("x_ontology")) & F.col("pre").between(F.col("x_pre") + 1, last_pre(F.col("x_post"), F.col("x_lev"))))
    return j.select(*snap.columns)


def ancestors(snap: DataFrame, class_id: str, depth: int | None = None, with_self: bool = False) -> DataFrame:
    above = (F.col("pre") <= F.col("x_pre")) & (F.col("post") >= F.col("x_post"))
    if not with_self:
        above &= F.col("pre") < F.col("x_pre")
    if depth is not None:
        above &= F.col("x_lev") - F.col("lev") <= depth
    return snap.join(_one(snap, class_id), (F.col("ontology") == F.col("x_ontology")) & above).select(*snap.columns, (F.col("x_lev") - F.col("lev")).alias("steps"))


def children(snap: DataFrame, class_id: str) -> DataFrame:
    top = _one(snap, class_id)
    below = (F.col("ontology") == F.col("x_ontology")) & F.col("pre").between(F.col("x_pre") + 1, last_pre(F.col("x_post"), F.col("x_lev")))
    return snap.join(top, below & (F.col("lev") == F.col("x_lev") + 1)).select(*snap.columns)


def siblings(snap: DataFrame, class_id: str) -> DataFrame:
    parent = parents(snap)
    own = F.broadcast(parent.filter(F.col("class_id") == class_id).select(F.col("ontology").alias("o"), F.col("parent_id").alias("p")))  # at most one row for each ontology
    same = parent.join(own, (F.col("ontology") == F.col("o")) & F.col("parent_id").eqNullSafe(F.col("p")))
    return same.filter(F.col("class_id") != class_id).select("ontology", "class_id")


def parents(snap: DataFrame, block: int = 1 << 16) -> DataFrame:
    """(ontology, class_id, parent_id) recovered from codes: of the level above, the last to start before.

    For every pair of neighbouring levels a window over a block of preorder codes sees the last class of the level above;
    where a block has none before a class, the last one of the blocks before it counts, from one row a block. So no task
    holds a level, however many classes it has.
    """
    both = snap.select("ontology", "class_id", "pre", F.col("lev").alias("pair"), F.lit(None).cast("string").alias("up")).unionByName(
        snap.select("ontology", F.lit(None).cast("string").alias("class_id"), "pre", (F.col("lev") + 1).alias("pair"), F.col("class_id").alias("up"))
    )
    key = ["ontology", "pair", "block"]
    both = both.withColumn("block", F.floor(F.col("pre") / block))
    w = Window.partitionBy(*key).orderBy("pre").rowsBetween(Window.unboundedPreceding, -1)
    over = Window.partitionBy("ontology", "pair").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    last = both.groupBy(*key).agg(F.max_by("up", F.when(F.col("up").isNotNull(), F.col("pre"))).alias("last")).withColumn("carry", F.last("last", ignorenulls=True).over(over))
    here = both.withColumn("near", F.last("up", ignorenulls=True).over(w)).filter("class_id is not null")
    return here.join(last.select(*key, "carry"), key).select("ontology", "class_id", F.coalesce("near", "carry").alias("parent_id"))


def closure(snap: DataFrame, of: DataFrame | None = None, most_levels: int = 200) -> DataFrame:
    """(ontology, class_id, above, steps): every class, or those ``of(ontology, class_id)``, with itself and all classes above
    it, from parent to parent.

    Equi-joins only, one a level; a class has a row for each level, so the result is the hierarchy times its depth."""
    up = staged(parents(snap).filter("parent_id is not null").select("ontology", F.col("class_id").alias("above"), "parent_id"), "parents")
    now = (snap if of is None else of).select("ontology", "class_id", F.col("class_id").alias("above"), F.lit(0).alias("steps"))
    found = [now]
    for _ in range(most_levels):
        now = staged(now.join(up, ["ontology", "above"]).select("ontology", "class_id", F.col("parent_id").alias("above"), (F.col("steps") + 1).alias("steps")), "above")
        if now.isEmpty():
            return reduce(DataFrame.unionByName, found)
        found.append(now)
    raise ValueError(f"more than {most_levels} levels")


def leaves(snap: DataFrame) -> DataFrame:
    return snap.filter(is_leaf(F.col("pre"), F.col("post"), F.col("lev")))


def lca(snap: DataFrame, pairs: DataFrame) -> DataFrame:
    """(ontology, a, b, lca) for ``pairs(a, b)``, perhaps with ontology: the nearest class above (or at) both ends.

    Both ends meet over the classes above them, in joins by class; pairs without ontology are asked of every hierarchy that
    holds both."""
    up = staged(closure(snap), "closure")
    key = [c for c in ("ontology",) if c in pairs.columns]
    one = pairs.join(up.select("ontology", F.col("class_id").alias("a"), F.col("above").alias("lca"), F.col("steps").alias("i")), [*key, "a"])
    two = one.join(up.select("ontology", F.col("class_id").alias("b"), F.col("above").alias("lca")), ["ontology", "b", "lca"])
    return two.groupBy("ontology", "a", "b").agg(F.min_by("lca", "i").alias("lca"))


def contained(points: DataFrame, ranges: DataFrame, bucket: int = 4_096) -> DataFrame:
    """``points(ontology, pre, ...)`` with the ``ranges(ontology, lo, hi, ...)`` of preorder codes that hold them.

    Ranges are cut into buckets, and points meet them by hierarchy and bucket in an equi-join, so neither side need be small.
    All subtrees of a hierarchy are its classes and, for each level, one cut every ``bucket`` codes."""
    cut = ranges.select("*", F.explode(F.sequence(F.floor(F.col("lo") / bucket), F.floor(F.col("hi") / bucket))).alias("_b"))
    met = points.withColumn("_b", F.floor(F.col("pre") / bucket)).join(cut, ["ontology", "_b"])
    return met.filter(F.col("pre").between(F.col("lo"), F.col("hi"))).drop("lo", "hi", "_b")


def join_descendants(facts: DataFrame, snap: DataFrame, wanted: list[str] | DataFrame) -> DataFrame:
    """Facts (ontology, pre, ...) with the class ``top`` of ``wanted`` that they are below or at."""
    tops = snap.filter(F.col("class_id").isin(wanted)) if isinstance(wanted, list) else snap.join(wanted, [c for c in ("ontology", "class_id") if c in wanted.columns], "left_semi")
    return contained(facts, tops.select("ontology", F.col("class_id").alias("top"), F.col("pre").alias("lo"), last_pre(F.col("post"), F.col("lev")).alias("hi")))


def on_path(class_id: Column, ids: list[str]) -> Column:
    """Whether a class is one of those on a path."""
    return class_id.isin(ids)


def prefix_sums(df: DataFrame, value: Column, name: str, block: int = 1 << 16) -> DataFrame:
    """``df(ontology, pre, ...)`` with the sum of ``value`` over all rows of its hierarchy up to its pre: sums inside blocks of
    codes and, from one row a block, of the blocks before."""
    dealt = df.withColumns({"_block": F.floor(F.col("pre") / block), "_v": value})
    inside = F.sum("_v").over(Window.partitionBy("ontology", "_block").orderBy("pre").rowsBetween(Window.unboundedPreceding, 0))
    over = Window.partitionBy("ontology").orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
    total = dealt.groupBy("ontology", "_block").agg(F.sum("_v").alias("_t"))
    total = total.select("ontology", "_block", F.coalesce(F.sum("_t").over(over), F.lit(0)).alias("_before"))
    return dealt.withColumn("_in", inside).join(total, ["ontology", "_block"]).withColumn(name, F.col("_in") + F.col("_before")).drop("_block", "_v", "_in", "_before")
