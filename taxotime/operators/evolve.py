"""The three change primitives on one version, as projections given the target's codes (P, Q, L)."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..schemas import InvalidChange


@dataclass(frozen=True)
class Target:
    pre: int
    post: int
    lev: int

    @property
    def below(self) -> int:
        return self.post - self.pre + self.lev - 1


def recode(op: str, t: Target, pre: Column, post: Column, lev: Column) -> tuple[Column, Column, Column]:
    """Codes after the change; they hold for every class but a deleted target."""
    if op == "under":
        later = post >= t.post
        return pre + (later & (pre > t.pre)).cast("int"), post + later.cast("int"), lev
    if op == "over":
        from_here = pre >= t.pre
        return pre + from_here.cast("int"), post + (post > t.post).cast("int"), (lev + (from_here & (post <= t.post)).cast("int")).cast("int")
    if op == "delete":
        behind = pre > t.pre
        return pre - behind.cast("int"), post - (post > t.post).cast("int"), (lev - (behind & (post < t.post)).cast("int")).cast("int")
    raise InvalidChange(f"unknown change {op!r}")


def new_codes(op: str, t: Target) -> tuple[int, int, int]:
    """Codes of the class that comes in."""
    if op == "under":
        return t.post + t.lev, t.post, t.lev + 1
    return t.pre, t.post + 1, t.lev


def touched(op: str, t: Target, n: int) -> int:
    """Classes whose codes change, in closed form."""
    return {"under": n - t.post + 1, "over": n - t.pre + t.lev, "delete": n - t.pre + t.lev - 1}[op]


def find(snap: DataFrame, class_id: str) -> Target:
    """A class's codes in a version of one hierarchy."""
    rows = snap.filter(F.col("class_id") == class_id).select("pre", "post", "lev").take(2)
    if not rows:
        raise InvalidChange(f"no class {class_id!r}")
    if len(rows) > 1:
        raise InvalidChange(f"{class_id!r} is there twice; a change is made in one hierarchy")
    return Target(*rows[0])


def check(snap: DataFrame, op: str, target: str, new_id: str | None) -> Target:
    """The target's codes, after the guards: it exists, the new id doesn't, a root that goes has one child."""
    t = find(snap, target)
    if op in ("under", "over"):
        if not new_id:
            raise InvalidChange("a new id is needed")
        if not snap.filter(F.col("class_id") == new_id).isEmpty():
            raise InvalidChange(f"{new_id!r} exists")
    elif op == "delete" and t.lev == 1 and snap.filter("lev = 2").count() != 1:
        raise InvalidChange("a root goes only if it has one child")
    return t


def change(snap: DataFrame, op: str, target: str, new_id: str | None = None) -> DataFrame:
    """The next version of one hierarchy (ontology, class_id, pre, post, lev)."""
    t = check(snap, op, target, new_id)
    pre, post, lev = recode(op, t, F.col("pre"), F.col("post"), F.col("lev"))
    out = snap.filter(F.col("class_id") != target) if op == "delete" else snap
    out = out.select("ontology", "class_id", pre.alias("pre"), post.alias("post"), lev.alias("lev"))
    if op == "delete":
        return out
    p, q, l = new_codes(op, t)
    row = snap.filter(F.col("class_id") == target).select("ontology", F.lit(new_id).alias("class_id"), F.lit(p).cast("bigint").alias("pre"), F.lit(q).cast("bigint").alias("post"), F.lit(l).cast("int").alias("lev"))
    return out.unionByName(row)


def insert_under(snap: DataFrame, target: str, new_id: str) -> DataFrame:
    return change(snap, "under", target, new_id)


def insert_over(snap: DataFrame, target: str, new_id: str) -> DataFrame:
    return change(snap, "over", target, new_id)


def delete_node(snap: DataFrame, target: str) -> DataFrame:
    return change(snap, "delete", target)


def apply_all(snap: DataFrame, ops: list[tuple[str, str, str | None]]) -> DataFrame:
    """A few changes (op, target, new id) in turn; for a log, ``history.replay`` makes them in one pass."""
    for op, target, new_id in ops:
        snap = change(snap, op, target, new_id)
    return snap


def relocate_leaf(snap: DataFrame, leaf: str, under: str) -> DataFrame:
    """A leaf goes and comes back, with its id, under another class."""
    t = find(snap, leaf)
    if t.below:
        raise InvalidChange(f"{leaf!r} is no leaf")
    return apply_all(snap, [("delete", leaf, None), ("under", under, leaf)])


def split_level(snap: DataFrame, class_id: str, new_ids: list[str]) -> DataFrame:
    """New classes one above the other between a class and its parent, the first nearest to the class."""
    steps, below = [], class_id
    for new in new_ids:
        steps.append(("over", below, new))
        below = new
    return apply_all(snap, steps)


def merge_level(snap: DataFrame, class_ids: list[str]) -> DataFrame:
    """Classes that go, so that what is below them hangs on what is above them."""
    return apply_all(snap, [("delete", c, None) for c in class_ids])
