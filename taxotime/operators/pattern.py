"""Navigational patterns: a class and how far above it. Regions of the pre/post plane, and the paths they hold."""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.timeline import coalesce, valid_at
from ..schemas import PATHSET, REGION, conform, ts


@dataclass(frozen=True)
class Nav:
    """``class_id`` and its ancestors up to ``depth`` steps; None: up to the root."""

    class_id: str
    depth: int | None = None
    ontology: str | None = None

    def __post_init__(self):
        if not self.class_id or (self.depth is not None and self.depth < 0):
            raise ValueError(f"bad pattern {self}")

    def __str__(self) -> str:
        return (f"{self.ontology}/" if self.ontology else "") + self.class_id + ("" if self.depth is None else f":{self.depth}")


def parse(text: str) -> Nav:
    """``[ontology/]class[:depth]``; a class may hold colons, the depth is what digits follow the last."""
    m = re.fullmatch(r"(?:([A-Za-z_][\w-]*)/)?(.+?)(?::(\d+))?", text.strip())
    if not m or m[2].strip(":") != m[2] or re.search(r":-\d+$", text.strip()):
        raise ValueError(f"bad pattern {text!r}")
    return Nav(m[2], None if m[3] is None else int(m[3]), m[1])


def _nav(p: Nav | str) -> Nav:
    return parse(p) if isinstance(p, str) else p


def _of(tree: DataFrame, nav: Nav) -> DataFrame:
    return tree if nav.ontology is None else tree.filter(F.col("ontology") == nav.ontology)


def _paths(tree: DataFrame, nav: Nav) -> DataFrame:
    """Each version of the class with each version of the ancestors it reaches (itself too), while both last.

    The extent of the class's own versions, one row, comes first; its bounds on level, codes and time go to the scan that
    looks for ancestors, so of a deep hierarchy only rows above the class's levels are compared with its versions.
    """
    mine = _of(tree, nav)
    own = mine.filter(F.col("class_id") == nav.class_id)
    far = own.agg(F.max("pre").alias("pre"), F.min("post").alias("post"), F.max("lev").alias("lev"), F.min("lev").alias("low"), F.min("valid_from").alias("f"), F.max("valid_to").alias("t")).first()
    if far["pre"] is None:
        far = {"pre": 0, "post": 0, "lev": 0, "low": 0, "f": "0001-01-01", "t": "0001-01-01"}
    x = F.broadcast(own.select(*[F.col(c).alias(f"x_{c}") for c in mine.columns]))  # the versions of one class
    start, end = F.greatest("valid_from", "x_valid_from"), F.least("valid_to", "x_valid_to")
    some = (F.col("lev") < far["lev"]) & (F.col("pre") < far["pre"]) & (F.col("post") > far["post"]) & (F.col("valid_from") < ts(far["t"])) & (F.col("valid_to") > ts(far["f"]))
    if nav.depth is not None:
        some &= F.col("lev") >= far["low"] - nav.depth
    above = (F.col("pre") < F.col("x_pre")) & (F.col("post") > F.col("x_post")) & (F.col("ontology") == F.col("x_ontology"))
    if nav.depth is not None:
        above &= F.col("x_lev") - F.col("lev") <= nav.depth
    up = mine.filter(some).join(x, above & (start < end)).withColumns({"p_from": start, "p_to": end, "steps": F.col("x_lev") - F.col("lev")})
    self_ = own.select("*", *[F.col(c).alias(f"x_{c}") for c in mine.columns], F.col("valid_from").alias("p_from"), F.col("valid_to").alias("p_to"), F.lit(0).alias("steps"))
    return up.unionByName(self_)


def resolve_all(tree: DataFrame, pattern: Nav | str) -> DataFrame:
    """The region of a pattern in every version: from the class to the ancestor ``depth`` above, or the root if that is
    nearer; none while the class doesn't exist."""
    nav = _nav(pattern)
    p = _paths(tree, nav)
    top = F.col("lev") == (F.lit(1) if nav.depth is None else F.greatest(F.col("x_lev") - nav.depth, F.lit(1)))
    r = p.filter(top).select(
        F.lit(str(nav)).alias("pattern"), "ontology", F.col("x_class_id").alias("cx"), F.col("class_id").alias("cy"), F.col("pre").alias("pre_lo"),
        F.col("x_pre").alias("pre_hi"), F.col("x_post").alias("post_lo"), F.col("post").alias("post_hi"), F.col("p_from").alias("valid_from"), F.col("p_to").alias("valid_to"),
    )
    return conform(r, REGION)


def resolve(tree: DataFrame, pattern: Nav | str, at) -> DataFrame:
    """The region at one time: at most one row for each hierarchy."""
    t = ts(at)
    return resolve_all(tree.filter(valid_at(t)), pattern).withColumns({"valid_from": t, "valid_to": F.col("valid_to")})


def to_pathset(tree: DataFrame, pattern: Nav | str, at=None, until=None) -> DataFrame:
    """The classes of a pattern's region with the periods over which they are in it.

    A region holds exactly the classes on the way up, so they may stand for it: a set of ids, which prunes an index
    clustered by class and needs no codes of it.
    """
    nav = _nav(pattern)
    if at is not None:
        tree = tree.filter(valid_at(at) if until is None else (F.col("valid_from") < ts(until)) & (F.col("valid_to") > ts(at)))
    p = _paths(tree, nav)
    rows = p.select(F.lit(str(nav)).alias("pattern"), "ontology", "class_id", F.col("steps").cast("int").alias("steps"), F.col("p_from").alias("valid_from"), F.col("p_to").alias("valid_to"))
    if until is not None:
        rows = rows.withColumns({"valid_from": F.greatest("valid_from", ts(at)), "valid_to": F.least("valid_to", ts(until))})
    return conform(coalesce(rows, ["pattern", "ontology", "class_id", "steps"]), PATHSET)
