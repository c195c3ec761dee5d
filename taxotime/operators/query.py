"""Personalisation queries: text, validity and applicability, with the hierarchy version of the same time."""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import nav
from ..functions.timeline import coalesce, overlap_join, valid_at
from ..schemas import ts
from . import history, pattern
from .constraint import And, Expr, Nav, Not, Or, condition, navs

KEY = ["resource_id", "elem_id", "version"]
#: Levels of a pattern up to which its classes are named one by one in a filter.
LONGEST = 1_000


@dataclass(frozen=True)
class TextConstraint:
    """``path``: a structural test on column ``path`` such as //article//p; the others on column ``content``.

    ``all_of``, ``any_of`` and ``none_of`` are strings that must, may or must not stand anywhere; ``words`` are keywords that
    must stand as whole words, whatever their case."""

    path: str | None = None
    all_of: tuple[str, ...] = ()
    any_of: tuple[str, ...] = ()
    none_of: tuple[str, ...] = ()
    regex: str | None = None
    words: tuple[str, ...] = ()


def valid(df: DataFrame, at) -> DataFrame:
    return df.filter(valid_at(at))


def path_regex(path: str) -> str:
    """A path of child (/) and descendant (//) steps as a regular expression over tag chains."""
    steps = re.findall(r"(//|/)([\w*-]+)", path)
    if "".join(a + b for a, b in steps) != path:
        raise ValueError(f"bad path {path!r}")
    return "^" + "".join(("/" if a == "/" else "(?:/[^/]+)*/") + ("[^/]+" if b == "*" else re.escape(b)) for a, b in steps) + "$"


def text(df: DataFrame, want: TextConstraint) -> DataFrame:
    test = F.lit(True)
    if want.path:
        test &= F.col("path").rlike(path_regex(want.path))
    for word in want.all_of:
        test &= F.contains("content", F.lit(word))
    if want.any_of:
        some = F.lit(False)
        for word in want.any_of:
            some |= F.contains("content", F.lit(word))
        test &= some
    for word in want.none_of:
        test &= ~F.contains("content", F.lit(word))
    if want.words:
        held = F.split(F.lower("content"), r"[^\p{L}\p{N}]+")
        for word in want.words:
            test &= F.array_contains(held, word.lower())
    if want.regex:
        test &= F.col("content").rlike(want.regex)
    return df.filter(test)


def inside(region: list, pre: str = "pre", post: str = "post") -> Column:
    """Whether a point lies in the rectangle that a pattern has in its hierarchy; ``region``: a row for each hierarchy."""
    test = F.lit(False)
    for r in region:
        test |= (F.col("ontology") == r["ontology"]) & nav.in_region(F.col(pre), F.col(post), (F.lit(r["pre_lo"]), F.lit(r["pre_hi"])), (F.lit(r["post_lo"]), F.lit(r["post_hi"])))
    return test


def _region(tree: DataFrame, pat: Nav | str, at) -> list:
    return pattern.resolve(tree, pat, at).collect()  # a row a hierarchy


def applicable_region(index: DataFrame, tree: DataFrame, pat: Nav | str, at) -> DataFrame:
    """Index rows in force at ``at`` whose class lies in the pattern's rectangle; codes are looked up by id.

    The rectangle goes to the scan of the hierarchy as numbers. What is in it is a class a level, so it may be sent out."""
    held = history.snapshot(tree, at).filter(inside(_region(tree, pat, at))).select("ontology", "class_id")
    return valid(index, at).join(F.broadcast(held), ["ontology", "class_id"], "left_semi")


def _named(ids: list[tuple[str, str]]) -> Column:
    by: dict[str, list[str]] = {}
    for o, c in ids:
        by.setdefault(o, []).append(c)
    test = F.lit(False)
    for o, classes in by.items():
        test |= (F.col("ontology") == o) & nav.on_path(F.col("class_id"), classes)
    return F.col("class_id").isin([c for _, c in ids]) & test


def applicable_paths(index: DataFrame, tree: DataFrame, pat: Nav | str, at) -> DataFrame:
    """The same rows by the set of classes on the way up: an id filter that reaches the scan."""
    ids = [(r["ontology"], r["class_id"]) for r in pattern.to_pathset(tree, pat, at).select("ontology", "class_id").collect()]  # at most a class a level
    return valid(index, at).filter(_named(ids)) if ids else valid(index, at).limit(0)


def personalize(index: DataFrame, tree: DataFrame, expr: Expr, at, mode: str = "auto", negation: str = "none_inside", unindexed: str = "exclude",
                elements: DataFrame | None = None, want: TextConstraint | None = None) -> DataFrame:
    """(resource_id, elem_id, version, matched) valid and applicable at ``at``.

    ``matched`` are the classes inside some pattern. A single pattern is a filter; a combination is one aggregate over
    element versions. ``mode``: "region" by rectangles, "paths" by the classes on the way up; "auto" takes paths, unless a
    pattern asks for more than ``LONGEST`` levels. With ``elements`` (KEY and content, perhaps
    path), ``want`` is tested on what is left. Element versions without any class qualify for nothing, or with
    unindexed="include" for negated patterns.
    """
    wanted = navs(expr)
    single = isinstance(expr, str | Nav)
    if mode == "auto":
        deepest = max((n.depth if n.depth is not None else LONGEST for n in wanted), default=0)
        mode = "paths" if deepest <= LONGEST else "region"
    if single:
        hit = (applicable_paths if mode == "paths" else applicable_region)(index, tree, wanted[0], at)
        out = hit.groupBy(*KEY).agg(F.sort_array(F.collect_set("class_id")).alias("matched"))
    else:
        marks = _marks(tree, wanted, at, mode)
        live = valid(index, at).join(F.broadcast(marks), ["ontology", "class_id"], "left")  # a class a level and pattern
        out = _combined(live, expr, wanted, KEY, negation)
    if unindexed == "include" and elements is not None and not single:
        bare = valid(elements, at).join(valid(index, at), KEY, "left_anti").select(*KEY)
        none = {n: F.lit(False) for n in wanted}
        out = out.unionByName(bare.filter(condition(expr, none, none, negation)).withColumn("matched", F.array().cast("array<string>")))
    if want is not None and elements is not None:
        out = text(out.join(elements.drop("valid_from", "valid_to"), KEY), want).select(*out.columns)
    return out


def with_content(hits: DataFrame, elements: DataFrame, join: str | None = None) -> DataFrame:
    """Hits with the columns of their element versions, read late. ``join``: a way to join, such as "merge" or
    "shuffle_hash", where the planner's choice isn't wanted."""
    rest = elements.drop("valid_from", "valid_to")
    return hits.join(rest.hint(join) if join else rest, KEY)


def answers(hits: DataFrame, elements: DataFrame, join: str | None = None) -> DataFrame:
    """(resource_id, elem_id, version, content, parts): qualifying elements with what qualifies inside them.

    ``elements`` has KEY, elem_pre, elem_post, elem_lev and content. An element that lies in no other one that qualifies is
    an answer; those inside it are its parts, (depth, elem_id, version, content) in document order, so the nesting can be
    read off the depths. One pass over each resource's hits in document order.
    """
    rows = with_content(hits.select(*KEY), elements, join).select(*KEY, "elem_pre", "elem_post", "elem_lev", "content")
    w = Window.partitionBy("resource_id").orderBy("elem_pre", "version")
    reach = F.max("elem_post").over(w.rowsBetween(Window.unboundedPreceding, -1))
    top = reach.isNull() | (F.col("elem_post") > reach)
    marked = rows.withColumn("top", top)
    held = marked.withColumn("group", F.sum(F.col("top").cast("int")).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    one = F.struct("elem_pre", "elem_lev", "elem_id", "version", "content")
    g = held.groupBy("resource_id", "group").agg(F.array_sort(F.collect_list(one)).alias("all"))
    head = F.col("all")[0]
    parts = F.transform(F.slice("all", 2, 1 << 30), lambda x: F.struct((x["elem_lev"] - head["elem_lev"]).alias("depth"), x["elem_id"].alias("elem_id"), x["version"].alias("version"), x["content"].alias("content")))
    return g.select("resource_id", head["elem_id"].alias("elem_id"), head["version"].alias("version"), head["content"].alias("content"), parts.alias("parts"))


def _marks(tree: DataFrame, wanted: list[Nav], at, mode: str) -> DataFrame:
    """(ontology, class_id, m0, m1, ...): which classes are in which pattern's region at one time."""
    out = None
    for i, pat in enumerate(wanted):
        ids = pattern.to_pathset(tree, pat, at) if mode == "paths" else history.snapshot(tree, at).filter(inside(_region(tree, pat, at)))
        one = ids.select("ontology", "class_id", F.lit(i).alias("i"))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("ontology", "class_id").agg(*[F.max(F.col("i") == i).alias(f"m{i}") for i in range(len(wanted))])


def _combined(live: DataFrame, expr: Expr, wanted: list[Nav], keys: list[str], negation: str) -> DataFrame:
    flags = []
    for i, pat in enumerate(wanted):
        own = F.col("ontology") == pat.ontology if pat.ontology else F.lit(True)
        flags += [F.max(own & F.coalesce(f"m{i}", F.lit(False))).alias(f"in{i}"), F.max(own & ~F.coalesce(f"m{i}", F.lit(False))).alias(f"out{i}")]
    any_in = F.lit(False)
    for i in range(len(wanted)):
        any_in |= F.coalesce(f"m{i}", F.lit(False))
    g = live.groupBy(*keys).agg(*flags, F.sort_array(F.collect_set(F.when(any_in, F.col("class_id")))).alias("matched"))
    inside, outside = {n: F.col(f"in{i}") for i, n in enumerate(wanted)}, {n: F.col(f"out{i}") for i, n in enumerate(wanted)}
    return g.filter(condition(expr, inside, outside, negation)).select(*keys, "matched")


def personalize_interval(index: DataFrame, tree: DataFrame, pat: Nav | str, since, until) -> DataFrame:
    """(resource_id, elem_id, version, valid_from, valid_to): when in [since, until) each element version qualifies.

    Resource version and hierarchy version must last together, so periods of three kinds are intersected and the pieces
    coalesced. Both scans are cut to the interval and to the classes of the pattern first; a class's rows of both sides then
    meet by buckets of time."""
    paths = pattern.to_pathset(tree, pat, since, until).select("ontology", "class_id", "valid_from", "valid_to").collect()  # classes of one pattern, by version
    if not paths:
        return index.limit(0).select(*KEY, "valid_from", "valid_to")
    spark, start, end = index.sparkSession, ts(since), ts(until)
    some = index.filter((F.col("valid_from") < end) & (F.col("valid_to") > start) & _named(sorted({(p["ontology"], p["class_id"]) for p in paths})))
    cut = some.withColumns({"valid_from": F.greatest("valid_from", start), "valid_to": F.least("valid_to", end)})
    held = spark.createDataFrame(paths, "ontology string, class_id string, valid_from timestamp_ntz, valid_to timestamp_ntz")
    hit = overlap_join(cut.select(*KEY, "ontology", "class_id", "valid_from", "valid_to"), held, ["ontology", "class_id"])
    return coalesce(hit.select(*[F.col(f"a_{k}").alias(k) for k in KEY], "valid_from", "valid_to"), KEY)


def plane(index: DataFrame, tree: DataFrame, pat: Nav | str) -> DataFrame:
    """Each class reference in each version of the pattern: its point, the rectangle, and whether it is inside."""
    r = pattern.resolve_all(tree, pat).withColumnsRenamed({"valid_from": "rf", "valid_to": "rt"})
    i = index.withColumnsRenamed({"valid_from": "xf", "valid_to": "xt"})
    j = i.join(F.broadcast(r), "ontology").filter((F.col("xf") < F.col("rt")) & (F.col("rf") < F.col("xt")))  # versions of one pattern
    start, end = F.greatest("xf", "rf"), F.least("xt", "rt")
    k = j.withColumns({"s": start, "e": end}).join(tree.withColumnsRenamed({"valid_from": "tf", "valid_to": "tt"}), ["ontology", "class_id"])
    k = k.withColumns({"s": F.greatest("s", "tf"), "e": F.least("e", "tt")}).filter("s < e")
    within = nav.in_region(F.col("pre"), F.col("post"), (F.col("pre_lo"), F.col("pre_hi")), (F.col("post_lo"), F.col("post_hi")))
    return k.select(*KEY, "class_id", "pre", "post", "pre_lo", "pre_hi", "post_lo", "post_hi", within.alias("inside"), F.col("s").alias("valid_from"), F.col("e").alias("valid_to"))


# --- requests as text ---------------------------------------------------------------------------------------------

_TOKEN = re.compile(r"\s*(AND\b|OR\b|NOT\b|\(|\)|[^\s()]+)")


def parse_expr(words: str) -> Expr:
    """Patterns under AND, OR, NOT and brackets; NOT binds most, then AND."""
    tokens = _TOKEN.findall(words)
    at = 0

    def take(*what: str) -> bool:
        nonlocal at
        if at < len(tokens) and tokens[at] in what:
            at += 1
            return True
        return False

    def unit() -> Expr:
        nonlocal at
        if take("NOT"):
            return Not(unit())
        if take("("):
            e = either()
            if not take(")"):
                raise ValueError(f"bracket missing in {words!r}")
            return e
        if at >= len(tokens) or tokens[at] in ("AND", "OR", ")"):
            raise ValueError(f"pattern missing in {words!r}")
        at += 1
        return pattern.parse(tokens[at - 1])

    def both() -> Expr:
        parts = [unit()]
        while take("AND"):
            parts.append(unit())
        return parts[0] if len(parts) == 1 else And(*parts)

    def either() -> Expr:
        parts = [both()]
        while take("OR"):
            parts.append(both())
        return parts[0] if len(parts) == 1 else Or(*parts)

    out = either()
    if at != len(tokens):
        raise ValueError(f"unexpected {tokens[at]!r} in {words!r}")
    return out


def request(index: DataFrame, tree: DataFrame, words: str, elements: DataFrame | None = None, mode: str = "auto") -> DataFrame:
    """A request such as ``applicable geo/N3:2 AND NOT geo/N7:0; valid 2001-01-01; text //turn ~ 'the'``; what follows ~ are
    keywords."""
    expr, at, want = None, None, None
    for clause in (c.strip() for c in words.split(";") if c.strip()):
        kind, _, rest = clause.partition(" ")
        if kind == "applicable":
            expr = parse_expr(rest)
        elif kind == "valid":
            at = rest.strip()
        elif kind == "text":
            m = re.fullmatch(r"(//?[\w/*-]+)?\s*(?:~\s*((?:'[^']*'\s*)+))?", rest.strip())
            if not m:
                raise ValueError(f"bad text clause {rest!r}")
            want = TextConstraint(m[1], words=tuple(re.findall(r"'([^']*)'", m[2] or "")))
        else:
            raise ValueError(f"unknown clause {kind!r}")
    if expr is None or at is None:
        raise ValueError("a request needs 'applicable' and 'valid'")
    return personalize(index, tree, expr, at, mode=mode, elements=elements, want=want)
