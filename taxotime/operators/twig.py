"""Path and twig matching on element codes."""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .resources import parse_html


@dataclass
class Step:
    """A query node: tag, axis from its parent, and what must hang below; ``out`` marks the node that is returned."""

    tag: str
    child: bool
    below: list[Step]
    out: bool = False


def parse(path: str) -> Step:
    """``body[nav//a]//h1``: tags, / and //, branches in brackets; the last tag of the trunk is returned."""
    tokens = re.findall(r"//|/|\[|\]|[\w*-]+", path)
    if "".join(tokens) != path.replace(" ", ""):
        raise ValueError(f"bad twig {path!r}")
    at = 0

    def chain(trunk: bool, child: bool) -> Step:
        nonlocal at
        step = Step(tokens[at], child, [])
        at += 1
        while at < len(tokens) and tokens[at] == "[":
            at += 1
            step.below.append(chain(False, _axis()))
            if at >= len(tokens) or tokens[at] != "]":
                raise ValueError(f"bracket missing in {path!r}")
            at += 1
        if at < len(tokens) and tokens[at] in ("/", "//"):
            step.below.append(chain(trunk, _axis()))
        elif trunk:
            step.out = True
        return step

    def _axis() -> bool:
        nonlocal at
        if tokens[at] in ("/", "//"):
            at += 1
            return tokens[at - 1] == "/"
        return True

    root_child = tokens[0] == "/"
    at = 1 if tokens[0] in ("/", "//") else 0
    top = chain(True, root_child)
    if at != len(tokens):
        raise ValueError(f"bad twig {path!r}")
    return top


def match(elements: DataFrame, path: str) -> DataFrame:
    """(resource_id, elem_id, elem_pre) of the elements that a twig returns.

    Elements of the tags it names are dealt by resource and go, in document order, over one stack each: bottom-up, an
    element learns from its descendants which query nodes they satisfy; top-down, which of them have their ancestors.
    """
    query = parse(path)
    nodes: list[tuple[Step, int]] = []

    def number(step: Step, up: int) -> None:
        nodes.append((step, up))
        me = len(nodes) - 1
        for b in step.below:
            number(b, me)

    number(query, -1)
    kids = [[k for k, (_, up) in enumerate(nodes) if up == i] for i in range(len(nodes))]
    tags = {s.tag for s, _ in nodes}
    wanted = elements if "*" in tags else elements.filter(F.col("tag").isin(sorted(tags)))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("elem_pre")
        pre, post, lev, tag = (pdf[c].tolist() for c in ("elem_pre", "elem_post", "elem_lev", "tag"))
        n, up, stack = len(pre), [-1] * len(pre), []
        for i in range(n):
            while stack and post[stack[-1]] < post[i]:
                stack.pop()
            up[i] = stack[-1] if stack else -1
            stack.append(i)
        direct = [set() for _ in range(n)]  # query nodes met by children
        deep = [set() for _ in range(n)]  # by descendants
        own = [set() for _ in range(n)]
        for i in range(n - 1, -1, -1):
            for k in range(len(nodes) - 1, -1, -1):
                s = nodes[k][0]
                if s.tag in ("*", tag[i]) and all(b in (direct[i] if nodes[b][0].child else deep[i]) for b in kids[k]):
                    own[i].add(k)
            u = up[i]
            if u >= 0:
                if lev[u] == lev[i] - 1:
                    direct[u] |= own[i]
                deep[u] |= own[i] | deep[i]
        held = [set() for _ in range(n)]
        hits = []
        for i in range(n):
            for k in sorted(own[i]):
                s, parent = nodes[k]
                if parent < 0:
                    fits = not s.child or lev[i] == 1
                else:
                    u, fits = up[i], False
                    while u >= 0 and not fits:
                        fits = parent in held[u] and (not s.child or lev[u] == lev[i] - 1)
                        u = -1 if s.child else up[u]
                if fits:
                    held[i].add(k)
                    if s.out:
                        hits.append(i)
        hits = sorted(set(hits))
        return pdf.iloc[hits][["resource_id", "elem_id", "elem_pre"]]

    cols = wanted.select("resource_id", "elem_id", "elem_pre", "elem_post", "elem_lev", "tag")
    return cols.groupBy("resource_id").applyInPandas(run, "resource_id bigint, elem_id string, elem_pre bigint")


def structural_join(elements: DataFrame, above: str, below: str, child: bool = False) -> DataFrame:
    """Pairs of one step by codes alone: the two tags joined within resources."""
    a = elements.filter(F.col("tag") == above).select("resource_id", F.col("elem_id").alias("a"), F.col("elem_pre").alias("ap"), F.col("elem_post").alias("aq"), F.col("elem_lev").alias("al"))
    d = elements.filter(F.col("tag") == below).select("resource_id", F.col("elem_id").alias("d"), F.col("elem_pre").alias("dp"), F.col("elem_post").alias("dq"), F.col("elem_lev").alias("dl"))
    inside = (F.col("ap") < F.col("dp")) & (F.col("dq") < F.col("aq"))
    if child:
        inside &= F.col("dl") == F.col("al") + 1
    return a.join(d, "resource_id").filter(inside).select("resource_id", "a", "d")


def personalize(elements: DataFrame, qualified: DataFrame, path: str) -> DataFrame:
    """Time and semantics first, then the twig on the resources that are left."""
    some = elements.join(qualified.select("resource_id").distinct(), "resource_id", "left_semi")
    return match(some, path).join(qualified.select("resource_id", "elem_id").distinct(), ["resource_id", "elem_id"], "left_semi")


def holistic(pages: DataFrame, id_col: str, html_col: str, qualified: DataFrame, path: str) -> DataFrame:
    """The twig in the resources that qualified by time and semantics; no other page is parsed."""
    some = pages.join(qualified.select(F.col("resource_id").alias(id_col)).distinct(), id_col, "left_semi")
    return match(parse_html(some, id_col, html_col), path)
