"""Applicability constraints: patterns under AND, OR and NOT, over one or several hierarchies."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from .pattern import Nav, parse


@dataclass(frozen=True)
class And:
    parts: tuple

    def __init__(self, *parts):
        object.__setattr__(self, "parts", parts)


@dataclass(frozen=True)
class Or:
    parts: tuple

    def __init__(self, *parts):
        object.__setattr__(self, "parts", parts)


@dataclass(frozen=True)
class Not:
    part: object


Expr = Nav | And | Or | Not | str


def navs(expr: Expr) -> list[Nav]:
    """The different patterns of an expression, in order."""
    if isinstance(expr, str):
        return [parse(expr)]
    if isinstance(expr, Nav):
        return [expr]
    inner = [expr.part] if isinstance(expr, Not) else list(expr.parts)
    return list(dict.fromkeys(n for p in inner for n in navs(p)))


def condition(expr: Expr, inside: dict[Nav, Column], outside: dict[Nav, Column], negation: str = "none_inside") -> Column:
    """The expression over flags: ``inside``, whether some class of a resource is in a region; ``outside``, whether some
    class of that hierarchy isn't. A negated pattern asks that none is inside, or with "any_outside" that one is outside.
    """
    if isinstance(expr, str):
        expr = parse(expr)
    if isinstance(expr, Nav):
        return inside[expr]
    if isinstance(expr, Not):
        if negation == "any_outside" and isinstance(expr.part, Nav | str):
            return outside[parse(expr.part) if isinstance(expr.part, str) else expr.part]
        return ~condition(expr.part, inside, outside, negation)
    made = [condition(p, inside, outside, negation) for p in expr.parts]
    out = made[0]
    for m in made[1:]:
        out = (out & m) if isinstance(expr, And) else (out | m)
    return out
