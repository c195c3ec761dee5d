"""What built-in functions can't say: table functions over one text, and aggregates over groups."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.resources import elements_of


@F.udtf(returnType="elem_pre bigint, elem_post bigint, elem_lev int, tag string, content string")
class ParseHtml:
    """SELECT * FROM parse_html('<p>...'): the elements of one page."""

    def eval(self, text: str) -> Iterator[tuple]:
        for n in elements_of(text):
            yield n["pre"], n["post"], n["lev"], n["tag"], " ".join(n["text"])


_PERIODS = T.ArrayType(T.StructType([T.StructField("f", T.LongType()), T.StructField("t", T.LongType())]))


@F.pandas_udf(_PERIODS)
def coalesce_periods(start: pd.Series, end: pd.Series) -> list:
    """The union of the periods of a group, as disjoint periods in order; meant for groups of a few periods."""
    out: list[list[int]] = []
    for a, b in sorted(zip(start, end)):
        if a < b:
            if out and a <= out[-1][1]:
                out[-1][1] = max(out[-1][1], b)
            else:
                out.append([a, b])
    return [{"f": int(a), "t": int(b)} for a, b in out]


def register(spark: SparkSession) -> None:
    spark.udtf.register("parse_html", ParseHtml)
