"""Declared schemas. Periods are half-open; UC, "until changed", is the open end."""

from __future__ import annotations

from datetime import datetime

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

UC = datetime(9999, 12, 31)
UC_SQL = "TIMESTAMP_NTZ '9999-12-31 00:00:00'"

TREE = "ontology string, class_id string, pre bigint, post bigint, lev int, valid_from timestamp_ntz, valid_to timestamp_ntz"
BITEMPORAL = TREE + ", tx_from timestamp_ntz, tx_to timestamp_ntz"
LOG = "ontology string, seq bigint, op string, target string, new_id string, at timestamp_ntz"
ELEMENT = (
    "resource_id bigint, elem_id string, parent_elem string, parent_version int, elem_pre bigint, elem_post bigint, elem_lev int, "
    "tag string, version int, own_from timestamp_ntz, own_to timestamp_ntz, applies_to array<string>, applies_also array<string>, "
    "content string, attrs map<string,string>"
)
INDEX = "resource_id bigint, elem_id string, version int, ontology string, class_id string, valid_from timestamp_ntz, valid_to timestamp_ntz"
REGION = (
    "pattern string, ontology string, cx string, cy string, pre_lo bigint, pre_hi bigint, post_lo bigint, post_hi bigint, "
    "valid_from timestamp_ntz, valid_to timestamp_ntz"
)
PATHSET = "pattern string, ontology string, class_id string, steps int, valid_from timestamp_ntz, valid_to timestamp_ntz"
DAG = "ontology string, inst_id string, class_id string, pre bigint, post bigint, lev int, is_tree boolean"

OPS = ("under", "over", "delete")


class InvalidChange(ValueError):
    """A change that the hierarchy does not admit."""


def ts(value: datetime | str) -> Column:
    """A point of the time axis as a literal."""
    return F.lit(str(value)).cast("timestamp_ntz")


def conform(df: DataFrame, schema: str) -> DataFrame:
    """Columns of ``schema`` in its order, cast to its types; absent ones are null."""
    fields = T._parse_datatype_string(schema).fields
    have = set(df.columns)
    return df.select(*[(F.col(f.name) if f.name in have else F.lit(None)).cast(f.dataType).alias(f.name) for f in fields])
