"""The predicates as SQL functions, inlined by the optimiser, and the table functions over a history view."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: name, arguments, result, expression.
SCALARS = [
    ("is_descendant", "a_pre BIGINT, a_post BIGINT, b_pre BIGINT, b_post BIGINT", "BOOLEAN", "a_pre < b_pre AND b_post < a_post"),
    ("in_region", "pre BIGINT, post BIGINT, pre_lo BIGINT, pre_hi BIGINT, post_lo BIGINT, post_hi BIGINT", "BOOLEAN", "pre BETWEEN pre_lo AND pre_hi AND post BETWEEN post_lo AND post_hi"),
    ("valid_at", "f TIMESTAMP_NTZ, t TIMESTAMP_NTZ, at TIMESTAMP_NTZ", "BOOLEAN", "f <= at AND at < t"),
    ("subtree_size", "pre BIGINT, post BIGINT, lev INT", "BIGINT", "post - pre + lev - 1"),
    ("period_intersect", "af TIMESTAMP_NTZ, at TIMESTAMP_NTZ, bf TIMESTAMP_NTZ, bt TIMESTAMP_NTZ", "STRUCT<valid_from: TIMESTAMP_NTZ, valid_to: TIMESTAMP_NTZ>", "IF(greatest(af, bf) < least(at, bt), named_struct('valid_from', greatest(af, bf), 'valid_to', least(at, bt)), NULL)"),
]


def register(spark: SparkSession, tree: DataFrame, view: str = "tree_history") -> None:
    """The functions, and ``view`` for the history they are asked about."""
    tree.createOrReplaceTempView(view)
    for name, args, result, expr in SCALARS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {result} RETURN {expr}")
    spark.sql(
        f"""CREATE OR REPLACE TEMPORARY FUNCTION tree_snapshot(at TIMESTAMP_NTZ)
            RETURNS TABLE(ontology STRING, class_id STRING, pre BIGINT, post BIGINT, lev INT)
            RETURN SELECT h.ontology, h.class_id, h.pre, h.post, h.lev FROM {view} h WHERE h.valid_from <= tree_snapshot.at AND tree_snapshot.at < h.valid_to"""
    )
    spark.sql(
        f"""CREATE OR REPLACE TEMPORARY FUNCTION nav_pattern(cx STRING, depth INT, at TIMESTAMP_NTZ)
            RETURNS TABLE(ontology STRING, class_id STRING, steps INT)
            RETURN SELECT a.ontology, a.class_id, x.lev - a.lev FROM {view} x JOIN {view} a
              ON a.ontology = x.ontology AND a.pre <= x.pre AND a.post >= x.post
            WHERE x.class_id = nav_pattern.cx AND x.lev - a.lev <= coalesce(nav_pattern.depth, 1000000)
              AND x.valid_from <= nav_pattern.at AND nav_pattern.at < x.valid_to AND a.valid_from <= nav_pattern.at AND nav_pattern.at < a.valid_to"""
    )
