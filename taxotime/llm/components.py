"""Connected components of an edge table by alternating star contractions.

Every round is two shuffles and a table in the shared folder. Nodes are joined to their smallest neighbour by a
pre-aggregated minimum, so a node with very many edges is never gathered in one place; Spark may split such a node's
side of the join. Rounds grow with the logarithm of the longest chain.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import staged


def _relink(pairs: DataFrame) -> DataFrame:
    """pairs(u, v), v hangs on u: all v and u itself are hung on the smallest of them, u's minimum."""
    least = pairs.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    moved = pairs.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    own = least.select("u", F.col("m").alias("v"))
    return moved.unionByName(own).filter("u != v").distinct()


def _large(edges: DataFrame) -> DataFrame:
    """Each node hangs its larger neighbours on its smallest neighbour (or itself)."""
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("n")).select("u", F.least("u", "n").alias("m"))
    return (
        both.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u != v").distinct()
    )


def _small(edges: DataFrame) -> DataFrame:
    """Each node hangs itself and its smaller neighbours on its smallest neighbour. edges: v < u."""
    return _relink(edges)


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, component): for every node with an edge, the smallest node it reaches.

    ``edges(a, b)``: undirected, repeats, both directions and loops allowed; null ends link nothing. An empty table
    gives an empty table.
    """
    now = staged(
        edges.filter("a is not null and b is not null and a != b")
        .select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
        .distinct(),
        "edges",
    )
    mark = None
    for _ in range(most_rounds):
        now = staged(_small(_large(now)), "stars")
        seen = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark == tuple(seen) or not seen[0]:
            break
        mark = tuple(seen)
    else:
        raise RuntimeError("components did not settle")
    roots = now.select(F.col("v").alias("node")).distinct().withColumn("component", F.col("node"))
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots)
