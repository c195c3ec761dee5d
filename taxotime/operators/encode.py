"""Codes of a hierarchy from its edges: pre and post order, level."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import staged


def ranked(df: DataFrame, order: list[str], name: str = "rank", parts: int | None = None) -> DataFrame:
    """``df`` with its 1-based rank: range partitions are sorted, and each adds the rows of those before it.

    Only a row count for each partition visits the driver; there is no window over one partition. The sorted rows are
    written first, since a second pass of range sampling could deal them otherwise.
    """
    parts = parts or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions", "200"))
    dealt = df.repartitionByRange(parts, *order).sortWithinPartitions(*order)
    placed = staged(dealt.withColumn("_part", F.spark_partition_id()).withColumn("_at", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)), "ranked")
    counts = {r["_part"]: r["count"] for r in placed.groupBy("_part").count().collect()}
    total, rows = 0, []
    for p in sorted(counts):
        rows.append((p, total))
        total += counts[p]
    before = df.sparkSession.createDataFrame(rows or [(0, 0)], "_part int, _before bigint")
    return placed.join(F.broadcast(before), "_part").withColumn(name, F.col("_before") + F.col("_at") + 1).drop("_part", "_at", "_before")


def paths(edges: DataFrame, most_levels: int = 200) -> DataFrame:
    """(class_id, path): the sort keys and ids from the root; one join for each level."""
    step = F.struct(F.coalesce("sort_key", "class_id").alias("k"), F.col("class_id").alias("c"))
    level = edges.filter("parent_id is null").select("class_id", F.array(step).alias("path"))
    found = []
    below = edges.filter("parent_id is not null").select(F.col("class_id").alias("_c"), "parent_id", step.alias("_s"))
    for _ in range(most_levels):
        level = staged(level, "level")  # computed once, and no join is done again for the next level or to see an end
        if level.isEmpty():
            return reduce(DataFrame.unionByName, found, level)
        found.append(level)
        level = level.join(below, level["class_id"] == below["parent_id"]).select(F.col("_c").alias("class_id"), F.array_append("path", F.col("_s")).alias("path"))
    raise ValueError(f"more than {most_levels} levels, or a cycle")


def encode_tree(edges: DataFrame, ontology: str) -> DataFrame:
    """(ontology, class_id, pre, post, lev) from edges (class_id, parent_id, sort_key); the root has a null parent.

    pre is the rank of the path; a class's descendants are counted by exploding each path once, and post follows from
    pre, level and that count. Classes not reachable from a root get no codes. An empty table gives an empty one.
    """
    full = staged(paths(edges), "paths")
    sizes = full.select(F.explode("path.c").alias("class_id")).groupBy("class_id").agg((F.count(F.lit(1)) - 1).alias("below"))
    lev = F.size("path").cast("int")
    return (
        ranked(full, ["path"], "pre").join(sizes, "class_id")
        .select(F.lit(ontology).alias("ontology"), "class_id", "pre", (F.col("pre") + F.col("below") - lev + 1).alias("post"), lev.alias("lev"))
    )


def encode_levels(df: DataFrame, cols: list[str], ids: list[str], root: str, ontology: str, keys: list[str] | None = None) -> DataFrame:
    """Codes from a table with a column for each level: one grouping set for each level gives the classes.

    ``ids`` are SQL expressions of the class id at each level; ``keys`` of the sort key (default: the column itself).
    """
    keys = keys or [f"CAST({c} AS STRING)" for c in cols]
    classes = df.rollup(*cols).agg(F.count(F.lit(1)).alias("_n"), F.grouping_id().alias("_g"))
    id_of, parent, key = F.lit(root), F.lit(None).cast("string"), F.lit("")
    for k in range(len(cols)):
        here = F.col("_g") == (1 << (len(cols) - k - 1)) - 1
        id_of = F.when(here, F.expr(ids[k])).otherwise(id_of)
        parent = F.when(here, F.expr(ids[k - 1]) if k else F.lit(root)).otherwise(parent)
        key = F.when(here, F.expr(keys[k])).otherwise(key)
    return encode_tree(classes.select(id_of.alias("class_id"), parent.alias("parent_id"), key.alias("sort_key")), ontology)
