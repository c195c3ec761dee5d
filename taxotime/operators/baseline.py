"""What the indirect, multi-version scheme is compared with."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schemas import UC_SQL
from . import history, query


def direct_codes(index: DataFrame, snap: DataFrame) -> DataFrame:
    """The index with preorder codes in place of class ids: what a change of codes must be carried into."""
    return index.join(snap.select("ontology", "class_id", F.col("pre").alias("code")), ["ontology", "class_id"]).drop("class_id")


def propagate(coded_index: DataFrame, before: DataFrame, after: DataFrame) -> DataFrame:
    """The direct index after a change, with the rows that had to be rewritten marked; references to classes that are
    gone keep no code."""
    key = ["ontology", "class_id"]
    moved = before.select(*key, F.col("pre").alias("code")).join(after.select(*key, F.col("pre").alias("new_code")), key, "left")
    out = coded_index.join(moved.drop("class_id"), ["ontology", "code"], "left")
    return out.withColumn("rewritten", ~F.col("code").eqNullSafe(F.col("new_code"))).drop("code").withColumnRenamed("new_code", "code")


def rewrites(index: DataFrame, base: DataFrame, log: DataFrame, on_invalid: str = "skip") -> DataFrame:
    """(ontology, seq, op, classes_moved, index_rows): for each change how many classes get another preorder code, and how
    many index rows the direct scheme rewrites. The indirect scheme rewrites none.

    References are counted for each class once. One pass carries the classes, with their counts, through all changes; a task
    tells two sums a change, so nothing is repeated for the changes it lives through."""
    done = history.resolve(base, log, on_invalid=on_invalid)
    spark = base.sparkSession
    refs = index.groupBy("ontology", "class_id").agg(F.count(F.lit(1)).alias("refs"))
    rows = history.seeded(base, done).join(refs, ["ontology", "class_id"], "left")
    rows = rows.select("ontology", "class_id", "pre", "post", "lev", "k", F.coalesce("refs", F.lit(0)).alias("refs"))
    sent = spark.sparkContext.broadcast(done)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            homes = np.array(whole.column(0).to_pylist(), object)
            for ontology in dict.fromkeys(homes.tolist()):
                batch = whole.filter(pa.array(homes == ontology))
                ids = np.array(batch.column(1).to_pylist(), object)
                codes = [batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in (2, 3, 4)]
                first, refs = (batch.column(i).to_numpy(zero_copy_only=False) for i in (5, 6))
                pre, there = codes[0].copy(), first < 0
                out = []
                for k, born, dead in history.carried(sent.value, ontology, ids, codes, first):
                    moved = there & (codes[0] != pre)
                    out.append((k, int(moved.sum()), int(refs[moved].sum())))
                    pre[:], there = codes[0], born & ~dead
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), (pa.int32(), pa.int64(), pa.int64()))], names=["k", "moved", "refs"])

    sums = rows.mapInArrow(count, "k int, moved bigint, refs bigint").groupBy("k").agg(F.sum("moved").alias("classes_moved"), F.sum("refs").alias("index_rows"))
    steps = spark.createDataFrame(list(zip(done.ontology, done.seq, done.op, range(len(done.op)))), "ontology string, seq bigint, op string, k int")
    return steps.join(sums, "k").filter("classes_moved > 0").select("ontology", "seq", "op", "classes_moved", "index_rows")


def consolidated_only(index: DataFrame, tree: DataFrame, nav, at) -> DataFrame:
    """Past resource versions judged by today's hierarchy: cheap, and wrong for the past."""
    now = history.current(tree).withColumns({"valid_from": F.lit("0001-01-01").cast("timestamp_ntz"), "valid_to": F.expr(UC_SQL)})
    return query.personalize(index, now, nav, at)


def static(index: DataFrame, snap: DataFrame, nav, at) -> DataFrame:
    """The method for one version, without time in the hierarchy."""
    tree = snap.withColumns({"valid_from": F.lit("0001-01-01").cast("timestamp_ntz"), "valid_to": F.expr(UC_SQL)})
    return query.personalize(index, tree, nav, at)


def version_copies(tree: DataFrame) -> DataFrame:
    """(ontology, version, valid_from, classes): rows that a full copy of each version takes."""
    return history.version_sizes(tree)


def walk_ancestors(parents: DataFrame, class_id: str, most: int = 64) -> DataFrame:
    """(class_id, steps): ancestors by walking from parent to parent, one lookup a level."""
    view = f"parents_{uuid.uuid4().hex}"
    parents.createOrReplaceTempView(view)
    return parents.sparkSession.sql(
        f"""WITH RECURSIVE up(class_id, steps) AS (
              SELECT parent_id, 1 FROM {view} WHERE class_id = :asked AND parent_id IS NOT NULL
              UNION ALL
              SELECT p.parent_id, u.steps + 1 FROM up u JOIN {view} p ON p.class_id = u.class_id
              WHERE p.parent_id IS NOT NULL AND u.steps < {int(most)})
            SELECT class_id, steps FROM up""",
        {"asked": class_id},
    )


def one_by_one(base: DataFrame, log: DataFrame, mode: str = "append") -> DataFrame:
    """A log applied change by change, a job each: what ``history.replay`` does in one pass."""
    order = ["seq"] if mode == "overwrite_future" else ["at", "seq"]
    tree = base
    for e in log.orderBy(*order).collect():
        tree = history.apply(tree, e["op"], e["target"], e["new_id"], e["at"], mode, e["ontology"])
    return tree
