"""Cost and accuracy measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..schemas import UC_SQL
from . import baseline, evolve, history, pattern, query


def _timed(run) -> float:
    start = time.perf_counter()
    run()
    return time.perf_counter() - start


def time_changes(base: DataFrame, log: DataFrame, loop: int = 3) -> dict[str, float]:
    """Seconds for each change: a log replayed in one pass, and its first changes that can be made one at a time."""
    n = log.count()
    made = history.resolve(base, log, on_invalid="skip").seq[:loop]
    few = log.filter(F.col("seq").isin(made))
    return {
        "batch": _timed(lambda: history.replay(base, log, on_invalid="skip").count()) / max(n, 1),
        "loop": _timed(lambda: baseline.one_by_one(base, few).count()) / max(loop, 1),
    }


def time_resolve(tree: DataFrame, patterns: list[str], at) -> float:
    return _timed(lambda: [pattern.resolve(tree, p, at).count() for p in patterns]) / max(len(patterns), 1)


def history_growth(tree: DataFrame) -> DataFrame:
    """(ontology, version, valid_from, shared_rows, copied_rows): rows of the shared relation and of full copies, up to each
    version."""
    copies = baseline.version_copies(tree)
    fresh = tree.groupBy("ontology", "valid_from").agg(F.count(F.lit(1)).alias("fresh"))
    w = Window.partitionBy("ontology").orderBy("version").rowsBetween(Window.unboundedPreceding, 0)  # one row a version
    j = copies.join(fresh, ["ontology", "valid_from"], "left")
    return j.select("ontology", "version", "valid_from", F.sum(F.coalesce("fresh", F.lit(0))).over(w).alias("shared_rows"), F.sum("classes").over(w).alias("copied_rows"))


def stored_bytes(spark: SparkSession, path: str) -> int:
    """Bytes of a stored table."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return int(where.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(where).getLength())


def sharing(tree: DataFrame) -> DataFrame:
    """(versions, shared_rows, copied_rows): what the shared relation holds, and what a copy of each version would."""
    n = F.lit(None).cast("bigint")
    c = baseline.version_copies(tree).agg(F.count(F.lit(1)).alias("versions"), F.sum("classes").alias("copied_rows")).withColumn("shared_rows", n)
    rows = tree.agg(F.count(F.lit(1)).alias("shared_rows")).withColumns({"versions": n, "copied_rows": n})
    return c.unionByName(rows).agg(*[F.coalesce(F.max(x), F.lit(0)).alias(x) for x in ("versions", "shared_rows", "copied_rows")])


def sharing_by_version(tree: DataFrame) -> DataFrame:
    """(ontology, valid_from, classes, touched, share): of the classes of each version after the first, how many have a row
    that starts with it, and what part goes on unchanged."""
    copies = baseline.version_copies(tree)
    fresh = tree.groupBy("ontology", "valid_from").agg(F.count(F.lit(1)).alias("touched"))
    j = copies.join(fresh, ["ontology", "valid_from"], "left").filter("version > 1").withColumn("touched", F.coalesce("touched", F.lit(0)))
    return j.select("ontology", "valid_from", "classes", "touched", F.round(1 - F.col("touched") / F.col("classes"), 6).alias("share"))


def propagation(index: DataFrame, base: DataFrame, log: DataFrame) -> DataFrame:
    """(op, changes, classes_moved, direct_rows, indirect_rows): index rows that both schemes rewrite for a log."""
    r = baseline.rewrites(index, base, log)
    g = r.groupBy("op").agg(F.count(F.lit(1)).alias("changes"), F.sum("classes_moved").alias("classes_moved"), F.sum("index_rows").alias("direct_rows"))
    return g.withColumn("indirect_rows", F.lit(0).cast("bigint"))


def _rates(df: DataFrame) -> DataFrame:
    """With precision and recall; 1 where nothing could be wrong."""
    part = lambda other: F.when(F.col("tp") + F.col(other) == 0, F.lit(1.0)).otherwise(F.round(F.col("tp") / (F.col("tp") + F.col(other)), 6))
    return df.withColumns({"precision": part("fp"), "recall": part("fn")})


def consistency(right: DataFrame, other: DataFrame, keys: list[str]) -> DataFrame:
    """(tp, fp, fn, precision, recall): answers in both, in ``other`` only, in ``right`` only."""
    a = right.select(*keys).distinct().withColumn("_a", F.lit(1))
    b = other.select(*keys).distinct().withColumn("_b", F.lit(1))
    j = a.join(b, keys, "full")
    both = F.col("_a").isNotNull() & F.col("_b").isNotNull()
    return _rates(j.agg(F.count(F.when(both, 1)).alias("tp"), F.count(F.when(F.col("_a").isNull(), 1)).alias("fp"), F.count(F.when(F.col("_b").isNull(), 1)).alias("fn")))


def consistency_over(index: DataFrame, tree: DataFrame, nav, times: list[str]) -> DataFrame:
    """(as_of, right, other, tp, fp, fn, precision, recall) at each time: a pattern in the hierarchy version of that time against
    the same pattern in the newest one. Times and the classes of one pattern are few; the index is read once."""
    spark = index.sparkSession
    at = spark.createDataFrame([(t,) for t in times], "as_of string").withColumn("t", F.col("as_of").cast("timestamp_ntz"))
    path = pattern.to_pathset(tree, nav)
    then = at.join(path, (F.col("valid_from") <= F.col("t")) & (F.col("t") < F.col("valid_to"))).select("as_of", "t", "ontology", "class_id", F.lit(True).alias("a"), F.lit(False).alias("b"))
    now = at.crossJoin(path.filter(F.col("valid_to") == F.expr(UC_SQL))).select("as_of", "t", "ontology", "class_id", F.lit(False).alias("a"), F.lit(True).alias("b"))
    asked = then.unionByName(now).groupBy("as_of", "t", "ontology", "class_id").agg(F.max("a").alias("a"), F.max("b").alias("b"))
    hit = index.join(F.broadcast(asked), ["ontology", "class_id"]).filter((F.col("valid_from") <= F.col("t")) & (F.col("t") < F.col("valid_to")))  # times x classes of one pattern
    per = hit.groupBy("as_of", *query.KEY).agg(F.max("a").alias("a"), F.max("b").alias("b"))
    n = lambda test: F.count(F.when(test, 1))
    sums = per.groupBy("as_of").agg(n(F.col("a")).alias("right"), n(F.col("b")).alias("other"), n(F.col("a") & F.col("b")).alias("tp"), n(~F.col("a") & F.col("b")).alias("fp"), n(F.col("a") & ~F.col("b")).alias("fn"))
    whole = at.select("as_of").join(sums, "as_of", "left")
    return _rates(whole.select("as_of", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("right", "other", "tp", "fp", "fn")]))


def depth_curve(index: DataFrame, tree: DataFrame, class_id: str, at, depths=(0, 1, 2, None)) -> DataFrame:
    """(depth, answers): element versions that qualify, by depth; -1 stands for no limit. One pass over the index: each
    class on the way up is joined with its number of steps."""
    path = pattern.to_pathset(tree, pattern.Nav(class_id, None), at).select("ontology", "class_id", "steps")
    hit = query.valid(index, at).join(F.broadcast(path), ["ontology", "class_id"])  # a class a level
    least = hit.groupBy(*query.KEY).agg(F.min("steps").alias("steps"))
    cols = [F.count(F.when(F.lit(True) if d is None else F.col("steps") <= d, 1)).alias(str(-1 if d is None else d)) for d in depths]
    return least.agg(*cols).unpivot([], [str(-1 if d is None else d) for d in depths], "depth", "answers").withColumn("depth", F.col("depth").cast("int"))


def check_closed_form(before: DataFrame, op: str, target: str, new_id: str | None) -> tuple[int, int]:
    """Classes that a change re-codes, as observed and as the closed form says."""
    after = evolve.change(before, op, target, new_id).select("class_id", F.struct("pre", "post", "lev").alias("b"))
    seen = before.select("class_id", F.struct("pre", "post", "lev").alias("a")).join(after, "class_id").filter("a != b").count()
    return seen, evolve.touched(op, evolve.find(before, target), before.count())


def closed_forms(base: DataFrame, log: DataFrame) -> DataFrame:
    """(ontology, seq, op, touched): classes that each change of a log re-codes, from its target's codes and the number of
    classes alone."""
    done = history.resolve(base, log, on_invalid="skip")
    n = {r["ontology"]: r["count"] for r in history.current(base).groupBy("ontology").count().collect()}  # a row a hierarchy
    rows = []
    for o, seq, op, codes in zip(done.ontology, done.seq, done.op, done.codes):
        rows.append((o, seq, op, evolve.touched(op, evolve.Target(*codes), n[o])))
        n[o] += -1 if op == "delete" else 1
    return base.sparkSession.createDataFrame(rows, "ontology string, seq bigint, op string, touched bigint")


def explain_metrics(df: DataFrame) -> dict[str, int]:
    """Shuffles, broadcasts, scans and Python nodes of the plan."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return {name: plan.count(what) for name, what in (("shuffles", "Exchange hashpartitioning"), ("range_shuffles", "Exchange rangepartitioning"), ("single", "Exchange SinglePartition"), ("broadcasts", "BroadcastExchange"), ("scans", "FileScan"), ("python", "MapIn"), ("nested_loops", "NestedLoopJoin"))}


def scan_metrics(df: DataFrame) -> dict[str, int]:
    """Runs a query and adds up what its file scans read: files, bytes of them, rows, partitions kept."""
    df.collect()
    held = df._jdf.queryExecution()
    out = {"files": 0, "bytes": 0, "rows": 0}
    todo = [held.executedPlan()]
    while todo:
        node = todo.pop()
        name = node.nodeName()
        if name.startswith("AdaptiveSparkPlan"):
            todo.append(node.executedPlan())
            continue
        if name.endswith("QueryStage"):
            todo.append(node.plan())
            continue
        if name.startswith("Scan"):
            metrics = node.metrics()
            for key, what in (("files", "numFiles"), ("bytes", "filesSize"), ("rows", "numOutputRows")):
                if metrics.contains(what):
                    out[key] += int(metrics.apply(what).value())
        children = node.children()
        todo += [children.apply(k) for k in range(children.size())]
    return out
