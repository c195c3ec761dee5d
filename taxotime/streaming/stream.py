"""Changes and resources as streams."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators import history, pattern
from ..schemas import LOG, conform
from ..sources.shared import staged


def _timed(events: DataFrame, late: str) -> DataFrame:
    """With a watermark, which needs a timestamp with a zone; the session's zone is UTC."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def changes(events: DataFrame, to_log: Callable[[DataFrame], DataFrame], late: str = "10 days") -> DataFrame:
    """A change log from an event stream, each event once even if it comes again within the watermark."""
    once = _timed(events, late).dropDuplicatesWithinWatermark(["event_id"])
    return to_log(once.withColumn("ts", F.col("ts").cast("timestamp_ntz")))


def change_rate(events: DataFrame, width: str = "1 day", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """(start, end, event_type, n) over tumbling or sliding windows."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    g = _timed(events, late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return g.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n")


class SessionWriter:
    """Keeps bursts of changes of one user on shared storage, from a stream of events.

    Each batch writes the bursts of its own events to a directory of its own, whole or not at all, so a batch that comes again
    writes the same; what is asked for are the bursts of all directories, put together where they touch. So no event is too
    late, no state is held in memory and nothing comes to the driver.
    """

    SCHEMA = "user_id bigint, start timestamp_ntz, end timestamp_ntz, n bigint"

    def __init__(self, spark: SparkSession, root: str, gap: str = "6 hours"):
        self.spark, self.root, self.gap = spark, root.rstrip("/"), gap

    @staticmethod
    def joined(pieces: DataFrame) -> DataFrame:
        """Pieces of one user become one where one starts before those before it end; a piece without time stays alone."""
        w = Window.partitionBy("user_id").orderBy(F.col("start").asc_nulls_last())
        reach = F.max("end").over(w.rowsBetween(Window.unboundedPreceding, -1))
        fresh = pieces.withColumn("_fresh", F.when(F.col("start") < reach, 0).otherwise(1))
        k = fresh.withColumn("_k", F.sum("_fresh").over(w.rowsBetween(Window.unboundedPreceding, 0)))
        return k.groupBy("user_id", "_k").agg(F.min("start").alias("start"), F.max("end").alias("end"), F.sum("n").alias("n")).drop("_k")

    def commit(self, events: DataFrame, batch_id: int) -> None:
        ends = F.col("ts") + F.expr(f"INTERVAL {self.gap}")
        pieces = events.select("user_id", F.col("ts").alias("start"), ends.alias("end"), F.lit(1).cast("bigint").alias("n"))
        conform(self.joined(pieces), self.SCHEMA).write.mode("overwrite").parquet(f"{self.root}/sessions/batch={batch_id:012d}")

    def state(self) -> DataFrame:
        """(user_id, start, end, n): all bursts so far; those of one batch alone are whole as they are."""
        where = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.root}/sessions/batch=*/_SUCCESS")
        found = where.getFileSystem(self.spark._jsc.hadoopConfiguration()).globStatus(where)
        if not found:
            return self.spark.createDataFrame([], self.SCHEMA)
        pieces = self.spark.read.schema(self.SCHEMA).parquet(*[f.getPath().getParent().toString() for f in found])
        return pieces if len(found) == 1 else conform(self.joined(pieces), self.SCHEMA)

    def start(self, events: DataFrame, checkpoint: str) -> StreamingQuery:
        return events.select("user_id", "ts").writeStream.foreachBatch(self.commit).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


class HistoryWriter:
    """Keeps a history on shared storage up to date with a stream of changes.

    Each batch replays onto the state that its predecessor left and writes a directory of its own; the state is the last
    directory that is complete, looked up in storage, so a writer that starts anew goes on where the last one stopped, and a
    batch that comes again finds its directory and does nothing. A change that starts before the newest version of its
    hierarchy rewrites the future, or is set aside.
    """

    def __init__(self, root: str, base: DataFrame, on_late: str = "overwrite_future"):
        if on_late not in ("overwrite_future", "quarantine"):
            raise ValueError(on_late)
        self.root, self.base, self.on_late = root.rstrip("/"), base, on_late

    def _folder(self, path: str):
        spark = self.base.sparkSession
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        return where.getFileSystem(spark._jsc.hadoopConfiguration()), where

    def last(self) -> str | None:
        """The directory of the newest complete batch."""
        fs, where = self._folder(f"{self.root}/history/batch=*/_SUCCESS")
        found = fs.globStatus(where)
        names = sorted(f.getPath().getParent().getName() for f in found) if found else []
        return f"{self.root}/history/{names[-1]}" if names else None

    def state(self) -> DataFrame:
        path = self.last()
        return self.base if path is None else self.base.sparkSession.read.schema(self.base.schema).parquet(path)

    def late(self) -> DataFrame:
        """The changes set aside so far."""
        fs, where = self._folder(f"{self.root}/late")
        spark = self.base.sparkSession
        return spark.read.schema(LOG).option("recursiveFileLookup", "true").parquet(f"{self.root}/late") if fs.exists(where) else spark.createDataFrame([], LOG)

    def commit(self, log: DataFrame, batch_id: int) -> None:
        path = f"{self.root}/history/batch={batch_id:012d}"
        fs, where = self._folder(path + "/_SUCCESS")
        if fs.exists(where):
            return
        now = self.state()
        newest = now.groupBy("ontology").agg(F.max("valid_from").alias("newest"))  # a row a hierarchy
        marked = log.join(F.broadcast(newest), "ontology", "left").withColumn("is_late", F.coalesce(F.col("at") < F.col("newest"), F.lit(False))).drop("newest")
        marked = staged(conform(marked, LOG + ", is_late boolean"), "changes")
        late = marked.filter("is_late").drop("is_late")
        log = marked.drop("is_late")
        if self.on_late == "quarantine":
            late.write.mode("overwrite").parquet(f"{self.root}/late/batch={batch_id:012d}")
            log = marked.filter("NOT is_late").drop("is_late")
        # a batch is in order of arrival; without late changes that is the order of time
        out = history.replay(now, log, "append" if self.on_late == "quarantine" or late.isEmpty() else "overwrite_future", "skip")
        out.write.mode("overwrite").parquet(path)

    def start(self, log: DataFrame, checkpoint: str) -> StreamingQuery:
        return log.writeStream.foreachBatch(self.commit).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def personalize(resources: DataFrame, tree: DataFrame, nav, at_col: str = "valid_from") -> DataFrame:
    """A stream of index rows, kept if their class is on the pattern's way up in the hierarchy version of their time.

    The hierarchy is the static side, read anew by every batch."""
    paths = pattern.to_pathset(tree, nav).select("ontology", "class_id", F.col("valid_from").alias("pf"), F.col("valid_to").alias("pt"))
    on = (F.col(at_col) >= F.col("pf")) & (F.col(at_col) < F.col("pt"))
    return resources.join(F.broadcast(paths), ["ontology", "class_id"]).filter(on).drop("pf", "pt")  # classes of one pattern
