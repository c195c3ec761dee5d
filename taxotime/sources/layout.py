"""Physical layout: sorted and partitioned files, so that versions and classes are found by pruning."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schemas import INDEX, TREE, UC_SQL


def _files(df: DataFrame, files: int | None) -> int:
    return files or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions", "200"))


def write_history(tree: DataFrame, path: str, files: int | None = None) -> None:
    """The history as ``is_open`` / ``end_year`` partitions, files sorted by class and start.

    A snapshot reads only partitions that end after its time; a class is found by the files' minima and maxima.
    """
    keyed = tree.withColumn("is_open", F.col("valid_to") == F.expr(UC_SQL)).withColumn("end_year", F.year("valid_to"))
    keyed = keyed.repartitionByRange(_files(tree, files), "is_open", "end_year", "ontology", "class_id")
    (
        keyed.sortWithinPartitions("is_open", "end_year", "ontology", "class_id", "valid_from")
        .write.partitionBy("is_open", "end_year").option("parquet.bloom.filter.enabled#class_id", "true").mode("overwrite").parquet(path)
    )


def read_history(spark: SparkSession, path: str, at: str | None = None, until: str | None = None) -> DataFrame:
    """The history, or only what may be valid at a time, or in [at, until): earlier ends are pruned as partitions, and later
    starts by the files' minima."""
    df = spark.read.schema(TREE + ", is_open boolean, end_year int").parquet(path)
    if at is not None:
        t = F.lit(str(at)).cast("timestamp_ntz")
        start = F.col("valid_from") <= t if until is None else F.col("valid_from") < F.lit(str(until)).cast("timestamp_ntz")
        df = df.filter((F.col("end_year") >= int(str(at)[:4])) & start & (t < F.col("valid_to")))
    return df.drop("is_open", "end_year")


def read_current(spark: SparkSession, path: str) -> DataFrame:
    """The newest version: the partition of open rows alone."""
    df = spark.read.schema(TREE + ", is_open boolean, end_year int").parquet(path)
    return df.filter(F.col("is_open")).select("ontology", "class_id", "pre", "post", "lev")


def read_index(spark: SparkSession, path: str) -> DataFrame:
    """The semantic index; filters on classes and times prune its files."""
    return spark.read.schema(INDEX).parquet(path)


def write_index(index: DataFrame, path: str, files: int | None = None) -> None:
    """The semantic index clustered by class, so that a set of classes reads few files; hot classes span several."""
    ranged = index.repartitionByRange(_files(index, files), "ontology", "class_id", "valid_from")
    ranged.sortWithinPartitions("ontology", "class_id", "valid_from").write.option("parquet.bloom.filter.enabled#class_id", "true").mode("overwrite").parquet(path)


def bucket_index(index: DataFrame, table: str, buckets: int = 16) -> None:
    """The index as a table bucketed by resource: boolean combinations then need no shuffle."""
    index.write.bucketBy(buckets, "resource_id").sortBy("resource_id", "elem_id", "version").mode("overwrite").saveAsTable(table)
