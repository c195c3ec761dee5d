"""Sources and sinks: the given tables, change logs, classifications, XML, JDBC, streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..schemas import LOG

#: Declared schemas of the tables that the workloads use; nothing is inferred.
TABLES = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, "
    "l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}


def read_table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    """One of the given tables, pruned to ``cols``, with its declared schema: no file is opened to infer one."""
    df = spark.read.schema(TABLES[name]).parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def stream_table(spark: SparkSession, folder: str, name: str, per_trigger: int | None = None) -> DataFrame:
    """A folder of Parquet files of one of the given tables as a stream."""
    reader = spark.readStream.schema(TABLES[name])
    if per_trigger:
        reader = reader.option("maxFilesPerTrigger", per_trigger)
    return reader.parquet(folder)


def read_xml(spark: SparkSession, path: str, row_tag: str, schema: str | None = None) -> DataFrame:
    reader = spark.read.option("rowTag", row_tag)
    return (reader.schema(schema) if schema else reader).format("xml").load(path)


def read_log(spark: SparkSession, path: str, fmt: str = "json") -> DataFrame:
    """A change log in JSON lines or CSV with a header."""
    reader = spark.read.schema(LOG)
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.json(path)


def read_classes(spark: SparkSession, path: str, sep: str = ";") -> DataFrame:
    """A classification dump: lines of class, parent, sort key."""
    return spark.read.schema("class_id string, parent_id string, sort_key string").option("sep", sep).csv(path)


def read_jdbc(spark: SparkSession, url: str, table: str, column: str = "pre", lower: int = 1, upper: int = 1 << 31, parts: int = 32, **options: str) -> DataFrame:
    """A relational home of the history, read in ranges of ``column``."""
    reader = spark.read.format("jdbc").option("url", url).option("dbtable", table).options(**options)
    return reader.option("partitionColumn", column).option("lowerBound", lower).option("upperBound", upper).option("numPartitions", parts).load()


def write_jdbc(df: DataFrame, url: str, table: str, mode: str = "append", **options: str) -> None:
    df.write.format("jdbc").option("url", url).option("dbtable", table).options(**options).mode(mode).save()


def write_documents(df: DataFrame, path: str, fmt: str = "json") -> None:
    """Personalised resources as JSON lines or XML rows."""
    if fmt == "xml":
        df.write.option("rowTag", "resource").option("rootTag", "resources").format("xml").save(path)
    else:
        df.write.json(path)

