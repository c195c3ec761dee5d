"""Valid time: period predicates, coalescing, overlap joins, versions in force.

A period is a pair of columns [from, to). The predicates take two such pairs and cover all relations of two intervals.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..schemas import UC, UC_SQL, ts

Period = tuple[Column, Column]


def period(prefix: str = "valid", of: str = "") -> Period:
    dot = f"{of}." if of else ""
    return F.col(f"{dot}{prefix}_from"), F.col(f"{dot}{prefix}_to")


def valid_at(at, start: str = "valid_from", end: str = "valid_to") -> Column:
    t = at if isinstance(at, Column) else ts(at)
    return (F.col(start) <= t) & (t < F.col(end))


def before(a: Period, b: Period) -> Column:
    return a[1] < b[0]


def meets(a: Period, b: Period) -> Column:
    return a[1] == b[0]


def overlaps(a: Period, b: Period) -> Column:
    """Strictly: begins first, ends inside."""
    return (a[0] < b[0]) & (b[0] < a[1]) & (a[1] < b[1])


def starts(a: Period, b: Period) -> Column:
    return (a[0] == b[0]) & (a[1] < b[1])


def during(a: Period, b: Period) -> Column:
    return (b[0] < a[0]) & (a[1] < b[1])


def finishes(a: Period, b: Period) -> Column:
    return (a[1] == b[1]) & (b[0] < a[0])


def equals(a: Period, b: Period) -> Column:
    return (a[0] == b[0]) & (a[1] == b[1])


def inverse(relation):
    """after, met-by, overlapped-by, started-by, contains, finished-by."""
    return lambda a, b: relation(b, a)


RELATIONS = {
    "before": before, "meets": meets, "overlaps": overlaps, "starts": starts, "during": during, "finishes": finishes, "equals": equals,
    "after": inverse(before), "met_by": inverse(meets), "overlapped_by": inverse(overlaps), "started_by": inverse(starts),
    "contains": inverse(during), "finished_by": inverse(finishes),
}


def intersects(a: Period, b: Period) -> Column:
    return (a[0] < b[1]) & (b[0] < a[1])


def within(a: Period, b: Period) -> Column:
    return (b[0] <= a[0]) & (a[1] <= b[1])


def relation(a: Period, b: Period) -> Column:
    """The name of the relation of two non-empty periods; exactly one holds."""
    out = F.lit(None).cast("string")
    for name, test in RELATIONS.items():
        out = F.when(test(a, b), F.lit(name)).otherwise(out)
    return out


def intersect(a: Period, b: Period) -> Period:
    return F.greatest(a[0], b[0]), F.least(a[1], b[1])


def coalesce(df: DataFrame, keys: list[str], start: str = "valid_from", end: str = "valid_to") -> DataFrame:
    """Rows of equal ``keys`` whose periods meet or overlap become one; empty periods go."""
    w = Window.partitionBy(*keys).orderBy(start, end)
    reach = F.max(end).over(w.rowsBetween(Window.unboundedPreceding, -1))
    fresh = F.when(reach.isNull() | (F.col(start) > reach), 1).otherwise(0)
    marked = df.filter(F.col(start) < F.col(end)).withColumn("_fresh", fresh)
    islands = marked.withColumn("_island", F.sum("_fresh").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    out = islands.groupBy(*keys, "_island").agg(F.min(start).alias(start), F.max(end).alias(end))
    return out.drop("_island")


def periods_from_points(df: DataFrame, keys: list[str], at: str, tie: list[str] | None = None) -> DataFrame:
    """Versions from points in time: each lasts until the next one of its key, the last is open; of equal points the
    last by ``tie`` counts."""
    w = Window.partitionBy(*keys).orderBy(at, *(tie or []))
    out = df.withColumn("valid_from", F.col(at)).withColumn("valid_to", F.coalesce(F.lead(at).over(w), F.expr(UC_SQL)))
    return out.withColumn("version", F.row_number().over(w)).filter(F.col("valid_from") < F.col("valid_to"))


def overlap_join(a: DataFrame, b: DataFrame, keys: list[str], bucket_days: int = 90) -> DataFrame:
    """Pairs with equal keys whose periods intersect, with the intersection as valid_from, valid_to.

    Periods are cut into buckets of time and joined on key and bucket; a pair is kept in the bucket where its
    intersection starts. That is the start of one of its periods, so nothing is cut beyond the latest start of any: open
    ends take the buckets up to there and no more. The cut rows are many beside the files they come from, by whose size a
    join would be planned, so neither side is broadcast.
    """
    day = lambda c: F.floor(F.datediff(F.to_date(c), F.lit("1970-01-01").cast("date")) / bucket_days)
    newest = a.select("valid_from").unionByName(b.select("valid_from")).agg(F.max("valid_from")).first()[0]  # one row
    last = ts(newest or UC)

    def cut(df: DataFrame, side: str) -> DataFrame:
        span = F.sequence(day("valid_from"), F.greatest(day(F.least("valid_to", last)), day("valid_from")))
        kept = [F.col(c).alias(c if c in keys else f"{side}_{c}") for c in df.columns]
        return df.filter("valid_from < valid_to").select(*kept, F.explode(span).alias("_bucket"))

    j = cut(a, "a").join(cut(b, "b").hint("merge"), [*keys, "_bucket"])
    start, end = F.greatest("a_valid_from", "b_valid_from"), F.least("a_valid_to", "b_valid_to")
    return j.filter((start < end) & (F.col("_bucket") == day(start))).withColumns({"valid_from": start, "valid_to": end}).drop("_bucket")


def asof_join(points: DataFrame, versions: DataFrame, keys: list[str], at: str, take: list[str]) -> DataFrame:
    """For each point the values of the version in force then, null if none; one sort by key and time, no range join."""
    slots = F.struct(*[F.col(c) for c in [*take, "valid_to"]])
    left = points.withColumns({"_t": F.col(at), "_kind": F.lit(1), "_v": F.lit(None).cast(versions.select(slots.alias("v")).schema[0].dataType)})
    right = versions.select(*keys, F.col("valid_from").alias("_t"), F.lit(0).alias("_kind"), slots.alias("_v"))
    both = left.unionByName(right, allowMissingColumns=True)
    w = Window.partitionBy(*keys).orderBy("_t", "_kind").rowsBetween(Window.unboundedPreceding, 0)
    held = both.withColumn("_last", F.last("_v", ignorenulls=True).over(w)).filter("_kind = 1")
    alive = F.col("_last.valid_to") > F.col("_t")
    return held.select(*points.columns, *[F.when(alive, F.col(f"_last.{c}")).alias(c) for c in take])
