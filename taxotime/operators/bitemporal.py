"""Transaction time beside valid time: what was believed when."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.timeline import valid_at
from ..schemas import BITEMPORAL, TREE, UC_SQL, conform, ts
from . import history


def begin(tree: DataFrame, now) -> DataFrame:
    """A history as known from ``now`` on."""
    return conform(tree.withColumns({"tx_from": ts(now), "tx_to": F.expr(UC_SQL)}), BITEMPORAL)


def known(bt: DataFrame, now) -> DataFrame:
    """The history as it was known at a transaction time."""
    return bt.filter(valid_at(now, "tx_from", "tx_to")).select(*[c for c in bt.columns if not c.startswith("tx_")])


def snapshot_bt(bt: DataFrame, at, now) -> DataFrame:
    return history.snapshot(known(bt, now), at)


def record(bt: DataFrame, after: DataFrame, now) -> DataFrame:
    """``bt`` after the belief becomes ``after`` at ``now``: rows no longer believed end, new ones begin; none is lost."""
    open_ = bt.filter(F.col("tx_to") == F.expr(UC_SQL))
    closed = bt.filter(F.col("tx_to") != F.expr(UC_SQL))
    was, keys = conform(open_, TREE), conform(open_, TREE).columns
    marked = was.withColumn("_a", F.lit(1)).unionByName(conform(after, TREE).withColumn("_a", F.lit(2))).groupBy(*keys).agg(F.sum("_a").alias("_a"))
    joined = marked.join(open_.select(*keys, "tx_from"), keys, "left")
    kept = joined.filter("_a = 3").select(*keys, "tx_from", F.expr(UC_SQL).alias("tx_to"))
    ended = joined.filter("_a = 1").select(*keys, "tx_from", ts(now).alias("tx_to")).filter("tx_from < tx_to")
    begun = joined.filter("_a = 2").select(*keys, ts(now).alias("tx_from"), F.expr(UC_SQL).alias("tx_to"))
    parts = [conform(x, BITEMPORAL) for x in (closed, kept, ended, begun)]
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).unionByName(parts[3])


def apply(bt: DataFrame, op: str, target: str, new_id: str | None, at, now) -> DataFrame:
    """A change, valid from ``at``, made at ``now``."""
    belief = known(bt, now)
    return record(bt, history.apply(belief, op, target, new_id, at, "overwrite_future"), now)


def apply_tx(bt: DataFrame, op: str, target: str, new_id: str | None, now) -> DataFrame:
    """Transaction time alone: a change holds from the moment it is made."""
    return apply(bt, op, target, new_id, now, now)
