"""The scale test: thousands of classes, hundreds of versions, a hundred patterns. Prints one JSON line.

    python -m taxotime.plans.scale /root/testdata/sf0.1
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..operators import baseline, cost, history, pattern, query
from ..schemas import ts
from ..sources import layout
from ..sources.shared import staged
from . import workloads as W

AT = "1998-06-01"


def measure(spark: SparkSession, sf_dir: str, patterns: int = 100, loop: int = 2) -> dict:
    """Seconds a change (in one pass and one at a time), seconds a pattern, rows and bytes of the shared history beside full
    copies, and what one query reads by paths and by region."""
    base = staged(history.load_initial(W.geo(spark, sf_dir), W.START), "base")
    log = staged(W.log(spark, sf_dir), "log")
    out: dict = {"classes": base.count(), "changes": log.count()}
    out["seconds_a_change"] = {k: round(v, 4) for k, v in cost.time_changes(base, log, loop).items()}
    path = W.geo_path(spark, sf_dir)
    tree = layout.read_history(spark, path)
    row = cost.sharing(tree).first()
    out |= {"versions": row["versions"], "history_rows": row["shared_rows"], "copied_rows": row["copied_rows"], "history_bytes": cost.stored_bytes(spark, path)}
    some = [f"geo/N{k}:{k % 4}" for k in range(min(patterns // 4, 25))]
    held = layout.read_history(spark, path, AT)
    out["seconds_a_pattern"] = round(cost.time_resolve(held, some, AT), 3)
    out["classes_rewritten_by_direct_codes"] = baseline.rewrites(W.dossier_index(spark, sf_dir), base, log).agg(F.sum("index_rows")).first()[0]
    index = W.dossier_index(spark, sf_dir)
    for mode in ("paths", "region"):
        start = time.perf_counter()
        answers = query.personalize(index, held, "geo/N3:1", AT, mode=mode).count()
        took = time.perf_counter() - start
        ids = [r["class_id"] for r in pattern.to_pathset(held, "geo/N3:1", AT).select("class_id").collect()]
        read = cost.scan_metrics(index.filter(F.col("class_id").isin(ids) & (F.col("valid_from") <= ts(AT)) & (F.col("valid_to") > ts(AT)))) if mode == "paths" else cost.scan_metrics(history.snapshot(held, AT))
        out[mode] = {"answers": answers, "seconds": round(took, 2), "scan": read}
    return out


def main() -> None:
    sf_dir, cpus = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.1", os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("scale").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "6g"))
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    print(json.dumps({"sf": os.path.basename(sf_dir.rstrip("/")), **measure(spark, sf_dir)}))
    spark.stop()


if __name__ == "__main__":
    main()
