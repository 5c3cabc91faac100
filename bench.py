"""Headline queries on one machine; prints one JSON line. BENCH_SF_DIR, BENCH_CPUS; BENCH_REPEAT runs of each, the median counts.

Every query starts without kept tables, so its seconds include the counts that it needs. Beside the seconds stand what the
queries read and moved: rows in and out of the scans and MB written to shuffles, as Spark's own status store counts them.
"""

from __future__ import annotations

import json
import os
import sys
import time
from statistics import median

from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

HEADLINE = ("bigram_counts", "feature_vectors", "cut_tree", "cut_tree_rowlocal", "segments_len2", "rank_precision", "boundary_precision", "fmm", "overlap_ambiguity_ranker", "ablation_grid", "sd_scores", "star_join")


def measure(spark: SparkSession, run) -> dict:
    """seconds, rows_read, shuffle_mb of a call, over the stages that it started."""
    store, jvm = spark.sparkContext._jsc.sc().statusStore(), spark.sparkContext._jvm

    def stages() -> dict:
        found = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(jvm.double, 0), jvm.java.util.ArrayList())
        return {(s.stageId(), s.attemptId()): (s.inputRecords(), s.shuffleWriteBytes()) for s in (found.apply(i) for i in range(found.size()))}

    try:
        before = stages()
    except Exception:  # an internal interface: without it there are seconds only
        before = None
    began = time.time()
    run()
    out = {"seconds": time.time() - began}
    if before is not None:
        new = [v for k, v in stages().items() if k not in before]
        out |= {"rows_read": sum(v[0] for v in new), "shuffle_mb": round(sum(v[1] for v in new) / 1e6, 1)}
    return out


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from gaprank import queries as library
    from gaprank.plans import workloads

    library.load()
    took, cost = {}, {}
    for name in HEADLINE:
        runs = []
        for _ in range(int(os.environ.get("BENCH_REPEAT", "1"))):
            workloads.forget()
            runs.append(measure(spark, lambda: library.QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()))
        took[name] = round(median(r["seconds"] for r in runs), 3)
        cost[name] = {k: v for k, v in runs[-1].items() if k != "seconds"}
    print(json.dumps({"metric": "headline_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "cost": cost, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf")}))
    spark.stop()


if __name__ == "__main__":
    main()
