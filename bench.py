"""Headline timings: one JSON line. BENCH_SF_DIR names the tables, BENCH_CPUS the cores."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

HEADLINE = ["mine_bfs_relational", "mine_dfs_local", "mine_with_store", "mine_weeks", "mine_levelwise_store", "mine_plans_bad", "mine_large_alphabet", "pairs_extent", "pairs_horizontal", "monitor_alarms", "session_counts"]


def main() -> None:
    from pyspark.sql import SparkSession

    cpus = os.environ.get("BENCH_CPUS", "8")
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "16g")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from seqlattice import queries, workloads
    from seqlattice.plans import baselines
    from seqlattice.plans.miner import MiningReport, mine_sequences
    from seqlattice.sources import io, synthetic

    every, seconds = queries.queries(), {}
    io.force(every["mine_example"](spark, sf_dir))
    for name in HEADLINE:
        began = time.perf_counter()
        io.force(every[name](spark, sf_dir))
        seconds[name] = round(time.perf_counter() - began, 3)

    def timed(run):
        began = time.perf_counter()
        io.force(run())
        return time.perf_counter() - began

    log = workloads.user_weeks(spark, sf_dir).persist()
    log.count()
    ratios, reports = {}, {}
    for share in (0.25, 0.1):
        reports[share] = MiningReport()
        ours = timed(lambda: mine_sequences(log, share, max_k=4, report=reports[share]))
        local = timed(lambda: mine_sequences(log, share, max_k=4, search="dfs"))
        ratios[str(share)] = {"levelwise": round(timed(lambda: baselines.mine_levelwise(log, share, 4)) / local, 2), "relational": round(ours / local, 2), "scans": reports[share].scans, "frequent": reports[share].frequent}
    growth = {}
    for d in (1000, 2000, 4000):
        made = synthetic.generate_sequences(spark, d, 10, 2.5, 4, 1.25, n_items=200, n_seq_pool=50, n_event_pool=250).persist()
        made.count()
        growth[str(d)] = round(timed(lambda: mine_sequences(made, 0.02, max_k=4, search="dfs")), 3)
    print(json.dumps({"metric": "frequent-sequence headline queries, total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": sf_dir.rstrip("/").rpartition("sf")[2], "ratio_to_depth_first": ratios, "seconds_by_sequences": growth}))


if __name__ == "__main__":
    main()
