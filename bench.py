"""Headline queries at ``$BENCH_SF_DIR`` on ``local[$BENCH_CPUS]``; prints one JSON line.

The three-way store is written once before the clock starts, as a store is; every family reads
it, so families differ only in their plans. A figure is the median of ``RUNS`` runs; finding a
plan is not timed, making and running it is.
"""

from __future__ import annotations

import json
import os
import time
from statistics import median

PLANNED = ("flat", "bushy", "linear")
SYSTEMS = ("sql", "indexed", "k_hop")  # one run each: orders of magnitude, not per cents
RUNS = 3
#: Beyond these seconds a query is run once, and further systems are left out and so reported.
BUDGET_S = 150


def main() -> None:
    from pyspark.sql import SparkSession

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", str(os.cpu_count() or 4))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .appName("bench")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from flatjoin.operators.execute import star_settings
    from flatjoin.plans.physical import group_jobs, translate
    from flatjoin.workloads import bgp
    from flatjoin.workloads.workbench import Workbench, run_measures

    began = time.monotonic()
    bench = Workbench(spark, sf_dir)
    for name in bgp.TRAITS:  # copies, statistics and k-hop stores are written at first use: not in a family's seconds
        for family in PLANNED:
            bench.execute(bench.plan(name, family))
    load = time.monotonic() - began
    seconds: dict[str, float] = {}
    rows: dict[str, int] = {}
    shuffled: dict[tuple[str, str], int] = {}
    jobs: dict[str, str] = {}

    def once(name: str, family: str) -> float:
        start = time.monotonic()
        measured = run_measures(bench.run(name, family))
        took = time.monotonic() - start
        n = measured["rows"]
        if rows.setdefault(name, n) != n:
            raise AssertionError(f"{name} under {family}: {n} rows, {rows[name]} before")
        shuffled[name, family] = int(measured["shuffle_bytes"])
        return took

    with star_settings(spark):
        for family in PLANNED:  # warm-up
            once("w03", family)
        for name in bgp.TRAITS:
            took: dict[str, list[float]] = {f: [] for f in PLANNED}
            for k in range(RUNS if time.monotonic() - began < BUDGET_S else 1):  # each family is first once
                for family in PLANNED[k % 3 :] + PLANNED[: k % 3]:
                    took[family].append(once(name, family))
            for family in PLANNED:
                jobs[f"{name}_{family}"] = group_jobs(translate(bench.plan(name, family))).label
                seconds[name if family == "flat" else f"{name}_{family}"] = round(median(took[family]), 3)
        done = list(PLANNED)
        for family in SYSTEMS:
            if time.monotonic() - began > BUDGET_S:
                break
            done.append(family)
            for name in bgp.TRAITS if family == "k_hop" else ():
                bench.hops(bgp.QUERIES[name])
            for name in bgp.TRAITS:
                seconds[f"{name}_{family}"] = round(once(name, family), 3)
    total = {f: round(sum(seconds[name if f == "flat" else f"{name}_{f}"] for name in bgp.TRAITS), 3) for f in done}
    print(
        json.dumps(
            {
                "metric": "workload_flat_seconds",
                "value": total["flat"],
                "unit": "sec",
                "queries": seconds,
                "sf": sf_dir.rstrip("/").rsplit("sf", 1)[-1],
                "totals": total,
                "speedup_of_flat": {f: round(t / total["flat"], 2) for f, t in total.items()},
                "shuffle_bytes": {f: sum(n for (_, g), n in shuffled.items() if g == f) for f in done},
                "left_out": [f for f in SYSTEMS if f not in done],
                "rows": rows,
                "jobs": jobs,
                "load_seconds": round(load, 3),
            }
        )
    )
    spark.stop()


if __name__ == "__main__":
    main()
