"""Unit costs of the cost model, measured on the session's own cluster.

Each unit is the extra time for one tuple of a job that does one thing more than another:
scanning, checking an equality, joining on the spot, sending through an exchange, and writing
and reading back a result. Only ratios matter, so all are divided by the scan's.
"""

from __future__ import annotations

import time
from statistics import median

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flatjoin.plans.physical import UnitCosts
from flatjoin.sources.storage import shared_dir


def _seconds(make, runs: int) -> float:
    took = []
    for _ in range(runs + 1):
        began = time.monotonic()
        make()
        took.append(time.monotonic() - began)
    return median(took[1:])  # the first run compiles


def calibrate(spark: SparkSession, rows: int = 2_000_000, runs: int = 3) -> UnitCosts:
    """Measured unit costs; ``rows`` should keep all cores busy for about a second."""
    base = spark.range(rows).select(F.concat(F.lit("C"), F.col("id") % (rows // 4)).alias("s"), F.concat(F.lit("P"), F.col("id") % 1000).alias("o"))
    path = shared_dir(spark, "calibration")
    base.write.parquet(path)
    table = spark.read.schema(base.schema).parquet(path)
    run = lambda df: df.write.format("noop").mode("overwrite").save()
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    small: DataFrame = spark.range(1000).select(F.concat(F.lit("P"), F.col("id")).alias("o"))

    nothing = _seconds(lambda: run(table.where("s is null").limit(1)), runs)
    scan = _seconds(lambda: run(table), runs)
    check = _seconds(lambda: run(table.where("s <> 'C1' and o <> 'P1'")), runs)
    join = _seconds(lambda: run(table.join(F.broadcast(small), "o")), runs)
    shuffle = _seconds(lambda: run(table.repartition(parts, "s")), runs)
    stored = _seconds(lambda: table.write.parquet(shared_dir(spark, "calibration")), runs)

    read = max(scan - nothing, 1e-3)
    share = lambda x: max(x, 0.01 * read) / read
    return UnitCosts(read=1.0, write=share(stored - scan), shuffle=share(shuffle - scan), check=share((check - scan) / 2), join=share((join - scan) / 2))
