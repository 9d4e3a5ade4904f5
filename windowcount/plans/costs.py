"""What a run took: seconds, bytes read from sources and bytes written by shuffles, from the application's own status store."""

from __future__ import annotations

import time

from pyspark.sql import SparkSession


def _totals(spark: SparkSession) -> tuple[int, int]:
    executors = spark.sparkContext._jsc.sc().statusStore().executorList(False)
    rows = [executors.apply(i) for i in range(executors.size())]
    return sum(e.totalInputBytes() for e in rows), sum(e.totalShuffleWrite() for e in rows)


def measured(spark: SparkSession, run) -> tuple[float, int, int]:
    """(seconds, bytes read, bytes shuffled) of run(); nothing else should use the application meanwhile."""
    read, shuffled = _totals(spark)
    began = time.time()
    run()
    seconds = time.time() - began
    time.sleep(0.2)  # task ends reach the store a moment later
    after = _totals(spark)
    return seconds, after[0] - read, after[1] - shuffled
