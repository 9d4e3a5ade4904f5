"""Sessions, lineage cuts and a memo of built index tables."""

from __future__ import annotations

import atexit
import importlib
import os
import tempfile
import uuid
from concurrent.futures import ThreadPoolExecutor

from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession


def session(name: str = "windowcount", cores: str = "*", shuffle_partitions: int = 8) -> SparkSession:
    """A local session for tests and the bench; on a cluster the caller brings its own."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .appName(name)
        .config("spark.sql.shuffle.partitions", str(shuffle_partitions))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "8g")
        .getOrCreate()
    )


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; one of our own only where it is unset and all runs on this machine."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not named:
        if not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="wc-index-"))
        named = sc.getCheckpointDir()
    return named.rstrip("/")


def _remove(spark: SparkSession, path: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
    except Exception:  # the session has already ended
        pass


def stored(df: DataFrame, label: str, partition_by: tuple[str, ...] = ()) -> DataFrame:
    """df as a Parquet table in the shared folder: an index table, and the end of its lineage."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"
    writer = df.write.partitionBy(*partition_by) if partition_by else df.write
    writer.parquet(path)
    atexit.register(_remove, spark, path)
    return spark.read.schema(df.schema).parquet(path) if not partition_by else spark.read.parquet(path)


_memo: dict = {}


def memo(spark: SparkSession, key: tuple, make):
    """What was built once for this application (index tables) is used again."""
    full = (spark.sparkContext.applicationId, *key)
    if full not in _memo:
        _memo[full] = make()
    return _memo[full]


def together(*steps) -> list:
    """The results of steps run side by side: jobs of one task each would leave the other cores idle."""
    with ThreadPoolExecutor(max(1, min(16, len(steps)))) as pool:
        return [f.result() for f in [pool.submit(s) for s in steps]]


def by_value() -> None:
    """Worker functions of this package travel by value; executors need no copy of it."""
    cloudpickle.register_pickle_by_value(importlib.import_module(__package__))


def sf_name(sf_dir: str) -> str:
    return os.path.basename(sf_dir.rstrip("/"))
