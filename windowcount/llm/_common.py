"""Shared plumbing: reading documents, sending code, cutting lineage."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import gc
import importlib
import sys
import tempfile
import uuid

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

BATCH_ROWS = 2_000


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def ship(spark: SparkSession) -> None:
    """Before Python stages: worker functions travel by value, so executors need no copy of this package.

    Arrow batches are held to BATCH_ROWS rows (a runtime setting): the default of 10,000 whole documents is tens of MB in
    the JVM and in Python for every task.
    """
    cloudpickle.register_pickle_by_value(importlib.import_module(__package__))
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(key, "10000"))
    if now <= 0 or now > BATCH_ROWS:
        spark.conf.set(key, str(BATCH_ROWS))


def per_worker(key: str, make):
    """A value kept in the Python worker process from task to task; callers bound its size.  One large value at a time."""
    kept = sys.__dict__.setdefault("_wc_kept", {})
    if key not in kept:
        drop_kept()
        kept[key] = make()
    return kept[key]


def drop_kept() -> None:
    """Give back what an earlier stage kept in this worker process."""
    kept = sys.__dict__.setdefault("_wc_kept", {})
    if kept:
        kept.clear()
        gc.collect()
        pa.default_memory_pool().release_unused()
        with contextlib.suppress(OSError, AttributeError):  # other C libraries give memory back by themselves
            ctypes.CDLL("libc.so.6").malloc_trim(0)


def shared_folder(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir; one of our own only where it is unset and all runs on this machine (tests)."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not named:
        if not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="wc-checkpoint-"))
        named = sc.getCheckpointDir()
    return named.rstrip("/")


def written(df: DataFrame, label: str) -> DataFrame:
    """Write df as Parquet into the shared folder and read it back: lineage ends there, any executor may be lost.

    The table is removed when the application ends.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/wc-{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    atexit.register(_remove, spark, path)
    return spark.read.schema(df.schema).parquet(path)


def _remove(spark: SparkSession, path: str) -> None:
    try:
        jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(conf).delete(target, True)
    except Exception:  # the session has already ended; the folder's owner cleans up
        pass


def plain(docs: DataFrame, *cols: str) -> DataFrame:
    """Only the named columns, text null as empty: extra columns of any name never meet ours."""
    return docs.select(*[F.coalesce(F.col(c), F.lit("")).alias(c) if c == "text" else F.col(c) for c in cols])


def extended(schema: T.StructType, ddl: str) -> T.StructType:
    """A new schema: the fields given, then those of the DDL text."""
    return T.StructType([*schema.fields, *T.StructType.fromDDL(ddl).fields])
