"""Saving built indexes to a folder of one's own and loading them again, in this application or a later one."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession

from ..operators import levelled
from ..operators.vct.build import Tree


def save_index(index, path: str) -> None:
    """A levelled index, a versioned count tree or a box tree, with its kind, as Parquet under `path` (which must be new)."""
    if isinstance(index, levelled.Levelled):
        kind, spark = "levelled", index.leaves.sparkSession
        levelled.write_levelled(index, f"{path}/index")
    elif isinstance(index, Tree):
        # one folder a kind of row and level: a search reads a level at a time
        kind, spark = "vct", index.rows.sparkSession
        index.rows.repartition("kind", "level").sortWithinPartitions("tree", "page", "key_y", "key_seq", "x_start").write.partitionBy("kind", "level").parquet(f"{path}/index")
    else:
        kind, spark = "box", index.sparkSession
        index.repartition("level").sortWithinPartitions("tree", "page").write.partitionBy("level").parquet(f"{path}/index")
    about = json.dumps({"kind": kind})
    spark.createDataFrame([(about,)], "value string").coalesce(1).write.text(f"{path}/kind")


def load_index(spark: SparkSession, path: str) -> levelled.Levelled | Tree | DataFrame:
    """What save_index() saved, ready for window_count(index=...)."""
    kind = json.loads(spark.read.text(f"{path}/kind").first()["value"])["kind"]
    if kind == "levelled":
        return levelled.read_levelled(spark, f"{path}/index")
    rows = spark.read.parquet(f"{path}/index")
    return Tree(rows) if kind == "vct" else rows
