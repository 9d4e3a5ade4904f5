"""The reduction of a window count to two signed one-sided probes, and distributed ranks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import require
from ..session import stored

ROWS_A_RANGE = 1 << 20
MOST_RANGES = 4096  # range partitions of one axis; one number of each passes through the driver


def as_intervals(points: DataFrame) -> DataFrame:
    """Each point as an interval open to the right: key y, alive from x on."""
    return require(points, "pid", "x", "y").select("pid", F.col("y").alias("key"), F.col("x").alias("x_start"), F.lit(None).cast("double").alias("x_end"))


def closed(windows: DataFrame) -> DataFrame:
    """Windows with open (null) sides as infinite ones."""
    low, high = F.lit(float("-inf")), F.lit(float("inf"))
    return require(windows, "qid", "x0", "x1", "y0", "y1").select("qid", F.coalesce("x0", low).alias("x0"), F.coalesce("x1", high).alias("x1"), F.coalesce("y0", low).alias("y0"), F.coalesce("y1", high).alias("y1"))


def named_once(windows: DataFrame) -> DataFrame:
    """closed(), and an error while running where a qid is null or names two windows: answers are told apart by it."""
    sides = ("x0", "x1", "y0", "y1")
    grouped = closed(windows).groupBy("qid").agg(F.count(F.lit(1)).alias("n"), *[F.first(c).alias(c) for c in sides])
    wrong = F.raise_error(F.concat(F.lit("qid is null or names more than one window: "), F.coalesce(F.col("qid").cast("string"), F.lit("null"))))
    checked = F.when((F.col("n") > 1) | F.col("qid").isNull(), wrong.cast("double")).otherwise(F.col("x0"))
    return grouped.select("qid", checked.alias("x0"), *sides[1:])


def to_probes(windows: DataFrame) -> DataFrame:
    """Two probes a window: all up to and including the right edge, less all strictly before the left edge."""
    pair = F.array(
        F.struct(F.lit(1).alias("sign"), F.col("x1").alias("t"), F.lit(False).alias("strict")),
        F.struct(F.lit(-1).alias("sign"), F.col("x0").alias("t"), F.lit(True).alias("strict")),
    )
    return closed(windows).select("qid", F.explode(pair).alias("p"), "y0", "y1").select("qid", "p.sign", "p.t", "p.strict", "y0", "y1")


def combine(windows: DataFrame, answers: DataFrame, value: str = "cnt", kind: str = "long") -> DataFrame:
    """(qid, value): signed sums, zero for windows that met nothing."""
    sums = answers.groupBy("qid").agg(F.sum(F.col("sign") * F.col(value)).alias(value))
    return windows.select("qid").join(sums, "qid", "left").select("qid", F.coalesce(F.col(value), F.lit(0)).cast(kind).alias(value))


def order_by_x(points: DataFrame, partitions: int | None = None) -> DataFrame:
    """Points in x order over range partitions."""
    parts = (partitions, "x", "y", "pid") if partitions else ("x", "y", "pid")
    return points.repartitionByRange(*parts).sortWithinPartitions("x", "y", "pid")


def ranges_for(rows: DataFrame, least: int = 8) -> int:
    """In how many ranges an axis is cut so that one of them stays a task's work: grows with the rows, at most MOST_RANGES."""
    return max(least, min(MOST_RANGES, rows.count() // ROWS_A_RANGE + 1))


def rank_rows(rows: DataFrame, keys: list[str]) -> tuple[DataFrame, int]:
    """(rows with `rank` 1..n in key order, n), without a window over all rows.

    Rows are range-partitioned and sorted by all keys (so equal first keys spread over ranges too) and written with their
    range and their place in it; a range starts after the rows of the ranges before it (at most MOST_RANGES sums on the
    driver).  The table is written once, since a second run of the partitioning might cut elsewhere.
    """
    at = F.monotonically_increasing_id()
    ordered = rows.repartitionByRange(ranges_for(rows), *keys).sortWithinPartitions(*keys)
    # the id is the partition's number in the upper bits and the row's in the lower 33
    placed = stored(ordered.withColumns({"__b": F.shiftright(at, 33).cast("int"), "__at": at.bitwiseAND(F.lit((1 << 33) - 1))}), "ranks")
    sizes = {r["__b"]: r["c"] for r in placed.groupBy("__b").agg(F.count(F.lit(1)).alias("c")).collect()}
    before, n = [], 0
    for b in range(max(sizes, default=-1) + 1):
        before.append(n)
        n += sizes.get(b, 0)
    shift = F.element_at(F.lit(before), F.col("__b") + 1) if before else F.lit(0)
    return placed.withColumn("rank", (F.col("__at") + shift + 1).cast("long")).drop("__b", "__at"), n


def rank_y(points: DataFrame) -> tuple[DataFrame, int]:
    """(points with a place and their `rank` in the order (y, x, pid), how many): what blocks and strips are cut from."""
    return rank_rows(points.where("x IS NOT NULL AND y IS NOT NULL").select("pid", "x", "y", "w"), ["y", "x", "pid"])


def rank_x(points: DataFrame) -> tuple[DataFrame, int]:
    """Points with x replaced by its unique rank (ties by y, pid), the old value in x_value."""
    ranked, n = rank_rows(points, ["x", "y", "pid"])
    return ranked.withColumn("x_value", F.col("x")).withColumn("x", F.col("rank").cast("double")).drop("rank"), n


def window_to_rank(windows: DataFrame, ranked: DataFrame) -> DataFrame:
    """Windows whose x edges become ranks: x0 the first rank inside, x1 the last one inside.

    Edges and points are merged in x order and counted like any other one-sided probe.
    """
    from .sweep import running_counts

    windows = closed(windows)
    edges = windows.select("qid", F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("x0").alias("t")), F.struct(F.lit(1).alias("side"), F.col("x1").alias("t")))).alias("e")).select("qid", "e.side", "e.t")
    below = running_counts(ranked.select(F.col("x_value").alias("x")), edges.withColumn("strict", F.col("side") == 0), ["qid", "side"])
    wide = below.groupBy("qid").agg(F.max(F.when(F.col("side") == 0, F.col("n") + 1)).alias("r0"), F.max(F.when(F.col("side") == 1, F.col("n"))).alias("r1"))
    return windows.join(wide, "qid").select("qid", F.col("r0").cast("double").alias("x0"), F.col("r1").cast("double").alias("x1"), "y0", "y1")
