"""Exact answers without an index: the definition itself, and the plain baselines."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import stored
from .reduce import MOST_RANGES, ROWS_A_RANGE, closed, combine, to_probes
from .sweep import cut_points, slot


def join_count(points: DataFrame, windows: DataFrame) -> DataFrame:
    """Retrieve the points of every window by a range join, then count them; windows without points stay.

    The windows are written first (see probe_exact).  An inner join passes over the points once; an outer one that keeps the
    windows passes twice.
    """
    windows = stored(closed(windows), "windows")
    inside = (points["x"] >= windows["x0"]) & (points["x"] <= windows["x1"]) & (points["y"] >= windows["y0"]) & (points["y"] <= windows["y1"])
    met = windows.join(points, inside).groupBy("qid").agg(F.count("pid").alias("cnt"))
    none = windows.select("qid", F.lit(0).cast("long").alias("cnt"))
    return met.unionByName(none).groupBy("qid").agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("cnt"))


def scan_count(points: DataFrame, windows: DataFrame) -> DataFrame:
    """One conditional count for each of a few windows, all in one scan.  The windows are literals: at most 1 000."""
    some = closed(windows).limit(1001).collect()
    if len(some) > 1000:
        raise ValueError("scan_count is for at most 1 000 windows; use the sweep")
    if len({w["qid"] for w in some}) < len(some):
        raise ValueError("a qid names more than one window")
    if not some:
        return windows.sparkSession.createDataFrame([], "qid long, cnt long")
    counts = points.agg(*[F.count_if(F.col("x").between(w["x0"], w["x1"]) & F.col("y").between(w["y0"], w["y1"])).alias(f"q{w['qid']}") for w in some])
    pairs = F.array(*[F.struct(F.lit(w["qid"]).cast("long").alias("qid"), F.col(f"q{w['qid']}").alias("cnt")) for w in some])
    return counts.select(F.explode(pairs).alias("r")).select("r.qid", "r.cnt")


def probe_exact(points: DataFrame, probes: DataFrame) -> DataFrame:
    """(qid, sign, cnt) of every probe, by a range join of probes and places; a place is met once for all its points.

    The probes are written first, so that their size is known and never the points are what a join sends around.
    """
    probes = stored(probes, "probes")
    places = points.where("x IS NOT NULL AND y IS NOT NULL").groupBy("x", "y").agg(F.count("pid").alias("n"))
    before = (places["x"] < probes["t"]) | ((places["x"] == probes["t"]) & ~probes["strict"])
    met = probes.join(places, before & places["y"].between(probes["y0"], probes["y1"])).groupBy("qid", "sign").agg(F.sum("n").alias("n"))
    none = probes.select("qid", "sign", F.lit(0).cast("long").alias("n"))
    return met.unionByName(none).groupBy("qid", "sign").agg(F.sum("n").alias("cnt"))


def difference_count(points: DataFrame, windows: DataFrame) -> DataFrame:
    """Two probes and a subtraction."""
    return combine(windows, probe_exact(points, to_probes(windows)))


def mvbt_difference(points: DataFrame, windows: DataFrame) -> DataFrame:
    """The reporting baseline: the id sets of both probes, their set difference, then its size.

    Points are dealt by id before the probes meet them, in as many parts as the id sets need: equal ids of both sets lie in
    one task then, so no id travels for the difference.  An id counts as often as the first set has it more than the second.
    """
    probes = stored(to_probes(windows), "probes")
    parts = max(8, min(MOST_RANGES, points.count() * probes.count() // ROWS_A_RANGE + 1))
    dealt = points.select("pid", "x", "y").repartition(parts, "pid")
    before = (dealt["x"] < probes["t"]) | ((dealt["x"] == probes["t"]) & ~probes["strict"])
    ids = probes.join(dealt, before & dealt["y"].between(probes["y0"], probes["y1"])).select("qid", "sign", "pid")
    rest = ids.groupBy("qid", "pid").agg(F.sum("sign").alias("more")).where("more > 0")
    return windows.select("qid").join(rest.groupBy("qid").agg(F.sum("more").alias("cnt")), "qid", "left").select("qid", F.coalesce("cnt", F.lit(0)).alias("cnt"))


def grid_count(points: DataFrame, windows: DataFrame, cells: int = 32) -> DataFrame:
    """Counts by grid cell for cells inside a window, points themselves only in the cells on its border.

    Cells are cut at quantiles of each axis, so skewed data spread evenly.
    """
    windows = closed(windows)
    xs, ys = cut_points(points, "x", cells), cut_points(points, "y", cells)
    placed = points.withColumns({"cx": slot(xs, F.col("x")), "cy": slot(ys, F.col("y"))})
    sums = placed.groupBy("cx", "cy").agg(F.count(F.lit(1)).alias("n"))
    spans = windows.withColumns({"a": slot(xs, F.col("x0")), "b": slot(xs, F.col("x1")), "c": slot(ys, F.col("y0")), "d": slot(ys, F.col("y1"))})
    spans = spans.where("x0 <= x1 AND y0 <= y1")
    touched = spans.withColumn("cx", F.explode(F.sequence("a", "b"))).withColumn("cy", F.explode(F.sequence("c", "d")))
    inner = "cx > a AND cx < b AND cy > c AND cy < d"
    whole = touched.where(inner).join(sums, ["cx", "cy"]).select("qid", "n")
    edge = touched.where(f"NOT ({inner})").join(placed, ["cx", "cy"]).where("x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1")
    part = edge.groupBy("qid").agg(F.count(F.lit(1)).alias("n"))
    totals = whole.unionByName(part).groupBy("qid").agg(F.sum("n").alias("cnt"))
    return windows.select("qid").join(totals, "qid", "left").select("qid", F.coalesce("cnt", F.lit(0)).alias("cnt"))


def window_extremes(points: DataFrame, windows: DataFrame) -> DataFrame:
    """MIN, MAX and distinct counts cannot be subtracted, so they take the points themselves."""
    windows = closed(windows)
    inside = (points["x"] >= windows["x0"]) & (points["x"] <= windows["x1"]) & (points["y"] >= windows["y0"]) & (points["y"] <= windows["y1"])
    met = windows.join(points, inside, "left")
    return met.groupBy("qid").agg(F.min("y").alias("min_y"), F.max("y").alias("max_y"), F.countDistinct("w").alias("n_distinct"))
