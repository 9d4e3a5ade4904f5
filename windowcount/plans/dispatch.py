"""One entry for window counts and other aggregates, and the choice of a structure by the cost models."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.model import BoxModel, TreeModel
from ..operators import boxtree, exact, levelled, sweep
from ..operators.reduce import named_once
from ..operators.vct import build, search
from ..schema import LEAF_CAPACITY, require

FEW_WINDOWS = 64
SUBTRACTABLE = ("count", "sum", "avg", "var")
METHODS = ("scan", "join", "probes", "grid", "sweep", "vct", "levelled", "box", "plain_box", "difference")


def window_count(points: DataFrame, windows: DataFrame, method: str = "auto", index=None) -> DataFrame:
    """(qid, cnt), windows without points included.

    auto: a given index is used; a few windows are answered by one scan, many by the sweep.  A null side of a window is open,
    in every method.  A qid that is null or names two windows is an error.  Points without a coordinate are in no window.
    """
    points, windows = require(points, "pid", "x", "y", "w"), named_once(windows)
    if method == "auto":
        if index is not None:
            method = "levelled" if isinstance(index, levelled.Levelled) else "vct" if isinstance(index, build.Tree) else "box"
        else:
            method = "scan" if windows.limit(FEW_WINDOWS + 1).count() <= FEW_WINDOWS else "sweep"
    if method in ("scan", "join", "probes", "grid", "sweep", "difference"):
        run = {"scan": exact.scan_count, "join": exact.join_count, "probes": exact.difference_count, "grid": exact.grid_count, "sweep": sweep.sweep_count, "difference": exact.mvbt_difference}[method]
        return run(points, windows).select("qid", "cnt")
    if method == "vct":
        return search.count_vct(index or build.build_vct(points), windows)
    if method == "levelled":
        return levelled.search_levelled(index or levelled.build_levelled(points), windows).select("qid", "cnt")
    if method in ("box", "plain_box"):
        return boxtree.count_box(boxtree.build_tile(points) if index is None else index, windows, method == "box").select("qid", "cnt")
    raise ValueError(f"unknown method {method}; there are {METHODS}")


def window_agg(points: DataFrame, windows: DataFrame, agg: str = "sum") -> DataFrame:
    """(qid, value).  count, sum, avg and var come from differences of probe sums; min, max and distinct counts cannot be
    subtracted and take the windows' points themselves.  Null weights add nothing to a sum and are left out of avg and var."""
    points, windows = require(points, "pid", "x", "y", "w"), named_once(windows)
    if agg == "count":
        return sweep.sweep_count(points, windows).withColumnRenamed("cnt", "value")
    if agg == "sum":
        return sweep.sweep_count(points, windows, weight="w").select("qid", F.col("total").alias("value"))
    weighed = points.where("w IS NOT NULL")
    if agg == "avg":
        return sweep.sweep_count(weighed, windows, weight="w").select("qid", F.when(F.col("cnt") > 0, F.col("total").cast("double") / F.col("cnt")).alias("value"))
    if agg == "var":
        squares = weighed.withColumn("w", squared("w"))
        one = sweep.sweep_count(weighed, windows, weight="w").select("qid", "cnt", F.col("total").alias("s"))
        two = sweep.sweep_count(squares, windows, weight="w").select("qid", F.col("total").alias("s2"))
        return one.join(two, "qid").select("qid", variance().alias("value"))
    if agg in ("min", "max", "distinct"):
        column = {"min": "min_y", "max": "max_y", "distinct": "n_distinct"}[agg]
        return exact.window_extremes(points, windows).select("qid", F.col(column).alias("value"))
    raise ValueError(f"unknown aggregate {agg}")


def squared(column: str) -> Column:
    return (F.col(column).cast("decimal(18,2)") * F.col(column).cast("decimal(18,2)")).cast("decimal(38,2)")


def variance() -> Column:
    """From cnt, s and s2: the mean square less the squared mean."""
    mean = F.col("s").cast("double") / F.col("cnt")
    return F.when(F.col("cnt") > 0, F.col("s2").cast("double") / F.col("cnt") - mean * mean)


def vct_agg(tree: build.Tree, windows: DataFrame, agg: str, squares: build.Tree | None = None) -> DataFrame:
    """(qid, value) from the tree's own aggregates; refuses what cannot be subtracted.

    var needs `squares`: the same points' tree whose sums are of squared weights (see build_squares).
    """
    windows = named_once(windows)
    if agg not in ("count", "sum", "avg") and not (agg == "var" and squares is not None):
        raise ValueError(f"{agg} cannot be answered by subtracting probes of this tree; use window_agg")
    found = search.search_vct(tree, windows)
    if agg == "var":
        two = search.search_vct(squares, windows).select("qid", F.col("total").alias("s2"))
        return found.select("qid", "cnt", F.col("total").alias("s")).join(two, "qid").select("qid", variance().alias("value"))
    value = {"count": F.col("cnt"), "sum": F.col("total"), "avg": F.when(F.col("cnt") > 0, F.col("total").cast("double") / F.col("cnt"))}[agg]
    return found.select("qid", value.alias("value"))


def build_squares(points: DataFrame, **settings) -> build.Tree:
    """The tree of the same points with squared weights: same pages, sums of squares in its entries."""
    return build.build_vct(points.withColumn("w", squared("w")), label="vct-squares", **settings)


def advise(cases: DataFrame) -> DataFrame:
    """cases (n, side, page_budget) with the structure of fewest predicted accesses whose pages fit the budget."""
    tree, box = TreeModel(), BoxModel()
    n = F.col("n")

    def option(name: str, pages: Column, accesses: Column) -> Column:
        return F.struct(F.round(accesses, 6).alias("est_accesses"), F.round(pages, 6).alias("est_pages"), F.lit(name).alias("structure"))

    options = F.array(option("versioned", tree.size(n), tree.window_accesses(n).cast("double")), option("box", box.pages(n), box.accesses(n, F.col("side"))), option("scan", F.ceil(n / LEAF_CAPACITY).cast("double"), F.ceil(n / LEAF_CAPACITY).cast("double")))
    fits = F.filter(options, lambda o: (o["est_pages"] <= F.col("page_budget")) | (o["structure"] == "scan"))
    best = F.array_min(fits)
    return cases.select("n", "side", "page_budget", best["structure"].alias("structure"), best["est_pages"].alias("est_pages"), best["est_accesses"].alias("est_accesses"))


def advise_sql(cases: str) -> str:
    tree, box = TreeModel(), BoxModel()
    return f"""WITH c AS (SELECT *, {tree.height_sql('n')} AS h FROM {cases}),
 o AS (SELECT n, side, page_budget, 'versioned' AS structure, round({tree.size_sql('n', 'h')}, 6) AS est_pages, round((4 * h - 2)::DOUBLE, 6) AS est_accesses FROM c
       UNION ALL SELECT n, side, page_budget, 'box', round({box.pages_sql('n')}, 6), round({box.accesses_sql('n', 'side')}, 6) FROM c
       UNION ALL SELECT n, side, page_budget, 'scan', ceil(n / {LEAF_CAPACITY})::DOUBLE, ceil(n / {LEAF_CAPACITY})::DOUBLE FROM c)
 SELECT n, side, page_budget, structure, est_pages, est_accesses FROM
 (SELECT *, row_number() OVER (PARTITION BY n, side, page_budget ORDER BY est_accesses, est_pages, structure) AS r FROM o WHERE est_pages <= page_budget OR structure = 'scan') WHERE r = 1"""
