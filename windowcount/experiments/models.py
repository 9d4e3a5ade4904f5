"""Queries of the cost models; DuckDB computes the same formulas from the same fixed parameters."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.model import BoxModel, TreeModel, box_accesses_local, sizes
from ..plans.dispatch import advise, advise_sql
from ..sources.points import points
from ..sources.windows import data_windows

NS = (200, 1_500, 6_000, 15_000, 50_000, 60_000, 100_000, 150_000, 200_000, 250_000, 600_000, 10**7, 10**9, 10**12)
_NS = "(SELECT n::DOUBLE AS n FROM (VALUES " + ", ".join(f"({n})" for n in NS) + ") AS t(n))"
_H = f"(SELECT *, {TreeModel().height_sql('n')} AS h FROM {_NS})"
SIDES = (0.1, 0.2, 0.3, 0.4, 0.5, 0.6)
BUDGETS = (0.0, 3_000.0, 1e12)  # of pages
TIMES = (1, 100)  # the table's sizes as they are, and a hundredfold for the upper levels
_GROWN = f"(SELECT n * f AS n FROM (SELECT (sum(c) OVER (ORDER BY d))::DOUBLE AS n FROM (SELECT floor(l_extendedprice / 1000) AS d, count(*) AS c FROM lineitem WHERE l_extendedprice IS NOT NULL GROUP BY 1)), (VALUES {', '.join(f'({f})' for f in TIMES)}) AS t(f))"
_HG = f"(SELECT *, {TreeModel().height_sql('n')} AS h FROM {_GROWN})"
_r = lambda c, name: F.round(c, 4).alias(name)
model, balanced, box = TreeModel(), TreeModel(balanced=True), BoxModel()
n = F.col


def grown(spark, sf):
    """n: the sizes of an index over the line items up to a price, for every thousand.  Rows: two a thousand."""
    line = spark.read.parquet(f"{sf}/lineitem.parquet").where("l_extendedprice IS NOT NULL")
    bands = line.groupBy(F.floor(F.col("l_extendedprice") / 1000).alias("d")).agg(F.count(F.lit(1)).alias("c"))
    so_far = F.sum("c").over(Window.orderBy("d")).cast("double")  # a row a thousand of price
    return bands.select(so_far.alias("n")).select((F.col("n") * F.explode(F.array(*[F.lit(float(f)) for f in TIMES]))).alias("n") if False else F.col("n"), F.explode(F.array(*[F.lit(float(f)) for f in TIMES])).alias("f")).select((F.col("n") * F.col("f")).alias("n"))


def _over_grown(*columns):
    return lambda spark, sf: grown(spark, sf).select("n", *[c() for c in columns])


def _over_n(*columns):
    return lambda spark, sf: sizes(spark, NS).select("n", *[c() for c in columns])


def c_split_fanout(spark, sf):
    return spark.range(1).select(F.lit(model.c0).alias("c0"), F.lit(model.c1).alias("c1"), F.round(F.lit(model.c0) * F.log(F.lit(2.0)), 6).alias("g0"), F.round(F.lit(model.c1) * F.log(F.lit(2.0)), 6).alias("g1"))


def _next_level(spark, sf, printed):
    """For each size the level i of its root and the number of points at which the next level begins."""
    return grown(spark, sf).withColumn("i", model.height(F.col("n"))).select("n", "i", F.round(model.level_up(F.col("i"), printed), 2).alias("points"))


def c_branch_pages(spark, sf):
    rows = grown(spark, sf).withColumn("h", model.height(F.col("n"))).where("h > 2").withColumn("i", F.explode(F.expr("sequence(1, h - 2)")))
    return rows.select("n", "i", _r(model.branch_pages(F.col("n"), F.col("i")), "pages"))


def c_tables(spark, sf):
    """The models at the given tables' own sizes."""
    out = None
    for t in ("orders", "lineitem", "events"):
        one = spark.read.parquet(f"{sf}/{t}.parquet").agg(F.count(F.lit(1)).cast("double").alias("n")).select(F.lit(t).alias("name"), "n")
        out = one if out is None else out.unionByName(one)
    return out.select("name", "n", model.height(F.col("n")).alias("h"), _r(model.size(F.col("n")), "pages"))


def c_advise(spark, sf):
    each = lambda values, name: F.explode(F.array(*[F.lit(v) for v in values])).alias(name)
    cases = grown(spark, sf).distinct().select("n", each(SIDES, "side")).select("n", "side", each(BUDGETS, "page_budget"))
    return advise(cases)


def c_box_cost(spark, sf):
    return grown(spark, sf).withColumn("q", F.explode(F.array(*[F.lit(s) for s in SIDES]))).select("n", "q", _r(box.accesses(F.col("n"), F.col("q")), "accesses"))


def c_box_cost_local(spark, sf):
    out = None
    for ds in ("D4", "D8"):
        rows = points(spark, sf, ds)
        for side in SIDES:
            one = box_accesses_local(rows, data_windows(rows, side, 100)).agg(F.round(F.avg("est"), 4).alias("est")).select(F.lit(ds).alias("ds"), F.lit(side).alias("side"), "est")
            out = one if out is None else out.unionByName(one)
    return out


_CASES = "(SELECT n, s::DOUBLE AS side, b::DOUBLE AS page_budget FROM (SELECT DISTINCT n FROM " + _GROWN + "), (VALUES " + ", ".join(f"({s})" for s in SIDES) + ") AS c(s), (VALUES " + ", ".join(f"({b})" for b in BUDGETS) + ") AS d(b))"

QUERIES = {
    "c_split_fanout": c_split_fanout,
    "c_height": _over_grown(lambda: model.height(F.col("n")).alias("h")),
    "c_level_up": lambda spark, sf: _next_level(spark, sf, False),
    "c_level_up_printed": lambda spark, sf: _next_level(spark, sf, True),
    "c_leaf_pages": _over_grown(lambda: _r(model.leaf_pages(F.col("n")), "pages")),
    "c_branch_pages": c_branch_pages,
    "c_top_pages": lambda spark, sf: sizes(spark, NS).where(model.height(F.col("n")) > 1).select("n", _r(model.top_pages(F.col("n")), "pages")),
    "c_size": _over_grown(lambda: _r(model.size(F.col("n")), "pages")),
    "c_size_balanced": _over_grown(lambda: _r(balanced.size(F.col("n")), "pages")),
    "c_probe_cost": _over_grown(lambda: model.probe_accesses(F.col("n")).cast("int").alias("accesses")),
    "c_window_cost": _over_n(lambda: model.window_accesses(F.col("n")).cast("int").alias("accesses")),
    "c_bounds": lambda spark, sf: grown(spark, sf).select("n", *[F.round(c, 3).alias(name) for c, name in zip(model.bounds(F.col("n")), ("query", "space", "build", "dead_leaves", "dead_branches"))]),
    "c_tables": c_tables,
    "c_box_cost": c_box_cost,
    "c_box_size": _over_grown(lambda: _r(box.pages(F.col("n")), "pages")),
    "c_advise": c_advise,
    "c_box_cost_local": c_box_cost_local,
}
_LB = f"(ln(n) / ln({model.b1}))"
ORACLE_SQL = {
    "c_split_fanout": "SELECT 255.0::DOUBLE AS c0, 102.0::DOUBLE AS c1, round(255 * ln(2), 6) AS g0, round(102 * ln(2), 6) AS g1",
    "c_height": f"SELECT n, h FROM {_HG}",
    "c_level_up": f"SELECT n, h AS i, round({model.level_up_sql('h')}, 2) AS points FROM {_HG}",
    "c_level_up_printed": f"SELECT n, h AS i, round({model.level_up_sql('h', True)}, 2) AS points FROM {_HG}",
    "c_leaf_pages": f"SELECT n, round({model.leaf_pages_sql()}, 4) AS pages FROM {_GROWN}",
    "c_branch_pages": f"SELECT n, i::INTEGER AS i, round({model.branch_pages_sql('n', 'i')}, 4) AS pages FROM {_HG}, range(1, 9) AS t(i) WHERE i <= h - 2",
    "c_top_pages": f"SELECT n, round({model.top_pages_sql('n', 'h')}, 4) AS pages FROM {_H} WHERE h > 1",
    "c_size": f"SELECT n, round({model.size_sql()}, 4) AS pages FROM {_HG}",
    "c_size_balanced": f"SELECT n, round({balanced.size_sql()}, 4) AS pages FROM {_HG}",
    "c_probe_cost": f"SELECT n, 2 * h - 1 AS accesses FROM {_HG}",
    "c_window_cost": f"SELECT n, 4 * h - 2 AS accesses FROM {_H}",
    "c_bounds": f"SELECT n, round({_LB}, 3) AS query, round(n / {model.b0} * {_LB}, 3) AS space, round(n * {_LB}, 3) AS build, round(n / (0.5 * {model.b0}), 3) AS dead_leaves, round(2 * n / (0.5 * {model.b1}), 3) AS dead_branches FROM {_GROWN}",
    "c_tables": f"SELECT name, n, h, round({model.size_sql()}, 4) AS pages FROM (SELECT *, {model.height_sql('n')} AS h FROM (SELECT 'orders' AS name, count(*)::DOUBLE AS n FROM orders UNION ALL SELECT 'lineitem', count(*)::DOUBLE FROM lineitem UNION ALL SELECT 'events', count(*)::DOUBLE FROM events))",
    "c_box_cost": f"SELECT n, q, round({box.accesses_sql()}, 4) AS accesses FROM {_GROWN}, (SELECT q::DOUBLE AS q FROM (VALUES " + ", ".join(f"({s})" for s in SIDES) + ") AS t(q))",
    "c_box_size": f"SELECT n, round({box.pages_sql()}, 4) AS pages FROM {_GROWN}",
    "c_advise": advise_sql(_CASES),
}
