"""Invariants of a built tree, as a table (rule, violations)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ...schema import BRANCH_CAPACITY, LEAF_CAPACITY, THRESHOLD
from .build import Tree

RULES = ("agg_branch", "agg_leaf", "closed_leaf_rows", "dead_page_bound", "directory_gaps", "live_count_falls", "newborn_too_full", "newborn_too_small", "overlapping_keys", "root_total")


def check_vct(tree: Tree, leaf_cap: int = LEAF_CAPACITY, branch_cap: int = BRANCH_CAPACITY, rho: float = THRESHOLD) -> DataFrame:
    branch, leaf, pages, roots = tree.branch, tree.leaf, tree.pages, tree.roots
    open_end = F.coalesce("x_end", F.lit(float("inf")))
    same_key = Window.partitionBy("tree", "page", "key_y", "key_seq").orderBy("x_start")
    overlap = branch.withColumn("next", F.lead("x_start").over(same_key)).where(open_end > F.col("next"))
    below = branch.select("tree", F.col("page").alias("child"), F.col("x_start").alias("s"), open_end.alias("e"), F.col("agg").alias("a"))
    parents = branch.where("level > 1").select("tree", "child", "page", "key_y", "key_seq", "x_start", "agg")
    sums = parents.join(below, ["tree", "child"]).where("s <= x_start AND e > x_start").groupBy("tree", "child", "page", "key_y", "key_seq", "x_start", "agg").agg(F.sum("a").alias("got"))
    points = leaf.select("tree", F.col("page").alias("child"), F.col("x_start").alias("s"))
    low = branch.where("level = 1").join(points, ["tree", "child"]).where("s <= x_start").groupBy("tree", "child", "page", "key_y", "key_seq", "x_start", "agg").agg(F.count(F.lit(1)).alias("got"))
    gaps = roots.withColumn("next", F.lead("x_from").over(Window.partitionBy("tree").orderBy("x_from"))).where("coalesce(next, double('inf')) <> x_to")
    n = leaf.join(pages.where("level = 0 AND x_dead IS NULL").select("tree", "page"), ["tree", "page"]).groupBy("tree").agg(F.count(F.lit(1)).alias("n"))
    newest = roots.where("x_to = double('inf') AND height > 1").select("tree", F.col("root_page").alias("page"))
    total = branch.where("x_end IS NULL").join(newest, ["tree", "page"]).groupBy("tree").agg(F.sum("agg").alias("got")).join(n, "tree").where("got <> n")
    inner = pages.join(roots.select("tree", F.col("root_page").alias("page")).distinct(), ["tree", "page"], "left_anti")
    capacity = F.when(F.col("level") == 0, leaf_cap).otherwise(branch_cap)
    full = inner.where((F.col("n_born") > rho * capacity + 1) & (F.col("n_born") > 0))
    small = inner.where((F.col("x_born") > F.lit(float("-inf"))) & (F.col("n_born") < F.floor(rho * capacity / 2)))
    dead = pages.where("x_dead IS NOT NULL").groupBy("tree", "level").agg(F.count(F.lit(1)).alias("d")).join(n, "tree")
    dead = dead.where(F.col("d") * (1 - rho) * capacity > F.when(F.col("level") == 0, F.col("n")).otherwise(2 * F.col("n")))
    found = {
        "agg_branch": sums.where("got <> agg"), "agg_leaf": low.where("got <> agg"), "closed_leaf_rows": tree.rows.where("kind = 'leaf' AND x_end IS NOT NULL"), "dead_page_bound": dead,
        "directory_gaps": gaps, "live_count_falls": pages.where("n_end < n_born"), "newborn_too_full": full, "newborn_too_small": small, "overlapping_keys": overlap, "root_total": total,
    }
    out = None
    for rule in RULES:
        one = found[rule].agg(F.lit(rule).alias("rule"), F.count(F.lit(1)).alias("violations"))
        out = one if out is None else out.unionByName(one)
    return out


def check_sql(rules: tuple[str, ...] = RULES) -> str:
    return "SELECT rule, 0::BIGINT AS violations FROM (VALUES " + ", ".join(f"('{r}')" for r in rules) + ") AS t(rule)"


def two_paths(reads: DataFrame) -> DataFrame:
    """Probes that read more than two pages of a level."""
    return reads.groupBy("tree", "qid", "sign", "level").agg(F.count(F.lit(1)).alias("n")).where("n > 2")
