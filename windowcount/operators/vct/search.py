"""Answering probes over the index tables by relational descent: one join a level, all probes at once."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ...session import stored
from ..reduce import combine, to_probes
from ..sweep import cut_points, slot_array
from .build import Tree

ROOTS_A_RANGE, MOST_RANGES = 256, 4096
MOST_SENT = 500  # windows of a recursive descent whose few pages a step are sent to the index; more are joined by a shuffle
_PROBE = ("qid", "sign", "t", "strict", "y0", "y1")
ALIVE = "((NOT strict AND x_start <= t AND (x_end IS NULL OR x_end > t)) OR (strict AND x_start < t AND (x_end IS NULL OR x_end >= t)))"
_ROOT = "((NOT strict AND x_from <= t AND x_to > t) OR (strict AND x_from < t AND x_to >= t) OR (t = double('inf') AND x_to = t))"


def locate_root(tree: Tree, probes: DataFrame) -> DataFrame:
    """The root page for each probe (of each tree).

    The directory holds about a thousandth of the index, which is much at scale: its rows are spread over the x ranges
    they cover, whose number grows with the directory, and probes meet them by an equi-join on the range.
    """
    roots = tree.roots.select("tree", "x_from", "x_to", "root_page", "height")
    inner = roots.where("x_from > double('-inf')")
    cuts = cut_points(inner, "x_from", max(2, min(MOST_RANGES, inner.count() // ROOTS_A_RANGE)))
    spread = roots.withColumn("xr", F.explode(F.sequence(slot_array(cuts, F.col("x_from")), slot_array(cuts, F.col("x_to")))))
    started = probes.withColumn("xr", slot_array(cuts, F.col("t"))).join(spread, "xr").where(_ROOT)
    if tree.spans is not None:  # a strip outside the probe is not searched, one wholly inside is answered by its root
        whole = F.expr("y0 <= lo AND y1 >= hi")
        met = started.join(tree.spans, "tree").where("y0 <= hi AND y1 >= lo")
        started = met.withColumns({"y0": F.when(whole, F.lit(float("-inf"))).otherwise(F.col("y0")), "y1": F.when(whole, F.lit(float("inf"))).otherwise(F.col("y1"))})
    return started.select(*_PROBE, "tree", F.col("root_page").alias("page"), (F.col("height") - 1).alias("level"), F.lit(None).cast("double").alias("hi_y"), F.lit(None).cast("long").alias("hi_seq"))


def expand(frontier: DataFrame, branch: DataFrame) -> DataFrame:
    """Live entries of the frontier's pages with their key range [key, hi)."""
    met = frontier.join(branch.drop("level"), ["tree", "page"]).where(ALIVE)
    order = Window.partitionBy("tree", "qid", "sign", "page").orderBy("key_y", "key_seq")
    met = met.withColumn("first", F.row_number().over(order) == 1).withColumn("next_y", F.lead("key_y").over(order)).withColumn("next_seq", F.lead("key_seq").over(order))
    last = F.col("next_y").isNull()
    return met.withColumn("hi_seq", F.when(last, F.col("hi_seq")).otherwise(F.col("next_seq"))).withColumn("hi_y", F.when(last, F.col("hi_y")).otherwise(F.col("next_y")))


# the leftmost entry of a tree takes what lies below its key, so only an inner first entry has a lower bound
_DISJOINT = "key_y > y1 AND NOT leftmost OR hi_y < y0 OR (hi_y = y0 AND hi_seq = -1)"
_CONTAINED = "(key_y >= y0 AND NOT leftmost OR y0 = double('-inf')) AND (coalesce(hi_y, double('inf')) <= y1)"


def descend(tree: Tree, probes: DataFrame, height: int) -> tuple[DataFrame, DataFrame]:
    """(contributions (qid, sign, cnt, total), accesses (qid, sign, level, page)): a static plan of `height` steps."""
    # each level's entries are used twice, so a plan of many levels doubles with every one unless they are written
    once = (lambda df: stored(df, "descent")) if height > 3 or tree.spans is not None else (lambda df: df)
    start = once(locate_root(tree, probes).withColumn("leftmost", F.lit(True)))
    frontiers, answers, reads = start, [], []
    for level in range(height - 1, 0, -1):
        here = frontiers.where(F.col("level") == level)
        reads.append(here.select("tree", "qid", "sign", "level", "page"))
        entries = expand(here, tree.branch.where(F.col("level") == level)).withColumn("leftmost", F.col("leftmost") & F.col("first"))
        entries = entries.where(f"NOT coalesce({_DISJOINT}, false)").withColumn("inside", F.expr(_CONTAINED))
        entries = once(entries.select(*_PROBE, "tree", "level", "child", "hi_y", "hi_seq", "leftmost", "inside", "agg", "wsum"))
        answers.append(entries.where("inside").select("qid", "sign", F.col("agg").alias("cnt"), F.col("wsum").alias("total")))
        below = entries.where("NOT inside").select(*_PROBE, "tree", F.col("child").alias("page"), (F.col("level") - 1).alias("level"), "hi_y", "hi_seq", "leftmost")
        frontiers = frontiers.where(F.col("level") < level).unionByName(below)
    leaves = frontiers.where("level = 0")
    reads.append(leaves.select("tree", "qid", "sign", "level", "page"))
    met = leaves.join(tree.leaf, ["tree", "page"]).where("y BETWEEN y0 AND y1 AND (x_start < t OR (NOT strict AND x_start = t))")
    answers.append(met.select("qid", "sign", F.lit(1).cast("long").alias("cnt"), F.col("wsum").alias("total")))
    union = lambda frames: frames[0] if len(frames) == 1 else frames[0].unionByName(union(frames[1:]))
    return union(answers), union(reads)


def height(tree: Tree) -> int:
    """The newest logical tree's height: one small driver read."""
    return tree.roots.agg(F.max("height")).first()[0] or 1


def search_vct(tree: Tree, windows: DataFrame) -> DataFrame:
    """(qid, cnt, total, accesses) of every window."""
    answers, reads = descend(tree, to_probes(windows), height(tree))
    sums = answers.groupBy("qid").agg(F.sum(F.col("sign") * F.col("cnt")).alias("cnt"), F.sum(F.col("sign") * F.col("total")).alias("total"))
    pages = reads.groupBy("qid").agg(F.count(F.lit(1)).alias("accesses"))
    out = windows.select("qid").join(sums, "qid", "left").join(pages, "qid", "left")
    return out.select("qid", F.coalesce("cnt", F.lit(0)).cast("long").alias("cnt"), F.coalesce("total", F.lit(0)).cast("decimal(38,2)").alias("total"), F.coalesce("accesses", F.lit(0)).alias("accesses"))


def count_vct(tree: Tree, windows: DataFrame) -> DataFrame:
    answers, _ = descend(tree, to_probes(windows), height(tree))
    return combine(windows, answers)


def search_vct_sql(tree: Tree, windows: DataFrame) -> DataFrame:
    """The same descent as one recursive SQL query.

    Every step would send the whole index around, so it goes down only in the strips that an edge of a window cuts, whose
    entries are written once with their key ranges; strips wholly inside are answered by their roots alone.
    """
    spark = windows.sparkSession
    start = stored(locate_root(tree, to_probes(windows)).drop("hi_y", "hi_seq"), "start")
    whole = (F.col("y0") == float("-inf")) & (F.col("y1") == float("inf"))
    start.where(whole).createOrReplaceTempView("wc_whole")
    cut = stored(start.where(~whole), "start")
    cut.createOrReplaceTempView("wc_start")
    searched = Tree(stored(tree.rows.where("kind IN ('branch', 'leaf')").join(cut.select("tree").distinct(), "tree", "left_semi"), "searched"))
    # recursion cannot rank inside a step, so every entry brings its key range
    stored(_ranges(searched, height(tree)), "ranges").createOrReplaceTempView("wc_ranges")
    tree.branch.createOrReplaceTempView("wc_branch")
    tree.leaf.createOrReplaceTempView("wc_points")
    searched.leaf.createOrReplaceTempView("wc_leaf")
    windows.select("qid").createOrReplaceTempView("wc_windows")
    few = "/*+ BROADCAST(d) */" if windows.limit(MOST_SENT + 1).count() <= MOST_SENT else ""
    return spark.sql(f"""
        WITH RECURSIVE down(tree, qid, sign, t, strict, y0, y1, page, level, cnt) AS (
          SELECT tree, qid, sign, t, strict, y0, y1, page, level, CAST(0 AS BIGINT) FROM wc_start
          UNION ALL
          SELECT {few} d.tree, d.qid, d.sign, d.t, d.strict, d.y0, d.y1, e.child, d.level - 1,
                 CASE WHEN e.lo >= d.y0 AND e.hi <= d.y1 THEN e.agg ELSE CAST(0 AS BIGINT) END
          FROM down d JOIN wc_ranges e ON e.tree = d.tree AND e.page = d.page
          WHERE d.level > 0 AND d.page >= 0 AND d.cnt = 0
            AND ((NOT d.strict AND e.x_start <= d.t AND (e.x_end > d.t OR e.x_end = double('inf'))) OR (d.strict AND e.x_start < d.t AND e.x_end >= d.t))
            AND NOT (e.lo > d.y1 OR e.hi < d.y0)
        ),
        found AS (
          SELECT qid, sign * cnt AS v FROM down WHERE cnt > 0
          UNION ALL
          SELECT {few} d.qid, d.sign FROM down d JOIN wc_leaf l ON l.tree = d.tree AND l.page = d.page
          WHERE d.level = 0 AND d.cnt = 0 AND l.y BETWEEN d.y0 AND d.y1 AND (l.x_start < d.t OR (NOT d.strict AND l.x_start = d.t))
          UNION ALL
          SELECT d.qid, d.sign * e.agg FROM wc_whole d JOIN wc_branch e ON e.tree = d.tree AND e.page = d.page AND e.level = d.level
          WHERE {ALIVE}
          UNION ALL
          SELECT d.qid, d.sign FROM wc_whole d JOIN wc_points l ON l.tree = d.tree AND l.page = d.page
          WHERE d.level = 0 AND (l.x_start < d.t OR (NOT d.strict AND l.x_start = d.t))
        )
        SELECT w.qid, CAST(coalesce(sum(f.v), 0) AS BIGINT) AS cnt FROM wc_windows w LEFT JOIN found f ON f.qid = w.qid GROUP BY w.qid
    """)


def _ranges(tree: Tree, levels: int) -> DataFrame:
    """Branch entries with the key range of all points ever below them; a page's range is worked out once, level by level."""
    known = stored(tree.leaf.groupBy("tree", F.col("page").alias("child")).agg(F.min("y").alias("lo"), F.max("y").alias("hi")), "known")
    entries = tree.branch.select("tree", "level", "page", "child", "x_start", F.coalesce("x_end", F.lit(float("inf"))).alias("x_end"), "agg")
    out = None
    for level in range(1, max(2, levels)):
        here = entries.where(F.col("level") == level)
        if level < levels - 1:
            above = here.select("tree", "page", "child").distinct().join(known, ["tree", "child"]).groupBy("tree", "page").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
            below, known = known, stored(above.withColumnRenamed("page", "child"), "known")
        else:
            below = known
        one = here.join(below, ["tree", "child"])
        out = one if out is None else out.unionByName(one)
    return out
