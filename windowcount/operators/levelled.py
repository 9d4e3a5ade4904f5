"""The levelled layout: the versioned count tree's idea in bulk form, DataFrame operations only.

All points being known, ranks in y order put them into fanout**height leaf blocks of equally many points, whose number grows
with the points.  A block of level l joins fanout**l leaf blocks.  Each block's points are laid in x order and cut into pages; a
page keeps the counts of the block's children before it (snapshot) and its own points as (x, child) pairs (deltas).  A probe
looks at one or two blocks a level, in closed form, adds a slice of one page's snapshot and the page's own pairs up to t, and
counts the points of at most two leaf blocks itself.

The order (level, block, x) is made by one range partitioning over all sort keys, and a page's number is arithmetic on the
rank, since the blocks' sizes are known: hot x, hot y and points along a line change no partition's size.
"""

from __future__ import annotations

import json
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..session import stored
from .reduce import closed, combine, rank_rows
from .sweep import LEAF_ROWS, blocks_of, cut_points, edge_counts, probes_of, running_counts, segments, slot, touched

FANOUT = 64
PAGE_ROWS = 4096
PAGE_GROUP = 4096  # pages whose running counts are taken in one window partition
PART_ROWS = 1 << 26  # of a folder of a saved index
MOST_PARTS = 1024


@dataclass(frozen=True)
class Levelled:
    """pages: level, block, page, x_first, snapshot, deltas; points: leaf, x, y, w; leaves: leaf, y_min, y_max."""

    pages: DataFrame
    points: DataFrame
    leaves: DataFrame
    fanout: int
    height: int
    n: int


def assign_blocks(rows: DataFrame, fanout: int, height: int) -> DataFrame:
    """One row a point and level: its block and which child of it."""
    levels = rows.withColumn("level", F.explode(F.sequence(F.lit(1), F.lit(height))))
    size = F.pow(F.lit(float(fanout)), F.col("level"))
    return levels.withColumn("block", F.floor(F.col("leaf") / size)).withColumn("child", (F.floor(F.col("leaf") / (size / fanout)) % fanout).cast("int"))


def paginate(placed: DataFrame, n: int, leaf_size: int, page_rows: int, fanout: int) -> DataFrame:
    """page = position in the block's x order / page_rows.  All levels are ranked at once; n points a level and
    leaf_size * fanout**level a block say where a block begins."""
    ranked, _ = rank_rows(placed, ["level", "block", "x", "y", "pid"])
    begins = (F.col("level") - 1) * F.lit(n) + F.col("block") * F.lit(leaf_size) * F.pow(F.lit(float(fanout)), F.col("level")).cast("long")
    return ranked.withColumn("page", F.floor((F.col("rank") - 1 - begins) / page_rows).cast("long")).drop("rank")


def _before(pages: DataFrame, fanout: int) -> DataFrame:
    """(level, block, page, snapshot): each child's count and sum in the block's earlier pages, in two tiers of pages."""
    zero = F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).cast("decimal(38,2)").alias("s"))
    each = F.transform(F.sequence(F.lit(0), F.lit(fanout - 1)), lambda c: F.coalesce(F.struct(F.col("own")[c]["n"].alias("n"), F.col("own")[c]["s"].cast("decimal(38,2)").alias("s")), zero))
    wide = pages.select("level", "block", "page", F.floor(F.col("page") / PAGE_GROUP).alias("group"), F.posexplode(each).alias("child", "c")).select("level", "block", "page", "group", "child", F.col("c.n").alias("n"), F.col("c.s").alias("s"))
    key = ["level", "block", "child"]
    groups = wide.groupBy(*key, "group").agg(F.sum("n").alias("gn"), F.sum("s").cast("decimal(38,2)").alias("gs"))
    earlier = Window.partitionBy(*key).orderBy("group").rowsBetween(Window.unboundedPreceding, -1)
    groups = groups.select(*key, "group", F.coalesce(F.sum("gn").over(earlier), F.lit(0)).alias("gn"), F.coalesce(F.sum("gs").over(earlier), F.lit(0)).cast("decimal(38,2)").alias("gs"))
    inside = Window.partitionBy(*key, "group").orderBy("page").rowsBetween(Window.unboundedPreceding, -1)
    near = wide.select(*key, "group", "page", F.coalesce(F.sum("n").over(inside), F.lit(0)).alias("n"), F.coalesce(F.sum("s").over(inside), F.lit(0)).cast("decimal(38,2)").alias("s"))
    both = near.join(groups, [*key, "group"]).select(*key, "page", (F.col("n") + F.col("gn")).alias("n"), (F.col("s") + F.col("gs")).cast("decimal(38,2)").alias("s"))
    return both.groupBy("level", "block", "page").agg(F.array_sort(F.collect_list(F.struct("child", "n", "s"))).alias("snapshot"))


def build_levelled(points: DataFrame, fanout: int = FANOUT, height: int | None = None, page_rows: int = PAGE_ROWS, leaf_rows: int = LEAF_ROWS, label: str = "levelled", ranked: tuple[DataFrame, int] | None = None) -> Levelled:
    """height: by the number of points, so that a leaf block holds at most leaf_rows of them, unless it is given."""
    blocks = blocks_of(points, fanout, leaf_rows, height, ranked)
    rows = paginate(assign_blocks(blocks.rows.withColumn("w", F.coalesce("w", F.lit(0)).cast("decimal(38,2)")), fanout, blocks.height), blocks.n, blocks.leaf_size, page_rows, fanout)
    key = ["level", "block", "page"]
    # deltas and each page's counts by child in one aggregation by child, then one by page
    by_child = rows.groupBy(*key, "child").agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("s"), F.min("x").alias("x_first"), F.collect_list(F.struct("x", "child", "w")).alias("d"))
    pages = by_child.groupBy(*key).agg(F.min("x_first").alias("x_first"), F.array_sort(F.flatten(F.collect_list("d"))).alias("deltas"), F.map_from_entries(F.collect_list(F.struct("child", F.struct("n", "s")))).alias("own"))
    pages = stored(pages, f"{label}-pages")
    index = stored(pages.drop("own").join(_before(pages, fanout), key), f"{label}-index")
    kept = stored(blocks.rows.select("leaf", "x", "y", "w"), f"{label}-points")
    return Levelled(index, kept, stored(blocks.leaves, f"{label}-leaves"), fanout, blocks.height, blocks.n)


def visits(index: Levelled, found: DataFrame) -> DataFrame:
    """(probe, level, block, children c0..c1): at most two blocks a level, by arithmetic on the leaves of touched()."""
    probes = probes_of(found, "first", "last")
    return probes.select("qid", "sign", "t", "strict", F.explode(segments(F.col("first"), F.col("last"), index.fanout, index.height)).alias("v")).select("qid", "sign", "t", "strict", "v.level", "v.block", "v.c0", "v.c1")


def locate_pages(index: Levelled, seen: DataFrame) -> DataFrame:
    """visits with the last page that starts at or before t (before t if strict): a one-sided probe of the directory.

    Only the directory of visited blocks takes part, and each probe counts its block's pages in one merged pass.
    """
    directory = index.pages.select("level", "block", F.col("x_first").alias("x"), "page").join(seen.select("level", "block").distinct(), ["level", "block"], "left_semi")
    upto = running_counts(directory, seen, ["qid", "sign"], by=("level", "block"))
    return seen.join(upto, ["qid", "sign", "level", "block"]).where("n > 0").withColumn("page", F.col("n") - 1).drop("n")


def search_levelled(index: Levelled, windows: DataFrame, total: bool = False) -> DataFrame:
    """(qid, cnt[, total], accesses)."""
    windows = closed(windows)
    found = stored(touched(index.leaves, windows), "touched")
    seen = locate_pages(index, visits(index, found))
    met = seen.join(index.pages.select("level", "block", "page", "snapshot", "deltas"), ["level", "block", "page"])
    before = F.expr("aggregate(slice(snapshot, int(c0) + 1, int(c1 - c0) + 1), 0L, (a, s) -> a + s.n)")
    own = F.expr("filter(deltas, d -> d.child BETWEEN c0 AND c1 AND (d.x < t OR (NOT strict AND d.x = t)))")
    inner = met.select("qid", "sign", before.alias("base"), own.alias("own"), F.expr("aggregate(slice(snapshot, int(c0) + 1, int(c1 - c0) + 1), cast(0 as decimal(38,2)), (a, s) -> cast(a + s.s as decimal(38,2)))").alias("base_w"))
    inner = inner.select("qid", "sign", (F.col("base") + F.size("own")).alias("cnt"), (F.col("base_w") + F.expr("aggregate(own, cast(0 as decimal(38,2)), (a, d) -> cast(a + d.w as decimal(38,2)))")).cast("decimal(38,2)").alias("total"))
    probes = probes_of(found, "edges")
    answers = inner.unionByName(edge_counts(index.points, probes))
    reads = seen.select("qid").unionByName(probes.select("qid", F.explode("edges")).select("qid")).groupBy("qid").agg(F.count(F.lit(1)).alias("accesses"))
    out = combine(windows, answers)
    if total:
        out = out.join(combine(windows, answers, "total", "decimal(38,2)"), "qid")
    return out.join(reads, "qid", "left").withColumn("accesses", F.coalesce("accesses", F.lit(0)))


def write_levelled(index: Levelled, path: str) -> None:
    """Save an index: pages by level and part of the block order, points by part of the leaf order, the leaves' y ranges."""
    blocks = max(1, min(MOST_PARTS, index.n // PART_ROWS))
    leaves = index.fanout**index.height
    part = lambda at, of: F.floor(at * blocks / of).cast("int")
    of = F.pow(F.lit(float(index.fanout)), F.lit(index.height) - F.col("level"))
    pages = index.pages.withColumn("part", part(F.col("block"), of))
    pages.repartition("level", "part").sortWithinPartitions("block", "page").write.partitionBy("level", "part").parquet(f"{path}/pages")
    points = index.points.withColumn("part", part(F.col("leaf"), F.lit(leaves)))
    points.repartition("part").sortWithinPartitions("leaf", "x").write.partitionBy("part").parquet(f"{path}/points")
    index.leaves.write.parquet(f"{path}/leaves")
    about = json.dumps({"fanout": index.fanout, "height": index.height, "n": index.n})
    index.leaves.sparkSession.createDataFrame([(about,)], "value string").coalesce(1).write.text(f"{path}/about")


def read_levelled(spark: SparkSession, path: str) -> Levelled:
    about = json.loads(spark.read.text(f"{path}/about").first()["value"])
    pages, points = spark.read.parquet(f"{path}/pages").drop("part"), spark.read.parquet(f"{path}/points").drop("part")
    return Levelled(pages, points, spark.read.parquet(f"{path}/leaves"), about["fanout"], about["height"], about["n"])


def build_forest(points: DataFrame, strips: int = 8, **settings):
    """Page-exact trees inside y strips: (Tree, strip cuts); built in parallel, answers add up over strips."""
    from .vct.build import build_vct

    cuts = cut_points(points, "y", strips)
    named = points.withColumn("tree", slot(cuts, F.col("y")).cast("string"))
    return build_vct(named, label="forest", **settings), cuts


def search_forest(forest, windows: DataFrame) -> DataFrame:
    from .vct.search import count_vct

    return count_vct(forest, windows)
