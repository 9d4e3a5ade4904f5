"""Index-free batch answers: points and probes merged in one order, running counts by y block.

At equal x the order is strict probe, point, inclusive probe, which is exactly what the two kinds of probe count.  Rows are
range-partitioned by the whole order, a hash of the row last, so neither one block, one hot x nor points along a line make a
large partition.  A partition's running counts start at zero; what the partitions before it hold is added afterwards.

Blocks come from ranks in y order, so they hold equally many points whatever the ties: the number of levels grows with the
points, and the two leaf blocks that a window's y edges cut hold at most about `LEAF_ROWS` points each at any size.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..session import by_value, stored
from .reduce import combine, rank_y, ranges_for, to_probes

LEAF_ROWS = 1 << 16  # points of a leaf block
FANOUT = 64


def cut_points(points: DataFrame, column: str, parts: int) -> list[float]:
    """At most parts - 1 ascending cuts that balance the rows; few numbers, on the driver."""
    if parts < 2:
        return []
    return sorted(set(points.stat.approxQuantile(column, [i / parts for i in range(1, parts)], 1 / (8 * parts))))


def slot(cuts: list[float], value: Column) -> Column:
    """How many cuts are at or below the value, by a balanced tree of comparisons (code-generated, depth log2)."""

    def tree(low: int, high: int) -> Column:
        if low == high:
            return F.lit(low)
        mid = (low + high) // 2
        return F.when(value >= F.lit(cuts[mid]), tree(mid + 1, high)).otherwise(tree(low, mid))

    return tree(0, len(cuts))


def slot_array(cuts: list[float], value: Column) -> Column:
    """As slot(), for many cuts: two levels of about sqrt(cuts) comparisons over literal arrays."""
    if len(cuts) <= 64:
        return slot(cuts, value)
    step = int(len(cuts) ** 0.5)
    rest = F.lit([cuts[i : i + step] for i in range(0, len(cuts), step)])
    head = slot(cuts[::step], value)
    part = F.element_at(rest, F.greatest(head, F.lit(1)))
    return F.when(head == 0, 0).otherwise((head - 1) * step + F.size(F.filter(part, lambda c: c <= value)))


def running_counts(points: DataFrame, probes: DataFrame, keys: list[str], by: tuple[str, ...] = (), weight: str | None = None) -> DataFrame:
    """(*keys, *by, n[, s]): for each probe (t, strict) the points (x) at or before t, of the same `by`; s sums the weight.

    Every probe gets a second row at the start of its `by`; its answer is the difference of the two running counts.  A running
    sum inside range partitions needs the partitions' order, which no built-in function keeps without another shuffle of all
    rows, so it is taken by Arrow batches where the rows lie: only probes and one total a partition leave the tasks.
    """
    kinds = {f.name: f.dataType for f in probes.schema.fields}
    none = [F.lit(None).cast(kinds[k]).alias(k) for k in keys]
    # whole cents in two parts, so that 64 bits hold the sums of any partition
    cents = (F.coalesce(F.col(weight), F.lit(0)) * 100).cast("long") if weight else F.lit(0).cast("long")
    left = points.select(*by, F.col("x").cast("double").alias("x"), F.lit(1).alias("tag"), F.xxhash64(*[f"`{c}`" for c in points.columns]).alias("salt"), F.lit(0).alias("part"), cents.alias("cents"), *none)
    ends = [F.struct(F.col("t").cast("double").alias("x"), F.when(F.col("strict"), 0).otherwise(2).alias("tag"), F.lit(1).alias("part"))]
    if by:
        ends.append(F.struct(F.lit(float("-inf")).alias("x"), F.lit(-1).alias("tag"), F.lit(-1).alias("part")))
    right = probes.select(*by, F.explode(F.array(*ends)).alias("e"), *keys).select(*by, "e.x", "e.tag", F.lit(0).cast("long").alias("salt"), "e.part", F.lit(0).cast("long").alias("cents"), *keys)
    order = [*by, "x", "tag", "salt"]
    placed = left.unionByName(right).repartitionByRange(ranges_for(points), *order).sortWithinPartitions(*order)
    names = [*keys, *by, "part"]
    rows = placed.select(*names, "cents", F.spark_partition_id().alias("b"))
    by_value()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        b, sums = None, np.zeros(3, np.int64)
        last = None
        for batch in batches:
            if not batch.num_rows:
                continue
            last, b = batch, batch.column("b")[0].as_py()
            point = batch.column("part").to_numpy() == 0
            cents = batch.column("cents").to_numpy()
            upto = [s + np.cumsum(v, dtype=np.int64) for s, v in zip(sums, (point, cents >> 32, cents & 0xFFFFFFFF))]
            sums = np.array([v[-1] for v in upto])
            at = np.flatnonzero(~point)
            if len(at):
                yield pa.RecordBatch.from_arrays([*[batch.column(n).take(pa.array(at)) for n in names], *[pa.array(v[at]) for v in upto], pa.array(np.full(len(at), b, np.int32))], names=out_names)
        if last is not None:  # the partition's totals: part 0
            yield pa.RecordBatch.from_arrays([*[pa.nulls(1, last.column(n).type) for n in names[:-1]], pa.array([0], pa.int32()), *[pa.array([int(v)]) for v in sums], pa.array([b], pa.int32())], names=out_names)

    out_names = [*names, "n", "hi", "lo", "b"]
    schema = T.StructType([*[f for f in rows.schema.fields if f.name in names], *T.StructType.fromDDL("n long, hi long, lo long, b int").fields])
    found = stored(rows.mapInArrow(run, T.StructType([T.StructField(f.name, f.dataType) for f in schema.fields])), "running")
    totals = found.where("part = 0").select("b", "n", "hi", "lo").orderBy("b").collect()  # one row a partition
    before, n, s = [], 0, 0
    for r in totals:
        before.append((r["b"], n, decimal_cents(s)))
        n, s = n + r["n"], s + (r["hi"] << 32) + r["lo"]
    shifts = F.broadcast(points.sparkSession.createDataFrame(before, "b int, n0 long, s0 decimal(38,2)"))  # at most MOST_RANGES rows
    own = F.expr("cast((cast(hi as decimal(36,0)) * 4294967296BD + lo) / 100 as decimal(38,2))")
    each = found.where("part <> 0").join(shifts, "b").select(*keys, *by, (F.col("part") * (F.col("n") + F.col("n0"))).alias("n"), *([(F.col("part") * (own + F.col("s0"))).cast("decimal(38,2)").alias("s")] if weight else []))
    return each.groupBy(*keys, *by).agg(F.sum("n").alias("n"), *([F.sum("s").cast("decimal(38,2)").alias("s")] if weight else []))


def decimal_cents(cents: int):
    from decimal import Decimal

    return Decimal(cents).scaleb(-2)


@dataclass(frozen=True)
class Blocks:
    """Points with their leaf block by rank in y, and the leaves' y ranges (leaf, y_min, y_max)."""

    rows: DataFrame
    leaves: DataFrame
    n: int
    leaf_size: int
    fanout: int
    height: int


def levels_for(n: int, fanout: int, leaf_rows: int) -> int:
    """Levels of blocks above the leaves, so that a leaf block holds at most leaf_rows points; one at least."""
    height = 1
    while leaf_rows * fanout**height < n:
        height += 1
    return height


def blocks_of(points: DataFrame, fanout: int = FANOUT, leaf_rows: int = LEAF_ROWS, height: int | None = None, ranked: tuple[DataFrame, int] | None = None) -> Blocks:
    """fanout**height leaf blocks of equally many points in y order (`ranked`: rank_y() of the points, if it is there);
    points of equal y may lie in several."""
    ranked, n = ranked or rank_y(points)
    height = height or levels_for(n, fanout, leaf_rows)
    size = max(1, math.ceil(n / fanout**height))
    rows = ranked.withColumn("leaf", F.expr(f"(rank - 1) div {size}")).drop("rank")
    return Blocks(rows, rows.groupBy("leaf").agg(F.min("y").alias("y_min"), F.max("y").alias("y_max")), n, size, fanout, height)


def touched(leaves: DataFrame, windows: DataFrame) -> DataFrame:
    """closed windows with first, last: the leaves wholly inside the y range; edges: the at most two leaves cut by it.

    Both come from four counts of leaf ends below the window's y edges, which is the one-sided probe once more.
    """
    real = windows.where("x0 <= x1 AND y0 <= y1")
    ends = leaves.select(F.explode(F.array(F.struct(F.lit(0).alias("end"), F.col("y_min").alias("x")), F.struct(F.lit(1).alias("end"), F.col("y_max").alias("x")))).alias("e")).select("e.end", "e.x")
    asked = F.array(*[F.struct(F.lit(end).alias("end"), F.col(y).alias("t"), F.lit(strict).alias("strict"), F.lit(name).alias("name")) for end, y, strict, name in ((1, "y0", True, "a"), (0, "y0", True, "first"), (1, "y1", False, "last"), (0, "y1", False, "b"))])
    counts = running_counts(ends, real.select("qid", F.explode(asked).alias("p")).select("qid", "p.end", "p.t", "p.strict", "p.name"), ["qid", "name"], by=("end",))
    wide = counts.groupBy("qid").agg(*[F.max(F.when(F.col("name") == c, F.col("n"))).alias(c) for c in ("a", "first", "last", "b")])
    wide = wide.select("qid", "a", "first", (F.col("last") - 1).alias("last"), (F.col("b") - 1).alias("b"))
    cut = F.expr("filter(array_distinct(array(if(a < first, a, null), if(b > last, b, null))), e -> e IS NOT NULL AND a <= b)")
    return real.join(wide, "qid").select(*real.columns, "first", "last", cut.alias("edges"))


def segments(first: Column, last: Column, fanout: int, height: int) -> Column:
    """The blocks that tile leaves first..last: array of (level, block, c0, c1), children c0..c1 of a block of a level.

    A child of a block of level l is a block of level l - 1; leaves have level 0.  At most two segments a level.
    """
    parts, empty = [], F.array().cast("array<struct<level:int,block:bigint,c0:bigint,c1:bigint>>")
    whole = lambda level: (F.ceil(first / fanout**level).cast("long"), F.floor((last + 1) / fanout**level).cast("long"))
    for level in range(1, height + 1):
        # blocks low..high-1 of level - 1 lie inside; those whose parent does too are left to the levels above
        (low, high), (plow, phigh) = whole(level - 1), whole(level)
        there = low < high
        above = plow < phigh if level < height else F.lit(False)
        seg = lambda block, c0, c1, level=level: F.struct(F.lit(level).alias("level"), block.cast("long").alias("block"), c0.cast("long").alias("c0"), c1.cast("long").alias("c1"))
        block_a, block_b = F.floor(low / fanout), F.floor((high - 1) / fanout)
        left = F.when(there & above & (low < plow * fanout), F.array(seg(block_a, low % fanout, F.lit(fanout - 1))))
        right = F.when(there & above & (phigh * fanout < high), F.array(seg(phigh, F.lit(0), (high - 1) % fanout)))
        one = F.when(there & ~above & (block_a == block_b), F.array(seg(block_a, low % fanout, (high - 1) % fanout)))
        two = F.when(there & ~above & (block_a < block_b), F.array(seg(block_a, low % fanout, F.lit(fanout - 1)), seg(block_b, F.lit(0), (high - 1) % fanout)))
        parts += [F.coalesce(p, empty) for p in (left, right, one, two)]
    return F.concat(*parts)


def edge_counts(leaves: DataFrame, probes: DataFrame) -> DataFrame:
    """(qid, sign, cnt, total) of probes (with `edges`) inside the leaves that their y range cuts, by the leaves' own points."""
    cut = probes.withColumn("leaf", F.explode("edges")).select("qid", "sign", "t", "strict", "y0", "y1", "leaf")
    met = cut.join(leaves.select("leaf", "x", "y", "w"), "leaf").where("y BETWEEN y0 AND y1 AND (x < t OR (x = t AND NOT strict))")
    return met.groupBy("qid", "sign").agg(F.count(F.lit(1)).alias("cnt"), F.sum("w").cast("decimal(38,2)").alias("total"))


def probes_of(found: DataFrame, *also: str) -> DataFrame:
    """The two probes of every window of touched(), the further columns kept."""
    return to_probes(found).join(found.select("qid", *also), "qid")


def sweep_count(points: DataFrame, windows: DataFrame, weight: str | None = None, fanout: int = FANOUT, leaf_rows: int = LEAF_ROWS, height: int | None = None) -> DataFrame:
    """(qid, cnt[, total]): every window by one merged pass over the blocks of all levels; edge leaves by their own points."""
    from .reduce import closed

    windows = closed(windows)
    blocks = blocks_of(points, fanout, leaf_rows, height)
    found = stored(touched(blocks.leaves, windows), "touched")
    probes = probes_of(found, "first", "last", "edges")
    inner = probes.select("qid", "sign", "t", "strict", F.explode(segments(F.col("first"), F.col("last"), blocks.fanout, blocks.height)).alias("s"))
    inner = inner.select("qid", "sign", "t", "strict", (F.col("s.level") - 1).alias("level"), F.explode(F.expr(f"sequence(s.block * {blocks.fanout} + s.c0, s.block * {blocks.fanout} + s.c1)")).alias("node"))
    nodes = blocks.rows.select("pid", "x", *(["w"] if weight else []), F.explode(F.expr(f"sequence(0, {blocks.height - 1})")).alias("level"), "leaf")
    nodes = nodes.withColumn("node", F.floor(F.col("leaf") / F.pow(F.lit(float(blocks.fanout)), F.col("level"))).cast("long")).drop("leaf")
    whole = running_counts(nodes, inner, ["qid", "sign"], by=("level", "node"), weight=weight and "w")
    whole = whole.select("qid", "sign", F.col("n").alias("cnt"), (F.col("s") if weight else F.lit(None).cast("decimal(38,2)")).alias("total"))
    answers = whole.unionByName(edge_counts(blocks.rows, probes))
    out = combine(windows, answers)
    return out.join(combine(windows, answers, "total", "decimal(38,2)"), "qid") if weight else out
