"""Cost models as Spark expressions of the number of points, with the same formulas for DuckDB.

Symbols: c0, c1 split points; g0, g1 mean live fan-outs; H height; G_i level-up points.  The printed level-up point carries one
factor too many; `printed=True` keeps it for the record.  With two or fewer live root entries the top level's sum has one
term.  `balanced` divides by the number of terms instead of one less.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import BOX_BRANCH_CAPACITY, BRANCH_CAPACITY, FILL, LEAF_CAPACITY, THRESHOLD

MOST_LEVELS = 9


class TreeModel:
    """The versioned count tree's size and cost; n is a column of doubles."""

    def __init__(self, leaf_cap: int = LEAF_CAPACITY, branch_cap: int = BRANCH_CAPACITY, rho: float = THRESHOLD, balanced: bool = False):
        self.b0, self.b1 = leaf_cap, branch_cap
        self.c0, self.c1 = float(leaf_cap), rho * branch_cap
        self.g0, self.g1 = self.c0 * math.log(2), self.c1 * math.log(2)
        self.missing = 1 if balanced else 2

    def height(self, n: Column) -> Column:
        steps = F.ceil(F.log(n / F.lit(self.g0 * self.c1)) / F.lit(math.log(self.g1)))
        return F.greatest(F.lit(1), 2 + steps).cast("int")

    def level_up(self, i: Column | int, printed: bool = False) -> Column:
        i = F.lit(i) if isinstance(i, int) else i
        extra = self.c0 if printed else 1.0
        return F.lit(extra * self.g0 * self.c1) * F.pow(F.lit(self.g1), i - 2)

    def leaf_pages(self, n: Column) -> Column:
        return 2 * n / F.lit(self.g0) - 1

    def _inverse_sum(self, upto: Column) -> Column:
        return F.aggregate(F.sequence(F.lit(2), upto.cast("int")), F.lit(0.0), lambda a, j: a + 1 / (F.lit(float(self.b1)) - j))

    def branch_pages(self, n: Column, i: Column | int) -> Column:
        """Level i below the top: the root phase, then the steady phase."""
        i = F.lit(i) if isinstance(i, int) else i
        low, high = self.level_up(i), self.level_up(i + 1)
        root = (high - low) / F.lit(self.c1 - self.missing) * self._inverse_sum(F.lit(int(self.c1)))
        return root + (n - high) / F.lit(self.b1 - self.g1)

    def top_pages(self, n: Column) -> Column:
        h = self.height(n)
        m = F.ceil(n / (F.lit(self.g0) * F.pow(F.lit(self.g1), h - 2)))
        rest = n - self.level_up(h - 1)
        return F.when(m <= 2, rest / (F.lit(float(self.b1)) - m)).otherwise(rest / (m - self.missing) * self._inverse_sum(F.greatest(m, F.lit(2))))

    def size(self, n: Column, pages_per_node: int = 1) -> Column:
        """Pages of all levels; a node may take several disk pages."""
        h = self.height(n)
        inner = F.aggregate(F.sequence(F.lit(1), F.greatest(h - 2, F.lit(1))), F.lit(0.0), lambda a, i: a + F.when(i <= h - 2, self.branch_pages(n, i)).otherwise(0.0))
        return F.when(h <= 1, F.lit(1.0)).otherwise(self.leaf_pages(n) + inner + self.top_pages(n)) * F.lit(float(pages_per_node))

    def probe_accesses(self, n: Column) -> Column:
        return 2 * self.height(n) - 1

    def window_accesses(self, n: Column) -> Column:
        return 4 * self.height(n) - 2

    def bounds(self, n: Column) -> list[Column]:
        """Orders of growth, and the corrected bounds on dead pages of a level."""
        log_b = F.log(n) / F.lit(math.log(self.b1))
        return [log_b.alias("query"), (n / self.b0 * log_b).alias("space"), (n * log_b).alias("build"), (n / F.lit((1 - self.c1 / self.b1) * self.b0)).alias("dead_leaves"), (2 * n / F.lit((1 - self.c1 / self.b1) * self.b1)).alias("dead_branches")]

    # -- the same in DuckDB's SQL; n stands for the column --------------------------------------------------------------
    def height_sql(self, n: str = "n") -> str:
        return f"greatest(1, 2 + ceil(ln({n} / {self.g0 * self.c1!r}) / {math.log(self.g1)!r}))::INTEGER"

    def level_up_sql(self, i: str, printed: bool = False) -> str:
        extra = self.c0 if printed else 1.0
        return f"({extra * self.g0 * self.c1!r} * pow({self.g1!r}, {i} - 2))"

    def leaf_pages_sql(self, n: str = "n") -> str:
        return f"(2 * {n} / {self.g0!r} - 1)"

    def branch_pages_sql(self, n: str, i: str) -> str:
        inv = sum(1 / (self.b1 - j) for j in range(2, int(self.c1) + 1))
        return f"(({self.level_up_sql(f'({i} + 1)')} - {self.level_up_sql(i)}) / {self.c1 - self.missing!r} * {inv!r} + ({n} - {self.level_up_sql(f'({i} + 1)')}) / {self.b1 - self.g1!r})"

    def top_pages_sql(self, n: str, h: str) -> str:
        m = f"ceil({n} / ({self.g0!r} * pow({self.g1!r}, {h} - 2)))"
        rest = f"({n} - {self.level_up_sql(f'({h} - 1)')})"
        return f"(CASE WHEN {m} <= 2 THEN {rest} / ({self.b1} - {m}) ELSE {rest} / ({m} - {self.missing}) * (SELECT sum(1.0::DOUBLE / ({self.b1} - j)) FROM generate_series(2, {self.b1 - 1}) AS g(j) WHERE j <= {m}) END)"

    def size_sql(self, n: str = "n", h: str = "h") -> str:
        inner = " + ".join(f"CASE WHEN {h} - 2 >= {i} THEN {self.branch_pages_sql(n, str(i))} ELSE 0 END" for i in range(1, MOST_LEVELS))
        return f"(CASE WHEN {h} <= 1 THEN 1.0 ELSE {self.leaf_pages_sql(n)} + {inner} + {self.top_pages_sql(n, h)} END)"


class BoxModel:
    """The box tree under uniform data: a node is read if it meets the window without lying inside.

    Rebuilt from the public R-tree cost analysis by density; it stands in for a formula the source text lacks.
    """

    def __init__(self, leaf_cap: int = LEAF_CAPACITY, branch_cap: int = BOX_BRANCH_CAPACITY, fill: float = FILL):
        self.f0, self.f = fill * leaf_cap, fill * branch_cap
        d = [(1 - 1 / math.sqrt(self.f0)) ** 2]
        for _ in range(MOST_LEVELS - 1):
            d.append((1 + (math.sqrt(d[-1]) - 1) / math.sqrt(self.f)) ** 2)
        self.density = d

    def accesses(self, n: Column, q: Column) -> Column:
        total = F.lit(1.0)
        for level, d in enumerate(self.density):
            nodes = n / F.lit(self.f0 * self.f**level)
            s = F.sqrt(F.lit(d) / nodes)
            inside = F.greatest(F.lit(0.0), q - s)
            total = total + F.when(nodes > 1, nodes * ((s + q) * (s + q) - inside * inside)).otherwise(0.0)
        return total

    def pages(self, n: Column) -> Column:
        total = F.lit(1.0)
        for level in range(MOST_LEVELS):
            nodes = n / F.lit(self.f0 * self.f**level)
            total = total + F.when(nodes > 1, nodes).otherwise(0.0)
        return total

    def accesses_sql(self, n: str = "n", q: str = "q") -> str:
        parts = ["1.0"]
        for level, d in enumerate(self.density):
            nodes = f"({n} / {self.f0 * self.f**level!r})"
            s = f"sqrt({d!r} / {nodes})"
            parts.append(f"CASE WHEN {nodes} > 1 THEN {nodes} * (pow({s} + {q}, 2) - pow(greatest(0.0, {q} - {s}), 2)) ELSE 0 END")
        return "(" + " + ".join(parts) + ")"

    def pages_sql(self, n: str = "n") -> str:
        return "(1.0 + " + " + ".join(f"CASE WHEN {n} / {self.f0 * self.f**level!r} > 1 THEN {n} / {self.f0 * self.f**level!r} ELSE 0 END" for level in range(MOST_LEVELS)) + ")"


def box_accesses_local(points: DataFrame, windows: DataFrame, cells: int = 16) -> DataFrame:
    """(qid, est): node sides from the density of the grid cells that a window's edge crosses, averaged."""
    from ..sources.windows import universe

    u = F.broadcast(universe(points))  # one row
    model = BoxModel()
    cell = lambda v, m, e: F.least(F.lit(cells - 1), F.floor((F.col(v) - F.col(m)) / (F.col(e) - F.col(m)) * cells).cast("int"))
    dense = points.crossJoin(u).withColumns({"cx": cell("x", "mx", "ex"), "cy": cell("y", "my", "ey")}).groupBy("cx", "cy").agg(F.count(F.lit(1)).alias("k"))
    total = F.broadcast(points.agg(F.count(F.lit(1)).alias("n")))
    spans = windows.crossJoin(u).withColumns({"a": F.greatest(F.lit(0), cell("x0", "mx", "ex")), "b": cell("x1", "mx", "ex"), "c": F.greatest(F.lit(0), cell("y0", "my", "ey")), "d": cell("y1", "my", "ey"), "q": (F.col("x1") - F.col("x0")) / (F.col("ex") - F.col("mx"))})
    edge = spans.where("a <= b AND c <= d").withColumn("cx", F.explode(F.sequence("a", "b"))).withColumn("cy", F.explode(F.sequence("c", "d"))).where("cx IN (a, b) OR cy IN (c, d)")
    met = edge.join(dense, ["cx", "cy"], "left").crossJoin(total)
    local = met.withColumn("local_n", F.coalesce("k", F.lit(0)) * F.lit(float(cells * cells)))
    return local.groupBy("qid").agg(F.avg(model.accesses(F.greatest(F.col("local_n"), F.lit(1.0)), F.col("q"))).alias("est"))


def sizes(spark: SparkSession, ns: tuple[int, ...]) -> DataFrame:
    return spark.createDataFrame([(float(n),) for n in ns], "n double")
