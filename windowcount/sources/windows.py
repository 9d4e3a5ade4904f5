"""Window workloads: uniform squares, squares that follow the data, boundary sets."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.reduce import rank_rows
from .points import points_sql, systematic

QUERIES = 500
SIDES = (0.1, 0.2, 0.3, 0.4, 0.5, 0.6)


def universe(points: DataFrame) -> DataFrame:
    """One row: the smallest rectangle around the points."""
    return points.agg(F.min("x").alias("mx"), F.max("x").alias("ex"), F.min("y").alias("my"), F.max("y").alias("ey"))


def uniform_windows(spark: SparkSession, points: DataFrame, side: float, n: int = QUERIES) -> DataFrame:
    """n squares of a relative side, wholly inside the universe, placed by modular arithmetic."""
    q = spark.range(n).withColumnRenamed("id", "qid").crossJoin(F.broadcast(universe(points)))  # one row
    u = F.expr("((qid * 7919 + 13) % 10007) / 10007D")
    v = F.expr("((qid * 4663 + 17) % 10007) / 10007D")
    placed = q.select("qid", *[(F.col(m) + at * F.lit(1 - side) * (F.col(e) - F.col(m))).alias(lo) for at, m, e, lo in ((u, "mx", "ex", "x0"), (v, "my", "ey", "y0"))], "mx", "ex", "my", "ey")
    return placed.select("qid", "x0", (F.col("x0") + F.lit(side) * (F.col("ex") - F.col("mx"))).alias("x1"), "y0", (F.col("y0") + F.lit(side) * (F.col("ey") - F.col("my"))).alias("y1"))


def centres_of(points: DataFrame, n: int = QUERIES) -> DataFrame:
    """n points picked evenly by x rank, with the universe."""
    ranked, total = rank_rows(points.select("pid", "x", "y"), ["x", "y", "pid"])
    return systematic(ranked, n, total).crossJoin(F.broadcast(universe(points)))  # one row


def data_windows(points: DataFrame, side: float, n: int = QUERIES, centres: DataFrame | None = None) -> DataFrame:
    """Squares around n points picked evenly by x rank (`centres`: centres_of() them, if it is there), clipped to the universe."""
    centres = centres or centres_of(points, n)
    half = lambda m, e: F.lit(side / 2) * (F.col(e) - F.col(m))
    return centres.select(
        (F.col("rank") - 1).alias("qid"),
        F.greatest("mx", F.col("x") - half("mx", "ex")).alias("x0"), F.least("ex", F.col("x") + half("mx", "ex")).alias("x1"),
        F.greatest("my", F.col("y") - half("my", "ey")).alias("y0"), F.least("ey", F.col("y") + half("my", "ey")).alias("y1"),
    )


_UNIVERSE = "(SELECT min(x) AS mx, max(x) AS ex, min(y) AS my, max(y) AS ey FROM p)"


def uniform_sql(side: float, n: int = QUERIES) -> str:
    """Needs a table p of points."""
    return f"""(SELECT qid, x0, x0 + {side}::DOUBLE * (ex - mx) AS x1, y0, y0 + {side}::DOUBLE * (ey - my) AS y1 FROM
 (SELECT qid, mx + ((qid * 7919 + 13) % 10007) / 10007::DOUBLE * {1 - side}::DOUBLE * (ex - mx) AS x0, my + ((qid * 4663 + 17) % 10007) / 10007::DOUBLE * {1 - side}::DOUBLE * (ey - my) AS y0, mx, ex, my, ey
  FROM generate_series(0, {n - 1}) AS g(qid), {_UNIVERSE}))"""


def data_sql(side: float, n: int = QUERIES) -> str:
    return f"""(SELECT qid, greatest(mx, x - {side / 2}::DOUBLE * (ex - mx)) AS x0, least(ex, x + {side / 2}::DOUBLE * (ex - mx)) AS x1, greatest(my, y - {side / 2}::DOUBLE * (ey - my)) AS y0, least(ey, y + {side / 2}::DOUBLE * (ey - my)) AS y1
 FROM (SELECT (r * k) // n - 1 AS qid, x, y FROM (SELECT *, least({n}, n) AS k FROM (SELECT x, y, row_number() OVER (ORDER BY x, y, pid) AS r, count(*) OVER () AS n FROM p)) WHERE (r * k) // n <> ((r - 1) * k) // n), {_UNIVERSE})"""


INSIDE_SQL = "p.x BETWEEN coalesce(q.x0, '-inf'::DOUBLE) AND coalesce(q.x1, 'inf'::DOUBLE) AND p.y BETWEEN coalesce(q.y0, '-inf'::DOUBLE) AND coalesce(q.y1, 'inf'::DOUBLE)"


def count_sql(dataset: str, windows: str, k: int | None = None, select: str = "count(p.pid) AS cnt") -> str:
    """The definition: points in closed rectangles (a null side is open), windows without points kept."""
    return f"WITH p AS {points_sql(dataset, k)}, q AS {windows} SELECT q.qid, {select} FROM q LEFT JOIN p ON {INSIDE_SQL} GROUP BY q.qid"


# kinds of boundary windows: numbers of the shapes below
KINDS = 14
SHAPES = {"boundary": tuple(range(KINDS)), "unbounded": (5, 6, 7), "degenerate": (2, 3, 4), "outside": (8, 9), "open": (10, 11, 12, 13)}


def boundary_windows(spark: SparkSession, points: DataFrame, kinds: tuple[int, ...] = SHAPES["boundary"]) -> DataFrame:
    """Edges on existing coordinates, points, lines, infinite sides, outside the universe, empty, and open (null) sides."""
    ranked, total = rank_rows(points.select("pid", "x", "y"), ["x", "y", "pid"])
    some = systematic(ranked, 10, total).select("rank", "x", "y").crossJoin(F.broadcast(universe(points)))  # ten rows
    shapes = F.array(*[F.struct(*[c.cast("double").alias(n) for c, n in zip(s, ("x0", "x1", "y0", "y1"))]) for s in _shapes(F.col)])
    rows = some.select("rank", F.posexplode(shapes).alias("kind", "s")).where(F.col("kind").isin(*kinds))
    return rows.select(((F.col("rank") - 1) * KINDS + F.col("kind")).cast("long").alias("qid"), "s.x0", "s.x1", "s.y0", "s.y1")


def _shapes(col) -> list:
    x, y, mx, ex, my, ey = (col(c) for c in ("x", "y", "mx", "ex", "my", "ey"))
    inf, none = F.lit(float("inf")), F.lit(None)
    closed = [(x, ex, my, y), (mx, x, y, ey), (x, x, y, y), (x, x, my, ey), (mx, ex, y, y), (-inf, x, -inf, inf), (x, inf, -inf, y), (-inf, inf, -inf, inf), (ex + 1, ex + 2, my, ey), (mx, ex, ey + 1, ey + 2)]
    return [*closed, (none, x, y, none), (x, none, none, y), (none, none, none, none), (x, x, none, none)]


def boundary_sql(kinds: tuple[int, ...] = SHAPES["boundary"]) -> str:
    low, high = "'-inf'::DOUBLE", "'inf'::DOUBLE"
    shapes = f"[x, ex, my, y], [mx, x, y, ey], [x, x, y, y], [x, x, my, ey], [mx, ex, y, y], [{low}, x, {low}, {high}], [x, {high}, {low}, y], [{low}, {high}, {low}, {high}], [ex + 1, ex + 2, my, ey], [mx, ex, ey + 1, ey + 2], [NULL, x, y, NULL], [x, NULL, NULL, y], [NULL::DOUBLE, NULL, NULL, NULL], [x, x, NULL, NULL]"
    return f"""(WITH c AS (SELECT (r * k) // n AS rank, x, y FROM (SELECT *, least(10, n) AS k FROM (SELECT x, y, row_number() OVER (ORDER BY x, y, pid) AS r, count(*) OVER () AS n FROM p)) WHERE (r * k) // n <> ((r - 1) * k) // n)
 SELECT CAST((rank - 1) * {KINDS} + kind AS BIGINT) AS qid, s[1] AS x0, s[2] AS x1, s[3] AS y0, s[4] AS y1 FROM
 (SELECT rank, unnest(range({KINDS})) AS kind, unnest([{shapes}]) AS s FROM c, {_UNIVERSE}) WHERE kind IN ({', '.join(map(str, kinds))}))"""


BOUNDARY_SQL = boundary_sql()
