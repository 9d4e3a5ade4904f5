"""Building versioned count trees: one group per tree, inserted in x order inside Arrow group maps."""

from __future__ import annotations

import pickle
from dataclasses import dataclass
from decimal import Decimal

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...schema import BRANCH_CAPACITY, LEAF_CAPACITY, THRESHOLD
from ...session import by_value, stored
from ..reduce import MOST_RANGES, rank_rows, rank_y
from .store import Store, split

STRIP_ROWS = 1 << 15  # points of one strip: bounds what a Python worker holds while it builds
SEED_ROWS, SEED_SHARE = 1 << 17, 32  # points of one tree before its subtrees part: so many, or this share of all
PARTS = 32  # of one tree, at most
ROWS_AT_ONCE = 50_000  # in the Python worker, on the way to and from Arrow

ROWS = "tree string, kind string, level int, page long, key_y double, key_seq long, x_start double, x_end double, agg long, wsum decimal(38,2), child long, n_entries int, n_born int, n_end int"
_ARROW = pa.schema([
    ("tree", pa.string()), ("kind", pa.string()), ("level", pa.int32()), ("page", pa.int64()), ("key_y", pa.float64()), ("key_seq", pa.int64()), ("x_start", pa.float64()), ("x_end", pa.float64()),
    ("agg", pa.int64()), ("wsum", pa.decimal128(38, 2)), ("child", pa.int64()), ("n_entries", pa.int32()), ("n_born", pa.int32()), ("n_end", pa.int32()),
])


@dataclass(frozen=True)
class Tree:
    """A built index: one table of rows, viewed by kind; of a forest also spans (tree, lo, hi), the y range of each strip."""

    rows: DataFrame
    spans: DataFrame | None = None

    def _of(self, kind: str, *columns: str) -> DataFrame:
        return self.rows.where(F.col("kind") == kind).select("tree", *columns)

    @property
    def branch(self) -> DataFrame:
        return self._of("branch", "level", "page", "key_y", "key_seq", "x_start", "x_end", "agg", "wsum", "child")

    @property
    def leaf(self) -> DataFrame:
        return self._of("leaf", "page", F.col("key_y").alias("y"), F.col("key_seq").alias("seq"), "x_start", "wsum")

    @property
    def pages(self) -> DataFrame:
        return self._of("page", "level", "page", F.col("x_start").alias("x_born"), F.col("x_end").alias("x_dead"), "n_entries", "n_born", "n_end")

    @property
    def roots(self) -> DataFrame:
        return self._of("root", F.col("x_start").alias("x_from"), F.coalesce("x_end", F.lit(float("inf"))).alias("x_to"), F.col("page").alias("root_page"), (F.col("level") + 1).alias("height"))

    @property
    def cost(self) -> DataFrame:
        return self._of("cost", F.col("agg").alias("accesses"))


def rows_to_arrow(tree: str, rows: list[tuple]) -> pa.Table:
    columns = list(zip(*rows)) if rows else [[] for _ in range(13)]
    data = [[tree] * len(rows), *columns[:8], None, *columns[9:]]
    return pa.Table.from_arrays([_decimals(columns[8]) if c is None else pa.array(c, f.type) for c, f in zip(data, _ARROW)], schema=_ARROW)


def _decimals(cents) -> pa.Array:
    """Whole cents as decimal(38,2): Arrow's own form of two words a number, where all fit 64 bits."""
    import numpy as np

    kind = pa.decimal128(38, 2)
    try:
        whole = pa.array(cents, pa.int64())
    except (OverflowError, pa.ArrowInvalid):
        return pa.array([None if v is None else Decimal(v).scaleb(-2) for v in cents], kind)
    words = np.empty((len(whole), 2), np.int64)
    words[:, 0] = whole.fill_null(0).to_numpy()
    words[:, 1] = words[:, 0] >> 63
    return pa.Array.from_buffers(kind, len(whole), [whole.buffers()[0], pa.py_buffer(words)])


def _in_arrow(tree: str, store: Store, points: pa.Table, first: int) -> pa.Table:
    """Insert points in their order, numbered from `first` on; rows that are done leave for Arrow on the way."""
    parts = list(_inserted(tree, store, points, first))
    rest = store.finish()
    parts += [rows_to_arrow(tree, rest[at : at + ROWS_AT_ONCE]) for at in range(0, len(rest), ROWS_AT_ONCE)]
    return pa.concat_tables(parts)


def _inserted(tree: str, store: Store, points: pa.Table, first: int | None = None):
    """The rows that are done after each batch of points, numbered from `first` on or by their column `seq`."""
    for part in points.to_batches(ROWS_AT_ONCE):
        numbers = part.column("seq").to_pylist() if first is None else range(first, first + len(part))
        for x, y, w, seq in zip(part.column("x").to_pylist(), part.column("y").to_pylist(), _cents(part), numbers):
            store.insert(x, y, seq, w)
        if first is not None:
            first += len(part)
        yield rows_to_arrow(tree, store.rows)
        store.rows = []


def _cents(batch: pa.RecordBatch) -> list[int]:
    """A point without a weight counts and adds nothing to a sum."""
    import numpy as np

    w = batch.column("w")
    if pa.types.is_decimal128(w.type) and w.type.scale == 2 and len(w):
        words = np.frombuffer(w.buffers()[1], np.int64).reshape(-1, 2)[w.offset : w.offset + len(w)]
        known = w.is_valid().to_numpy(zero_copy_only=False)
        if ((words[:, 1] == words[:, 0] >> 63) | ~known).all():  # all fit 64 bits
            return np.where(known, words[:, 0], 0).tolist()
    return [0 if v is None else int(v.scaleb(2)) for v in w.to_pylist()]


def insert_all(tree: str, points: pa.Table, leaf_cap: int, branch_cap: int, rho: float, coalesce: bool, aggregates: bool) -> pa.Table:
    """The rows of a tree.  Weights go in as whole cents, so sums are exact."""
    points = points.sort_by([("x", "ascending"), ("y", "ascending"), ("pid", "ascending")])
    return _in_arrow(tree, Store(leaf_cap, branch_cap, rho, coalesce, aggregates), points, 0)


def build_vct(points: DataFrame, leaf_cap: int = LEAF_CAPACITY, branch_cap: int = BRANCH_CAPACITY, rho: float = THRESHOLD, ties: str = "coalesce", aggregates: bool = True, label: str = "vct", trees: int = 0) -> Tree:
    """A page-exact tree for every value of `tree` (all points are one tree if the column is missing).

    Insertion is sequential in x inside a tree.  Scale comes from many trees (y strips, data sets, parameter settings), not
    from one large one; the levelled layout is for that.  Points without a coordinate are left out.  `trees`: how many there
    are, if known.
    """
    if "tree" not in points.columns:
        points = points.withColumn("tree", F.lit("t"))
    by_value()
    coalesce = ties == "coalesce"

    def one(key: tuple, table: pa.Table) -> pa.Table:
        return insert_all(key[0].as_py(), table, leaf_cap, branch_cap, rho, coalesce, aggregates)

    given = points.where("x IS NOT NULL AND y IS NOT NULL").select("tree", "pid", "x", "y", "w")
    return Tree(stored(spread(given, trees).groupBy("tree").applyInArrow(one, ROWS), label))


def build_parts(points: DataFrame, leaf_cap: int = LEAF_CAPACITY, branch_cap: int = BRANCH_CAPACITY, rho: float = THRESHOLD, ties: str = "coalesce", label: str = "vct", seed: int | None = None) -> Tree:
    """One tree of many points, row by row the one of build_vct() but for page numbers, its subtrees built side by side.

    The first points make a small tree.  A later point changes one page a level, and what happens below a live page depends
    on the points of its key range alone, so they are dealt by those ranges.  The levels above take all points in order in
    one task, which needs no more of the subtrees than which pages replaced which.
    """
    by_value()
    ranked, n = rank_rows(points.where("x IS NOT NULL AND y IS NOT NULL").select("pid", "x", "y", "w"), ["x", "y", "pid"])
    given = ranked.select((F.col("rank") - 1).alias("seq"), "x", "y", "w")
    seed = seed or max(SEED_ROWS, n // SEED_SHARE)
    coalesce = ties == "coalesce"

    def start(key: tuple, table: pa.Table) -> pa.Table:
        store = Store(leaf_cap, branch_cap, rho, coalesce)
        rows = pa.concat_tables(list(_inserted("t", store, table.sort_by("seq"))))
        upper, lower = split(store, PARTS)
        states = [(-1, None, upper), *((i, first, part) for i, (first, part) in enumerate(lower))]
        extra = pa.table({"part": pa.array([s[0] for s in states], pa.int32()), "first": pa.array([s[1] for s in states], pa.float64()), "state": pa.array([cloudpickle.dumps(s[2]) for s in states], pa.binary())})
        return pa.concat_tables([rows, extra], promote_options="default").select([*_ARROW.names, "part", "first", "state"])

    begun = stored(given.where(F.col("seq") < seed).groupBy(F.lit("t").alias("tree")).applyInArrow(start, f"{ROWS}, part int, first double, state binary"), f"{label}-seed")
    states = begun.where("part IS NOT NULL").select("part", "first", "state")
    # a later point's number is above those of all separators, so equal y belongs to the last part
    firsts = [r["first"] for r in states.where("part > 0").select("part", "first").orderBy("part").collect()]  # at most PARTS
    rest = given.where(F.col("seq") >= seed)
    dealt = rest.withColumn("part", slot_of(firsts, F.col("y")).cast("int"))

    def below(key: tuple, state: pa.Table, table: pa.Table) -> pa.Table:
        store = pickle.loads(state.column("state")[0].as_py())
        parts = list(_inserted("t", store, table.sort_by("seq")))
        rest = store.finish()
        return pa.concat_tables([*parts, *[rows_to_arrow("t", rest[at : at + ROWS_AT_ONCE]) for at in range(0, len(rest), ROWS_AT_ONCE)]])

    parts = max(int(points.sparkSession.conf.get("spark.sql.shuffle.partitions")), 2 * PARTS)
    each = states.where("part >= 0").repartition(parts, "part").groupBy("part").cogroup(dealt.repartition(parts, "part").groupBy("part"))
    lower = stored(each.applyInArrow(below, ROWS), f"{label}-lower")

    def above(batches):
        store, new = None, []
        for batch in batches:
            columns = [batch.column(c).to_pylist() for c in ("seq", "x", "y", "key_seq", "agg", "child", "state")]
            for seq, x, y, key_seq, agg, child, state, w in zip(*columns, _cents(batch)):
                if state is not None:
                    store = pickle.loads(state)
                elif child is not None:  # comes before the point that made it
                    new.append(((y, key_seq), agg, w, child))
                else:
                    store.new, new = new or None, []
                    store.insert(x, y, seq, w)
            yield from rows_to_arrow("t", store.rows).to_batches()
            store.rows = []
        rest = store.finish()
        for at in range(0, len(rest), ROWS_AT_ONCE):
            yield from rows_to_arrow("t", rest[at : at + ROWS_AT_ONCE]).to_batches()

    none = lambda *names: [F.lit(None).cast(t).alias(c) for c, t in (("key_seq", "long"), ("agg", "long"), ("child", "long"), ("state", "binary")) if c in names]
    nought = [F.lit(None).cast("double").alias("x"), F.lit(None).cast("double").alias("y"), F.lit(None).cast("decimal(38,2)").alias("w")]
    first = states.where("part = -1").select(F.lit(-1).cast("long").alias("seq"), F.lit(-1).cast("long").alias("place"), *nought, *none("key_seq", "agg", "child"), "state")
    replaced = lower.where("kind = 'new'").select(F.col("page").alias("seq"), F.col("level").cast("long").alias("place"), F.col("x_start").alias("x"), F.col("key_y").alias("y"), F.col("wsum").alias("w"), "key_seq", "agg", "child", *none("state"))
    later = rest.select("seq", F.lit(1 << 40).alias("place"), "x", "y", "w", *none("key_seq", "agg", "child", "state"))
    stream = first.unionByName(replaced).unionByName(later).repartition(1).sortWithinPartitions("seq", "place").drop("place")
    upper = stored(stream.mapInArrow(above, ROWS), f"{label}-upper")
    rows = begun.where("part IS NULL").drop("part", "first", "state").unionByName(lower.where("kind <> 'new'")).unionByName(upper)
    cost = rows.where("kind = 'cost'").groupBy("tree", "kind", "level", "page").agg(F.sum("agg").alias("agg"))
    return Tree(rows.where("kind <> 'cost'").unionByName(stored(cost, f"{label}-cost"), allowMissingColumns=True).select(rows.columns))


def slot_of(firsts: list[float], y):
    """How many of the ascending numbers are at or below y; equal ones count each."""
    return F.size(F.filter(F.lit(firsts), lambda c: c <= y)) if firsts else F.lit(0)


def strips(points: DataFrame, rows_each: int | None = None, ranked: tuple[DataFrame, int] | None = None) -> DataFrame:
    """points with `tree`, the y strip: at most `rows_each` points in the order (y, x, pid); equal y may lie in several.
    `ranked`: rank_y() of the points, if it is there."""
    ranked, _ = ranked or rank_y(points)
    return ranked.withColumn("tree", F.floor((F.col("rank") - 1) / (rows_each or STRIP_ROWS)).cast("string")).drop("rank")


def spans_of(cut: DataFrame) -> DataFrame:
    return stored(cut.groupBy("tree").agg(F.min("y").alias("lo"), F.max("y").alias("hi")), "spans")


def build_forest(points: DataFrame, *settings, rows_each: int | None = None, ranked: tuple[DataFrame, int] | None = None, **named) -> Tree:
    """A page-exact tree for every y strip: any number of points, since strips are built side by side in bounded memory."""
    cut = strips(points, rows_each, ranked)
    spans = spans_of(cut)
    return Tree(build_vct(cut, *settings, trees=spans.count(), **named).rows, spans)


def spread(points: DataFrame, trees: int = 0) -> DataFrame:
    """Trees over all shuffle partitions: building is slow for its bytes, so partitions must not be joined by size.

    Many trees get a partition each (but for chance), or the fullest of a few partitions would be waited for.
    """
    parts = int(points.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return points.repartition(max(parts, min(MOST_RANGES, trees)), "tree")


def sweep_settings(points: DataFrame, settings: list[tuple[float, int, int]], label: str = "sweep", rows_each: int | None = None) -> Tree:
    """One tree for each (rho, leaf_cap, branch_cap), named 'rho/leaf/branch'; with rows_each a tree for each y strip of so
    many points, named 'rho/leaf/branch/strip'.  Every tree is a group of its own."""
    by_value()
    names = F.array(*[F.lit(f"{r}/{a}/{b}") for r, a, b in settings])
    if rows_each:
        points = strips(points, rows_each)
        named = points.withColumn("tree", F.explode(F.transform(names, lambda n: F.concat_ws("/", n, F.col("tree")))))
    else:
        named = points.withColumn("tree", F.explode(names))

    def one(key: tuple, table: pa.Table) -> pa.Table:
        rho, leaf_cap, branch_cap = key[0].as_py().split("/")[:3]
        return insert_all(key[0].as_py(), table, int(leaf_cap), int(branch_cap), float(rho), True, True)

    return Tree(stored(spread(named.select("tree", "pid", "x", "y", "w")).groupBy("tree").applyInArrow(one, ROWS), label))


def append(tree: Tree, points: DataFrame, leaf_cap: int = LEAF_CAPACITY, branch_cap: int = BRANCH_CAPACITY, rho: float = THRESHOLD, label: str = "append") -> Tree:
    """The tree after further points with x at or above all before: insertion goes on from the live pages alone."""
    by_value()
    if "tree" not in points.columns:
        points = points.withColumn("tree", F.lit("t"))
    alive = tree.pages.where("x_dead IS NULL").select("tree", "page").withColumn("alive", F.lit(True))
    marked = tree.rows.join(alive, ["tree", "page"], "left").withColumn("alive", F.coalesce("alive", F.lit(False)))
    going_on = "kind = 'cost' OR (alive AND (kind = 'leaf' OR x_end IS NULL))"
    resumed, finished = marked.where(going_on).drop("alive"), marked.where(f"NOT ({going_on})").drop("alive")
    numbers = tree.rows.groupBy("tree").agg(F.max("page").alias("last_page"), F.max("key_seq").alias("last_seq"))

    def one(key: tuple, state: pa.Table, new: pa.Table) -> pa.Table:
        return _resume(key[0].as_py(), state, new, leaf_cap, branch_cap, rho)

    state = resumed.join(numbers, "tree")
    more = state.groupBy("tree").cogroup(points.where("x IS NOT NULL AND y IS NOT NULL").select("tree", "pid", "x", "y", "w").groupBy("tree")).applyInArrow(one, ROWS)
    spans = None
    if tree.spans is not None:
        spans = stored(tree.spans.unionByName(points.groupBy("tree").agg(F.min("y").alias("lo"), F.max("y").alias("hi"))).groupBy("tree").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")), "spans")
    return Tree(stored(finished.select(more.columns).unionByName(more), label), spans)


def _resume(tree: str, state: pa.Table, new: pa.Table, leaf_cap: int, branch_cap: int, rho: float) -> pa.Table:
    rows = state.to_pylist()
    if not rows:  # a tree that begins with the further points
        return insert_all(tree, new, leaf_cap, branch_cap, rho, True, True)
    store = Store(leaf_cap, branch_cap, rho)
    store.pages.clear()
    store.count = (rows[0]["last_page"] if rows else -1) + 1
    seq = (rows[0]["last_seq"] if rows else -1) or 0
    for r in rows:
        if r["kind"] == "page":
            page = store._new(r["level"], r["x_start"])
            del store.pages[page.number]
            store.count -= 1
            page.number, page.n_entries, page.n_born = r["page"], r["n_entries"], r["n_born"]
            store.pages[page.number] = page
        elif r["kind"] == "cost":
            store.accesses = r["agg"]
    for r in sorted((r for r in rows if r["kind"] in ("branch", "leaf")), key=lambda r: (r["key_y"], r["key_seq"])):
        page = store.pages[r["page"]]
        page.keys.append((r["key_y"], r["key_seq"]))
        page.starts.append(r["x_start"])
        page.sums.append(int(r["wsum"].scaleb(2)))
        if page.level:
            page.agg.append(r["agg"])
            page.child.append(r["child"])
    root = next(r for r in rows if r["kind"] == "root")
    store.root, store.root_from = store.pages[root["page"]], root["x_start"]
    new = new.sort_by([("x", "ascending"), ("y", "ascending"), ("pid", "ascending")])
    return _in_arrow(tree, store, new, seq + 1)
