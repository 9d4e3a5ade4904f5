"""Box-summary trees: R-trees whose entries carry counts and sums, bulk-loaded by sort-tile or built by insertion.

BOX rows: (tree, level, page, child, xlo, xhi, ylo, yhi, agg, wsum); level 0 rows are the points themselves (child null).
"""

from __future__ import annotations

import math

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..schema import BOX_BRANCH_CAPACITY, FILL, LEAF_CAPACITY
from ..session import by_value, stored
from .reduce import closed, rank_rows

ROWS = "tree string, level int, page long, child long, xlo double, xhi double, ylo double, yhi double, agg long, wsum decimal(38,2)"
ROWS_AT_ONCE = 50_000  # in the Python worker, on the way to and from Arrow
_COLUMNS = [c.split()[0] for c in ROWS.split(", ")]


def _tiles(rows: DataFrame, capacity: int) -> tuple[DataFrame, int]:
    """rows (cx, cy, id) with a page number: slabs by x, pages by y inside a slab."""
    ranked, n = rank_rows(rows, ["cx", "cy", "id"])
    pages = max(1, math.ceil(n / capacity))
    slabs = math.ceil(math.sqrt(pages))
    per_slab = math.ceil(n / slabs)
    in_slab = ranked.withColumn("slab", F.floor((F.col("rank") - 1) / per_slab))
    at = F.row_number().over(Window.partitionBy("slab").orderBy("cy", "cx", "id")) - 1
    per = math.ceil(per_slab / capacity)
    return in_slab.withColumn("page", (F.col("slab") * per + F.floor(at / capacity)).cast("long")).drop("slab", "rank"), pages


def build_tile(points: DataFrame, leaf_cap: int = LEAF_CAPACITY, branch_cap: int = BOX_BRANCH_CAPACITY, fill: float = FILL, label: str = "box") -> DataFrame:
    """Sort-tile bulk load, pages filled as insertion would fill them; one range sort a level."""
    base = points.where("x IS NOT NULL AND y IS NOT NULL").select(F.col("x").alias("cx"), F.col("y").alias("cy"), F.col("pid").alias("id"), "w")
    placed, pages = _tiles(base, max(1, int(leaf_cap * fill)))
    leaf = placed.select(F.lit("t").alias("tree"), F.lit(0).alias("level"), "page", F.lit(None).cast("long").alias("child"), F.col("cx").alias("xlo"), F.col("cx").alias("xhi"), F.col("cy").alias("ylo"), F.col("cy").alias("yhi"), F.lit(1).cast("long").alias("agg"), F.coalesce("w", F.lit(0)).cast("decimal(38,2)").alias("wsum"))
    levels = [stored(leaf, f"{label}0")]
    level = 0
    while pages > 1:
        level += 1
        boxes = levels[-1].groupBy("page").agg(F.min("xlo").alias("xlo"), F.max("xhi").alias("xhi"), F.min("ylo").alias("ylo"), F.max("yhi").alias("yhi"), F.sum("agg").alias("agg"), F.sum("wsum").cast("decimal(38,2)").alias("wsum"))
        boxes = boxes.withColumnRenamed("page", "id").withColumns({"cx": (F.col("xlo") + F.col("xhi")) / 2, "cy": (F.col("ylo") + F.col("yhi")) / 2})
        placed, pages = _tiles(boxes, max(2, int(branch_cap * fill)))
        levels.append(stored(placed.select(F.lit("t").alias("tree"), F.lit(level).alias("level"), "page", F.col("id").alias("child"), "xlo", "xhi", "ylo", "yhi", "agg", "wsum"), f"{label}{level}"))
    out = levels[0]
    for d in levels[1:]:
        out = out.unionByName(d)
    return out


def height(box: DataFrame) -> int:
    return (box.agg(F.max("level")).first()[0] or 0) + 1


def search_box(box: DataFrame, windows: DataFrame, use_summaries: bool = True, top: int | None = None, forest: bool = False) -> tuple[DataFrame, DataFrame]:
    """(contributions (qid, level, agg, wsum), reads (qid, level, page)): contained entries add their summary and stay unread.

    Without summaries contained subtrees are read like all others, as in a plain R-tree.  In a forest every tree whose
    bounds meet the window is searched from its own root; reads then also have `tree`.
    """
    top = (height(box) if top is None else top) - 1
    key = ["tree", "page"] if forest else ["page"]
    frontier = closed(windows)
    if forest:
        bounds = box.groupBy("tree").agg(F.max("level").alias("root_level"), F.min("xlo").alias("xlo"), F.max("xhi").alias("xhi"), F.min("ylo").alias("ylo"), F.max("yhi").alias("yhi"))
        roots = frontier.join(stored(bounds, "roots"), F.expr("xlo <= x1 AND xhi >= x0 AND ylo <= y1 AND yhi >= y0")).withColumn("page", F.lit(0).cast("long"))
        roots = stored(roots.select("root_level", "qid", "x0", "x1", "y0", "y1", *key), "roots")
        frontier = None
    else:
        frontier = frontier.withColumn("page", F.lit(0).cast("long"))
    answers, reads = [], []
    for level in range(top, -1, -1):
        if forest:
            here = roots.where(F.col("root_level") == level).drop("root_level")
            frontier = here if frontier is None else here.unionByName(frontier)
        reads.append(frontier.select("qid", F.lit(level).alias("level"), *key))
        entries = box.where(F.col("level") == level).drop("level", *([] if forest else ["tree"]))
        met = frontier.join(entries, key).where("xlo <= x1 AND xhi >= x0 AND ylo <= y1 AND yhi >= y0")
        inside = F.expr("xlo >= x0 AND xhi <= x1 AND ylo >= y0 AND yhi <= y1")
        done = met.where(inside) if use_summaries or level == 0 else met.limit(0)
        answers.append(done.select("qid", F.lit(level).alias("level"), "agg", "wsum"))
        rest = met.where(~inside) if use_summaries else met
        frontier = rest.select("qid", "x0", "x1", "y0", "y1", *key[:-1], F.col("child").alias("page"))
    union = lambda frames: frames[0] if len(frames) == 1 else frames[0].unionByName(union(frames[1:]))
    return union(answers), union(reads)


def count_box(box: DataFrame, windows: DataFrame, use_summaries: bool = True, forest: bool = False) -> DataFrame:
    """(qid, cnt, total, accesses)."""
    answers, reads = search_box(box, windows, use_summaries, forest=forest)
    sums = answers.groupBy("qid").agg(F.sum("agg").alias("cnt"), F.sum("wsum").alias("total"))
    pages = reads.groupBy("qid").agg(F.count(F.lit(1)).alias("accesses"))
    out = windows.select("qid").join(sums, "qid", "left").join(pages, "qid", "left")
    return out.select("qid", F.coalesce("cnt", F.lit(0)).alias("cnt"), F.coalesce("total", F.lit(0)).cast("decimal(38,2)").alias("total"), F.coalesce("accesses", F.lit(0)).alias("accesses"))


def progressive_box(box: DataFrame, windows: DataFrame, levels: int | None = None) -> DataFrame:
    """(qid, level, lo, hi, mid): bounds after reading all pages down to a level; exact at level 0."""
    n = levels or height(box)
    top = n - 1
    frontier = closed(windows).withColumn("page", F.lit(0).cast("long"))
    steps = []
    for level in range(top, -1, -1):
        met = frontier.join(box.where(F.col("level") == level).drop("tree", "level"), "page").where("xlo <= x1 AND xhi >= x0 AND ylo <= y1 AND yhi >= y0")
        inside = F.expr("xlo >= x0 AND xhi <= x1 AND ylo >= y0 AND yhi <= y1")
        step = met.groupBy("qid").agg(F.sum(F.when(inside, F.col("agg")).otherwise(0)).alias("sure"), F.sum(F.when(~inside, F.col("agg")).otherwise(0)).alias("open"))
        steps.append(step.withColumn("level", F.lit(level)))
        frontier = met.where(~inside).select("qid", "x0", "x1", "y0", "y1", F.col("child").alias("page"))
    union = steps[0]
    for s in steps[1:]:
        union = union.unionByName(s)
    grid = windows.select("qid", F.explode(F.sequence(F.lit(0), F.lit(top))).alias("level"))
    filled = grid.join(union, ["qid", "level"], "left").fillna(0, ["sure", "open"])
    above = Window.partitionBy("qid").orderBy(F.desc("level")).rowsBetween(Window.unboundedPreceding, 0)
    lo = F.sum("sure").over(above)
    hi = lo + F.when(F.col("level") > 0, F.col("open")).otherwise(0)
    return filled.select("qid", "level", lo.alias("lo"), hi.alias("hi")).withColumn("mid", (F.col("lo") + F.col("hi")) / 2)


# -- construction by insertion ------------------------------------------------------------------------------------------


class _Node:
    """Entries of a page by column: bounds, the low ones negated so that a box grows by one maximum, and the area."""

    __slots__ = ("held", "items", "level", "n", "number", "parent")

    def __init__(self, level: int, cap: int):
        import numpy as np

        self.level, self.held, self.n, self.items, self.parent, self.number = level, np.empty((5, cap + 1)), 0, [], None, -1

    @property
    def boxes(self):
        out = self.held[:4, : self.n].T.copy()
        out[:, ::2] *= -1
        return out

    def put(self, boxes, items: list) -> None:
        self.n, self.items = len(items), items
        self.held[:4, : self.n] = boxes.T
        self.held[:4:2, : self.n] *= -1
        self.held[4, : self.n] = (boxes[:, 1] - boxes[:, 0]) * (boxes[:, 3] - boxes[:, 2])

    def add(self, box, item) -> None:
        self.n += 1
        self.items.append(item)
        self.set(self.n - 1, *box)

    def set(self, at: int, a: float, b: float, c: float, d: float) -> None:
        self.held[:, at] = -a, b, -c, d, (b - a) * (d - c)


class InsertTree:
    """Insertion in the R*-style: least overlap growth above leaves, margin-based splits, one forced reinsertion a level."""

    MIN_FILL, REINSERT = 0.4, 0.3

    def __init__(self, leaf_cap: int, branch_cap: int):
        self.caps = (leaf_cap, branch_cap)
        self.root = self._node(0)

    def _node(self, level: int) -> _Node:
        return _Node(level, self.caps[0] if level == 0 else self.caps[1])

    def insert(self, x: float, y: float, payload) -> None:
        self._reinserted: set[int] = set()
        self._add((x, x, y, y), payload, 0)

    def _cap(self, node: _Node) -> int:
        return self.caps[0] if node.level == 0 else self.caps[1]

    def _add(self, box, item, level: int) -> None:
        node = self._choose(box, level)
        node.add(box, item)
        if node.level:
            item.parent = node
        if node.n > self._cap(node):
            self._overflow(node)

    def _choose(self, box, level: int) -> _Node:
        """The node that takes the box; the entries above it are extended on the way."""
        import numpy as np

        node = self.root
        given = np.array([[-box[0]], [box[1]], [-box[2]], [box[3]]])
        while node.level > level:
            held, area = node.held[:4, : node.n], node.held[4, : node.n]
            grown = np.maximum(held, given)
            sides = grown[::2] + grown[1::2]
            larger = sides[0] * sides[1]
            growth = larger - area  # rounding is monotone: not below nought, and nought where nothing grows
            at = int(growth.argmin())
            least = (growth == growth[at]).nonzero()[0]
            holds = least[(held[:, least] >= given).all(0)] if growth[at] == 0 else ()
            if len(holds):  # neither area nor overlap grows: the smallest such entry
                at = int(holds[area[holds].argmin()])
            else:
                if len(least) > 1:
                    at = int(least[area[least].argmin()])
                if node.level == 1 and not self._lonely(held, grown, at):
                    at = self._least_overlap(node.boxes, box, np.lexsort((area, growth)))
                held[:, at] = grown[:, at]
                area[at] = larger[at]
            node = node.items[at]
        return node

    @staticmethod
    def _lonely(held, grown, at: int) -> bool:
        """Grown, the entry shares with every other one what it shared before."""
        u, v, w, z = grown[:, at].tolist()
        met = (held > -grown[[1, 0, 3, 2], at][:, None]).all(0).nonzero()[0]
        if len(met) > 8:
            return False
        p, q, r, s = held[:, at].tolist()
        for i in met.tolist():
            if i != at:
                e, f, g, h = held[:, i].tolist()
                shared = max(min(f, q) + min(e, p), 0.0) * max(min(h, s) + min(g, r), 0.0)
                if (min(f, v) + min(e, u)) * (min(h, z) + min(g, w)) != shared:
                    return False
        return True

    @classmethod
    def _least_overlap(cls, boxes, box, order) -> int:
        """The first entry in `order` of those whose overlap with the others grows least.

        Rounding is monotone, so no growth is below nought: the first entry without any is the answer, and the entries
        behind it in the order need not be looked at.
        """
        import numpy as np

        best, least, done, some = -1, np.inf, 0, 4
        while done < len(order):
            rows = order[done : done + some]
            own = boxes[rows]
            grown = own.copy()
            grown[:, ::2] = np.minimum(own[:, ::2], box[::2])
            grown[:, 1::2] = np.maximum(own[:, 1::2], box[1::2])
            more = cls._overlaps(grown, boxes, rows) - cls._overlaps(own, boxes, rows)
            at = int(more.argmin())
            if more[at] < least:
                best, least = int(rows[at]), more[at]
            if least <= 0:
                break
            done, some = done + some, some * 4
        return best

    @staticmethod
    def _overlaps(boxes, others, numbers):
        """For each box the area it shares with all others but the one of its own number."""
        import numpy as np

        w = np.minimum(boxes[:, None, 1], others[None, :, 1]) - np.maximum(boxes[:, None, 0], others[None, :, 0])
        h = np.minimum(boxes[:, None, 3], others[None, :, 3]) - np.maximum(boxes[:, None, 2], others[None, :, 2])
        part = np.maximum(w, 0) * np.maximum(h, 0)
        return part.sum(1) - part[np.arange(len(boxes)), numbers]

    @staticmethod
    def _bound(boxes) -> tuple:
        (a, _, c, _), (_, b, _, d) = boxes.min(0), boxes.max(0)
        return a, b, c, d

    def _adjust(self, node: _Node) -> None:
        """The entries above a node, after boxes were taken out of it."""
        while node.parent is not None:
            up = node.parent
            at = up.items.index(node)
            box = self._bound(node.boxes)
            a, b, c, d, _ = up.held[:, at].tolist()
            if (-a, b, -c, d) == box:
                return
            up.set(at, *box)
            node = up

    def _overflow(self, node: _Node) -> None:
        import numpy as np

        if node.parent is not None and node.level not in self._reinserted:
            self._reinserted.add(node.level)
            b, box = node.boxes, self._bound(node.boxes)
            far = ((b[:, 0] + b[:, 1] - box[0] - box[1]) ** 2 + (b[:, 2] + b[:, 3] - box[2] - box[3]) ** 2) / 4
            out = np.argsort(-far, kind="stable")[: max(1, int(self.REINSERT * len(b)))]
            again = [(tuple(b[i]), node.items[i]) for i in out[::-1]]
            gone = set(out.tolist())
            stay = [i for i in range(len(b)) if i not in gone]
            node.put(b[stay], [node.items[i] for i in stay])
            self._adjust(node)
            for found, item in again:
                self._add(found, item, node.level)
            return
        self._split(node)

    def _split(self, node: _Node) -> None:
        import numpy as np

        b = node.boxes
        n = len(b)
        least = max(1, int(self.MIN_FILL * self._cap(node)))
        best = None
        for axis in (0, 2):
            for order in (np.lexsort((b[:, axis + 1], b[:, axis])), np.lexsort((b[:, axis], b[:, axis + 1]))):
                s = b[order]
                low = [np.minimum.accumulate(s[:, 0]), np.maximum.accumulate(s[:, 1]), np.minimum.accumulate(s[:, 2]), np.maximum.accumulate(s[:, 3])]
                r = s[::-1]
                high = [np.minimum.accumulate(r[:, 0])[::-1], np.maximum.accumulate(r[:, 1])[::-1], np.minimum.accumulate(r[:, 2])[::-1], np.maximum.accumulate(r[:, 3])[::-1]]
                k = np.arange(least, n - least + 1)
                if not len(k):
                    k = np.array([n // 2])
                one, two = [c[k - 1] for c in low], [c[k] for c in high]
                margin = sum((c[1] - c[0]) + (c[3] - c[2]) for c in (one, two))
                w = np.minimum(one[1], two[1]) - np.maximum(one[0], two[0])
                h = np.minimum(one[3], two[3]) - np.maximum(one[2], two[2])
                over = np.maximum(w, 0) * np.maximum(h, 0)
                area = sum((c[1] - c[0]) * (c[3] - c[2]) for c in (one, two))
                at = int(np.lexsort((area, over))[0])
                found = (axis, float(margin.sum()), float(over[at]), float(area[at]), order, int(k[at]))
                if best is None:
                    best = {}
                best.setdefault(axis, []).append(found)
        axis = min(best, key=lambda a: sum(f[1] for f in best[a]))
        _, _, _, _, order, k = min(best[axis], key=lambda f: (f[2], f[3]))
        new, items = self._node(node.level), node.items
        node.put(b[order[:k]], [items[i] for i in order[:k]])
        new.put(b[order[k:]], [items[i] for i in order[k:]])
        if new.level:
            for child in new.items:
                child.parent = new
        if node.parent is None:
            root = self._node(node.level + 1)
            root.add(self._bound(node.boxes), node)
            root.add(self._bound(new.boxes), new)
            node.parent = new.parent = root
            self.root = root
        else:
            up = node.parent
            new.parent = up
            up.add(self._bound(new.boxes), new)
            self._adjust(node)
            self._adjust(new)
            if up.n > self._cap(up):
                self._overflow(up)

    def rows(self):
        """BOX rows one by one; the root of each level's numbering is page 0."""
        layers: dict[int, list[_Node]] = {self.root.level: [self.root]}
        for level in range(self.root.level, 0, -1):
            layers[level - 1] = [c for n in layers[level] for c in n.items]
        for nodes in layers.values():
            for i, n in enumerate(nodes):
                n.number = i
        sums = {}
        for level in sorted(layers):
            for n in layers[level]:
                total = [0, 0]
                for box, item in zip(n.boxes.tolist(), n.items):
                    agg, w = (1, item) if level == 0 else sums[(level - 1, item.number)]
                    total[0] += agg
                    total[1] += w
                    yield level, n.number, None if level == 0 else item.number, *box, agg, w
                sums[(level, n.number)] = tuple(total)


def build_insert(points: DataFrame, leaf_cap: int = LEAF_CAPACITY, branch_cap: int = BOX_BRANCH_CAPACITY, label: str = "boxi") -> DataFrame:
    """One insertion-built box tree for each `tree`, points in the order of pid; sequential inside a tree, many trees at once."""
    from .vct.build import spread

    by_value()
    if "tree" not in points.columns:
        points = points.withColumn("tree", F.lit("t"))

    def one(key: tuple, table: pa.Table) -> pa.Table:
        from decimal import Decimal
        from itertools import batched

        t = InsertTree(leaf_cap, branch_cap)
        table = table.sort_by([("pid", "ascending")])
        for part in table.to_batches(ROWS_AT_ONCE):
            for x, y, w in zip(part.column("x").to_pylist(), part.column("y").to_pylist(), part.column("w").to_pylist()):
                t.insert(x, y, 0 if w is None else int(w.scaleb(2)))
        kinds = [pa.int32(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64(), pa.float64(), pa.int64(), pa.decimal128(38, 2)]
        parts = []
        for rows in batched(t.rows(), ROWS_AT_ONCE):
            columns = list(zip(*rows))
            columns[8] = [Decimal(v).scaleb(-2) for v in columns[8]]
            parts.append(pa.Table.from_arrays([pa.array([key[0].as_py()] * len(rows)), *[pa.array(c, k) for c, k in zip(columns, kinds)]], names=_COLUMNS))
        return pa.concat_tables(parts)

    given = points.where("x IS NOT NULL AND y IS NOT NULL").select("tree", "pid", "x", "y", "w")
    return stored(spread(given).groupBy("tree").applyInArrow(one, ROWS), label)


def check_box(box: DataFrame) -> DataFrame:
    """(rule, violations): parents cover their children and sum them."""
    inner = box.where("level > 0").select("tree", (F.col("level") - 1).alias("level"), F.col("child").alias("page"), *[F.col(c).alias(f"p_{c}") for c in _COLUMNS[4:]])
    own = box.groupBy("tree", "level", "page").agg(F.min("xlo").alias("xlo"), F.max("xhi").alias("xhi"), F.min("ylo").alias("ylo"), F.max("yhi").alias("yhi"), F.sum("agg").alias("agg"), F.sum("wsum").alias("wsum"))
    met = inner.join(own, ["tree", "level", "page"], "full")
    top = own.groupBy("tree").agg(F.max("level").alias("top"))
    met = met.join(F.broadcast(top), "tree")  # one row a tree
    return met.agg(
        F.count_if(F.expr("(p_agg IS NULL AND level < top) OR agg IS NULL")).alias("orphans"),
        F.count_if(F.expr("p_xlo > xlo OR p_xhi < xhi OR p_ylo > ylo OR p_yhi < yhi")).alias("cover"),
        F.count_if(F.expr("p_agg <> agg OR p_wsum <> wsum")).alias("sums"),
    ).select(F.explode(F.create_map(F.lit("orphans"), "orphans", F.lit("cover"), "cover", F.lit("sums"), "sums")).alias("rule", "violations"))
