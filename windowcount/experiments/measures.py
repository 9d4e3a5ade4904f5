"""Experiment workloads and measures: page accesses, sizes, model errors, ratios, and the behaviour they should show."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.model import BoxModel, TreeModel
from ..operators import boxtree

from ..operators.vct import search
from ..schema import LEAF_CAPACITY
from ..session import memo, stored, together
from ..sources.points import D2_SIZES, points_sql
from ..sources.windows import SIDES, centres_of, count_sql, data_sql, data_windows, uniform_sql, uniform_windows
from .methods import box_of, inserted_box_of, p, page_forest_of, tree_of

DATASETS = ("D3", "D4", "D5", "D6", "D7", "D8")
STRUCTURES = ("versioned", "box", "box_insert")
STEP = 1000  # query numbers of one side's workload
model, balanced, box_model = TreeModel(), TreeModel(balanced=True), BoxModel()


def _union(frames) -> DataFrame:
    frames = list(frames)
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def d2_sizes(spark, sf) -> list[int]:
    """The five cardinalities: 5 to 25 thousand, ten times that where the table is large enough."""
    rows = p(spark, sf, "D10").count()
    unit = 10_000 if rows >= 250_000 else 1_000 if rows >= 25_000 else 100
    return [k * unit for k in D2_SIZES]


def workload(spark, sf, ds, uniform: bool, sides=SIDES, k=None) -> DataFrame:
    rows = p(spark, sf, ds, k)
    centres = None if uniform else stored(centres_of(rows), "centres")  # the sides' windows have the same
    make = (lambda s: uniform_windows(spark, rows, s)) if uniform else (lambda s: data_windows(rows, s, centres=centres))
    return _union(make(s).withColumn("qid", F.col("qid") + i * STEP) for i, s in enumerate(sides))


def _accesses(spark, sf, ds, uniform, sides=SIDES, k=None, plain=False, kinds=STRUCTURES) -> DataFrame:
    """(structure, qid, cnt, accesses, side): page accesses of each structure; only the structures asked for are built."""
    kinds = (*kinds, "plain_box") if plain else kinds
    w = memo(spark, ("workload", sf, ds, uniform, sides, k), lambda: stored(workload(spark, sf, ds, uniform, sides, k), "workload"))
    side = F.element_at(F.array(*[F.lit(s) for s in sides]), (F.floor(F.col("qid") / STEP) + 1).cast("int"))

    def found(kind: str) -> DataFrame:
        if kind == "versioned":
            return search.search_vct(tree_of(spark, sf, ds, k=k), w)
        box = inserted_box_of(spark, sf, ds, k) if kind == "box_insert" else box_of(spark, sf, ds, k)
        return boxtree.count_box(box, w, use_summaries=kind != "plain_box")

    def make(kind: str) -> DataFrame:
        return stored(found(kind).select(F.lit(kind).alias("structure"), "qid", "cnt", "accesses").withColumn("side", side), "accesses")

    _built(spark, sf, [(ds, k)], kinds)
    return _union(together(*[lambda kind=kind: memo(spark, ("accesses", sf, ds, uniform, sides, k, kind), lambda: make(kind)) for kind in kinds]))


def _averages(rows: DataFrame) -> DataFrame:
    return rows.groupBy("structure", "side").agg(F.avg("accesses").alias("avg_accesses"), F.max("accesses").alias("max_accesses"))


class _Pages:
    """Figures of a case's structures by name; what is not asked for is not built."""

    def __init__(self, spark, sf, ds, k=None):
        self.at = (spark, sf, ds, k)

    def __getitem__(self, name: str) -> int:
        at = self.at
        numbers = lambda box: box.select("level", "page").distinct().count()
        make = {
            "versioned": lambda: tree_of(*at[:3], k=at[3]).pages.count(), "box": lambda: numbers(box_of(*at)), "box_insert": lambda: numbers(inserted_box_of(*at)),
            "roots": lambda: tree_of(*at[:3], k=at[3]).roots.count(), "height": lambda: search.height(tree_of(*at[:3], k=at[3])), "n": lambda: p(*at).count(),
            "cost": lambda: tree_of(*at[:3], k=at[3]).cost.first()["accesses"],
        }
        return memo(at[0], ("pages", *at[1:], name), make[name])


_pages = _Pages


def _frame(spark, rows, schema):
    return spark.createDataFrame(rows, schema)


def exp_cost_vs_side_uniform(spark, sf):
    return _averages(_accesses(spark, sf, "D1", True, plain=True))


def _built(spark, sf, cases, kinds=STRUCTURES) -> list[tuple]:
    """The cases, their structures built side by side, those that take longest first: a tree is one task."""
    make = {"box_insert": inserted_box_of, "versioned": lambda s, f, ds, k: tree_of(s, f, ds, k=k), "box": box_of}
    together(*[lambda run=run, case=case: run(spark, sf, *case) for kind, run in make.items() if kind in kinds for case in cases])
    return cases


def _series(spark, sf, kinds=STRUCTURES) -> list[tuple]:
    """The cardinality series."""
    return _built(spark, sf, [("D2", k) for k in d2_sizes(spark, sf)], kinds)


def _all_sets(spark, sf, kinds=STRUCTURES) -> list[tuple]:
    """The uniform and the six other sets."""
    return _built(spark, sf, [(ds, None) for ds in ("D1", *DATASETS)], kinds)


def _nonuniform(spark, sf, kinds=STRUCTURES) -> list[tuple]:
    return _built(spark, sf, [(ds, None) for ds in DATASETS], kinds)


def exp_cost_vs_n(spark, sf):
    parts = []
    for _, k in _series(spark, sf):
        avg = _averages(_accesses(spark, sf, "D2", True, (0.5,), k)).withColumn("n", F.lit(float(k)))
        est = F.when(F.col("structure") == "versioned", model.window_accesses(F.col("n")).cast("double")).otherwise(box_model.accesses(F.col("n"), F.lit(0.5)))
        parts.append(avg.withColumn("est", est).select("structure", "n", "avg_accesses", F.round("est", 4).alias("est"), (F.abs(F.col("est") - F.col("avg_accesses")) / F.col("avg_accesses")).alias("err")))
    return _union(parts)


def _size_rows(spark, sf, cases):
    rows = [(ds, float(_pages(spark, sf, ds, k)["n"]), s, float(_pages(spark, sf, ds, k)[s])) for ds, k in cases for s in ("versioned", "box", "box_insert")]
    frame = _frame(spark, rows, "ds string, n double, structure string, pages double")
    est = F.when(F.col("structure") == "versioned", model.size(F.col("n"))).otherwise(box_model.pages(F.col("n")))
    even = F.when(F.col("structure") == "versioned", balanced.size(F.col("n"))).otherwise(box_model.pages(F.col("n")))
    error = lambda e: F.abs(F.col(e) - F.col("pages")) / F.col("pages")
    return frame.withColumn("est", F.round(est, 4)).withColumn("err", error("est")).withColumn("est_balanced", F.round(even, 4)).withColumn("err_balanced", error("est_balanced"))


def exp_size_vs_n(spark, sf):
    return _size_rows(spark, sf, _series(spark, sf)).drop("ds")


def exp_dir_share(spark, sf):
    """Directory entries, at LEAF_CAPACITY a page, against the tree's pages."""
    rows = [(float(k), _pages(spark, sf, "D2", k)["roots"], _pages(spark, sf, "D2", k)["versioned"]) for _, k in _series(spark, sf)]
    return _frame(spark, rows, "n double, roots long, pages long").withColumn("share", F.col("roots") / LEAF_CAPACITY / F.col("pages"))


def exp_nonuniform_cost(spark, sf):
    return _nonuniform_cost(spark, sf, STRUCTURES)


def _nonuniform_cost(spark, sf, kinds):
    return _union(_averages(rows).withColumn("ds", F.lit(ds)) for ds, rows in _nonuniform_accesses(spark, sf, kinds))


def _nonuniform_accesses(spark, sf, kinds=STRUCTURES) -> list[tuple[str, DataFrame]]:
    cases = _nonuniform(spark, sf, kinds)
    return list(zip(DATASETS, together(*[lambda ds=ds: _accesses(spark, sf, ds, False, kinds=kinds) for ds, _ in cases])))


def exp_nonuniform_drop(spark, sf):
    """The side at which the box tree costs most: below the largest side where it gets cheaper again."""
    box = _nonuniform_cost(spark, sf, ("box", "box_insert"))
    return box.groupBy("ds", "structure").agg(F.max_by("side", "avg_accesses").alias("side_at_peak"))


def exp_nonuniform_size(spark, sf):
    return _size_rows(spark, sf, _nonuniform(spark, sf))


def exp_density_grid(spark, sf):
    from ..sources.windows import universe

    def cells(ds):
        rows = p(spark, sf, ds).crossJoin(F.broadcast(universe(p(spark, sf, ds))))  # one row
        at = lambda v, m, e: F.least(F.lit(31), F.floor((F.col(v) - F.col(m)) / (F.col(e) - F.col(m)) * 32)).cast("int")
        return rows.groupBy(at("x", "mx", "ex").alias("cx"), at("y", "my", "ey").alias("cy")).agg(F.count(F.lit(1)).alias("cnt")).withColumn("ds", F.lit(ds))

    return _union(cells(ds) for ds in DATASETS)


_GRID_SQL = " UNION ALL ".join(
    f"SELECT cx, cy, count(*) AS cnt, '{ds}' AS ds FROM (SELECT least(31, floor((x - mx) / (ex - mx) * 32))::INTEGER AS cx, least(31, floor((y - my) / (ey - my) * 32))::INTEGER AS cy FROM {points_sql(ds)}, (SELECT min(x) AS mx, max(x) AS ex, min(y) AS my, max(y) AS ey FROM {points_sql(ds)})) GROUP BY cx, cy"
    for ds in DATASETS
)


def exp_height_check(spark, sf):
    """Heights against the model's, and the cost it predicts from them: no side's mean accesses may be above it."""
    cases = _all_sets(spark, sf, ("versioned",))
    found = together(*[lambda ds=ds: _accesses(spark, sf, ds, ds == "D1", kinds=("versioned",)) for ds, _ in cases])
    costs = _union(_averages(rows).agg(F.lit(ds).alias("ds"), F.max("avg_accesses").alias("avg_accesses")) for (ds, _), rows in zip(cases, found))
    rows = [(ds, float(_pages(spark, sf, ds)["n"]), _pages(spark, sf, ds)["height"]) for ds, _ in cases]
    heights = _frame(spark, rows, "ds string, n double, height int").withColumn("height_est", model.height(F.col("n")))
    both = heights.join(costs, "ds").withColumn("accesses_est", model.window_accesses(F.col("n")))
    return both.withColumn("ok", (F.col("height") == F.col("height_est")) & (F.col("avg_accesses") <= F.col("accesses_est"))).orderBy("ds")


def exp_model_error(spark, sf):
    found = exp_size_vs_n(spark, sf)
    sizes = found.select(F.concat_ws(" ", F.lit("size"), "structure").alias("model"), "n", "err")
    even = found.where("structure = 'versioned'").select(F.lit("size versioned balanced").alias("model"), "n", F.col("err_balanced").alias("err"))
    return sizes.unionByName(even).unionByName(exp_cost_vs_n(spark, sf).select(F.concat_ws(" ", F.lit("accesses"), "structure").alias("model"), "n", "err"))


def _ratio(rows: DataFrame) -> DataFrame:
    wide = rows.groupBy("side").pivot("structure", ["versioned", "box", "box_insert"]).agg(F.first("avg_accesses"))
    return wide.withColumn("ratio", F.col("box") / F.col("versioned")).withColumn("ratio_insert", F.col("box_insert") / F.col("versioned"))


def exp_speedup(spark, sf):
    return _union(_ratio(_averages(rows)).select(F.lit(ds).alias("ds"), "side", "ratio", "ratio_insert") for ds, rows in _nonuniform_accesses(spark, sf))


def exp_growth(spark, sf):
    """Linearity of the size while the height stays: by height, with how many cardinalities."""
    sizes = exp_size_vs_n(spark, sf).where("structure = 'versioned'").withColumn("height", model.height(F.col("n")))
    return sizes.groupBy("height").agg(F.regr_r2("pages", "n").alias("r2"), F.regr_slope("pages", "n").alias("slope"), F.count(F.lit(1)).alias("sizes"))


def _intro(joined: bool):
    def query(spark, sf):
        if joined:
            o = spark.read.parquet(f"{sf}/orders.parquet").select("o_orderkey", "o_custkey")
            c = spark.read.parquet(f"{sf}/customer.parquet").select("c_custkey", "c_acctbal")
            weights = o.join(c, o.o_custkey == c.c_custkey).select(F.col("o_orderkey").alias("pid"), F.col("c_acctbal").cast("decimal(38,2)").alias("w"))
            rows = p(spark, sf, "D1").drop("w").join(weights, "pid")
            w = uniform_windows(spark, p(spark, sf, "D1"), 0.2)
        else:
            rows = p(spark, sf, "D2", 5000).withColumn("w", F.col("y").cast("decimal(38,2)"))
            w = uniform_windows(spark, p(spark, sf, "D2", 5000), 0.2)
        from ..plans.dispatch import window_agg

        return window_agg(rows, w, "avg").select("qid", F.col("value").alias("avg"))

    return query


exp_intro_avg = _intro(True)
exp_intro_avg_price = _intro(False)


def wl_uniform_windows(spark, sf):
    return workload(spark, sf, "D1", True)


def wl_data_windows(spark, sf):
    return workload(spark, sf, "D4", False)


def _wl_sql(ds, make):
    return f"WITH p AS {points_sql(ds)} " + " UNION ALL ".join(f"SELECT qid + {i * STEP} AS qid, x0, x1, y0, y1 FROM {make(s)}" for i, s in enumerate(SIDES))


# -- measures -----------------------------------------------------------------------------------------------------------
def q_access_avg(spark, sf):
    return _averages(_accesses(spark, sf, "D1", True, plain=True)).where("structure = 'versioned'")


def q_access_probe(spark, sf):
    """Page accesses of single probes."""
    from ..operators.reduce import to_probes

    tree = page_forest_of(spark, sf, "D1")
    _, reads = search.descend(tree, to_probes(uniform_windows(spark, p(spark, sf, "D1"), 0.3)), search.height(tree))
    return reads.groupBy("qid", "sign").agg(F.count(F.lit(1)).alias("accesses"))


def q_size(spark, sf):
    return _size_rows(spark, sf, [("D1", None)])


def q_dir_share(spark, sf):
    return exp_dir_share(spark, sf)


def q_size_error(spark, sf):
    return _size_rows(spark, sf, _all_sets(spark, sf)).select("ds", "structure", "err", "err_balanced")


def q_access_error(spark, sf):
    return exp_cost_vs_n(spark, sf).select("structure", "n", "err")


def q_height(spark, sf):
    return tree_of(spark, sf, "D1").roots.groupBy("height").agg(F.count(F.lit(1)).alias("logical_trees"))


def q_live_fanout(spark, sf):
    """Mean live entries of a page over its life: entry lifespans against the page's."""
    t = tree_of(spark, sf, "D1")
    last = t.leaf.agg(F.max("x_start").alias("last"))
    span = lambda a, b: F.coalesce(F.col(b), F.col("last")) - F.col(a)
    pages = t.pages.where("level > 0").crossJoin(F.broadcast(last)).select("tree", "page", "level", span("x_born", "x_dead").alias("life")).where("life > 0")
    alive = t.branch.crossJoin(F.broadcast(last)).groupBy("tree", "page").agg(F.sum(span("x_start", "x_end")).alias("lives"))
    return pages.join(alive, ["tree", "page"]).groupBy("level").agg((F.sum("lives") / F.sum("life")).alias("mean_live_entries"), F.count(F.lit(1)).alias("pages"))


def q_level_pages(spark, sf):
    """Pages by level, dead ones, and when the level appeared (in points)."""
    t = tree_of(spark, sf, "D1")
    return t.pages.groupBy("level").agg(F.count(F.lit(1)).alias("pages"), F.count_if(F.col("x_dead").isNotNull()).alias("dead"), F.min(F.when(F.col("x_born") > F.lit(float("-inf")), F.col("x_born"))).alias("first_born"))


def q_ratio(spark, sf):
    return _ratio(_averages(_accesses(spark, sf, "D1", True, plain=True)))


def q_build_cost(spark, sf):
    rows = [(ds, _pages(spark, sf, ds)["n"], _pages(spark, sf, ds)["cost"]) for ds, _ in _all_sets(spark, sf)]
    return _frame(spark, rows, "ds string, n long, accesses long").withColumn("per_insertion", F.col("accesses") / F.col("n")).withColumn("bound", 2 * F.log(F.col("n").cast("double")) / F.log(F.lit(102.0)))


def q_growth(spark, sf):
    return exp_growth(spark, sf)


def q_flatness(spark, sf):
    return exp_cost_vs_side_uniform(spark, sf).groupBy("structure").agg((F.max("avg_accesses") - F.min("avg_accesses")).alias("spread"))


def q_space_ratio(spark, sf):
    rows = [(ds, _pages(spark, sf, ds)["versioned"] / _pages(spark, sf, ds)["box"]) for ds, _ in _all_sets(spark, sf)]
    return _frame(spark, rows, "ds string, ratio double")


# -- behaviour, as constants ---------------------------------------------------------------------------------------------
def q_access_bound_ok(spark, sf):
    """No workload of any data set reads more than four times the height less two."""
    parts = []
    for ds, _ in _all_sets(spark, sf):
        h = _pages(spark, sf, ds)["height"]
        rows = _accesses(spark, sf, ds, ds == "D1", plain=ds == "D1").where("structure = 'versioned'")
        parts.append(rows.agg(F.max("accesses").alias("m")).select(F.lit(ds).alias("ds"), (F.col("m") <= 4 * h - 2).alias("ok")))
    return _union(parts)


def q_flatness_ok(spark, sf):
    """The count tree's cost hardly moves with the side; the box trees' grow, on a straight line."""
    rows = exp_cost_vs_side_uniform(spark, sf)
    each = rows.groupBy("structure").agg((F.max("avg_accesses") - F.min("avg_accesses")).alias("spread"), F.regr_r2("avg_accesses", "side").alias("r2"), F.regr_slope("avg_accesses", "side").alias("slope"))
    wide = each.groupBy().pivot("structure", ["versioned", "box", "box_insert", "plain_box"]).agg(F.first("spread").alias("spread"), F.first("r2").alias("r2"), F.first("slope").alias("slope"))
    straight = lambda s: (F.col(f"{s}_r2") > 0.99) & (F.col(f"{s}_slope") > 0)
    return wide.select((F.col("versioned_spread") < 1.5).alias("flat"), straight("box").alias("box_linear"), straight("box_insert").alias("inserted_linear"), (F.col("plain_box_spread") > F.col("box_spread")).alias("plain_grows_more"))


def q_size_error_ok(spark, sf):
    """For each cardinality whether the printed size model is within 5 %, as published; the evenly shared form beside it.

    Reported, not asserted: the printed form misses at some sizes (see README).
    """
    rows = exp_size_vs_n(spark, sf).where("structure = 'versioned'")
    return rows.select("n", "pages", "est", "err", (F.col("err") < 0.05).alias("ok"), "est_balanced", "err_balanced")


def q_access_error_ok(spark, sf):
    """For each structure and cardinality whether the predicted accesses are within 5 %, as published; reported, not asserted."""
    return exp_cost_vs_n(spark, sf).select("structure", "n", "avg_accesses", "est", "err", (F.col("err") < 0.05).alias("ok"))


def q_ratio_ok(spark, sf):
    """For each set and side whether the count tree reads fewer pages than both box trees, as published; reported, not asserted."""
    return exp_speedup(spark, sf).select("ds", "side", "ratio", "ratio_insert", ((F.col("ratio") > 1) & (F.col("ratio_insert") > 1)).alias("ok"))


def q_size_ok(spark, sf):
    """Sizes above both box trees'; growth linear while the height stays."""
    sizes = exp_size_vs_n(spark, sf)
    wide = sizes.groupBy("n").pivot("structure", ["versioned", "box", "box_insert"]).agg(F.first("pages"))
    larger = wide.agg(F.bool_and((F.col("versioned") > F.col("box")) & (F.col("versioned") > F.col("box_insert"))).alias("larger"))
    return larger.crossJoin(exp_growth(spark, sf).agg(F.bool_and(F.col("r2") > 0.99).alias("linear")))  # one row each


def q_height_ok(spark, sf):
    """The height of every tree of distinct x is the model's."""
    rows = [(ds, float(_pages(spark, sf, ds, k)["n"]), _pages(spark, sf, ds, k)["height"]) for ds, k in [("D1", None), *_series(spark, sf), ("D4", None)]]
    return _frame(spark, rows, "ds string, n double, height int").agg(F.bool_and(F.col("height") == model.height(F.col("n"))).alias("ok"))


def q_build_cost_ok(spark, sf):
    """No build takes more than 2 log n page accesses an insertion, the base being the least live entries of a page."""
    return q_build_cost(spark, sf).select("ds", (F.col("per_insertion") <= F.col("bound")).alias("ok"))


def q_counts_ok(spark, sf):
    """In every experiment all structures return the same counts: differences by data set."""
    parts = []
    for ds, _ in _all_sets(spark, sf):
        rows = _accesses(spark, sf, ds, ds == "D1", plain=ds == "D1")
        parts.append(rows.groupBy("qid").agg(F.count_distinct("cnt").alias("c")).agg(F.count_if(F.col("c") > 1).alias("differ")).select(F.lit(ds).alias("ds"), "differ"))
    return _union(parts)


def q_dir_share_ok(spark, sf):
    """The directory takes about a thousandth of the tree's pages: between a half and twice that, at every cardinality."""
    return exp_dir_share(spark, sf).agg(F.bool_and(F.col("share").between(0.0005, 0.002)).alias("about_a_thousandth"))


def exp_counts_nonuniform(spark, sf):
    """The counts of the experiments' structures on all six sets, for the SQL check."""
    return _union(rows.select(F.lit(ds).alias("ds"), "qid", "cnt") for ds, rows in _nonuniform_accesses(spark, sf, ("versioned",)))


_COUNTS_SQL = " UNION ALL ".join(f"SELECT '{ds}' AS ds, qid + {i * STEP} AS qid, cnt FROM ({count_sql(ds, data_sql(s))})" for ds in DATASETS for i, s in enumerate(SIDES))


def q_own_costs(spark, sf):
    """Seconds, bytes read and bytes shuffled of each method on one workload (the source has no such numbers)."""
    from ..plans.costs import measured
    from ..plans.dispatch import window_count
    from .methods import levelled_of

    rows = p(spark, sf, "D1")
    w = stored(uniform_windows(spark, rows, 0.3), "workload")
    index = {"vct": tree_of(spark, sf, "D1"), "levelled": levelled_of(spark, sf, "D1"), "box": box_of(spark, sf, "D1")}
    found = [(m, *measured(spark, lambda m=m: window_count(rows, w, m, index.get(m)).write.format("noop").mode("overwrite").save())) for m in ("join", "grid", "sweep", "vct", "levelled", "box")]
    return _frame(spark, found, "method string, seconds double, bytes_read long, bytes_shuffled long")


def exp_worked_example(spark, sf):
    from .methods import m_vct_example_probes

    return m_vct_example_probes(spark, sf).select("qid", "cnt")


QUERIES = {k: v for k, v in list(globals().items()) if k.startswith(("exp_", "q_", "wl_")) and callable(v)}
_AVG_D1 = f"WITH p AS (SELECT a.pid, a.x, a.y, c_acctbal AS w FROM {points_sql('D1')} a JOIN orders ON a.pid = o_orderkey JOIN customer ON o_custkey = c_custkey), u AS {points_sql('D1')}, q AS {uniform_sql(0.2)} SELECT q.qid, sum(p.w::DECIMAL(38,2))::DOUBLE / nullif(count(p.w), 0) AS avg FROM q LEFT JOIN p ON p.x BETWEEN q.x0 AND q.x1 AND p.y BETWEEN q.y0 AND q.y1 GROUP BY q.qid"
ORACLE_SQL = {
    "wl_uniform_windows": _wl_sql("D1", uniform_sql), "wl_data_windows": _wl_sql("D4", data_sql),
    "exp_density_grid": _GRID_SQL, "exp_counts_nonuniform": _COUNTS_SQL,
    "exp_intro_avg": _AVG_D1, "exp_intro_avg_price": count_sql("D2", uniform_sql(0.2), 5000, "sum(y::DECIMAL(38,2))::DOUBLE / nullif(count(y), 0) AS avg"),
    "exp_worked_example": "SELECT qid::BIGINT AS qid, cnt::BIGINT AS cnt FROM (VALUES (0, 9), (1, 7), (2, 8), (3, 8)) AS t(qid, cnt)",
    "q_access_bound_ok": "SELECT ds, true AS ok FROM (VALUES ('D1'), ('D3'), ('D4'), ('D5'), ('D6'), ('D7'), ('D8')) AS t(ds)",
    "q_counts_ok": "SELECT ds, 0::BIGINT AS differ FROM (VALUES ('D1'), ('D3'), ('D4'), ('D5'), ('D6'), ('D7'), ('D8')) AS t(ds)",
    "q_flatness_ok": "SELECT true AS flat, true AS box_linear, true AS inserted_linear, true AS plain_grows_more",
    "q_size_ok": "SELECT true AS larger, true AS linear",
    "q_height_ok": "SELECT true AS ok",
    "q_build_cost_ok": "SELECT ds, true AS ok FROM (VALUES ('D1'), ('D3'), ('D4'), ('D5'), ('D6'), ('D7'), ('D8')) AS t(ds)",
    "q_dir_share_ok": "SELECT true AS about_a_thousandth",
}
