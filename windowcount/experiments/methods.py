"""Queries of methods and baselines: every one answers the same definition, which is its SQL counterpart."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import boxtree, exact, levelled, reduce, sweep
from ..operators.vct import build, check, search
from ..operators.vct.store import example_store
from ..plans import dispatch, indexes
from ..session import memo, shared_folder, stored, together
from ..sources.points import EXAMPLE, points, points_sql
from ..sources.windows import BOUNDARY_SQL, SHAPES, boundary_sql, boundary_windows, count_sql, data_sql, data_windows, uniform_sql, uniform_windows

SIDE = 0.3
DEEP = (16, 12)
RHOS = (0.4, 0.5, 0.6, 0.7, 0.8)
PAGE_ROWS = 1 << 18
LEAF_ROWS = 256  # of the levelled layout and the sweep here, so that the given tables make several levels


def p(spark, sf, ds, k=None) -> DataFrame:
    """A set's points; those picked by their rank in a whole table are written once, for all structures."""
    if ds in ("D2", "D5", "D6", "D7"):
        return memo(spark, ("points", sf, ds, k), lambda: stored(points(spark, sf, ds, k), f"points-{ds}"))
    return points(spark, sf, ds, k)


def tree_of(spark, sf, ds, caps=None, k=None, ties="coalesce") -> build.Tree:
    """The data set's tree, built once an application."""
    kw = {"leaf_cap": caps[0], "branch_cap": caps[1]} if caps else {}

    def make():
        rows = p(spark, sf, ds, k)
        rows = reduce.rank_x(rows)[0] if ties == "ranked" else rows
        make_tree = build.build_parts if rows.count() > PAGE_ROWS else build.build_vct
        return make_tree(rows, ties=ties, label=f"vct-{ds}", **kw)

    return memo(spark, ("vct", sf, ds, caps, k, ties), make)


def y_order_of(spark, sf, ds) -> tuple[DataFrame, int]:
    """The data set's y order, which its forest and its levelled layout are both cut from."""
    return memo(spark, ("y-order", sf, ds), lambda: reduce.rank_y(p(spark, sf, ds)))


def page_forest_of(spark, sf, ds) -> build.Tree:
    """One tree up to PAGE_ROWS points, above the published cardinalities, beyond that strips of so many."""
    return memo(spark, ("page-forest", sf, ds), lambda: build.build_forest(p(spark, sf, ds), rows_each=PAGE_ROWS, label=f"vct-{ds}"))


def forest_of(spark, sf, ds, caps=None, aggregates=True) -> build.Tree:
    """The same as a forest of y strips (one tree where the set is small), for sets that grow with the tables."""
    kw = {"leaf_cap": caps[0], "branch_cap": caps[1]} if caps else {}
    return memo(spark, ("forest-vct", sf, ds, caps, aggregates), lambda: build.build_forest(p(spark, sf, ds), aggregates=aggregates, label=f"vct-{ds}", ranked=y_order_of(spark, sf, ds), **kw))


def box_of(spark, sf, ds, k=None) -> DataFrame:
    return memo(spark, ("box", sf, ds, k), lambda: boxtree.build_tile(p(spark, sf, ds, k), label=f"box-{ds}"))


def inserted_box_of(spark, sf, ds, k=None) -> DataFrame:
    return memo(spark, ("boxi", sf, ds, k), lambda: boxtree.build_insert(p(spark, sf, ds, k), label=f"boxi-{ds}"))


def inserted_forest_of(spark, sf, ds) -> DataFrame:
    """The same as a forest of y strips (one tree where the set is small), for sets that grow with the tables."""
    return memo(spark, ("boxi-forest", sf, ds), lambda: boxtree.build_insert(build.strips(p(spark, sf, ds)), label=f"boxi-{ds}"))


def levelled_of(spark, sf, ds) -> levelled.Levelled:
    return memo(spark, ("levelled", sf, ds), lambda: levelled.build_levelled(p(spark, sf, ds), 16, page_rows=1024, leaf_rows=LEAF_ROWS, label=f"levelled-{ds}", ranked=y_order_of(spark, sf, ds)))


def _uni(spark, sf, ds="D1", side=SIDE):
    return uniform_windows(spark, p(spark, sf, ds), side)


def _counted(ds: str, run, windows="uniform"):
    """(query, SQL) of a counting method on a data set."""

    def query(spark: SparkSession, sf: str) -> DataFrame:
        rows = p(spark, sf, ds)
        made = {"uniform": lambda: uniform_windows(spark, rows, SIDE), "data": lambda: data_windows(rows, SIDE)}
        w = made[windows]() if windows in made else boundary_windows(spark, rows, SHAPES[windows])
        return run(spark, sf, rows, w).select("qid", "cnt")

    sql = {"uniform": uniform_sql(SIDE), "data": data_sql(SIDE), **{k: boundary_sql(kinds) for k, kinds in SHAPES.items()}}[windows]
    return query, count_sql(ds, sql)


def _probe_query(ds: str, strict: bool):
    def query(spark, sf):
        rows = p(spark, sf, ds)
        probes = reduce.to_probes(boundary_windows(spark, rows)).where(F.col("strict") == strict)
        return exact.probe_exact(rows, probes).select("qid", "cnt")

    edge, op = ("x0", "<") if strict else ("x1", "<=")
    return query, f"WITH p AS {points_sql(ds)}, q AS {BOUNDARY_SQL} SELECT q.qid, count(p.pid) AS cnt FROM q LEFT JOIN p ON p.x {op} coalesce(q.{edge}, '{'-' * strict}inf'::DOUBLE) AND p.y BETWEEN coalesce(q.y0, '-inf'::DOUBLE) AND coalesce(q.y1, 'inf'::DOUBLE) GROUP BY q.qid"


def m_intervals(spark, sf):
    return reduce.as_intervals(p(spark, sf, "D1"))


def m_probes(spark, sf):
    return reduce.to_probes(_uni(spark, sf)).select("qid", "sign", "t", "strict", "y0", "y1")


def m_order_by_x(spark, sf):
    ranked, _ = reduce.rank_rows(reduce.order_by_x(p(spark, sf, "D4")), ["x", "y", "pid"])
    return ranked.select("pid", "rank")


def m_rank_x(spark, sf):
    ranked, _ = reduce.rank_x(p(spark, sf, "D5"))
    return ranked.select("pid", F.col("x").cast("long").alias("rank"))


def m_window_rank_bounds(spark, sf):
    rows = p(spark, sf, "D5")
    ranked, _ = reduce.rank_x(rows)
    return reduce.window_to_rank(uniform_windows(spark, rows, SIDE), ranked).select("qid", F.col("x0").cast("long").alias("r0"), F.col("x1").cast("long").alias("r1"))


def m_window_vct_ranked(spark, sf):
    """The `ranked` tie mode: x replaced by ranks, windows by rank bounds."""
    rows = p(spark, sf, "D4")
    ranked, _ = reduce.rank_x(rows)
    return search.count_vct(tree_of(spark, sf, "D4", ties="ranked"), reduce.window_to_rank(data_windows(rows, SIDE), ranked))


def m_sum(spark, sf):
    return search.search_vct(tree_of(spark, sf, "D1"), _uni(spark, sf)).select("qid", F.col("total"))


def _agg(kind: str):
    def query(spark, sf):
        out = dispatch.window_agg(p(spark, sf, "D1"), _uni(spark, sf), kind)
        return out.select("qid", F.round("value", 2).alias("value") if kind == "var" else F.col("value"))

    return query


def m_minmax_scan(spark, sf):
    return exact.window_extremes(p(spark, sf, "D1"), _uni(spark, sf))


def m_append_equals_rebuild(spark, sf):
    """Half the events built, the other half appended: the same answers as one build."""
    rows = p(spark, sf, "D4")
    middle = rows.stat.approxQuantile("x", [0.5], 0.01)[0]

    def make():
        cut = build.strips(rows)
        first, rest = cut.where(F.col("x") < middle), cut.where(F.col("x") >= middle)
        return build.append(build.Tree(build.build_vct(first, 64, 48).rows, build.spans_of(first)), rest, 64, 48)

    tree = memo(spark, ("append", sf), make)
    return search.count_vct(tree, data_windows(rows, SIDE))


def _invariants(cases):
    def query(spark, sf):
        out = None
        for ds, caps in cases:
            kw = {"leaf_cap": caps[0], "branch_cap": caps[1]} if caps else {}
            one = check.check_vct((forest_of if ds in ("D10", "D11") else tree_of)(spark, sf, ds, caps), **kw)
            out = one if out is None else out.unionByName(one)
        return out.groupBy("rule").agg(F.sum("violations").alias("violations"))

    return query


def m_vct_access_bound(spark, sf):
    tree = tree_of(spark, sf, "D1")
    h = search.height(tree)
    return search.search_vct(tree, _uni(spark, sf)).select("qid", (F.col("accesses") <= 4 * h - 2).alias("ok"))


def m_vct_two_paths(spark, sf):
    tree = forest_of(spark, sf, "D11", DEEP)
    _, reads = search.descend(tree, reduce.to_probes(_uni(spark, sf)), search.height(tree))
    return check.two_paths(reads).agg(F.count(F.lit(1)).alias("violations"))


def m_vct_page_balance(spark, sf):
    """With distinct x: leaf pages are twice the dead ones and one more; every branch level takes about n entries."""
    tree = forest_of(spark, sf, "D11", DEEP)
    leaves = tree.pages.where("level = 0").groupBy("tree").agg((F.count(F.lit(1)) - 2 * F.count_if(F.col("x_dead").isNotNull()) - 1).alias("off"))
    return leaves.agg(F.bool_and(F.col("off") == 0).alias("ok"))


def m_vct_probe_is_rank(spark, sf):
    rows = p(spark, sf, "D1")
    probes = data_windows(rows, 0.0, 100).select("qid", F.lit(None).cast("double").alias("x0"), "x1", F.lit(None).cast("double").alias("y0"), F.lit(None).cast("double").alias("y1"))
    return search.count_vct(tree_of(spark, sf, "D1"), probes)


def m_vct_directory_tiles(spark, sf):
    return check.check_vct(forest_of(spark, sf, "D11", DEEP), *DEEP).where("rule = 'directory_gaps'")


def example_tree(spark, after: int = 14) -> build.Tree:
    """The given twelve-point tree, and the worked example's last insertions."""
    table = build.rows_to_arrow("t", _replay(after)).to_pylist()
    return build.Tree(spark.createDataFrame([tuple(r.values()) for r in table], build.ROWS))


def _replay(after: int) -> list[tuple]:
    s = example_store()
    for seq, (x, y) in list(enumerate(EXAMPLE, 1))[12:after]:
        s.insert(float(x), float(y), seq, 100)
    return s.finish()


def m_vct_example_state(spark, sf):
    """Root entries after each of the two insertions."""
    out = None
    for step in (13, 14):
        tree = example_tree(spark, step)
        rows = tree.branch.select(F.lit(step).alias("step"), "key_y", "x_start", "x_end", "agg")
        out = rows if out is None else out.unionByName(rows)
    return out


_EXAMPLE_STATE = """SELECT step::INTEGER AS step, key_y::DOUBLE AS key_y, x_start::DOUBLE AS x_start, x_end::DOUBLE AS x_end, agg::BIGINT AS agg FROM (VALUES
 (13, 5, 1, NULL, 6), (13, 43, 5, 15, 3), (13, 43, 15, NULL, 4), (13, 72, 10, NULL, 3),
 (14, 5, 1, 15, 6), (14, 5, 15, NULL, 3), (14, 25, 15, NULL, 4), (14, 43, 5, 15, 3), (14, 43, 15, NULL, 4), (14, 72, 10, NULL, 3)) AS t(step, key_y, x_start, x_end, agg)"""


def m_vct_example_probes(spark, sf):
    """Inclusive and strict probes of the example with the leaf pages they read."""
    cases = [(0, 15.0, False, 25.0, 75.0), (1, 15.0, True, 25.0, 75.0), (2, 15.0, True, 13.0, 75.0), (3, 15.0, True, 25.0, 80.0)]
    probes = spark.createDataFrame(cases, "qid long, t double, strict boolean, y0 double, y1 double").withColumn("sign", F.lit(1))
    answers, reads = search.descend(example_tree(spark), probes, 2)
    cnt = answers.groupBy("qid").agg(F.sum("cnt").alias("cnt"))
    leaves = reads.where("level = 0").groupBy("qid").agg(F.count(F.lit(1)).alias("leaf_pages"))
    return cnt.join(leaves, "qid", "left").select("qid", "cnt", F.coalesce("leaf_pages", F.lit(0)).alias("leaf_pages"))


_EXAMPLE_PROBES = f"""WITH p AS {points_sql('D9')}, q AS (SELECT * FROM (VALUES (0, 15, false, 25, 75, 1), (1, 15, true, 25, 75, 2), (2, 15, true, 13, 75, 2), (3, 15, true, 25, 80, 2)) AS t(qid, t, strict, y0, y1, leaf_pages))
 SELECT qid::BIGINT AS qid, count(*) AS cnt, any_value(leaf_pages)::BIGINT AS leaf_pages FROM q JOIN p ON p.y BETWEEN y0 AND y1 AND (p.x < t OR (NOT strict AND p.x = t)) GROUP BY qid"""


def m_vct_sweep_rho(spark, sf):
    """Pages, height and root entries for every threshold, capacities kept; strips of PAGE_ROWS points are added up."""
    tree = memo(spark, ("rho", sf), lambda: build.sweep_settings(p(spark, sf, "D1"), [(r, 64, 48) for r in RHOS], rows_each=PAGE_ROWS))
    setting = F.substring_index("tree", "/", 3).alias("tree")
    pages = tree.pages.groupBy(setting).agg(F.count(F.lit(1)).alias("pages"))
    roots = tree.roots.groupBy(setting).agg(F.max("height").alias("height"), F.count(F.lit(1)).alias("roots"))
    return pages.join(roots, "tree").withColumn("bytes_at_two_pages_a_node", F.col("pages") * 2 * 4096)


def b_mvbt_structure(spark, sf):
    """Without duplication the size is linear: fewer pages than the count tree, same points reported."""
    plain = forest_of(spark, sf, "D11", DEEP, aggregates=False)
    full = forest_of(spark, sf, "D11", DEEP)
    return plain.pages.agg(F.count(F.lit(1)).alias("a")).crossJoin(full.pages.agg(F.count(F.lit(1)).alias("b"))).select((F.col("a") < F.col("b")).alias("smaller"))  # one row each


def b_box_progressive_bounds(spark, sf):
    w = _uni(spark, sf)
    steps = boxtree.progressive_box(box_of(spark, sf, "D1"), w)
    truth = exact.join_count(p(spark, sf, "D1"), w)
    from pyspark.sql import Window

    order = Window.partitionBy("qid").orderBy(F.desc("level"))
    nested = steps.withColumns({"plo": F.lag("lo").over(order), "phi": F.lag("hi").over(order)}).join(truth, "qid")
    ok = F.expr("lo <= cnt AND cnt <= hi AND coalesce(plo <= lo AND hi <= phi, true) AND (level > 0 OR lo = hi)")
    return nested.groupBy("qid").agg(F.bool_and(ok).alias("ok"))


def b_box_invariants(spark, sf):
    tile = boxtree.check_box(box_of(spark, sf, "D1"))
    ins = boxtree.check_box(inserted_forest_of(spark, sf, "D1"))
    return tile.unionByName(ins).groupBy("rule").agg(F.sum("violations").alias("violations"))


def b_box_le_plain(spark, sf):
    box, w = box_of(spark, sf, "D1"), _uni(spark, sf)
    a = boxtree.count_box(box, w).select("qid", F.col("accesses").alias("a"))
    b = boxtree.count_box(box, w, use_summaries=False).select("qid", F.col("accesses").alias("b"))
    return a.join(b, "qid").select("qid", (F.col("a") <= F.col("b")).alias("ok"))


def _indexes(spark, sf, ds) -> dict:
    return {"vct": lambda: forest_of(spark, sf, ds), "levelled": lambda: levelled_of(spark, sf, ds), "box": lambda: box_of(spark, sf, ds), "plain_box": lambda: box_of(spark, sf, ds)}


def _agreement(kinds):
    def query(spark, sf):
        """All methods on one workload: how many windows differ from the definition, by method."""
        rows = p(spark, sf, "D4")
        w = stored(boundary_windows(spark, rows, kinds), "windows")
        truth = stored(exact.join_count(rows, w), "truth")

        def answers(*methods):
            """Methods of one index after each other; every answer is written."""
            index = _indexes(spark, sf, "D4").get(methods[0], lambda: None)()
            return [(m, stored(dispatch.window_count(rows, w, m, index), "answers")) for m in methods]

        y_order_of(spark, sf, "D4")
        # the longest chains of jobs begin
        methods = [("levelled",), ("vct",), ("box", "plain_box"), *((m,) for m in ("auto", *dispatch.METHODS) if m not in ("vct", "levelled", "box", "plain_box"))]
        found = dict(pair for pairs in together(*[lambda ms=ms: answers(*ms) for ms in methods]) for pair in pairs)
        out = None
        for method in ("auto", *dispatch.METHODS):
            one = truth.join(found[method].withColumnRenamed("cnt", "got"), "qid", "left").agg(F.lit(method).alias("method"), F.count_if(~F.col("cnt").eqNullSafe(F.col("got"))).alias("differ"))
            out = one if out is None else out.unionByName(one)
        return out

    return query


def _by_method(method: str):
    """A method through the one entry, on windows of which sides are open (null), infinite, lines and points."""

    def run(spark, sf, rows, w):
        return dispatch.window_count(rows, w, method, _indexes(spark, sf, "D4").get(method, lambda: None)())

    return _counted("D4", run, "boundary")


def m_var_tree(spark, sf):
    """The variance from two trees' sums."""
    squares = memo(spark, ("squares", sf), lambda: dispatch.build_squares(p(spark, sf, "D1")))
    out = dispatch.vct_agg(tree_of(spark, sf, "D1"), _uni(spark, sf), "var", squares)
    return out.select("qid", F.round("value", 2).alias("value"))


def _saved(kind: str):
    """Answers of an index that was saved and loaded again."""

    def run(spark, sf, rows, w):
        def make():
            path = f"{shared_folder(spark)}/saved-{kind}-{uuid.uuid4().hex}"
            indexes.save_index({"levelled": levelled_of, "vct": tree_of, "box": box_of}[kind](spark, sf, "D4"), path)
            return indexes.load_index(spark, path)

        return dispatch.window_count(rows, w, "auto", memo(spark, ("saved", kind, sf), make))

    return _counted("D4", run, "boundary")


_OK_Q = "SELECT range::BIGINT AS qid, true AS ok FROM range(500)"
_counts = {
    "m_window_scan": _counted("D1", lambda s, f, r, w: exact.scan_count(r, w), "boundary"),
    "m_window_join": _counted("D1", lambda s, f, r, w: exact.join_count(r, w)),
    "m_probe_difference": _counted("D10", lambda s, f, r, w: exact.difference_count(r, w), "boundary"),
    "m_window_grid": _counted("D1", lambda s, f, r, w: exact.grid_count(r, w)),
    "m_window_sweep": _counted("D1", lambda s, f, r, w: sweep.sweep_count(r, w, fanout=16, leaf_rows=LEAF_ROWS)),
    "m_window_sweep_ties": _counted("D10", lambda s, f, r, w: sweep.sweep_count(r, w, fanout=4, leaf_rows=LEAF_ROWS), "boundary"),
    "m_window_vct": _counted("D1", lambda s, f, r, w: search.count_vct(tree_of(s, f, "D1"), w)),
    "m_window_vct_ties": _counted("D10", lambda s, f, r, w: search.count_vct(forest_of(s, f, "D10"), w), "boundary"),
    "m_window_vct_deep": _counted("D11", lambda s, f, r, w: search.count_vct(forest_of(s, f, "D11", DEEP), w)),
    "m_window_vct_words": _counted("D5", lambda s, f, r, w: search.count_vct(tree_of(s, f, "D5"), w), "data"),
    "m_window_levelled": _counted("D1", lambda s, f, r, w: levelled.search_levelled(levelled_of(s, f, "D1"), w)),
    "m_window_levelled_words": _counted("D6", lambda s, f, r, w: levelled.search_levelled(levelled_of(s, f, "D6"), w), "data"),
    "m_window_levelled_ties": _counted("D10", lambda s, f, r, w: levelled.search_levelled(levelled_of(s, f, "D10"), w), "boundary"),
    "m_window_forest": _counted("D4", lambda s, f, r, w: levelled.search_forest(memo(s, ("forest", f), lambda: levelled.build_forest(r, 8)[0]), w), "data"),
    "m_window_boundary": _counted("D4", lambda s, f, r, w: search.count_vct(tree_of(s, f, "D4"), w), "boundary"),
    "m_window_unbounded": _counted("D1", lambda s, f, r, w: levelled.search_levelled(levelled_of(s, f, "D1"), w), "unbounded"),
    "m_window_degenerate": _counted("D10", lambda s, f, r, w: search.count_vct(forest_of(s, f, "D10"), w), "degenerate"),
    "m_window_outside": _counted("D10", lambda s, f, r, w: sweep.sweep_count(r, w), "outside"),
    **{f"m_any_{method}": _by_method(method) for method in ("auto", *dispatch.METHODS)},
    "m_window_auto_few": _counted("D4", lambda s, f, r, w: dispatch.window_count(r, w), "open"),
    **{f"m_saved_{kind}": _saved(kind) for kind in ("levelled", "vct", "box")},
    "m_window_auto": _counted("D4", lambda s, f, r, w: dispatch.window_count(r, w), "data"),
    "m_vct_recursive_sql": _counted("D11", lambda s, f, r, w: search.search_vct_sql(forest_of(s, f, "D11", DEEP), w), "boundary"),
    "b_retrieve_then_count": _counted("D4", lambda s, f, r, w: exact.join_count(r, w), "data"),
    "b_rtree_plain": _counted("D1", lambda s, f, r, w: boxtree.count_box(box_of(s, f, "D1"), w, False)),
    "b_box_count": _counted("D1", lambda s, f, r, w: boxtree.count_box(box_of(s, f, "D1"), w)),
    "b_box_insert_count": _counted("D1", lambda s, f, r, w: boxtree.count_box(inserted_forest_of(s, f, "D1"), w, forest=True)),
    "b_mvbt_difference": _counted("D1", lambda s, f, r, w: exact.mvbt_difference(r, w), "boundary"),
    "b_mvbt_report_count": _counted("D4", lambda s, f, r, w: exact.mvbt_difference(r, w), "boundary"),
}

QUERIES = {name: q for name, (q, _) in _counts.items()} | {
    "m_intervals": m_intervals, "m_probes": m_probes, "m_order_by_x": m_order_by_x, "m_rank_x": m_rank_x, "m_window_rank_bounds": m_window_rank_bounds, "m_window_vct_ranked": m_window_vct_ranked,
    "m_probe_inclusive": _probe_query("D10", False)[0], "m_probe_strict": _probe_query("D10", True)[0], "m_sum": m_sum, "m_avg": _agg("avg"), "m_var": _agg("var"), "m_minmax_scan": m_minmax_scan,
    "m_append_equals_rebuild": m_append_equals_rebuild, "m_vct_invariants": _invariants([("D1", None), ("D4", None), ("D11", DEEP)]), "m_vct_invariants_ties": _invariants([("D5", None), ("D10", None)]),
    "m_vct_access_bound": m_vct_access_bound, "m_vct_two_paths": m_vct_two_paths, "m_vct_page_balance": m_vct_page_balance, "m_vct_probe_is_rank": m_vct_probe_is_rank, "m_vct_directory_tiles": m_vct_directory_tiles,
    "m_vct_example_state": m_vct_example_state, "m_vct_example_probes": m_vct_example_probes, "m_vct_sweep_rho": m_vct_sweep_rho, "b_mvbt_structure": b_mvbt_structure,
    "b_box_progressive_bounds": b_box_progressive_bounds, "b_box_invariants": b_box_invariants, "b_box_le_plain": b_box_le_plain, "m_methods_agree": _agreement(SHAPES["boundary"]), "m_methods_agree_few": _agreement(SHAPES["open"]), "m_var_tree": m_var_tree,
}

_VAR = count_sql("D1", uniform_sql(SIDE), select="round(sum((w::DECIMAL(18,2) * w::DECIMAL(18,2))::DECIMAL(38,2))::DOUBLE / count(w) - (sum(w)::DOUBLE / count(w)) * (sum(w)::DOUBLE / count(w)), 2) AS value")
_AGREE = "SELECT method, 0::BIGINT AS differ FROM (VALUES " + ", ".join(f"('{m}')" for m in ("auto", *dispatch.METHODS)) + ") AS t(method)"
_D1_WINDOWS = f"WITH p AS {points_sql('D1')}, q AS {uniform_sql(SIDE)}"
ORACLE_SQL = {name: sql for name, (_, sql) in _counts.items()} | {
    "m_intervals": f"SELECT pid, y AS key, x AS x_start, CAST(NULL AS DOUBLE) AS x_end FROM {points_sql('D1')}",
    "m_probes": f"{_D1_WINDOWS} SELECT qid, 1::INTEGER AS sign, x1 AS t, false AS strict, y0, y1 FROM q UNION ALL SELECT qid, -1::INTEGER, x0, true, y0, y1 FROM q",
    "m_order_by_x": f"SELECT pid, row_number() OVER (ORDER BY x, y, pid) AS rank FROM {points_sql('D4')}",
    "m_rank_x": f"SELECT pid, row_number() OVER (ORDER BY x, y, pid) AS rank FROM {points_sql('D5')}",
    "m_window_rank_bounds": f"WITH p AS {points_sql('D5')}, q AS {uniform_sql(SIDE)} SELECT qid, (SELECT count(*) FROM p WHERE x < x0) + 1 AS r0, (SELECT count(*) FROM p WHERE x <= x1) AS r1 FROM q",
    "m_window_vct_ranked": count_sql("D4", data_sql(SIDE)),
    "m_probe_inclusive": _probe_query("D10", False)[1], "m_probe_strict": _probe_query("D10", True)[1],
    "m_sum": count_sql("D1", uniform_sql(SIDE), select="coalesce(sum(w), 0)::DECIMAL(38,2) AS total"),
    "m_avg": count_sql("D1", uniform_sql(SIDE), select="sum(w)::DOUBLE / nullif(count(w), 0) AS value"),
    "m_var": _VAR,
    "m_var_tree": _VAR, "m_minmax_scan": count_sql("D1", uniform_sql(SIDE), select="min(y) AS min_y, max(y) AS max_y, count(DISTINCT w) AS n_distinct"),
    "m_append_equals_rebuild": count_sql("D4", data_sql(SIDE)),
    "m_vct_invariants": check.check_sql(), "m_vct_invariants_ties": check.check_sql(), "m_vct_access_bound": _OK_Q, "m_vct_two_paths": "SELECT 0::BIGINT AS violations", "m_vct_page_balance": "SELECT true AS ok",
    "m_vct_probe_is_rank": f"WITH p AS {points_sql('D1')}, q AS {data_sql(0.0, 100)} SELECT qid, count(*) AS cnt FROM q JOIN p ON p.x <= q.x1 GROUP BY qid",
    "m_vct_directory_tiles": check.check_sql(("directory_gaps",)), "m_vct_example_state": _EXAMPLE_STATE, "m_vct_example_probes": _EXAMPLE_PROBES, "b_mvbt_structure": "SELECT true AS smaller",
    "b_box_progressive_bounds": _OK_Q, "b_box_invariants": check.check_sql(("orphans", "cover", "sums")), "b_box_le_plain": _OK_Q,
    "m_methods_agree": _AGREE, "m_methods_agree_few": _AGREE,
}
